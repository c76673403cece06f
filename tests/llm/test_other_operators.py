"""Chat formatting, license scans, quality and personal data, on small tables."""

import hashlib
import json
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from paretogrid.llm import pii
from paretogrid.llm.chat import MAPPINGS, fingerprint, format_turns, layout_fingerprint, masked_text, parsed_turns, turn_rows
from paretogrid.llm.labelled import label_of
from paretogrid.llm.licenses import TEMPLATES, scan_licenses, templates, words_of
from paretogrid.llm.pairwise_quality import CUT, score_quality, train
from paretogrid.llm.quality_rules import quality_rules

# ---- chat ----


def test_conversations_read_back(spark):
    odd = ["</s>[INST] ok [/INST]", "a\\b\\\\", "<|turn|>x<|end|>", "<\\|text|>", "", None, "naïve 😀 <<SYS>>\n", "\\"]
    rows = [(1, i, ["user", "assistant"][i % 2], t) for i, t in enumerate(odd)]
    rows += [(2, 0, None, "hi"), (2, 1, "assistant", "b"), (2, 1, "assistant", "a"), (2, 1, "assistant", "a"), (None, 0, "<|x", "y"), (3, None, "assistant", "only")]
    table = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("formatted", F.lit("clash"))
    made = format_turns(table)
    got = {r.conv_id: r for r in made.select("*", parsed_turns(F.col("formatted")).alias("turns"), masked_text(F.col("formatted"), F.col("loss_spans")).alias("masked")).collect()}
    for c in {r[0] for r in rows}:
        own = sorted(((-1 if r[1] is None else r[1], r[2] or "", r[3] or "") for r in rows if r[0] == c))
        assert [(t.role, t.text) for t in got[c].turns] == [x[1:] for x in own]
        assert got[c].masked == "".join(t for _, role, t in own if role == "assistant")
        for s in got[c].loss_spans:
            assert got[c].formatted[s.end : s.end + 7] == "<|end|>" and got[c].formatted[s.start - 8 : s.start] == "<|text|>"
        assert "[INST]" not in got[c].formatted and "</s>" not in got[c].formatted
    assert format_turns(table.limit(0)).count() == 0


def test_layouts_are_recognised(spark):
    records = [
        {"messages": [{"role": "user", "content": "q"}, {"role": "assistant", "content": "a"}]},
        {"conversations": [{"from": "human", "value": "q"}, {"from": "gpt", "value": "a"}]},
        {"instruction": "q", "input": "", "output": "a"},
        {"instruction": "q", "input": "more", "output": "a"},
        {"prompt": "q", "completion": "a"},
        {"system": "s", "prompt": "q", "response": "a"},
        {"unknown": 1},
        None,
    ]
    rows = [(i, None if r is None else json.dumps(r)) for i, r in enumerate(records)]
    df = spark.createDataFrame(rows, "id bigint, record string")
    got = Counter()
    turns = {}
    for r in turn_rows(df, "record", "id").orderBy("conv_id", "turn").collect():
        got[r.conv_id] += 1
        turns.setdefault(r.conv_id, []).append((r.role, r.text))
    assert turns[0] == turns[1] == turns[2] == turns[4] == [("user", "q"), ("assistant", "a")]
    assert turns[3] == [("user", "q"), ("user", "more"), ("assistant", "a")] and turns[5][0] == ("system", "s")
    assert set(turns) == {0, 1, 2, 3, 4, 5}
    prints = {r.id: r.p for r in df.select("id", layout_fingerprint(F.col("record")).alias("p")).collect()}
    assert prints[0] == fingerprint(["messages", "messages.role", "messages.content"]) and prints[0] == fingerprint(MAPPINGS[0].paths)
    assert len({prints[0], prints[1], prints[2], prints[4]}) == 4 and prints[2] == prints[3]


def test_layouts_with_more_fields_and_unknown_ones_stay(spark, tmp_path):
    from paretogrid.llm.chat import record_turns, table_turns
    from paretogrid.llm.queries import op4_chat_formatting

    q, a = {"role": "user", "content": "q"}, {"role": "assistant", "content": "a"}
    records = [
        {"id": 7, "messages": [q | {"name": "n"}, a], "prompt": "q"},
        {"messages": [{"role": "user"}, a]},
        {"prompt": "q", "response": "a", "system": "s", "meta": {"x": 1}},
        {"role": "Human", "text": '{"messages": 1}', "turn": 4},
        {"unknown": [{"role": "user"}]},
        {"prompt": "", "response": ""},
        {"data": {"messages": [q, a | {"meta": {"n": [1]}}]}, "id": 1},
    ]
    df = spark.createDataFrame([(i, json.dumps(r)) for i, r in enumerate(records)] + [(8, None), (3, '{"role": null, "text": null, "turn": 3}')], "conv_id bigint, record string")
    got = {}
    for r in record_turns(df, "record", "conv_id").orderBy("conv_id", "turn").collect():
        got.setdefault(r.conv_id, []).append((r.n_turns, r.turn, r.role, r.text))
    assert got[0] == [(2, 0, "user", "q"), (2, 1, "assistant", "a")] and got[1] == [(2, 0, "user", ""), (2, 1, "assistant", "a")]
    assert [x[2] for x in got[2]] == ["system", "user", "assistant"]
    assert got[3] == [(1, 3, "", ""), (1, 4, "Human", '{"messages": 1}')]
    assert got[6] == [(2, 0, "user", "q"), (2, 1, "assistant", "a")]
    assert got[4] == got[8] == [(None, None, None, None)] and got[5] == [(0, None, None, None)]
    df.write.parquet(f"{tmp_path}/conversations.parquet")
    made = {r.conv_id: r.n_turns for r in op4_chat_formatting(spark, str(tmp_path)).collect()}
    assert made == {-1: 2, 0: 2, 1: 2, 2: 3, 3: 2, 4: None, 5: 0, 6: 2, 8: None}
    # Typed columns: a schema with two known layouts, and one with none.
    two = spark.createDataFrame([(1, [("human", "q", 1), ("gpt", "a", 2)], None, None, None), (2, None, 5, "user", "b"), (2, None, 4, "user", None)], "conv_id bigint, conversations array<struct<`from`:string,value:string,x:int>>, turn int, role string, text string")
    assert sorted(map(tuple, table_turns(two, "conv_id").select("conv_id", "turn", "role", "text").collect())) == [(1, 0, "user", "q"), (1, 1, "assistant", "a"), (2, 4, "user", ""), (2, 5, "user", "b")]
    deep = spark.createDataFrame([(1, ([("user", "q"), ("assistant", "a")],))], "conv_id bigint, data struct<messages:array<struct<role:string,content:string>>>")
    assert sorted(map(tuple, table_turns(deep, "conv_id").select("turn", "role", "text").collect())) == [(0, "user", "q"), (1, "assistant", "a")]
    assert [r.n_turns for r in table_turns(two.select("conv_id", "turn", "role"), "conv_id").collect()] == [None] * 3


def test_op4_columns_follow_the_contract(spark, tmp_path):
    from paretogrid.llm.queries import op4_chat_formatting

    mark = "\ufeff"
    texts = ["a", f"{mark}b", mark, f"x{mark}", f"{mark}{mark}<s>", "", None, "\\", "<", "|>", "<<|end|>", "\n\n", "\r\u2028\x00", "😀\U0010ffff", "[[INST]\\[/INST]", "<|\\|>", "\ufffe"]
    roles = ["user", "assistant", "assistant", None, "", "Assistant", "sys\ntem", "<|text|>", f"{mark}assistant", "assistant<"]
    rng = random.Random(6)
    rows = [(1, i, "assistant", t) for i, t in enumerate(texts)] + [(2, None, "user", "last"), (2, 4, "assistant", "first"), (None, 2, None, None), (-1, 5, "assistant", "own")]
    rows += [(3 + n % 40, n, rng.choice(roles), "".join(rng.choice(["<", "|", "\\", "s", *(t or "" for t in texts)]) for _ in range(rng.randint(0, 6)))) for n in range(400)]
    spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").repartition(5).write.parquet(f"{tmp_path}/conversations.parquet")
    both = "</s>[INST] ok [/INST]"
    rows += [(-1, 0, "user", both), (-1, 1, "assistant", both)]
    want, sha = {}, lambda x: hashlib.sha256(x.encode()).hexdigest()
    for c in {r[0] for r in rows}:
        own = [(r[2] or "", r[3] or "") for r in sorted((r for r in rows if r[0] == c), key=lambda r: (r[1] is None, r[1] or 0))]
        loss = "".join(t for role, t in own if role == "assistant")
        want[c] = (len(own), sha("".join(f"{role}\n{t}\n" for role, t in own)), len(loss), sha(loss))
    got = {r.conv_id: (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) for r in op4_chat_formatting(spark, str(tmp_path)).collect()}
    assert got == want


# ---- licenses ----


def brute_licenses(text):
    w, out = [x for x in re.split(r"[^a-z0-9]+", (text or "").lower()) if x], []
    for t in templates(TEMPLATES):
        n, k, step, of = len(t.words), t.shingle, max(1, len(t.words) // 2), set(t.shingles)
        windows = [w[i : i + n + step] for i in range(0, max(len(w) - n, 0) + step, step)]
        best = max((len(of & {" ".join(v[j : j + k]) for j in range(len(v) - k + 1)}) for v in windows), default=0)
        if best >= t.needed:
            out.append(t.name)
    return out


def test_licenses_match_brute_force(spark):
    rng = random.Random(4)
    filler = lambda n: " ".join(rng.choice(["alpha", "licensed", "released", "software", "beta", "permission"]) for _ in range(n))
    texts = [f"{filler(rng.randint(0, 80))} {TEMPLATES[n]} {filler(rng.randint(0, 80))}" for n in TEMPLATES for _ in range(3)]
    changed = TEMPLATES["MIT"].split()
    changed[5] = changed[20] = "changed"
    texts += [" ".join(changed), TEMPLATES["MIT"][:150], filler(3000), None, "", TEMPLATES["BSD"].upper(), texts[0]]
    rows = [(i, t, "x") for i, t in enumerate(texts)] + [(0, texts[0], "x"), (0, "other text, same id", "x"), (None, texts[1], "x")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, licenses string")
    got = Counter((r.doc_id, tuple(r.licenses)) for r in scan_licenses(df).collect())
    assert got == Counter((r[0], tuple(brute_licenses(r[1]))) for r in rows)
    plan = scan_licenses(df)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert scan_licenses(df.limit(0)).count() == 0


def test_gate_words_drop_no_match():
    for t in templates(TEMPLATES):
        untouched = [s for s in t.shingles if not set(s.split()) & set(t.gate)]
        assert len(untouched) < t.needed and words_of(TEMPLATES[t.name]) == list(t.words)


# ---- quality ----


@pytest.fixture(scope="module")
def graded(spark):
    rng = random.Random(8)
    good = ["the", "river", "house", "walked", "slowly", "green", "morning", "and", "with", "book"]
    bad = ["###", "buy$$$", "click&&&", "win***", "|", "now!!!", "free%%%"]
    rows, labels = [], []
    for i in range(240):
        clean = i % 3 != 0
        words = [rng.choice(good) + rng.choice(["", "s", "ed", "ly", "en"]) + rng.choice("abcdefgh") if clean else rng.choice(bad) + rng.choice("abcdefgh") for _ in range(rng.randint(60, 160))]
        rows.append((i, " ".join(words), 0.1))
        if i % 2:
            labels.append((i, int(clean), 0))
    rows += [(900, None, 0.1), (901, "", 0.1), (902, "the river", 0.1), rows[3]]
    labels += [(3, 1, 0), (950, 1, 0), (None, 1, 0), (4, None, 0)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, score double"), spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")


def test_quality_rules_part_good_from_bad(graded):
    docs, labels = graded
    rows = quality_rules(docs, label_of(labels, "quality")).collect()
    assert len(rows) == docs.count()
    for r in rows:
        if r.doc_id < 900:
            assert r.kept == (r.doc_id % 3 != 0) and not r.base_failed
        else:
            assert r.base_failed and not r.kept
    none = quality_rules(docs, label_of(labels.limit(0), "quality"))
    assert none.where("kept = base_failed").count() == 0
    assert quality_rules(docs.limit(0), label_of(labels, "quality")).count() == 0


def test_surface_measures(spark):
    texts = ["a b c a b c d", "x\nx\n\n \ny\nx", "é# ü$ &", "", None, "one\ttwo\x0bthree", "r r r r r"]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id bigint, text string")
    labels = spark.createDataFrame([], "label_id bigint, label int")
    got = {r.doc_id: (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in quality_rules(df, labels).collect()}
    assert got == {0: (7, 7, 0, 0, 6), 1: (4, 4, 0, 2, 0), 2: (3, 5, 3, 0, 0), 3: (0,) * 5, 4: (0,) * 5, 5: (3, 11, 0, 0, 0), 6: (5, 5, 0, 0, 5)}


def test_ranker_generalises_and_ignores_held_out_labels(graded):
    docs, labels = graded
    ranker = train(docs, label_of(labels, "quality"))
    rows = score_quality(docs, ranker).collect()
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= CUT) for r in rows)
    own = [r for r in rows if r.doc_id < 900]
    assert np.mean([r.predicted == int(r.doc_id % 3 != 0) for r in own]) > 0.97
    from paretogrid.llm.labelled import fold

    flipped = labels.withColumn("quality", F.when(fold("doc_id", 4) == 2, 1 - F.col("quality")).otherwise(F.col("quality")))
    assert [r.score for r in score_quality(docs, train(docs, label_of(flipped, "quality"))).orderBy("doc_id").collect()] == [r.score for r in score_quality(docs, ranker).orderBy("doc_id").collect()]
    flat = train(docs, label_of(labels.where("quality = 1"), "quality"))
    assert {r.score for r in score_quality(docs, flat).collect()} == {CUT}


def test_ranker_learns_from_every_labelled_text(spark, graded, monkeypatch):
    from paretogrid.llm import pairwise_quality as pq
    from paretogrid.llm.labelled import fold

    docs, labels = graded
    whole = train(docs, label_of(labels, "quality"))
    monkeypatch.setattr(pq, "MAX_TRAIN", 5)
    again = train(docs, label_of(labels, "quality"))
    assert np.array_equal(whole.centre, again.centre) and np.array_equal(whole.scale, again.scale)
    assert np.allclose(whole.weights, again.weights, atol=0.01) and abs(whole.threshold - again.threshold) < 0.05
    # The slope of the loss over all pairs, one by one, is nil; no merit parts the labels better.
    own = label_of(labels, "quality").withColumnRenamed("label", "learned")
    rows = docs.join(own, docs.doc_id == own.label_id).where(fold("doc_id", 4) != 2).where("learned IN (0, 1)").select("text", "learned").collect()
    texts = [(r.text or "").encode() for r in rows]
    x = pq.features(np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])).astype(np.float64)
    good = np.array([r.learned == 1 for r in rows])
    assert np.allclose(whole.centre, x.mean(axis=0), atol=1e-6)
    z = np.clip((x - whole.centre) / whole.scale, -8, 8)
    s = z @ whole.weights
    pull = 1 / (1 + np.exp(s[good][:, None] - s[~good][None, :]))
    slope = (pull.mean(axis=0) @ z[~good] / (~good).sum()) - (pull.mean(axis=1) @ z[good] / good.sum()) + pq.RIDGE * whole.weights
    assert np.abs(slope).max() < 1e-4
    parted = lambda q: (s[good] >= q).mean() + (s[~good] < q).mean()
    assert parted(whole.threshold) >= max(map(parted, s)) - 1e-9


# ---- personal data ----


def test_base_patterns():
    t = "é a.b+c@x-y.org, 10.0.0.256 10.1.2.3.4 4111 1111-1111 1111 +1 (706) 555-3138; +12 3 x@y"
    spans = [(pii.KINDS[k], t[a:b]) for k, a, b in pii.base_spans(t)]
    assert ("email", "a.b+c@x-y.org") in spans and ("ip", "10.1.2.3") in spans and ("phone", "+1 (706) 555-3138") in spans
    assert pii.base_spans("") == []


def test_base_patterns_equal_plain_regular_expressions():
    rng = random.Random(1)
    for _ in range(4000):
        t = "".join(rng.choice("ab1.1@-+%é 25") for _ in range(rng.randint(0, 40)))
        assert pii.emails(t) == [m.span() for m in pii.EMAIL.finditer(t)], t
        assert [m.span() for m in pii._IP_RUN.finditer(t)] == [m.span() for m in pii.IP.finditer(t)], t
    for t in ("a" * 300_000 + "@", "1" * 300_000, "+" + "(" * 300_000, "1-" * 150_000, "@" * 100_000, "a.b@c." * 50_000):
        assert isinstance(pii.base_spans(t), list)


def test_model_finds_generated_entities_it_has_not_seen():
    w, t = pii.fitted()
    right = total = 0
    for words, before, gold in pii.examples(300, seed=77):
        total += 1
        right += pii.decode(words, before, w, t) == [g for g in gold if g[2]]
    assert right / total > 0.97


def test_decoding_is_the_best_segmentation():
    w, t = pii.fitted()
    rng = random.Random(5)

    def best(words, before):
        s, n, found = pii.segments(words, before), len(words), {}

        def go(i, last):
            if i == n:
                return 0.0
            if (i, last) not in found:
                found[i, last] = max(w[s[i, j]].sum(axis=0)[c] + t[last, c] + go(j, c) for j in range(i + 1, min(i + pii.LONGEST, n) + 1) for c in range(pii.LABELS) if c or j == i + 1)
            return found[i, last]

        return go(0, pii.LABELS)

    def value(words, before, spans):
        s, out, at, last = pii.segments(words, before), 0.0, 0, pii.LABELS
        full = []
        for i, j, c in spans:
            full += [(k, k + 1, 0) for k in range(at, i)] + [(i, j, c)]
            at = j
        full += [(k, k + 1, 0) for k in range(at, len(words))]
        for i, j, c in full:
            out += w[s[i, j]].sum(axis=0)[c] + t[last, c]
            last = c
        return out

    for words, before, _ in rng.sample(pii.examples(200, seed=3), 60):
        assert abs(best(words, before) - value(words, before, pii.decode(words, before, w, t))) < 1e-9


def test_private_spans_stay_and_are_masked(spark):
    texts = ["mail a@b.org or call (706) 555-3138 now", None, "", 'token = "9b0b3c6a43eb78aa99cbd7049c572391524f37a8" é', "pages 12 to 14 of 2020", "1 " * 4000]
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id bigint, text string, spans string")
    rows = {r.doc_id: r for r in pii.find_private(df, mask=True).collect()}
    assert rows[0].masked_text == "mail [EMAIL] or call [PHONE] now"
    assert rows[3].masked_text == 'token = "[SECRET]" é' and not rows[4].spans and not rows[1].spans
    for r in rows.values():
        assert set(map(tuple, r.base_spans)) <= set(map(tuple, r.spans))
    assert pii.find_private(df.limit(0)).count() == 0


# ---- pipeline ----


def test_pipeline_stages_keep_columns_and_clean_documents(spark, tmp_path):
    import corpus_pipeline as cp

    rng = random.Random(2)
    word = lambda: "".join(rng.choice("abcdefghilmnorst") for _ in range(rng.randint(3, 8)))
    clean = [" ".join(word() for _ in range(120)) for _ in range(90)]
    junk = [" ".join(rng.choice(["##", "$$", "|", "%%"]) for _ in range(100)) + word() for _ in range(40)]
    passage = " ".join(word() for _ in range(40))
    texts = [*clean, *junk, clean[0], clean[1] + " end", passage + " " + " ".join(word() for _ in range(60)), clean[5] + " mail me@site.org"]
    rows = [(i, t, "en", f"s{i % 3}", len(t), "extra") for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, score string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, int(i < 90), 0) for i in range(130)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, passage)], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert [n for n, _ in cp.STAGES] == ["quality_classifier", "ngram_jaccard_join", "benchmark_decontamination", "pii", "source_mix"]
    left = docs
    seen = []
    for name, stage in cp.STAGES[:-1]:
        left = stage(spark, left, str(tmp_path))
        assert left.columns == docs.columns
        seen.append({r.doc_id for r in left.select("doc_id").collect()})
    everything = set(range(len(texts)))
    assert seen[0] & set(range(90, 130)) == set() and set(range(90)) <= seen[0]
    assert not {130, 131} & seen[1] and {0, 1, 132} <= seen[1]
    assert seen[2] == seen[1] - {132}
    changed = {r.doc_id: r.text for r in left.collect()}
    gone = everything - seen[3]
    assert 133 in gone or "[EMAIL]" in changed[133]
    mix = cp.run(spark, str(tmp_path))
    assert {r.doc_id for r in mix.collect()} == seen[3]
    assert hashlib.sha256(b"").hexdigest().startswith("e3b0")


def test_pipeline_near_duplicates_by_id_and_text(spark):
    import corpus_pipeline as cp

    rng = random.Random(6)
    t = [" ".join("".join(rng.choice("abcdefghilmnorst") for _ in range(6)) for _ in range(100)) for _ in range(6)]
    rows = [(1, t[0], "a"), (1, t[1], "b"), (2, t[1] + " end", "c"), (0, t[0], "d"), (3, t[2], "e"), (3, t[2], "e"), (None, t[3], "f"), (None, t[3], "f"), (None, t[3] + " end", "g"), (None, t[2], "h"), (None, t[4], "i"), (5, t[5], "j"), (5, "", "k"), (6, "", "l")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, source string").repartition(3)
    got = Counter(r.source for r in cp.near_duplicates(spark, docs, "").collect())
    # Of the linked rows without an id either may stay.
    assert got["f"] + got["g"] == 1
    del got["f"], got["g"]
    assert got == Counter("bdeijkl")
