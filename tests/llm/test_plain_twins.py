"""Operators without SQL against plain Python or SQL for what they must return, on the given small tables and odd rows."""

import hashlib
import math
import re
import time
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from paretogrid.llm import mixing, pairwise_quality, pii, quality_rules, queries, textkernel
from paretogrid.llm.decontaminate import Fingerprints
from paretogrid.llm.labelled import label_of
from paretogrid.llm.textkernel import ALNUM, SPACED, tokenize

SMALL = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


@pytest.fixture(scope="module")
def texts():
    rows = duckdb.sql(f"SELECT doc_id, text FROM '{SMALL}/documents.parquet'").fetchall()
    return dict(rows)


def lowered(t):
    return (t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"))


def rows_of(df):
    return {r.doc_id: r for r in df.collect()}


# ---- mixing ----


def test_mix_columns_equal_sql(spark):
    got = rows_of(queries.op2_entropy_mixing(spark, SMALL))
    sql = f"""WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')) AS BIGINT) AS size FROM '{SMALL}/documents.parquet')
    SELECT doc_id, size, CAST(sum(size) OVER (PARTITION BY source) AS BIGINT) AS source_size, dense_rank() OVER (ORDER BY source) AS number, source FROM d"""
    want = duckdb.sql(sql).fetchall()
    sizes = {number: total for _, _, total, number, _ in want}
    weight = {k: (1, 2, 3)[(k - 1) % 3] for k in sizes}
    left, open_, target = float(sum(sizes.values())), set(sizes), {}
    while True:  # whoever is above three times its size stops there
        share = {k: left * weight[k] / sum(weight[i] for i in open_) for k in open_}
        over = [k for k in open_ if share[k] > 3 * sizes[k]]
        if not over:
            break
        for k in over:
            target[k] = 3.0 * sizes[k]
            left -= target[k]
            open_.discard(k)
    target |= share
    taken = Counter()
    for doc, size, total, number, _ in want:
        r = got[doc]
        assert (r.size, r.source_size) == (size, total) and math.isclose(r.target, target[number], rel_tol=1e-9)
        assert 0 <= r.taken <= 3 * size and (size == 0 or r.taken % size == 0)
        taken[number] += r.taken
    for k in sizes:
        longest = max(s for _, s, _, n, _ in want if n == k)
        assert abs(taken[k] - target[k]) <= longest


def test_repeated_and_null_ids_are_dealt_over_shards(spark):
    df = spark.range(6000).selectExpr("cast(if(id % 3 = 0, null, 7) as bigint) AS doc_id", "'s' AS source", "cast(1 + id % 5 as bigint) AS size")
    made = mixing.mix_sources(df, shard_rows=500)
    assert made.agg(F.sum("taken")).first()[0] == df.agg(F.sum("size")).first()[0]
    assert "monotonically_increasing_id" in made._jdf.queryExecution().optimizedPlan().toString()  # rows of one id are told apart


def test_contradicting_targets_are_refused(spark):
    cells = spark.createDataFrame([([0], 10), ([0, 1], 10)], "m array<int>, w bigint")
    assert math.isclose(sum(mixing.solve_multipliers(cells, "m", "w", {0: 12.0, 1: 5.0}).values()), math.log(0.5), rel_tol=1e-6)
    with pytest.raises(ValueError, match="converge"):
        mixing.solve_multipliers(cells, "m", "w", {0: 3.0, 1: 5.0})


# ---- quality rules ----


def surface(t):
    t = t or ""
    words = WORD.findall(t)
    lines = [x for x in t.split("\n") if WORD.search(x)]
    seen, dup = set(), 0
    for x in lines:
        dup += x in seen
        seen.add(x)
    windows = defaultdict(list)
    for i in range(len(words) - 2):
        windows[tuple(words[i : i + 3])].append(i)
    covered = {p for own in windows.values() if len(own) > 1 for i in own for p in range(i, i + 3)}
    symbols = len(re.findall(r"[#*$%&|<>]", t))
    return len(words), sum(map(len, words)), symbols, dup, len(covered)


def test_rules_equal_plain_counts_and_scores(spark, texts):
    got = rows_of(queries.op7_quality_rules(spark, SMALL))
    quality = dict(duckdb.sql(f"SELECT doc_id, max(quality) FROM '{SMALL}/labels.parquet' WHERE quality IS NOT NULL GROUP BY 1").fetchall())

    def grams(t):
        data = np.frombuffer(lowered(t).encode(), dtype=np.uint8)
        h = tokenize(data, np.array([0, len(data)]), SPACED).hashes()
        return Counter((np.concatenate([h, textkernel.grams(h, 2)]) % np.uint64(quality_rules.BUCKETS)).tolist())

    own = {k: grams(t) for k, t in texts.items()}
    raw, trusted = Counter(), Counter()
    for k, g in own.items():
        raw.update(g)
        if quality.get(k) == 1:
            trusted.update(g)
    n_raw, n_trusted, score = sum(raw.values()), sum(trusted.values()), {}
    for k, g in own.items():
        total, mine = 0.0, quality.get(k) == 1
        size = sum(g.values())
        for cell, n in g.items():
            p = (raw[cell] - n + quality_rules.SMOOTHING) / (n_raw - size + quality_rules.SMOOTHING * quality_rules.BUCKETS)
            q = max(trusted[cell] - n * mine, 0) / max(n_trusted - size * mine, 1)
            total += n * math.log((q + p) / (2 * p))
        score[k] = total / max(size, 1)
    good = sorted(score[k] for k in score if quality.get(k) == 1 and surface(texts[k])[0] >= quality_rules.MIN_WORDS)
    at = lambda s: math.floor((s + quality_rules.LIMIT) * quality_rules.STEPS) / quality_rules.STEPS - quality_rules.LIMIT
    level = [at(good[min(int(q * len(good)), len(good) - 1)]) for q in (0, 0.1, 0.5)]
    threshold = max(level[0], level[2] - quality_rules.SPREADS * max(level[2] - level[1], 1 / quality_rules.STEPS))
    for k, t in texts.items():
        r, s = got[k], surface(t)
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == s
        assert r.base_failed == (s[0] < 50 or 100 * s[4] > 50 * s[0]) and math.isclose(r.score, score[k], abs_tol=1e-9)
        if abs(score[k] - threshold) > 1e-9:
            assert r.kept == (not r.base_failed and score[k] >= threshold)


# ---- ranker ----


def test_the_sample_is_bounded_whatever_repeats(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(pairwise_quality, "MAX_TRAIN", 10)
    monkeypatch.setattr(pairwise_quality, "fit_ranker", lambda x, label, seed=1: seen.append(len(x)))
    docs = spark.range(2000).selectExpr("id % 4 AS doc_id", "concat('text ', id) AS text")
    labels = spark.createDataFrame([(i, i % 2) for i in range(4)], "doc_id bigint, quality int")
    pairwise_quality.train(docs, label_of(labels, "quality"))
    assert 0 < seen[0] <= 20


# ---- personal data ----


def luhn(digits):
    total = 0
    for i, d in enumerate(reversed(digits)):
        d = int(d) * (2 if i % 2 else 1)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def base(t):
    out = []
    for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t):
        out.append((0, *m.span()))
    for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t):
        if all(int(x) <= 255 for x in m.group().split(".")):
            out.append((1, *m.span()))
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub(r"[^0-9]", "", m.group())
        if 16 <= len(d) <= 19 and luhn(d):
            out.append((2, *m.span()))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t):
        if 8 <= len(re.sub(r"[^0-9]", "", m.group())) <= 15:
            out.append((3, *m.span()))
    return sorted(out)


def test_private_columns_equal_plain_patterns(spark, texts):
    got = rows_of(queries.op9_pii_semicrf(spark, SMALL))
    kinds, found = ("email", "ip", "card", "phone"), 0
    for k, t in texts.items():
        want = base(t or "")
        named = [f"{kinds[c]}:{a}:{b}" for c, a, b in want]
        r = got[k]
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [sum(c == i for c, _, _ in want) for i in range(4)]
        assert r.base_sha256 == hashlib.sha256(",".join(named).encode()).hexdigest()
        spans = [x.split(":") for x in r.spans.split(",") if x]
        assert set(named) <= set(r.spans.split(","))
        assert [tuple(x) for x in spans] == sorted((tuple(x) for x in spans), key=lambda x: (pii.KINDS.index(x[0]), int(x[1])))
        assert all(0 <= int(a) < int(b) <= len(t or "") for _, a, b in spans)
        found += len(named)
    assert found


def test_long_runs_are_decoded_whole():
    w, t = pii.fitted()
    made = [x for words, _, _ in pii.examples(120, seed=21) for x in words][:180]
    got = pii.decode(made, "", w, t)
    # The same by a table of all segments.
    s = {k: w[f].sum(axis=0) for k, f in pii.segments(made, "").items()}
    best, came = {(0, pii.LABELS): 0.0}, {}
    for j in range(1, len(made) + 1):
        for i in range(max(0, j - pii.LONGEST), j):
            for last in range(pii.LABELS + 1):
                if (i, last) in best:
                    for c in range(0 if j == i + 1 else 1, pii.LABELS):
                        v = best[i, last] + t[last, c] + s[i, j][c]
                        if v > best.get((j, c), -math.inf):
                            best[j, c], came[j, c] = v, (i, last)
    j, c = max(((len(made), c) for c in range(pii.LABELS)), key=lambda x: best[x])
    want = []
    while j:
        i, last = came[j, c]
        if c:
            want.append((i, j, c))
        j, c = i, last
    assert got == want[::-1]


# ---- language model ----


def test_model_columns_equal_sql(spark, texts):
    got = rows_of(queries.op10_katz_lm(spark, SMALL))
    held = pa.table({"doc_id": list(texts), "held": [zlib.crc32(str(k).encode()) % 7 == 2 for k in texts], "text": [lowered(t) for t in texts.values()]})
    con = duckdb.connect()
    con.register("docs", held)
    sql = """WITH t AS (SELECT doc_id, held, unnest(list_append(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+'), NULL)) AS w FROM docs),
    c AS (SELECT w, count(*) AS c FROM t WHERE NOT held GROUP BY w), s AS (SELECT sum(c) AS n, count(*) AS v FROM c)
    SELECT doc_id, any_value(held), count(*), count(c), any_value(n), sum(log10((coalesce(c, 0) + 1) / (n + v + 1))) FROM t LEFT JOIN c ON t.w IS NOT DISTINCT FROM c.w, s GROUP BY doc_id"""
    for doc, held_out, n, known, tokens, score in con.sql(sql).fetchall():
        r = got[doc]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held_out, n, known, tokens) and math.isclose(r.base_score, score, abs_tol=1e-6)


# ---- decontamination ----


def test_repetitive_texts_cost_in_proportion():
    index = Fingerprints(["a", "b"], pa.array(["x " * 5000, "y x " * 3000]))
    data = np.frombuffer(b"x " * 60_000, dtype=np.uint8)
    w = tokenize(data, np.array([0, len(data)]), ALNUM, True)
    began = time.time()
    start, end, text, item = index.hits(w.hashes(), w.first)
    assert len(start) == 60_000 - 12 and set(zip(text.tolist(), item.tolist())) == {(0, 0)} and time.time() - began < 5


# ---- pipeline ----


def test_pipeline_keeps_the_rows_that_brute_force_keeps(spark):
    import corpus_pipeline
    from test_text_operators import brute_contamination, brute_links

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    good = sorted((r.doc_id, r.text) for r in corpus_pipeline.quality_classifier(spark, docs, SMALL).collect())
    links = brute_links(good, 5, 80, 100)
    alone = [r for r in good if links[r[0]][1] == r[0]]
    items = duckdb.sql(f"SELECT item_id, text FROM '{SMALL}/benchmark.parquet'").fetchall()
    judged = {r[0]: (r[1], r[2]) for r in brute_contamination(alone, items)}
    clean = [r for r in alone if not (judged[r[0]][1] > 0 and 20 * judged[r[0]][1] >= judged[r[0]][0])]
    masked = {r.doc_id: r.text for r in corpus_pipeline.private_data(spark, docs, SMALL).collect()}
    got = rows_of(corpus_pipeline.run(spark, SMALL))
    assert 0 < len(clean) < len(good) and set(got) == {d for d, _ in clean}
    for d, r in got.items():
        assert r.size == len(WORD.findall(masked[d] or "")) and r.taken == r.copies * r.size <= 3 * r.size
