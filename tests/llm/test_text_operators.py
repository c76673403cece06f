"""Operators against brute force on a small table with every edge case."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from paretogrid.llm import ngram_join, textkernel
from paretogrid.llm.components import components
from paretogrid.llm.decontaminate import decontaminate, winnowed
from paretogrid.llm.katz import K, discounts, fit_katz, score_documents
from paretogrid.llm.labelled import fold
from paretogrid.llm.mixing import capped_shares, mix_sources, word_sizes
from paretogrid.llm.ngram_join import Threshold, link_documents
from paretogrid.llm.substring_dedup import drop_repeats

SPACED = re.compile(r"[^\x20\x09-\x0D]+")
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def spaced(t, lower=False):
    t = t or ""
    return SPACED.findall(t.translate(LOWER) if lower else t)


# ---- text kernel ----


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text(alphabet="aB1 é\n\t|.", max_size=12), max_size=6))
def test_tokens_and_joined_words(texts):
    data = np.frombuffer("".join(texts).encode(), dtype=np.uint8)
    at = np.concatenate([[0], np.cumsum([len(t.encode()) for t in texts])]).astype(np.int64)
    w = textkernel.tokenize(data, at)
    out, cuts = textkernel.joined(w, np.ones(len(w.start), dtype=bool))
    for k, t in enumerate(texts):
        assert [x.decode() for x in w.words_of(k)] == SPACED.findall(t)
        assert out[cuts[k] : cuts[k + 1]].tobytes().decode() == " ".join(SPACED.findall(t))


def test_equal_words_hash_alike_wherever_they_are():
    data = np.frombuffer(b"abc abd abc", dtype=np.uint8)
    h = textkernel.tokenize(data, np.array([0, 11])).hashes()
    assert h[0] == h[2] != h[1]
    g = textkernel.grams(np.tile(h, 20), 25)
    assert g[0] == g[3] and g[0] != g[1]


# ---- decontamination ----


def test_winnowing_keeps_a_hash_of_every_window():
    rng = np.random.default_rng(1)
    g = rng.integers(1, 50, 300).astype(np.uint64)
    kept = set(winnowed(g, np.ones(300, dtype=bool), 9).tolist())
    for j in range(300 - 8):
        least = g[j : j + 9].min()
        assert any(i in kept and g[i] == least for i in range(j, j + 9))


def brute_contamination(rows, items):
    index = defaultdict(set)
    for item, text in items:
        w = ALNUM.findall((text or "").translate(LOWER))
        n = min(13, len(w))
        for i in range(len(w) - n + 1) if n else ():
            index[tuple(w[i : i + n])].add(str(item))
    sizes = {len(k) for k in index}
    out = []
    for r in rows:
        w, hit, found = ALNUM.findall((r[1] or "").translate(LOWER)), set(), set()
        for n in sizes:
            for i in range(len(w) - n + 1):
                own = index.get(tuple(w[i : i + n]))
                if own:
                    hit.update(range(i, i + n))
                    found |= own
        out.append((r[0], len(w), len(hit), tuple(sorted(found))))
    return sorted(out)


@pytest.mark.parametrize("block", [10_000_000, 200])
def test_decontamination(spark, docs, rows, block):
    long = rows[0][1].split()
    items = [(1, " ".join(rows[7][1].split()[:30])), (2, None), (3, "one"), (4, " ".join(long[:2])), (5, " ".join(rows[7][1].split()[:30])), (10, "")]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    # Rows repeat, so with several blocks a distinct table is used.
    own, given_rows = (docs, rows) if block > 1000 else (docs.dropDuplicates(["doc_id"]), list({r[0]: r for r in rows}.values()))
    got = sorted((r.doc_id, r.n_words, r.n_hit, tuple(sorted(r.item_ids))) for r in decontaminate(own, bench, block_bytes=block).collect())
    assert got == brute_contamination(given_rows, items)
    assert decontaminate(docs, bench.limit(0)).where("n_hit > 0").count() == 0


def test_repeated_rows_and_items_in_one_block_and_several(spark, rows):
    one, other = rows[7][1].split()[:30], rows[0][1].split()
    given_rows = [*rows, (7, " ".join(reversed(rows[7][1].split())), *rows[7][2:]), (None, rows[7][1], *rows[7][2:]), (None, rows[7][1], *rows[7][2:])]
    items = [(1, " ".join(one)), (1, " ".join(one)), (1, " ".join(one[::-1])), (3, "one"), (3, "x"), (4, " ".join(other[:2]))]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    docs = spark.createDataFrame([(r[0], r[1], 1) for r in given_rows], "doc_id bigint, text string, n_words int").repartition(3)
    want = Counter((r[0], *brute_contamination([(0, r[1])], items)[0][1:]) for r in given_rows)
    spans = []
    for block in (10_000_000, 200):
        got = decontaminate(docs, bench, keep=docs.columns, block_bytes=block).toDF("doc_id", "text", "own", "n_words", "n_hit", "item_ids", "starts", "ends").collect()
        assert all(len(set(r.item_ids)) == len(r.item_ids) for r in got)
        assert Counter((r.doc_id, r.n_words, r.n_hit, tuple(r.item_ids)) for r in got) == want
        slim = decontaminate(docs, bench, block_bytes=block).collect()
        assert Counter((r.doc_id, r.n_words, r.n_hit, tuple(r.item_ids)) for r in slim) == want
        spans.append(Counter((r.doc_id, r.text, tuple(r.starts), tuple(r.ends)) for r in got))
    assert spans[0] == spans[1]


# ---- mixing ----


def test_shares_stop_at_the_cap():
    share = capped_shares([10, 100, 1000], [1, 2, 3], 3)
    assert share[0] == 30 and math.isclose(sum(share), 1110) and share[1] == 300
    assert capped_shares([], [], 3) == [] and capped_shares([0, 0], [1, 2], 3) == [0, 0]


def test_mix_meets_targets_and_is_repeatable(docs, rows):
    runs = [sorted(map(tuple, mix_sources(word_sizes(docs)).select("doc_id", "source", "size", "source_size", "target", "taken").collect()), key=repr) for _ in range(2)]
    assert runs[0] == runs[1] and len(runs[0]) == len(rows)
    by = defaultdict(lambda: [0, 0, 0.0, 0])
    for _, source, size, total, target, taken in runs[0]:
        assert 0 <= taken <= 3 * size
        by[source][0] += size
        by[source][1] += taken
        by[source][2:] = target, max(by[source][3], size)
        assert total > 0
    for size, taken, target, longest in by.values():
        # Whole copies of one document that is most of its source can only come so near.
        assert abs(taken - target) <= (longest / 2 if longest > size / 2 else max(10, 0.01 * target))
    assert {s for s in by} == {None, "s0", "s1", "s2", "s3"}


def test_empty_mix(no_docs):
    assert mix_sources(word_sizes(no_docs)).count() == 0


# ---- substring dedup ----


def brute_repeats(rows):
    seen = {}
    for r in rows:
        w = spaced(r[1])
        for p in range(len(w) - 49):
            k = tuple(w[p : p + 50])
            seen[k] = min(seen.get(k, r[0]), r[0])
    out = []
    for r in rows:
        w, gone = spaced(r[1]), set()
        for p in range(len(w) - 49):
            if seen[tuple(w[p : p + 50])] < r[0]:
                gone.update(range(p, p + 50))
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        out.append((r[0], len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("options", [{}, {"broadcast_bytes": 0}, {"bucket_windows": 500, "flush": 300}])
def test_repeats_go(docs, rows, options):
    got = sorted(map(tuple, drop_repeats(docs, digest=True, **options).collect()))
    assert got == brute_repeats(rows)


def test_repeats_of_an_empty_table(no_docs):
    assert drop_repeats(no_docs).count() == 0


# ---- n-gram join ----


def brute_links(rows, shingle, num, den):
    sets = {}
    for r in rows:
        w = spaced(r[1], True)
        sets[r[0]] = frozenset(tuple(w[i : i + shingle]) for i in range(len(w) - shingle + 1)) if len(w) >= shingle else frozenset([tuple(w)] if w else [])
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize(("shingle", "t"), [(4, Threshold()), (5, Threshold(80, 100))])
def test_components_are_exact(docs, rows, shingle, t):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in link_documents(docs, shingle=shingle, threshold=t, bucket_entries=200).collect()}
    assert got == brute_links(rows, shingle, t.num, t.den)


@pytest.mark.parametrize("task_set_bytes", [48_000_000, 6_000])
def test_a_group_of_near_copies_gives_few_links(spark, monkeypatch, task_set_bytes):
    """Variants of one text, many of them near the threshold: exact, and every step has fewer rows than entries."""
    rng = random.Random(4)
    base, rows = [f"w{k}" for k in range(60)], []
    for i in range(160):
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(60)] = f"e{rng.randrange(40)}"
        rows.append((i, " ".join(w)))
    counts = []
    for name in ("_candidate_groups", "_links_of_groups"):
        whole = getattr(ngram_join, name)
        monkeypatch.setattr(ngram_join, name, lambda *a, whole=whole: counts.append(ngram_join.cut(whole(*a))) or counts[-1])
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in link_documents(df, bucket_entries=100, task_set_bytes=task_set_bytes).collect()}
    assert got == brute_links(rows, 4, 85, 100)
    assert all(c.count() < 3 * len(rows) for c in counts)


@pytest.mark.parametrize("task_links", [500_000, 7])
def test_components_of_any_shape(spark, task_links):
    rng = random.Random(9)
    links = [(i, i + 1) for i in range(1, 30)] + [(100, 100 + k) for k in range(1, 20)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(40)] + [(5, 5), (8, 7)]
    root = {x: x for e in links for x in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in links:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    df = spark.createDataFrame(links, "a bigint, b bigint").repartition(6)
    got = {r.node: r.root for r in components(df, task_links=task_links).collect()}
    assert got == {x: find(x) for e in links for x in e if e[0] != e[1]}
    assert components(df.limit(0)).count() == 0


def test_no_links_without_documents(no_docs):
    assert link_documents(no_docs).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.integers(6, 60), st.integers(0, 12), st.integers(0, 12), st.integers(0, 10**6))
def test_linked_sets_share_a_signature(n, drop, add, seed):
    """Whatever part of the shingles is frequent, two sets over the threshold meet."""
    rng = random.Random(seed)
    t = Threshold()
    a = set(rng.sample(range(1, 10**9), n))
    b = set(rng.sample(sorted(a), max(1, n - drop))) | set(rng.sample(range(10**9, 2 * 10**9), add))
    if t.den * len(a & b) < t.num * len(a | b) or a == b:
        return
    share = rng.random()
    frequent = {x: textkernel.mix(np.array([x], dtype=np.uint64), seed % 97)[0] / 2**64 < share for x in a | b}

    def signatures(s):
        order = np.array(sorted(s), dtype=np.uint64)
        flag = np.array([frequent[int(x)] for x in order])
        rare, often = order[~flag], order[flag]
        need = len(s) - t.shared(len(s)) + 1
        if len(rare) >= need:
            return set(textkernel.mix(rare[:need], 21).tolist())
        return set(ngram_join.combination_signatures(rare, often, len(s), t).tolist())

    assert signatures(a) & signatures(b)


def test_bitmaps_never_count_too_many_apart():
    rng = random.Random(8)
    texts = [" ".join(f"w{rng.randrange(9000)}" for _ in range(n)) for n in (3, 40, 700, 1500, 5000)]
    texts += [" ".join(w if rng.random() < 0.97 else "zz" for w in t.split()) for t in texts]
    data = np.frombuffer("".join(texts).encode(), dtype=np.uint8)
    s = ngram_join._Sets(data, np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64), 4)
    bits = ngram_join._Bitmaps(s.bitmaps().to_pylist())
    assert len(set(bits.words.tolist())) > 2
    sets = [set(s.g[s.at[k] : s.at[k + 1]].tolist()) for k in range(len(texts))]
    for i in range(len(texts)):
        for j in range(len(texts)):
            apart = int(bits.apart(np.array([i]), np.array([j]))[0])
            assert apart <= len(sets[i] ^ sets[j]) and (apart - len(sets[i] ^ sets[j])) % 2 == 0
            if i % 5 == j % 5:  # wide enough to tell near copies apart
                assert apart >= 0.8 * len(sets[i] ^ sets[j])


def test_sets_survive_packing():
    g = np.sort(np.random.default_rng(2).integers(0, 2**63, 500).astype(np.uint64))
    assert (ngram_join.unpacked_set(ngram_join.packed_set(g)) == g >> np.uint64(16)).all()
    assert len(ngram_join.unpacked_set(ngram_join.packed_set(g[:0]))) == 0


# ---- language model ----


def brute_katz(rows, held, order=2):
    """The model by dictionaries, and by the recursion as it is defined."""
    toks = [spaced(r[1], True) + [None] for r in rows]
    pad = ["<s>"] * (order - 1)
    c = {k: Counter() for k in range(1, order + 1)}
    for r, w in zip(rows, toks):
        if not held[r[0]]:
            for k in c:
                s = pad[: k - 1] + w
                c[k].update(tuple(s[i : i + k]) for i in range(len(w)))
    n, v = sum(c[1].values()), len(c[1])
    d = {k: discounts([sum(x == i for x in c[k].values()) for i in range(K + 2)]) for k in c}
    cut = lambda x, k: (d[k][x] if x <= K else 1.0) * x
    pu = {g[0]: cut(x, 1) / n for g, x in c[1].items()}
    unknown = 1 - math.fsum(pu.values())
    after = {k: defaultdict(dict) for k in range(2, order + 1)}
    for k in after:
        for g, x in c[k].items():
            after[k][g[:-1]][g[-1]] = x
    total = {k: {h: sum(own.values()) + all(x > K for x in own.values()) for h, own in after[k].items()} for k in after}
    alpha = {k: {} for k in after}

    def p(h, w):
        k = len(h) + 1
        if k == 1:
            return pu.get(w, unknown)
        own = after[k].get(h)
        if own is None:
            return p(h[1:], w)
        if w in own:
            return cut(own[w], k) / total[k][h]
        if h not in alpha[k]:
            alpha[k][h] = (1 - math.fsum(cut(x, k) / total[k][h] for x in own.values())) / (1 - math.fsum(p(h[1:], y) for y in own))
        return alpha[k][h] * p(h[1:], w)

    out = []
    for r, w in zip(rows, toks):
        s = pad + w
        score = sum(math.log10(p(tuple(s[i : i + order - 1]), y)) for i, y in enumerate(w))
        out.append((r[0], len(w), sum(c[1][(y,)] > 0 for y in w), n, sum(math.log10((c[1][(y,)] + 1) / (n + v + 1)) for y in w), score))
    # Exactly normalised: over all known words and the unknown one the model gives 1.
    for h in [h for h in list(after[order])[:20]] if order > 1 else ():
        assert math.isclose(math.fsum(p(h, y) for y in pu) + p(h, "never seen"), 1.0)
    return sorted(out)


def assert_scores(got, brute):
    got = sorted((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, r.base_score, r.score) for r in got.collect())
    for x, y in zip(got, brute, strict=True):
        assert x[:4] == y[:4] and math.isclose(x[4], y[4], abs_tol=1e-7) and math.isclose(x[5], y[5], abs_tol=1e-7)


@pytest.mark.parametrize("order", [1, 2, 3, 4])
@pytest.mark.parametrize("options", [{}, {"dictionary": 40, "hot": 50, "bucket_tokens": 700, "block_tokens": 3000}])
def test_katz_scores(docs, rows, options, order):
    held = {r[0]: zlib.crc32(str(r[0]).encode()) % 7 == 2 for r in rows}
    assert_scores(score_documents(docs, fold("doc_id", 7) == 2, order=order, **options), brute_katz(rows, held, order))


@pytest.mark.parametrize("order", [2, 3])
@pytest.mark.parametrize("hot", [10, 1_000_000])
def test_katz_of_a_common_context_without_small_counts(spark, rows, hot, order):
    texts = ["xx " * 30 + "yy"] * 40 + ["xx zz", "xx xx", "xx zz yy"] + ["xx yy zz"] * 9
    given_rows = [(i, t) for i, t in enumerate([*texts, *(r[1] for r in rows[:40])])]
    held = {i: 40 <= i < 43 for i, _ in given_rows}
    docs = spark.createDataFrame(given_rows, "doc_id bigint, text string").repartition(3)
    assert_scores(score_documents(docs, F.col("doc_id").between(40, 42), hot=hot, order=order), brute_katz(given_rows, held, order))


def test_katz_count_tables(docs, rows):
    fitted = fit_katz(docs, F.lit(False), order=3, dictionary=40, block_tokens=3000, bucket_tokens=700)
    for k in (2, 3):
        seen = Counter()
        for r in rows:
            w = ["<s>"] * (k - 1) + spaced(r[1], True) + [None]
            seen.update(tuple(w[i : i + k]) for i in range(len(w) - k + 1))
        got = fitted.counts(k).collect()
        assert sorted(r.n for r in got) == sorted(seen.values())
        # Contexts and words are told apart as they are in the texts.
        assert sorted(Counter(r.context for r in got).values()) == sorted(Counter(g[:-1] for g in seen).values())
        assert sorted(Counter(r.word for r in got).values()) == sorted(Counter(g[-1] for g in seen).values())


def test_katz_without_training_rows(docs, no_docs, rows):
    from pyspark.sql import functions as F

    got = score_documents(docs, F.lit(True)).agg(F.count("*"), F.max("score"), F.min("score"), F.max("base_score")).first()
    assert tuple(got) == (len(rows), 0.0, 0.0, 0.0)
    assert score_documents(no_docs, F.lit(False)).count() == 0
