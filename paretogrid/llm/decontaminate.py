"""Benchmark decontamination by winnowed k-gram fingerprints.

Both sides keep, of every ``WINDOW - K + 1`` consecutive k-gram hashes, the smallest.
A shared span of ``WINDOW`` words has the same hashes on both sides and so shares a
kept one; a hit is then extended to the windows around it, which count if they are
windows of the benchmark, by 64 bits of hash.  Items shorter than that are one window of
their own length, for which every k-gram of that length is kept.

The benchmark goes to the executors in blocks of at most ``BLOCK_BYTES`` of text, each
block's size being checked first; documents are read once for each block and their texts
never shuffled.  Memory follows one slice of text and one block.

Defined results: a null or wordless text has no words and no hits; a null or wordless
item has no window; equal items all count, and repeated item_ids count once; repeated
document rows each give a row, whatever the number of blocks; an empty benchmark hits
nothing; other columns are ignored whatever their names.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .base import map_texts, ragged
from .textkernel import ALNUM, grams, inside, text_slices, tokenize

WINDOW = 13
K = 5
BLOCK_BYTES = 32_000_000

_U = np.uint64


def winnowed(g: np.ndarray, valid: np.ndarray, span: int) -> np.ndarray:
    """Positions of k-gram hashes that are the smallest of some run of ``span`` (ties: all).

    ``valid[j]``: the run that starts at j lies within one text.
    """
    n = len(g) - span + 1
    if n <= 0:
        return np.empty(0, dtype=np.int64)
    least, have = g, 1
    while have < span:
        step = min(have, span - have)
        least = np.minimum(least[: len(least) - step], least[step:])
        have += step
    least = np.where(valid[:n], least, _U(0))
    # A position is kept if the largest of the minima of its runs is its own hash.
    most = np.zeros(len(g) + span - 1, dtype=_U)
    most[span - 1 : span - 1 + n] = least
    have = 1
    while have < span:
        step = min(have, span - have)
        most = np.maximum(most[: len(most) - step], most[step:])
        have += step
    return np.flatnonzero((most[: len(g)] == g) & (most[: len(g)] != 0))


class Windows:
    """The distinct windows of one length: sorted hashes, and the items that hold each."""

    def __init__(self, keys: np.ndarray, items: np.ndarray, code: np.ndarray):
        order = np.lexsort((code[items], keys))
        keys, items = keys[order], code[items][order]
        fresh = np.append(True, (keys[1:] != keys[:-1]) | (items[1:] != items[:-1])) if len(keys) else np.empty(0, dtype=bool)
        keys, self.item = keys[fresh], items[fresh]
        self.key, self.first = np.unique(keys, return_index=True)
        self.first = np.append(self.first, len(keys))

    def find(self, probe: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(places in the probe, windows) of those that occur."""
        i = np.searchsorted(self.key, probe)
        hit = np.flatnonzero(i < len(self.key))
        hit = hit[self.key[i[hit]] == probe[hit]]
        return hit, i[hit]

    def items_of(self, text: np.ndarray, window: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Distinct (text, item) of windows found in texts."""
        pairs = np.unique(text * max(len(self.key), 1) + window)
        text, window = pairs // max(len(self.key), 1), pairs % max(len(self.key), 1)
        n = self.first[window + 1] - self.first[window]
        return np.repeat(text, n), self.item[np.repeat(self.first[window] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))]


class Fingerprints:
    """Index of one block of benchmark items."""

    def __init__(self, ids: Sequence[str], texts: pa.Array, window: int = WINDOW, k: int = K):
        #: The distinct ids, and each item's place among them.
        self.ids, self.code = np.unique(np.array(ids, dtype=object), return_inverse=True)
        self.window, self.k = window, k
        hashes, first, base = [], [np.zeros(1, dtype=np.int64)], 0
        for _, _, data, at in text_slices(texts):
            w = tokenize(data, at, ALNUM, True)
            hashes.append(w.hashes())
            first.append(w.first[1:] + base)
            base += len(w.start)
        h = np.concatenate(hashes) if hashes else np.empty(0, dtype=_U)
        first = np.concatenate(first)
        count = np.diff(first)
        item = np.repeat(np.arange(len(count)), count)
        g = grams(h, k)
        #: Kept fingerprints, and the windows that they vouch for.
        self.key = np.unique(g[winnowed(g, inside(first, window), window - k + 1)])
        at = np.flatnonzero(inside(first, window))
        self.whole = Windows(grams(h, window)[at], item[at], self.code)
        #: length -> short items as one window each
        self.short: dict[int, Windows] = {}
        for n in np.unique(count[(count > 0) & (count < window)]).tolist():
            items = np.flatnonzero(count == n)
            self.short[n] = Windows(grams(h, n)[first[items]], items, self.code)

    def hits(self, h: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(start, end) of every window of an item in the document words, and distinct (text, item).

        A kept fingerprint that both sides have is extended to all windows that contain it.
        Work is linear in the words, however often a fingerprint repeats on either side.
        """
        starts, lengths, texts, items = [], [], [], []

        def add(at: np.ndarray, n: int, index: Windows):
            hit, window = index.find(grams(h, n)[at])
            at = at[hit]
            starts.append(at)
            lengths.append(np.full(len(at), n))
            text, item = index.items_of(np.searchsorted(first, at, side="right") - 1, window)
            texts.append(text)
            items.append(item)

        if len(self.key):
            g = grams(h, self.k)
            kept = winnowed(g, inside(first, self.window), self.window - self.k + 1)
            i = np.searchsorted(self.key, g[kept])
            at = kept[self.key[np.minimum(i, len(self.key) - 1)] == g[kept]]
            near = _covered(np.maximum(at - (self.window - self.k), 0), at + 1, len(h))
            add(np.flatnonzero(near[: max(len(h) - self.window + 1, 0)] & inside(first, self.window)), self.window, self.whole)
        for n, index in self.short.items():
            add(np.flatnonzero(inside(first, n)), n, index)
        if not starts:
            return (np.empty(0, dtype=np.int64),) * 4
        start = np.concatenate(starts)
        return start, start + np.concatenate(lengths), np.concatenate(texts), np.concatenate(items)


def _covered(start: np.ndarray, end: np.ndarray, n: int) -> np.ndarray:
    edge = np.zeros(n + 1, dtype=np.int64)
    np.add.at(edge, start, 1)
    np.add.at(edge, end, -1)
    return np.cumsum(edge[:-1]) > 0


def _kernel(index: Fingerprints):
    def kernel(data, at):
        w = tokenize(data, at, ALNUM, True)
        start, end, who, item = index.hits(w.hashes(), w.first)
        covered = _covered(start, end, len(w.start))
        hit = np.bincount(w.text_of()[covered], minlength=w.texts)
        pairs = np.unique(np.stack([who, item]), axis=1) if len(who) else np.empty((2, 0), dtype=np.int64)
        items = ragged(pa.array([str(x) for x in index.ids[pairs[1]]], type=pa.string()), np.bincount(pairs[0], minlength=w.texts))
        edge = np.flatnonzero(np.diff(np.concatenate([[0], covered.view(np.int8), [0]])))
        s, e = edge[::2], edge[1::2]
        if len(s):  # split runs that pass from one text into the next
            inner = w.first[1:-1]
            cuts = np.unique(inner[(inner > 0) & (inner < len(w.start))])
            cuts = cuts[covered[cuts] & covered[cuts - 1]]
            s, e = np.sort(np.concatenate([s, cuts])), np.sort(np.concatenate([e, cuts]))
        owner = np.searchsorted(w.first, s, side="right") - 1
        n = np.bincount(owner, minlength=w.texts)
        return [w.counts, hit, items, ragged(s - w.first[owner], n), ragged(e - w.first[owner], n)]

    return kernel


FIELDS = "n_words bigint, n_hit bigint, item_ids array<string>, span_starts array<bigint>, span_ends array<bigint>"


def _block_filters(benchmark: DataFrame, item_id: str, text: str, block_bytes: int):
    """The benchmark as tables of (id, text), about ``block_bytes`` of text in each unless one item is longer."""
    items = benchmark.select(F.col(item_id).cast("string").alias("id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"))
    total = items.agg(F.sum(F.octet_length("text") + F.lit(64))).first()[0] or 0
    parts = max(1, -(-total // block_bytes))
    for b in range(parts):
        yield items if parts == 1 else items.where(F.pmod(F.xxhash64("id", "text"), F.lit(parts)) == b)


def _collected(block: DataFrame) -> tuple[list[str], pa.ChunkedArray]:
    table = block.toArrow()
    return [x if x is not None else "" for x in table.column("id").to_pylist()], table.column("text")


def decontaminate(
    docs: DataFrame,
    benchmark: DataFrame,
    *,
    text: str = "text",
    keep: Sequence[str] = ("doc_id",),
    item_id: str = "item_id",
    item_text: str = "text",
    window: int = WINDOW,
    k: int = K,
    block_bytes: int = BLOCK_BYTES,
) -> DataFrame:
    """``keep`` columns, n_words, n_hit, item_ids, and the hit spans in words (end exclusive).

    With several blocks, a row's results meet by its kept columns and the SHA-256 of its text.
    Rows equal in both have equal results, so they are counted and dealt out again.
    """
    if not 1 <= k <= window:
        raise ValueError("k must lie in 1..window")
    spark = docs.sparkSession
    keep = list(keep)
    results = []
    row = next(n for i in range(len(docs.columns) + 1) if (n := f"row_{i}") not in docs.columns)
    keyed = docs.withColumn(row, F.sha2(F.coalesce(F.col(f"`{text}`").cast("string"), F.lit("")).cast("binary"), 256))
    blocks = list(_block_filters(benchmark, item_id, item_text, block_bytes))
    for block in blocks:
        index = spark.sparkContext.broadcast(Fingerprints(*_collected(block), window, k))
        own, names = (docs, keep) if len(blocks) == 1 else (keyed, [*keep, row])
        results.append(map_texts(own, text, names, FIELDS, lambda index=index: _kernel(index.value)))
    if len(results) == 1:
        return results[0]
    by = [*[f"k{i}" for i in range(len(keep))], "row", "n_words"]
    merged = None
    for r in results:
        part = r.toDF(*by, "n_hit", "item_ids", "span_starts", "span_ends").select(*by, "item_ids", F.arrays_zip("span_starts", "span_ends").alias("spans"))
        merged = part if merged is None else merged.unionByName(part)
    # Sets, as rows that are equal bring equal lists.
    by_row = merged.groupBy(*by).agg(
        F.array_sort(F.array_distinct(F.flatten(F.collect_set("item_ids")))).alias("item_ids"),
        F.array_sort(F.flatten(F.collect_set("spans"))).alias("s"),
        (F.count("*") / len(results)).cast("bigint").alias("rows"),
    )
    # Union of sorted spans: fold (merged, current end) from left to right.
    fold = F.aggregate(
        "s",
        F.expr("cast(array() as array<struct<span_starts:bigint,span_ends:bigint>>)"),
        lambda acc, x: F.when(
            (F.size(acc) > 0) & (F.element_at(acc, -1)["span_ends"] >= x["span_starts"]),
            F.concat(
                F.slice(acc, 1, F.size(acc) - 1),
                F.array(F.struct(F.element_at(acc, -1)["span_starts"].alias("span_starts"), F.greatest(F.element_at(acc, -1)["span_ends"], x["span_ends"]).alias("span_ends"))),
            ),
        ).otherwise(F.concat(acc, F.array(x))),
    )
    made = by_row.withColumn("s", fold).select(
        *by[:-2],
        "n_words",
        F.aggregate("s", F.lit(0).cast("bigint"), lambda a, x: a + x["span_ends"] - x["span_starts"]).alias("n_hit"),
        "item_ids",
        F.transform("s", lambda x: x["span_starts"]).alias("span_starts"),
        F.transform("s", lambda x: x["span_ends"]).alias("span_ends"),
        F.explode(F.sequence(F.lit(1).cast("bigint"), "rows")).alias("copy"),
    )
    return made.drop("copy").toDF(*keep, *results[0].columns[-5:])


def contaminated(n_hit: str = "n_hit", n_words: str = "n_words") -> Column:
    """A hit, and at least one word in twenty hit."""
    return (F.col(n_hit) > 0) & (20 * F.col(n_hit) >= F.col(n_words))
