"""Language-model scoring: a Katz back-off model of any order with Good-Turing discounts.

Documents are kept as blocks of word ids.  For each order from two up, every block asks for
its distinct n-grams, once each, with how often they occur in its training documents; a
bucket of contexts adds these up, keeps the counts as a table of that order, and answers in
the order asked.  The answers return to the blocks, which evaluate the recursion for every
token: a seen n-gram scores d(c) * c / c(context), an unseen one the back-off weight of its
context times the score of its n-gram one order lower; words are discounted alike, and the
mass left goes to the one unknown word.

* Counts are combined before the shuffle, so an n-gram of any frequency is one entry a block.
* Back-off weights are exactly normalised: the mass that the discounts leave over the mass
  that the next lower order gives to the unseen words.  A bucket holds whole contexts, and a
  seen n-gram's lower n-gram is seen too, so what is needed travels with it: its count and
  that of its context.
* Words' training counts are a table of packed hash ranges.  The words that occur at least T
  times form a dictionary for the executors, T being the least count that keeps it within
  ``DICTIONARY`` words; a block asks for the counts of its rarer words as it does for
  n-grams, so no word is dropped.
* A context with more than ``HOT`` occurrences is dealt over several buckets by word; the
  sums its back-off weight needs are added up afterwards.
* A context without a discounted continuation gets one more occurrence, an unseen one.
* A document is scored as: its words, end; contexts reach before its start as start marks.
  The end is a token.

Defined results: a null text has the end token only; rows are scored one by one even if
they repeat; without training rows every word is unknown and scores 0.
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.runtime import cut, cut_table, release, ship
from .base import column_array, give_back, map_chunks, schema_of
from .substring_dedup import _bucket_cuts, _deltas, _pack, _runs, _unpack
from .textkernel import SPACED, mix, tokenize

ORDER = 2
DICTIONARY = 1 << 22
BUCKET_TOKENS = 2_500_000
HOT = 750_000
BLOCK_TOKENS = 1_000_000
FLUSH_WORDS = 1_200_000
#: Counts up to this are discounted.
K = 5

_U = np.uint64
END = _U(0x53E4D)  # hash of the end mark; words' hashes are mixed and 63 bits wide
#: Ids from here on are hashes of words outside the dictionary; the id before it is the start mark.
RARE = _U(1) << _U(63)
START = RARE - _U(1)
#: Numbers of rare words within a packet.
LOCAL = 1 << 31
#: What is added to a word as a context that is dealt over buckets, in a packet.
SPLIT = _U(1) << _U(62)


def _hashes(w) -> np.ndarray:
    return w.hashes() >> _U(1)


def discounts(n: np.ndarray) -> np.ndarray:
    """Katz's discount ratios for counts 0..K (entry 0 unused) from counts of counts n[0..K+1].

    Where Good-Turing gives no ratio between 0 and 1, an absolute discount stands in.
    """
    n = np.asarray(n, dtype=np.float64)
    d = np.ones(K + 1)
    if n[1] <= 0:
        absolute = 0.5
    else:
        absolute = min(max(n[1] / (n[1] + 2 * n[2]), 0.05), 0.95)
    common = (K + 1) * n[K + 1] / n[1] if n[1] > 0 else 1.0
    for r in range(1, K + 1):
        ratio = ((r + 1) * n[r + 1] / (r * n[r]) - common) / (1 - common) if n[r] > 0 and common < 1 else -1.0
        d[r] = ratio if 0 < ratio < 1 else (r - absolute) / r
    return d


def discounted(c: np.ndarray, d: np.ndarray) -> np.ndarray:
    return np.where(c <= K, d[np.minimum(c, K)], 1.0) * c


@dataclass
class Unigrams:
    """Training totals, the discounts of words and the dictionary."""

    tokens: int
    types: int
    texts: int
    d: np.ndarray
    scale: float
    unknown: float
    hashes: np.ndarray  # of the dictionary's words, ascending
    rank: np.ndarray  # and their ids, from the most frequent on
    counts: np.ndarray  # by id
    rest: bool

    def probability(self, c: np.ndarray) -> np.ndarray:
        if not self.tokens:
            return np.ones(len(c))
        return np.where(c > 0, discounted(c, self.d) / self.tokens * self.scale, self.unknown)

    def ids(self, h: np.ndarray) -> np.ndarray:
        """Ids of hashes: the rank in the dictionary, or the hash with its top bit set."""
        words, back = np.unique(h, return_inverse=True)
        i = np.searchsorted(self.hashes, words)
        held = i < len(self.hashes)
        held[held] = self.hashes[i[held]] == words[held]
        out = words | RARE
        out[held] = self.rank[i[held]]
        return out[back]

    def known_counts(self, ids: np.ndarray) -> np.ndarray:
        """Counts of dictionary words; 0 for other ids."""
        c = np.zeros(len(ids), dtype=np.int64)
        held = ids < _U(len(self.counts))
        c[held] = self.counts[ids[held].astype(np.int64)]
        return c


# ---- words ----

WORD_PACKET = "bucket bigint, block bigint, n bigint, hashes binary, counts binary"
_WORD_KINDS = pa.schema([("bucket", pa.int64()), ("block", pa.int64()), ("n", pa.int64()), ("hashes", pa.binary()), ("counts", pa.binary())])


def _ranges(h: np.ndarray, buckets: int) -> Iterator[tuple[int, int, int]]:
    """(bucket, start, end) of sorted hashes of words, or of rare words' ids."""
    numbers, cuts = _bucket_cuts(h << _U(1), buckets)
    return zip(numbers.tolist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)


def _rows(kinds: pa.Schema, *rows: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(list(c), type=f.type) for c, f in zip(zip(*rows, strict=True), kinds, strict=True)], schema=kinds)


class _WordCounts:
    """Training counts of the words a task sees, in packets by hash range."""

    def __init__(self, buckets: int):
        self.buckets, self.parts, self.size = buckets, [], 0

    def __call__(self, kept, data, at):
        train = ~kept[0].to_numpy(zero_copy_only=False)
        w = tokenize(data, at, SPACED, True)
        h = np.concatenate([_hashes(w)[train[w.text_of()]], np.full(int(train.sum()), END)])
        words, n = np.unique(h, return_counts=True)
        self.parts.append((words, n))
        self.size += len(words)
        if self.size > FLUSH_WORDS:
            self.merge()
            if self.size > FLUSH_WORDS // 2:
                yield from self.finish()

    def merge(self):
        h, n = (np.concatenate(x) for x in zip(*self.parts, strict=True))
        words, back = np.unique(h, return_inverse=True)
        self.parts, self.size = [(words, np.bincount(back, weights=n).astype(np.int64))], len(words)

    def finish(self):
        if self.parts:
            self.merge()
            words, n = self.parts[0]
            for b, i, j in _ranges(words, self.buckets):
                yield [[b], [-1], [j - i], [_pack(_deltas(words[i:j]), _U)], [_pack(n[i:j], np.int64)]]
            self.parts, self.size = [], 0


def _words_of(r: dict) -> tuple[np.ndarray, np.ndarray]:
    return np.cumsum(_unpack(r["hashes"], r["n"], _U)), _unpack(r["counts"], r["n"], np.int64)


def _add_words(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    h, n = zip(*[_words_of(r) for batch in batches for r in batch.to_pylist()], strict=True)
    words, back = np.unique(np.concatenate(h), return_inverse=True)
    total = np.bincount(back, weights=np.concatenate(n)).astype(np.int64)
    yield _rows(_WORD_KINDS, [key[0].as_py(), -1, len(words), _pack(_deltas(words), _U), _pack(total, np.int64)])
    give_back()


def _count_histogram(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for r in batch.to_pylist():
            h, c = _words_of(r)
            texts = int(c[h == END].sum())
            c, n = np.unique(c, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(c), pa.array(n), pa.array(np.where(np.arange(len(c)) == 0, texts, 0))], names=["c", "n", "texts"])


def _above(least: int):
    def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                h, c = _words_of(r)
                h, c = h[c >= least], c[c >= least]
                yield _rows(_WORD_KINDS, [r["bucket"], -1, len(h), _pack(_deltas(h), _U), _pack(c, np.int64)])

    return keep


def fit_unigrams(table: DataFrame, dictionary: int = DICTIONARY) -> Unigrams:
    """Unigram model from the word table."""
    # As many rows as there are different counts: about the square root of the tokens.
    seen = table.mapInArrow(_count_histogram, "c bigint, n bigint, texts bigint").groupBy("c").agg(F.sum("n").alias("n"), F.sum("texts").alias("texts")).toArrow()
    c, n, texts = (np.asarray(seen.column(x).to_pylist(), dtype=np.int64) for x in ("c", "n", "texts"))
    order = np.argsort(c)
    c, n = c[order], n[order]
    tokens, types = int((c * n).sum()), int(n.sum())
    of = dict(zip(c.tolist(), n.tolist(), strict=True))
    d = discounts([of.get(r, 0) for r in range(K + 2)])
    left = sum(of.get(r, 0) * r * (1 - d[r]) for r in range(1, K + 1)) / max(tokens, 1)
    scale, unknown = (1.0, left) if left > 0 else (tokens / (tokens + 1), 1 / (tokens + 1))
    if not tokens:
        unknown = 1.0
    above = np.cumsum(n[::-1])[::-1]
    fits = np.flatnonzero(above <= dictionary)
    least = int(c[fits[0]]) if len(fits) else (int(c[-1]) + 1 if len(c) else 1)
    found = table.mapInArrow(_above(least), WORD_PACKET).orderBy("bucket").toArrow().to_pylist()
    hashes, counts = (np.concatenate(x) for x in zip(*[_words_of(r) for r in found], strict=True)) if found else (np.empty(0, dtype=_U), np.empty(0, dtype=np.int64))
    if not len(counts) or counts.max() < 1 << 31:
        counts = counts.astype(np.int32)
    order = np.argsort(-counts, kind="stable")
    rank = np.empty(len(counts), dtype=np.uint32)
    rank[order] = np.arange(len(counts))
    return Unigrams(tokens, types, int(texts.sum()), d, scale, unknown, hashes, rank, counts[order], len(hashes) < types)


# ---- blocks ----


def _frame(*arrays: np.ndarray) -> bytes:
    """Integer and float arrays as compressed byte planes."""
    return pickle.dumps([(a.dtype.str, len(a), _pack(a, a.dtype)) for a in arrays], protocol=5)


def _unframe(b: bytes) -> list[np.ndarray]:
    return [_unpack(p, n, np.dtype(kind)) if n else np.empty(0, dtype=kind) for kind, n, p in pickle.loads(b)]


def _short(w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids as 32 bits, rare words numbered from ``LOCAL`` on, and the steps between their sorted ids."""
    rare = w >= RARE
    if not rare.any():
        return w.astype(np.uint32), np.empty(0, dtype=_U)
    names, local = np.unique(w[rare], return_inverse=True)
    out = np.where(rare, _U(0), w).astype(np.uint32)
    out[rare] = (local + LOCAL).astype(np.uint32)
    return out, _deltas(names)


def _long(w: np.ndarray, steps: np.ndarray) -> np.ndarray:
    """The ids again."""
    out = w.astype(_U)
    if len(steps):
        rare = w >= LOCAL
        out[rare] = np.cumsum(steps)[w[rare].astype(np.int64) - LOCAL]
    return out


@dataclass
class Learned:
    """What is known of the orders done: discounts, and the sums of contexts that were dealt over buckets."""

    buckets: int
    hot: int
    d: dict = field(default_factory=dict)  # order -> discounts
    sums: dict = field(default_factory=dict)  # order -> context -> few counts and covered mass


#: Rows of the table of blocks: pieces of a block's texts, and what a block asks first.
PIECE, ASK = range(2)


class _Blocks:
    """Blocks of about ``size`` tokens, in pieces of a slice of text each, as word ids, the end included.

    A block also asks: for its rare words' counts if there are any, else for its n-grams of order two.
    """

    def __init__(self, model: Unigrams, learned: Learned, size: int, order: int):
        self.model, self.learned, self.size, self.order, self.number = model, learned, size, order, 0
        self.pieces: list[bytes] = []
        self.have = 0

    @property
    def name(self) -> int:
        task = TaskContext.get()
        return ((task.partitionId() if task else 0) << 32) | self.number

    def __call__(self, kept, data, at):
        w = tokenize(data, at, SPACED, True)
        at_ = w.first + np.arange(len(w.first))  # one more token for each text
        h = np.full(int(at_[-1]), END, dtype=_U)
        inner = np.ones(len(h), dtype=bool)
        inner[at_[1:] - 1] = False
        h[inner] = _hashes(w)
        ids, train = kept[0], ~kept[1].to_numpy(zero_copy_only=False)
        payload = _frame(np.packbits(train), np.diff(at_).astype(np.uint32), *_short(self.model.ids(h)))
        yield [[PIECE], [self.name], [0], [len(self.pieces)], pa.ListArray.from_arrays(pa.array([0, len(ids)], type=pa.int32()), ids), [payload]]
        self.pieces.append(payload)
        self.have += len(h)
        if self.have >= self.size:
            yield from self.finish()

    def finish(self):
        if not self.pieces:
            return
        block = _Block(self.model, self.learned, self.pieces)
        if self.model.rest:
            rare = block.rare_words()
            asked = [(b, _frame(_deltas(rare[i:j]))) for b, i, j in _ranges(rare, self.learned.buckets)]
        else:
            asked = block.ask(2) if self.order > 1 else ()
        for bucket, payload in asked:
            yield [[ASK], [self.name], [0], [bucket], pa.nulls(1), [payload]]
        self.pieces, self.have, self.number = [], 0, self.number + 1


@dataclass
class _Entries:
    """Distinct n-grams of a block, sorted by bucket, context and word; contexts are runs of them."""

    bucket: np.ndarray
    context: np.ndarray
    word: np.ndarray
    token: np.ndarray  # a token of each entry
    of_token: np.ndarray  # the entry of each token
    run: np.ndarray  # first entry of each context
    run_of: np.ndarray  # the context of each entry


class _Block:
    """Tokens of a block, and what has been answered about them so far."""

    def __init__(self, model: Unigrams, learned: Learned, pieces: list[bytes]):
        train, n, word = [], [], []
        for p in pieces:
            bits, sizes, w, rare = _unframe(p)
            train.append(np.unpackbits(bits, count=len(sizes)).astype(bool))
            n.append(sizes.astype(np.int64))
            word.append(_long(w, rare))
        self.model, self.learned = model, learned
        self.n, self.word = np.concatenate(n), np.concatenate(word)
        self.texts = len(self.n)
        self.text = np.repeat(np.arange(self.texts), self.n)
        self.train = np.concatenate(train)[self.text]
        self.head = np.cumsum(self.n) - self.n
        self.c = {1: model.known_counts(self.word)}
        self.gram = self.word
        self.shown: dict[int, np.ndarray] = {}
        self.log = None

    def rare_words(self) -> np.ndarray:
        return np.unique(self.word[self.word >= RARE])

    def absorb_words(self, counts: np.ndarray) -> None:
        rare = self.word >= RARE
        self.c[1][rare] = counts[np.searchsorted(self.rare_words(), self.word[rare])]

    def _before(self, x: np.ndarray, first) -> np.ndarray:
        """Each token's value of the token before it; ``first`` at the start of a text."""
        out = np.empty_like(x)
        out[1:] = x[:-1]
        out[self.head] = first
        return out

    def entries(self, k: int) -> _Entries:
        """The distinct n-grams of order k; lower orders have been absorbed."""
        self.context = self._before(self.gram, START)
        self.size = self._before(self.c[k - 1], self.model.texts)
        context, word = self.context, self.word
        parts = -(-self.size // self.learned.hot)
        hot = parts > 1
        place = context << _U(1) if k == 2 else context.copy()
        place[hot] = mix(context[hot] + mix(word[hot], 2) % parts[hot].astype(_U) + _U(1))
        buckets = _U(self.learned.buckets)
        bucket = ((place >> _U(32)) * buckets) >> _U(32)
        if k == 2:  # by rank, which deals frequent words evenly
            plain = (context < SPLIT) & ~hot
            bucket[plain] = context[plain] % buckets
        order = np.lexsort((word, context, bucket))
        b, v, w = bucket[order], context[order], word[order]
        fresh = np.append(True, (v[1:] != v[:-1]) | (w[1:] != w[:-1])) if len(v) else np.empty(0, dtype=bool)
        of_token = np.empty(len(v), dtype=np.int64)
        of_token[order] = np.cumsum(fresh) - 1
        at = np.flatnonzero(fresh)
        b, v, w = b[at], v[at], w[at]
        opens = np.append(True, (v[1:] != v[:-1]) | (b[1:] != b[:-1])) if len(v) else np.empty(0, dtype=bool)
        return _Entries(b.astype(np.int64), v, w, order[at], of_token, np.flatnonzero(opens), np.cumsum(opens) - 1)

    def ask(self, k: int) -> Iterator[list]:
        """(bucket, payload) for each bucket that holds some of the block's n-grams of order k."""
        e = self.entries(k)
        train = np.bincount(e.of_token, weights=self.train, minlength=len(e.word)).astype(np.uint32)
        lower = self.c[k - 1][e.token]
        if k == 2:
            lower = np.where(e.word >= RARE, lower, 0)  # others are in the dictionary
        shown = self.shown[k - 1][e.token[e.run]] if k > 2 else None
        hot = self.size[e.token[e.run]] > self.learned.hot
        size = np.diff(np.append(e.run, len(e.word)))
        first = _runs(e.bucket)
        for i, j in zip(first.tolist(), np.append(first[1:], len(e.bucket)).tolist(), strict=True):
            p, q = int(e.run_of[i]), int(e.run_of[j - 1]) + 1
            payload = _frame(
                _short_contexts(e.context[e.run[p:q]], hot[p:q], k, self.learned.buckets),
                _small(size[p:q]),
                *_short(e.word[i:j]),
                _small(train[i:j]),
                _small(lower[i:j]) if lower[i:j].any() else np.empty(0, dtype=np.uint8),
                np.packbits(hot[p:q]),
                _small(shown[p:q]) if shown is not None else np.empty(0, dtype=np.uint8),
            )
            yield [int(e.bucket[i]), payload]

    def absorb(self, k: int, answers: list[bytes], scores: bool) -> None:
        """Take the answers of order k, in the order of buckets; with ``scores`` the logarithms too."""
        e = self.entries(k)
        made = [_unframe(a) for a in answers]
        counts = np.concatenate([m[0] for m in made]).astype(np.int64) if made else np.empty(0, dtype=np.int64)
        if len(counts) != len(e.word):
            raise RuntimeError(f"order {k}: {len(e.word)} n-grams asked for and {len(counts)} answered")
        runs = [int(m[5][0]) for m in made]
        bare = np.concatenate([np.unpackbits(m[1], count=r) for m, r in zip(made, runs, strict=True)]).astype(bool) if made else np.empty(0, dtype=bool)
        size = self.size[e.token[e.run]]
        sums = self.learned.sums.get(k, {})
        hot = np.flatnonzero(size > self.learned.hot)
        for i in hot.tolist():
            bare[i] = not any(sums[int(e.context[e.run[i]])][:K])
        own = e.run_of[e.of_token]
        self.c[k] = counts[e.of_token]
        self.shown[k] = self.size + bare[own]
        if scores:
            d = self.learned.d[k]
            # Log back-off weights, where a context has an unseen word here.
            weight = np.zeros(len(e.run))
            base = np.cumsum([0, *runs])
            at = np.concatenate([m[2].astype(np.int64) + b for m, b in zip(made, base[:-1].tolist(), strict=True)]) if made else np.empty(0, dtype=np.int64)
            if len(at):
                few = np.concatenate([m[3] for m in made]).astype(np.float64).reshape(-1, K)
                covered = np.concatenate([m[4] for m in made])
                for i in np.flatnonzero(size[at] > self.learned.hot).tolist():
                    x = sums[int(e.context[e.run[at[i]]])]
                    few[i], covered[i] = x[:K], x[K]
                weight[at] = np.log10(backoff_weight(size[at], bare[at], few, covered, d))
            below = self.log if k > 2 else np.log10(self.model.probability(self.c[1]))
            c = self.c[k]
            self.log = np.where(c > 0, np.log10(np.maximum(discounted(c, d), 1e-300) / np.maximum(self.shown[k], 1)), weight[own] + below)
        self.gram = mix(self.context * _U(0x9E3779B97F4A7C15) + self.word, 50 + k) & ~_U(0xFF)


def _short_contexts(names: np.ndarray, hot: np.ndarray, k: int, buckets: int) -> np.ndarray:
    """Steps between a packet's contexts; of words as contexts the bucket tells a part."""
    if k > 2:
        return _deltas(names)
    out, word = names.copy(), names < SPLIT
    out[word & ~hot] //= _U(buckets)
    out[word & hot] += SPLIT
    return _deltas(out)


def _long_contexts(steps: np.ndarray, bucket: int, k: int, buckets: int) -> np.ndarray:
    out = np.cumsum(steps)
    if k > 2:
        return out
    plain, dealt = out < SPLIT, (out >= SPLIT) & (out < START)
    out[plain] = out[plain] * _U(buckets) + _U(bucket)
    out[dealt] -= SPLIT
    return out


def _small(x: np.ndarray) -> np.ndarray:
    return x.astype(np.uint32) if not len(x) or x.max() < 1 << 32 else x.astype(np.int64)


def backoff_weight(size, bare, few, covered, d):
    """Mass left by the discounts over the lower order's mass of the unseen words; 1 for an unknown context."""
    left = np.where(bare, 1.0 / (size + 1), few @ ((1 - d[1:]) * np.arange(1, K + 1)) / np.maximum(size, 1))
    return np.where(size > 0, left / np.maximum(1 - covered, 1e-12), 1.0)


# ---- rounds ----

ASKED = "bucket bigint, block bigint, payload binary"
_ASKED_KINDS = pa.schema([("bucket", pa.int64()), ("block", pa.int64()), ("payload", pa.binary())])


def _per_block(blocks: DataFrame, answers: list[DataFrame], work: Callable, out: str) -> DataFrame:
    """``work(block, ids, pieces, {order: answers by bucket})`` for each block, yielding record batches."""
    columns = ["block", "order", "bucket", "ids", "payload"]
    union = blocks.where(F.col("kind") == PIECE).select(*columns)
    empty = F.lit(None).cast(blocks.schema["ids"].dataType)
    for a in answers:
        union = union.unionByName(a.withColumn("ids", empty).select(*columns))

    def grouped(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, got = {}, {}
        for batch in batches:
            orders, buckets = batch.column(1).to_pylist(), batch.column(2).to_pylist()
            for i, (order, bucket) in enumerate(zip(orders, buckets, strict=True)):
                got.setdefault(order, []).append((bucket, batch.column(4)[i].as_py()))
                if order == 0:
                    ids[bucket] = batch.column(3).slice(i, 1).flatten()
        sorted_ = {k: [p for _, p in sorted(v, key=lambda x: x[0])] for k, v in got.items()}
        yield from work(key[0].as_py(), pa.concat_arrays([ids[i] for i in sorted(ids)]), sorted_.pop(0), sorted_)
        give_back()

    return union.groupBy("block").applyInArrow(grouped, out)


def _rebuilt(model: Unigrams, learned: Learned, pieces: list[bytes], got: dict[int, list[bytes]], upto: int, scores: bool) -> _Block:
    block = _Block(model, learned, pieces)
    if model.rest:
        answers = [_unframe(p)[0] for p in got.get(1, [])]
        block.absorb_words(np.concatenate(answers) if answers else np.empty(0, dtype=np.int64))
    for k in range(2, upto + 1):
        block.absorb(k, got.get(k, []), scores)
    return block


def _asking(model, learned: Learned, k: int):
    def work(block, ids, pieces, got):
        for bucket, asked in _rebuilt(model.value, learned, pieces, got, k - 1, False).ask(k):
            yield _rows(_ASKED_KINDS, [bucket, block, asked])

    return work


#: Kinds of rows that a bucket gives.
ANSWER, COUNTS, HOT_SUMS, NGRAMS = range(4)
PART = "kind int, bucket bigint, block bigint, sums array<double>, payload binary"
_PART_KINDS = pa.schema([("kind", pa.int32()), ("bucket", pa.int64()), ("block", pa.int64()), ("sums", pa.list_(pa.float64())), ("payload", pa.binary())])


def _counting(model, learned: Learned, k: int):
    """Counts of a bucket's n-grams, and the answers to those who asked."""

    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, bucket = model.value, key[0].as_py()
        blocks, runs, entries, columns = [], [], [], [[] for _ in range(6)]
        for batch in batches:
            for r in batch.to_pylist():
                context, size, short, rare, train, lower, hot, shown = _unframe(r["payload"])
                word = _long(short, rare)
                own = np.repeat(np.arange(len(context)), size)
                blocks.append(r["block"])
                runs.append(len(context))
                entries.append(len(word))
                put = (_long_contexts(context, bucket, k, learned.buckets)[own], word, train, lower.astype(np.int64) if len(lower) else np.zeros(len(word), dtype=np.int64), np.unpackbits(hot, count=len(context)).astype(bool)[own], shown.astype(np.int64)[own] if len(shown) else np.zeros(len(word), dtype=np.int64))
                for have, x in zip(columns, put, strict=True):
                    have.append(x)
        context, word, train, lower, hot, shown = (np.concatenate(x) for x in columns)
        del columns
        order = np.lexsort((word, context))
        v, w = context[order], word[order]
        at = np.flatnonzero(np.append(True, (v[1:] != v[:-1]) | (w[1:] != w[:-1])))
        c = np.add.reduceat(train[order].astype(np.int64), at)
        pair_of = np.empty(len(order), dtype=np.int64)
        pair_of[order] = np.repeat(np.arange(len(at)), np.diff(np.append(at, len(order))))
        v, w, lead = v[at], w[at], order[at]
        run_at = _runs(v)
        run_of = np.repeat(np.arange(len(run_at)), np.diff(np.append(run_at, len(v))))
        few = np.stack([np.bincount(run_of[c == r], minlength=len(run_at)) for r in range(1, K + 1)], axis=1)
        if k == 2:
            lower_p = m.probability(np.maximum(m.known_counts(w), lower[lead]))
        else:
            lower_p = discounted(lower[lead], learned.d[k - 1]) / np.maximum(shown[lead], 1)
        seen = c > 0
        covered = np.bincount(run_of[seen], weights=lower_p[seen], minlength=len(run_at))
        total = np.bincount(run_of, weights=c, minlength=len(run_at))
        bare = (few.sum(axis=1) == 0) & (total > 0)
        dealt = hot[lead][run_at]
        for i in np.flatnonzero(dealt).tolist():
            yield _rows(_PART_KINDS, [HOT_SUMS, int(v[run_at[i]].view(np.int64)), 0, [*few[i].astype(float), covered[i]], b""])
        yield _rows(_PART_KINDS, [COUNTS, bucket, 0, [0.0, *(float(np.count_nonzero(c == r)) for r in range(1, K + 2))], b""])
        kept_runs, kept_sizes = np.unique(run_of[seen], return_counts=True)
        if len(kept_runs):
            yield _rows(_PART_KINDS, [NGRAMS, bucket, 0, [], _frame(_short_contexts(v[run_at[kept_runs]], dealt[kept_runs], k, learned.buckets), _small(kept_sizes), *_short(w[seen]), _small(c[seen]))])
        del context, word, train, lower, hot, shown, order
        base = 0
        for block, r, n in zip(blocks, runs, entries, strict=True):
            pair = pair_of[base : base + n]
            own = run_of[pair]
            first = _runs(own)
            unseen = np.flatnonzero(np.logical_or.reduceat(c[pair] == 0, first))
            names = own[first]
            yield _rows(_PART_KINDS, [ANSWER, bucket, block, [], _frame(_small(c[pair]), np.packbits(bare[names]), _small(unseen), _small(few[names[unseen]].reshape(-1)), covered[names[unseen]], np.array([r], dtype=np.uint32))])
            base += n
        give_back()

    return run


def _answer_words(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of rare words to the blocks that ask, out of a hash range's part of the word table."""
    h, c, asked = np.empty(0, dtype=_U), np.empty(0, dtype=np.int64), []
    for batch in batches:
        for r in batch.to_pylist():
            if r["block"] < 0:
                h, c = _words_of(r)
            else:
                asked.append((r["block"], np.cumsum(_unframe(r["hashes"])[0]) & ~RARE))
    for block, words in asked:
        i = np.searchsorted(h, words)
        found = i < len(h)
        found[found] = h[i[found]] == words[found]
        counts = np.zeros(len(words), dtype=np.int64)
        counts[found] = c[i[found]]
        yield _rows(_PART_KINDS, [ANSWER, key[0].as_py(), block, [], _frame(_small(counts))])
    give_back()


def _sums(parts: DataFrame, kind: int) -> list:
    return parts.where(F.col("kind") == kind).select("bucket", F.posexplode("sums")).groupBy(*(["bucket"] if kind == HOT_SUMS else []), "pos").agg(F.sum("col").alias("n")).collect()


def _answers(parts: DataFrame, order: int) -> DataFrame:
    return parts.where(F.col("kind") == ANSWER).select("block", F.lit(order).alias("order"), "bucket", "payload")


@dataclass
class Katz:
    """A model over some documents, and what it has answered about them."""

    model: object  # the broadcast unigrams
    learned: Learned
    order: int
    words: DataFrame
    blocks: DataFrame
    answers: list[DataFrame]
    tables: dict[int, DataFrame]

    def counts(self, k: int) -> DataFrame:
        """(context, word, n) of the training n-grams of order k >= 2.

        Words are ranks in the dictionary, or hashes with the top bit set; contexts of
        order two are words too, or the start mark, and of higher orders hashes.
        """

        buckets = self.learned.buckets

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for bucket, payload in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    context, size, short, rare, n = _unframe(payload.as_py())
                    yield pa.RecordBatch.from_arrays([pa.array(np.repeat(_long_contexts(context, bucket, k, buckets), size).view(np.int64)), pa.array(_long(short, rare).view(np.int64)), pa.array(n.astype(np.int64))], names=["context", "word", "n"])

        return self.tables[k].select("bucket", "payload").mapInArrow(run, "context bigint, word bigint, n bigint")

    def scores(self, doc_id: str = "doc_id") -> DataFrame:
        """For each row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
        out = f"{doc_id} {self.blocks.schema['ids'].dataType.elementType.simpleString()}, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"
        kinds = to_arrow_schema(schema_of(out))
        model, learned, order = self.model, self.learned, self.order

        def work(block, ids, pieces, got):
            m = model.value
            b = _rebuilt(m, learned, pieces, got, order, True)
            per_text = lambda x: np.bincount(b.text, weights=x, minlength=b.texts)
            known, n = per_text(b.c[1] > 0), b.n
            base = per_text(np.log10(b.c[1] + 1.0)) - n * math.log10(m.tokens + m.types + 1)
            score = per_text(b.log if order > 1 else np.log10(m.probability(b.c[1])))
            columns = [ids, ~b.train[b.head], n, known.astype(np.int64), np.full(b.texts, m.tokens), base, score]
            made = pa.RecordBatch.from_arrays([column_array(x, f.type) for x, f in zip(columns, kinds, strict=True)], names=kinds.names)
            for i in range(0, made.num_rows, 10_000):
                yield made.slice(i, 10_000)

        return _per_block(self.blocks, self.answers, work, out)


def fit_katz(
    docs: DataFrame,
    held_out: Column,
    *,
    doc_id: str = "doc_id",
    text: str = "text",
    order: int = ORDER,
    dictionary: int = DICTIONARY,
    bucket_tokens: int = BUCKET_TOKENS,
    hot: int = HOT,
    block_tokens: int = BLOCK_TOKENS,
) -> Katz:
    """Count the n-grams of the rows that ``held_out`` does not name, and answer every row's."""
    if order < 1:
        raise ValueError("order must be at least 1")
    spark = docs.sparkSession
    ship(spark)
    source = docs.select(F.col(doc_id).alias("doc_id"), F.coalesce(held_out, F.lit(False)).alias("held"), F.col(text).alias("text"))
    bytes_ = source.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(8, -(-bytes_ // (6 * bucket_tokens)))
    words = map_chunks(source, "text", ["held"], WORD_PACKET, lambda: _WordCounts(buckets))
    table = cut_table(words.groupBy("bucket").applyInArrow(_add_words, WORD_PACKET), "words")
    model = spark.sparkContext.broadcast(fit_unigrams(table, dictionary))
    kind = source.schema["doc_id"].dataType.simpleString()
    learned, answers, tables = Learned(buckets, hot), [], {}
    first = learned
    blocks = cut(map_chunks(source, "text", ["doc_id", "held"], f"kind int, block bigint, `order` int, bucket bigint, ids array<{kind}>, payload binary", lambda: _Blocks(model.value, first, block_tokens, order)))
    asked = blocks.where(F.col("kind") == ASK).select("bucket", "block", "payload")
    if model.value.rest:
        words = asked.select("bucket", "block", F.lit(0).cast("bigint").alias("n"), F.col("payload").alias("hashes"), F.lit(None).cast("binary").alias("counts"))
        answers.append(_answers(cut(table.unionByName(words).groupBy("bucket").applyInArrow(_answer_words, PART)), 1))
    for k in range(2, order + 1):
        if k > 2 or model.value.rest:
            asked = _per_block(blocks, answers, _asking(model, learned, k), ASKED)
        parts = cut(asked.groupBy("bucket").applyInArrow(_counting(model, learned, k), PART))
        release(spark)
        n = np.zeros(K + 2)
        for r in _sums(parts, COUNTS):
            n[r.pos] = r.n
        sums: dict[int, list[float]] = {}
        # At most as many contexts as there are tokens over HOT.
        for r in _sums(parts, HOT_SUMS):
            sums.setdefault(r.bucket & 0xFFFFFFFFFFFFFFFF, [0.0] * (K + 1))[r.pos] = r.n
        learned = Learned(buckets, hot, learned.d | {k: discounts(n)}, learned.sums | {k: sums})
        answers.append(_answers(parts, k))
        tables[k] = parts.where(F.col("kind") == NGRAMS).select("bucket", "payload")
    return Katz(model, learned, order, table, blocks, answers, tables)


def score_documents(docs: DataFrame, held_out: Column, *, doc_id: str = "doc_id", **options) -> DataFrame:
    """For each row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score.

    ``held_out`` says which rows the model does not learn from; all are scored.
    """
    return fit_katz(docs, held_out, doc_id=doc_id, **options).scores("doc_id")
