r"""Quality rules: surface limits, then a hashed n-gram log-likelihood ratio.

Words and word pairs are hashed into ``BUCKETS`` cells.  Cell counts over the trusted
texts and over all texts give two multinomials, the trusted one mixed half and half with
the raw one; a document's score is the sum of log(p_trusted / p_raw) over its n-grams
divided by their number.  A document's own n-grams are left out of both counts, or trusted
ones would look better than other good ones.  Every
document is kept or not by one threshold: the least score of a trusted document, scores
further than ``SPREADS`` times the lower spread (median to first decile) below the
median being left aside as mislabelled.  It comes from a histogram over all of them.

State of fixed size: two count vectors of ``BUCKETS`` cells and one histogram.

Defined results: a null or wordless text has zero counts, fails the base rule and has
score 0; without trusted documents the method keeps all that pass the base rule;
repeated rows each give a row; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .base import map_chunks
from .labelled import with_label
from .substring_dedup import _pack, _unpack
from .textkernel import SPACED, Words, grams, inside, tokenize
from .textstats import lines, repeat_words, symbols, word_chars

BUCKETS = 1 << 17
SMOOTHING = 0.5
#: Lower spreads below the median beyond which a trusted score is taken for a mislabelled one.
SPREADS = 8
#: Score histogram: cells of 1/1000 from -LIMIT to LIMIT.
LIMIT, STEPS = 12, 1000
MIN_WORDS, MAX_REPEAT = 50, 50

_U = np.uint64


def _cells(w: Words, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(cell, text) of every word and word pair."""
    text = w.text_of()
    ok = np.flatnonzero(inside(w.first, 2))
    pairs = grams(h, 2)[ok]
    return (np.concatenate([h, pairs]) % _U(BUCKETS)).astype(np.int64), np.concatenate([text, text[ok]])


class _Counts:
    def __init__(self):
        self.raw, self.trusted = np.zeros(BUCKETS, dtype=np.int64), np.zeros(BUCKETS, dtype=np.int64)

    def __call__(self, kept, data, at):
        w = tokenize(data, at, SPACED, True)
        cell, text = _cells(w, w.hashes())
        trusted = _is_trusted(kept[0])
        self.raw += np.bincount(cell, minlength=BUCKETS)
        self.trusted += np.bincount(cell[trusted[text]], minlength=BUCKETS)
        return ()

    def finish(self):
        for kind, counts in enumerate((self.raw, self.trusted)):
            yield from _blocks_of(kind, counts)


VECTOR = "kind bigint, at bigint, counts binary"
#: Cells of a count vector that are added up in one task.
BLOCK = 1 << 12


def _blocks_of(kind: int, counts: np.ndarray) -> Iterator[list]:
    """A vector in compressed blocks, those without counts left out."""
    for at in range(0, len(counts), BLOCK):
        own = counts[at : at + BLOCK]
        if own.any():
            yield [[kind], [at], [_pack(own, np.int64)]]


def _sums(parts: DataFrame, size: int) -> dict[int, np.ndarray]:
    """Add count vectors of ``size`` cells by kind, block by block."""
    names = pa.schema([("kind", pa.int64()), ("at", pa.int64()), ("counts", pa.binary())])

    def add(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kind, at = key[0].as_py(), key[1].as_py()
        total = np.zeros(min(BLOCK, size - at), dtype=np.int64)
        for batch in batches:
            for c in batch.column(2):
                total += _unpack(c.as_py(), len(total), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array([kind]), pa.array([at]), pa.array([_pack(total, np.int64)])], schema=names)

    out: dict[int, np.ndarray] = {}
    for r in parts.groupBy("kind", "at").applyInArrow(add, VECTOR).collect():  # size / BLOCK rows for each kind
        have = out.setdefault(r.kind, np.zeros(size, dtype=np.int64))
        have[r.at : r.at + BLOCK] = _unpack(bytes(r.counts), min(BLOCK, size - r.at), np.int64)
    return out


@dataclass
class Ratio:
    """Cell counts of all and of trusted texts."""

    raw: np.ndarray
    trusted: np.ndarray

    def scores(self, w: Words, own_trusted: np.ndarray) -> np.ndarray:
        """Mean log ratio of each text's n-grams; ``own_trusted``: is the text itself among the trusted?"""
        cell, text = _cells(w, w.hashes())
        size = np.bincount(text, minlength=w.texts)
        if not self.trusted.any() or not len(cell):
            return np.zeros(w.texts)
        key, n = np.unique(text * BUCKETS + cell, return_counts=True)
        text, cell = key // BUCKETS, key % BUCKETS
        own = own_trusted[text]
        p = (self.raw[cell] - n + SMOOTHING) / (self.raw.sum() - size[text] + SMOOTHING * BUCKETS)
        q = np.maximum(self.trusted[cell] - n * own, 0) / np.maximum(self.trusted.sum() - size[text] * own, 1)
        return np.bincount(text, weights=n * np.log((q + p) / (2 * p)), minlength=w.texts) / np.maximum(size, 1)


def fit_ratio(labelled: DataFrame, text: str = "text") -> Ratio:
    """Counts over all documents; ``label`` is 1 where trusted."""
    got = _sums(map_chunks(labelled, text, ["label"], VECTOR, _Counts), BUCKETS)
    return Ratio(*(got.get(k, np.zeros(BUCKETS, dtype=np.int64)) for k in (0, 1)))


def _is_trusted(label: pa.Array) -> np.ndarray:
    return label.fill_null(0).to_numpy(zero_copy_only=False) == 1


class _Histogram:
    def __init__(self, ratio):
        self.ratio, self.cells = ratio, np.zeros(2 * LIMIT * STEPS + 1, dtype=np.int64)

    def __call__(self, kept, data, at):
        w = tokenize(data, at, SPACED, True)
        trusted = _is_trusted(kept[0])
        s = self.ratio.scores(w, trusted)[(w.counts >= MIN_WORDS) & trusted]
        self.cells += np.bincount(np.clip(np.floor((s + LIMIT) * STEPS), 0, len(self.cells) - 1).astype(np.int64), minlength=len(self.cells))
        return ()

    def finish(self):
        yield from _blocks_of(0, self.cells)


def fit_threshold(labelled: DataFrame, ratio, text: str = "text", spreads: float = SPREADS) -> float:
    """The least trusted score, mislabelled ones aside."""
    got = _sums(map_chunks(labelled, text, ["label"], VECTOR, lambda: _Histogram(ratio.value)), 2 * LIMIT * STEPS + 1).get(0)
    if got is None or not got.sum():
        return -float("inf")
    least, tenth, median = (int(np.searchsorted(np.cumsum(got), q * got.sum(), side="right")) / STEPS - LIMIT for q in (0, 0.1, 0.5))
    return max(least, median - spreads * max(median - tenth, 1 / STEPS))


FIELDS = "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, score double, kept boolean"


def quality_rules(docs: DataFrame, labels: DataFrame, *, text: str = "text", keep: Sequence[str] = ("doc_id",), doc_id: str = "doc_id") -> DataFrame:
    """``keep`` columns and the measures, score and verdict; ``labels`` is (label_id, label), 1 being trusted."""
    labelled = with_label(docs.select(F.col(doc_id), F.col(text)), labels, "left", doc_id=doc_id)
    context = docs.sparkSession.sparkContext
    ratio = context.broadcast(fit_ratio(labelled, text))
    threshold = fit_threshold(with_label(docs.select(F.col(doc_id), F.col(text)), labels.where("label = 1"), "inner", doc_id=doc_id), ratio, text)

    def make():
        def kernel(kept, data, at):
            w = tokenize(data, at, SPACED)
            n, repeats = w.counts, repeat_words(w, w.hashes())
            failed = (n < MIN_WORDS) | (100 * repeats > MAX_REPEAT * n)
            score = ratio.value.scores(tokenize(data, at, SPACED, True), _is_trusted(kept[-1]))
            yield [*kept[:-1], n, word_chars(w), symbols(w), lines(w)[1], repeats, failed, score, ~failed & (score >= threshold)]

        return kernel

    # The label travels along under a name of its own.
    named = docs.select(F.col(doc_id).alias("__id"), F.col(text).alias("__text"), *[F.col(c).alias(f"__k{i}") for i, c in enumerate(keep)])
    met = with_label(named, labels, "left", doc_id="__id")
    kinds = [f"k{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(keep)]
    own = map_chunks(met, "__text", [*(f"__k{i}" for i in range(len(keep))), "label"], ", ".join([*kinds, FIELDS]), make)
    return own.toDF(*keep, *[f.split()[0] for f in FIELDS.split(", ")])
