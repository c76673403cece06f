"""Quality classifier by pairwise ranking.

A text's merit is a linear function of its features; the chance that one text is
preferred to another is the logistic function of the difference of their merits.  The
weights minimise the logistic loss over all preference pairs (each good text against each
bad one), plus a ridge.  The threshold is the training merit that parts the labels best.
The score is the logistic function of the merit, shifted so that the threshold falls on
``CUT``.

Centres, scales, weights and threshold come from every labelled text outside the held-out
fold (``fit_whole``).  A pair's loss depends on its two merits only, so a text meets all
texts of the other label through the counts and mean merits of ``BINS`` narrow bins, and a
Newton step is two passes over the features.  The loss has one minimum; a fit on at most
``MAX_TRAIN`` texts of each label (those with the smallest hash of the id) is only where
the steps start.  The features come from the text alone.

Defined results: a null text counts as empty and is scored like any other; without both
labels every score is ``CUT``; repeated rows each give a row, and each count when learned.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from ..functions.runtime import cut_table, ship
from .base import give_back, map_texts
from .labelled import fold, with_label
from .textkernel import SPACED, Words, mix, tokenize
from .textstats import lines, per_text, repeat_words, symbols, word_chars

MAX_TRAIN = 6_000
PAIRS = 60_000
CUT = 0.7
HELD_OUT = 2
FOLDS = 4
SHAPES = 256
RIDGE = 1e-4
STEPS = 400
#: Bins of the merits, from -REACH to REACH; those of the Newton matrix's mixed part, and of the threshold.
BINS, REACH, COARSE, FINE = 4096, 32.0, 64, 65_536
#: Newton steps at most, and the fall of the loss at which they end.
NEWTON, FALL = 30, 1e-8
#: Sums of tasks that go to the driver one by one; more meet in this many groups first.
GROUPS = 16

_U = np.uint64
#: Byte classes of a word's shape: lower, upper, digit, beyond ASCII, and each other byte by itself.
_SHAPE = np.arange(256, dtype=np.uint8)
_SHAPE[97:123], _SHAPE[65:91], _SHAPE[48:58], _SHAPE[128:] = 97, 65, 48, 200


def _shape_cells(w: Words) -> np.ndarray:
    """A cell for the classes of each word's first, second and last two bytes."""
    c = _SHAPE[w.raw].astype(_U)
    last = w.end - 1
    a, b = c[w.start], c[np.minimum(w.start + 1, last)]
    y, z = c[np.maximum(last - 1, w.start)], c[last]
    return (mix(a | (b << _U(8)) | (y << _U(16)) | (z << _U(24)), 9) % _U(SHAPES)).astype(np.int64)


def features(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """One row of features for each text."""
    w = tokenize(data, at, SPACED)
    h = w.hashes()
    n, size = np.maximum(w.counts, 1), np.maximum(np.diff(w.text_at), 1)
    text = w.text_of()
    order = np.lexsort((h, text))
    hs, ts = h[order], text[order]
    distinct = np.bincount(ts[np.append(True, (hs[1:] != hs[:-1]) | (ts[1:] != ts[:-1]))] if len(ts) else ts, minlength=w.texts)
    rows, dup = lines(w)
    raw = w.raw
    share = lambda flags: per_text(w.text_at, flags) / size
    length = w.end - w.start
    dense = np.stack(
        [
            np.log1p(w.counts),
            np.minimum(w.counts, 50) / 50,
            symbols(w) / size,
            symbols(w) / n,
            word_chars(w) / n / 10,
            repeat_words(w, h) / n,
            distinct / n,
            dup / np.maximum(rows, 1),
            np.minimum(rows / n, 1),
            share((raw >= 48) & (raw < 58)),
            share((raw >= 65) & (raw < 91)),
            share(raw >= 128),
            share((raw == 46) | (raw == 33) | (raw == 63)),
            share(raw == 44),
            share(raw == 124),
            share((raw < 32) | (raw == 127)),
            per_text(w.first, length <= 3) / n,
            per_text(w.first, length >= 15) / n,
        ],
        axis=1,
    )
    cell = np.bincount(text * SHAPES + _shape_cells(w), minlength=w.texts * SHAPES).reshape(w.texts, SHAPES) / n[:, None]
    return np.hstack([dense, np.sqrt(cell)]).astype(np.float32)


@dataclass
class Ranker:
    weights: np.ndarray
    centre: np.ndarray
    scale: np.ndarray
    threshold: float

    def merit(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.centre) / self.scale, -8, 8) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        shift = np.log(CUT / (1 - CUT))
        # Clipped so that scores stay apart from 0 and 1; the threshold itself scores CUT or a hair above.
        z = np.clip(self.merit(x) - self.threshold, -30, 30)
        return np.where(z >= 0, np.maximum(1 / (1 + np.exp(-(z + shift))), CUT), np.minimum(1 / (1 + np.exp(-(z + shift))), np.nextafter(CUT, 0)))


def fit_ranker(x: np.ndarray, label: np.ndarray, seed: int = 1) -> Ranker:
    """Fit on rows ``x`` with labels 1 (preferred) and 0."""
    dims = x.shape[1]
    good, bad = np.flatnonzero(label == 1), np.flatnonzero(label == 0)
    if not len(good) or not len(bad):
        return Ranker(np.zeros(dims), np.zeros(dims), np.ones(dims), 0.0)
    centre = x.mean(axis=0)
    scale = x.std(axis=0) + 0.02
    z = np.clip((x - centre) / scale, -8, 8).astype(np.float32)
    rng = np.random.default_rng(seed)
    # Every text is in some pair; the rest are drawn.
    i = np.concatenate([good, rng.choice(good, max(PAIRS - len(good), 0))])
    j = np.concatenate([np.tile(bad, -(-len(i) // len(bad)))[: len(i)]])
    w, m, v = np.zeros(dims), np.zeros(dims), np.zeros(dims)
    for t in range(1, STEPS + 1):
        s = z @ w.astype(np.float32)
        miss = 1 / (1 + np.exp(np.clip(s[i] - s[j], -30, 30)))
        load = np.bincount(i, weights=miss, minlength=len(z)) - np.bincount(j, weights=miss, minlength=len(z))
        g = -(z.T @ load.astype(np.float32)) / len(i) + RIDGE * w
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w = w - 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    s = z @ w
    levels = np.quantile(s, np.linspace(0, 1, 401))
    balanced = [((s[good] >= q).mean() + (s[bad] < q).mean()) for q in levels]
    best = np.flatnonzero(np.isclose(balanced, max(balanced)))
    return Ranker(w, centre, scale, float(levels[best[len(best) // 2]]))


def _sums(table: DataFrame, kernel: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> np.ndarray:
    """The kernel's arrays (of features and labels) added up over all rows, in an order that reruns repeat."""
    ship(table.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            if batch.num_rows:
                x = np.frombuffer(b"".join(batch.column(1).to_pylist()), dtype=np.float32).reshape(batch.num_rows, -1)
                own = kernel(x, batch.column(0).to_numpy(zero_copy_only=False))
                total = own if total is None else total + own
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([TaskContext.get().partitionId()], pa.int32()), pa.array([total.tobytes()], pa.binary())], names=["p", "m"])
        give_back()

    def added(parts: pa.Table) -> np.ndarray:
        order = np.argsort(parts.column("p").to_numpy())
        return sum(np.frombuffer(parts.column("m")[int(i)].as_py()) for i in order)

    def met(parts: pa.Table) -> pa.Table:
        return pa.table({"p": pa.array([min(parts.column("p").to_pylist())], pa.int32()), "m": pa.array([added(parts).tobytes()], pa.binary())})

    made = table.select("label", "x").mapInArrow(run, "p int, m binary")
    if made.rdd.getNumPartitions() > GROUPS:
        made = made.groupBy(F.col("p") % GROUPS).applyInArrow(met, "p int, m binary")
    return added(made.toArrow())


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


def fit_whole(table: DataFrame, start: Ranker | None = None) -> Ranker:
    """Fit on all rows (label, x) of a table of features; the minimum does not depend on ``start``."""

    def moments(x, label):
        wide = x.astype(np.float64)
        return np.concatenate([np.concatenate([[(label == k).sum()], wide[label == k].sum(axis=0), (wide[label == k] ** 2).sum(axis=0)]) for k in (0, 1)])

    m = _sums(table, moments).reshape(2, -1)
    n, dims = m[:, 0], (m.shape[1] - 1) // 2
    if not n.all():
        return Ranker(np.zeros(dims), np.zeros(dims), np.ones(dims), 0.0)
    centre = m[:, 1 : dims + 1].sum(axis=0) / n.sum()
    scale = np.sqrt(np.maximum(m[:, dims + 1 :].sum(axis=0) / n.sum() - centre**2, 0)) + 0.02
    nodes = np.linspace(-REACH, REACH, BINS + 1)

    def z_of(x):
        return np.clip((x - centre) / scale, -8, 8)

    def binned(w, low, high, bins):
        """Counts and mean merits of each label's bins (label, bin)."""

        def kernel(x, label):
            s = z_of(x) @ w
            at = np.clip(((s - low) * (bins / (high - low))).astype(np.int64), 0, bins - 1) + bins * label.astype(np.int64)
            return np.concatenate([np.bincount(at, minlength=2 * bins), np.bincount(at, weights=s, minlength=2 * bins)])

        count, total = _sums(table, kernel).reshape(2, 2, bins)
        return count, total / np.maximum(count, 1)

    def loss_of(w, count, mean):
        bad, good = (np.flatnonzero(count[k]) for k in (0, 1))
        pairs = np.logaddexp(0, mean[0][bad][None, :] - mean[1][good][:, None])
        return float(count[1][good] @ pairs @ count[0][bad] / (n[0] * n[1]) + RIDGE / 2 * (w @ w))

    def slopes(count, mean):
        """At each node: the mean pull and its slope that texts of the other label exert on a text of each label."""
        out = np.zeros((2, 2, len(nodes)))
        for k, sign in ((0, 1), (1, -1)):
            other = np.flatnonzero(count[1 - k])
            for a in range(0, len(nodes), 256):
                pull = _sigmoid(sign * (nodes[a : a + 256, None] - mean[1 - k][other][None, :]))
                out[k, :, a : a + 256] = (pull @ count[1 - k][other] / n[1 - k], (pull * (1 - pull)) @ count[1 - k][other] / n[1 - k])
        return out

    def step(w, count, mean):
        """Gradient of the loss and the Newton direction at w."""
        curve = slopes(count, mean)
        edges = nodes[1:-1][np.unique(np.searchsorted(np.cumsum(count.sum(axis=0)), np.arange(1, COARSE) * n.sum() / COARSE).clip(0, BINS - 2))]

        def kernel(x, label):
            z = z_of(x)
            s = z @ w
            pull, weight = np.zeros(len(z)), np.zeros(len(z))
            for k in (0, 1):
                own = label == k
                pull[own], weight[own] = (np.interp(s[own], nodes, c) / n[k] for c in curve[k])
            cell = np.searchsorted(edges, s, side="right") + COARSE * label.astype(np.int64)
            sums = np.zeros((2 * COARSE, dims + 2))
            held = np.column_stack([np.ones(len(z)), s, z])
            order = np.argsort(cell, kind="stable")
            first = np.flatnonzero(np.append(True, np.diff(cell[order]) > 0))
            sums[cell[order][first]] = np.add.reduceat(held[order], first, axis=0)
            return np.concatenate([np.where(label == 1, -pull, pull) @ z, ((z * weight[:, None]).T @ z).ravel(), sums.ravel()])

        v = _sums(table, kernel)
        g, h, sums = v[:dims] + RIDGE * w, v[dims : dims + dims**2].reshape(dims, dims), v[dims + dims**2 :].reshape(2, COARSE, dims + 2)
        at = sums[:, :, 1] / np.maximum(sums[:, :, 0], 1)
        both = _sigmoid(at[1][:, None] - at[0][None, :])
        mixed = sums[1][:, 2:].T @ (both * (1 - both)) @ sums[0][:, 2:] / (n[0] * n[1])
        h = h - mixed - mixed.T
        values, axes = np.linalg.eigh((h + h.T) / 2)
        return g, -axes @ ((axes.T @ g) / (np.maximum(values, 0) + RIDGE))

    # The start's weights, brought to these scales.
    w = np.zeros(dims) if start is None else start.weights * scale / start.scale
    count, mean = binned(w, -REACH, REACH, BINS)
    loss = loss_of(w, count, mean)
    for _ in range(NEWTON):
        g, way = step(w, count, mean)
        if -(g @ way) / 2 < FALL:
            break
        size = 1.0
        while size > 1e-4:
            tried = w + size * way
            counted = binned(tried, -REACH, REACH, BINS)
            if (after := loss_of(tried, *counted)) <= loss + 1e-4 * size * (g @ way):
                break
            size /= 2
        else:
            break
        w, loss, (count, mean) = tried, after, counted
    # The threshold, by narrow bins between the least and largest merits.
    low, high = (f(np.where(count > 0, mean, np.nan)) for f in (np.nanmin, np.nanmax))
    low, high = low - 0.1, high + 0.1
    count, _ = binned(w, low, high, FINE)
    under = np.concatenate([np.zeros((2, 1)), np.cumsum(count, axis=1)], axis=1)
    balanced = (n[1] - under[1]) / n[1] + under[0] / n[0]
    best = np.flatnonzero(np.isclose(balanced, balanced.max()))
    return Ranker(w, centre, scale, float(low + best[len(best) // 2] * (high - low) / FINE))


def train(docs: DataFrame, labels: DataFrame, *, text: str = "text", doc_id: str = "doc_id", held_out: int = HELD_OUT, folds: int = FOLDS) -> Ranker:
    """Fit on all labelled rows outside the held-out fold."""
    own = with_label(docs.select(F.col(doc_id), F.col(text)), labels, "inner", doc_id=doc_id).where(fold(doc_id, folds) != held_out).where("label IN (0, 1)")

    def make():
        return lambda data, at: [[r.tobytes() for r in features(data, at)]]

    hashed = own.select("label", F.xxhash64(F.col(doc_id).cast("string"), F.lit(5)).alias("h"), F.xxhash64(text).alias("t"), F.col(text).alias("text"))
    # Kept, since each step reads the features of all rows again.
    table = cut_table(map_texts(hashed, "text", ["label", "h", "t"], "x binary", make), "features")
    # The start: a top-k of the ids of each label, and of an id that repeats each text once.
    rows = None
    for k in (0, 1):
        part = table.where(F.col("label") == k)
        last = part.select("h").orderBy("h").limit(MAX_TRAIN).agg(F.max("h")).first()[0]
        if last is None:
            continue
        chosen = part.where(F.col("h") <= last).dropDuplicates(["h", "t"]).orderBy("h", "t").limit(MAX_TRAIN)
        rows = chosen if rows is None else rows.unionByName(chosen)
    if rows is None:
        return fit_ranker(np.zeros((0, features(np.empty(0, np.uint8), np.zeros(2, np.int64)).shape[1])), np.zeros(0))
    rows = rows.toArrow()
    x = np.frombuffer(b"".join(rows.column("x").to_pylist()), dtype=np.float32).reshape(rows.num_rows, -1)
    label, order = rows.column("label").to_numpy(), np.lexsort((rows.column("t").to_numpy(), rows.column("h").to_numpy()))
    return fit_whole(table, fit_ranker(x[order], label[order]))


def score_quality(docs: DataFrame, ranker: Ranker, *, text: str = "text", keep: Sequence[str] = ("doc_id",)) -> DataFrame:
    """``keep`` columns, score in 0..1 and predicted (score >= CUT)."""
    model = docs.sparkSession.sparkContext.broadcast(ranker)

    def kernel(data, at):
        s = model.value.score(features(data, at))
        return [s, (s >= CUT).astype(np.int32)]

    return map_texts(docs, text, keep, "score double, predicted int", lambda: kernel)
