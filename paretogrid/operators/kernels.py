"""Frontier kernels on Arrow batches.

``frontier`` works on numpy columns of which smaller is better; equal points count once.
The distributed kernels keep the frontier found so far and one batch, not the group.
"""

from __future__ import annotations

from bisect import bisect_right
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.window import Window

from ..functions.runtime import cut, ship
from .boundaries import bucket_id

CHUNK = 256
#: Frontier points beyond which a combiner passes rows on instead of keeping them.
COMBINE_LIMIT = 20_000


def _dominated(points: np.ndarray, by: np.ndarray) -> np.ndarray:
    """Is each point at or above some point of ``by`` on all axes?  Work in blocks of bounded size."""
    out = np.zeros(len(points), dtype=bool)
    step = max(1, 2_000_000 // max(1, len(points)))
    for a in range(0, len(by), step):
        left = np.flatnonzero(~out)
        if not len(left):
            break
        block = by[a : a + step]
        hit = np.ones((len(left), len(block)), dtype=bool)
        for k in range(points.shape[1]):
            hit &= block[None, :, k] <= points[left, None, k]
        out[left[hit.any(axis=1)]] = True
    return out


class Sweep:
    """Three axes, points in lexicographic order: keeps, of what it has seen, the staircase of the last two axes.

    A point is dominated if a seen one is at or below it on those; n log n for n points,
    and memory for the staircase only.
    """

    def __init__(self):
        self.second: list = []  # ascending, while the third falls
        self.third: list = []

    def feed(self, points: np.ndarray) -> np.ndarray:
        """Which of the next points nothing seen is at or below."""
        second, third = self.second, self.third
        out = np.zeros(len(points), dtype=bool)
        for i, (y, z) in enumerate(zip(points[:, 1].tolist(), points[:, 2].tolist(), strict=True)):
            at = bisect_right(second, y)
            if at and third[at - 1] <= z:
                continue
            out[i] = True
            start = at - 1 if at and second[at - 1] == y else at
            end = start
            while end < len(third) and third[end] >= z:
                end += 1
            second[start:end], third[start:end] = [y], [z]
        return out


def frontier(points: np.ndarray, known: np.ndarray | None = None) -> np.ndarray:
    """Indices of the frontier of ``points`` (n x d), first of equal ones, none dominated by ``known``.

    ``known`` points also remove their equals.
    """
    n, d = points.shape
    if not n:
        return np.empty(0, dtype=np.int64)
    order = np.lexsort(points.T[::-1]) if points.dtype != object else np.array(sorted(range(n), key=lambda i: tuple(points[i])))
    p = points[order]
    fresh = np.append(True, np.any(p[1:] != p[:-1], axis=1))
    order, p = order[fresh], p[fresh]
    if known is not None and len(known):
        left = ~_dominated(p, known)
        order, p = order[left], p[left]
    if d == 1 or not len(p):
        return order[:1]
    if d == 2:  # sorted: kept while the second axis falls
        least = np.minimum.accumulate(p[:, 1])
        return order[np.append(True, p[1:, 1] < least[:-1])]
    if d == 3:
        return order[Sweep().feed(p)]
    kept: list[np.ndarray] = []
    window = np.empty((0, d), dtype=p.dtype)
    for a in range(0, len(p), CHUNK):
        block, index = p[a : a + CHUNK], order[a : a + CHUNK]
        left = ~_dominated(block, window)
        block, index = block[left], index[left]
        if not len(block):
            continue
        # Sorted, so only earlier rows can dominate later ones.
        above = np.ones((len(block), len(block)), dtype=bool)
        for k in range(d):
            above &= block[None, :, k] <= block[:, None, k]
        left = ~np.tril(above, -1).any(axis=1)
        window = np.concatenate([window, block[left]])
        kept.append(index[left])
    return np.concatenate(kept) if kept else np.empty(0, dtype=np.int64)


def skyband(points: np.ndarray, k: int) -> np.ndarray:
    """Indices of the points with fewer than k dominators; the points are distinct.

    In lexicographic order dominators come first, and a point with k of them has k among those kept.
    """
    n, d = points.shape
    order = np.lexsort(points.T[::-1]) if points.dtype != object else np.array(sorted(range(n), key=lambda i: tuple(points[i])), dtype=np.int64)
    p, kept = points[order], np.empty(0, dtype=np.int64)
    for a in range(0, n, CHUNK):
        block = p[a : a + CHUNK]
        inside = np.ones((len(block), len(block)), dtype=bool)
        for x in range(d):
            inside &= block[None, :, x] <= block[:, None, x]
        count = np.tril(inside, -1).sum(axis=1)
        left = np.flatnonzero(count < k)
        for b in range(0, len(kept), 8192):
            if not len(left):
                break
            below = np.ones((len(left), len(kept[b : b + 8192])), dtype=bool)
            for x in range(d):
                below &= p[kept[b : b + 8192], x][None, :] <= block[left, x][:, None]
            count[left] += below.sum(axis=1)
            left = left[count[left] < k]
        kept = np.append(kept, a + left)
    return order[kept]


def dominated_counts(points: np.ndarray, others: np.ndarray) -> np.ndarray:
    """For each point how many of the others it is at or below on all axes."""
    out = np.zeros(len(points), dtype=np.int64)
    step = max(1, 2_000_000 // max(1, len(others)))
    for a in range(0, len(points), step):
        block = points[a : a + step]
        hit = np.ones((len(block), len(others)), dtype=bool)
        for x in range(points.shape[1]):
            hit &= block[:, None, x] <= others[None, :, x]
        out[a : a + step] = hit.sum(axis=1)
    return out


def k_dominated(points: np.ndarray, by: np.ndarray, k: int) -> np.ndarray:
    """Is some point of ``by`` at or below each point on k axes, and below on one?  The likeliest are tried first."""
    out = np.zeros(len(points), dtype=bool)
    rank = np.zeros(len(by), dtype=np.int64)
    for x in range(points.shape[1]):
        rank += np.searchsorted(np.sort(by[:, x]), by[:, x])
    by = by[np.argsort(rank, kind="stable")]
    a, step = 0, 64
    while a < len(by) and not out.all():
        block, left = by[a : a + step], np.flatnonzero(~out)
        for b in range(0, len(left), 8192):
            own = points[left[b : b + 8192]]
            at, below = np.zeros((len(own), len(block)), dtype=np.int8), np.zeros((len(own), len(block)), dtype=bool)
            for x in range(points.shape[1]):
                at += block[None, :, x] <= own[:, None, x]
                below |= block[None, :, x] < own[:, None, x]
            out[left[b : b + 8192]] = ((at >= k) & below).any(axis=1)
        a, step = a + step, min(step * 2, 1024)
    return out


def matrix(batch: pa.RecordBatch, axes: Sequence[str]) -> np.ndarray:
    """Points of a batch; integers stay exact if all axes are integers."""
    columns = [batch.column(batch.schema.get_field_index(x)) for x in axes]
    if all(pa.types.is_integer(c.type) for c in columns):
        return np.stack([c.to_numpy(zero_copy_only=False) for c in columns], axis=1)
    if any(pa.types.is_string(c.type) or pa.types.is_large_string(c.type) for c in columns):
        return np.stack([np.asarray(c.to_pylist(), dtype=object) for c in columns], axis=1)
    parts = []
    for c in columns:
        x = c.to_numpy(zero_copy_only=False)
        if x.dtype.kind in "iu" and len(x) and np.abs(x).max() > 1 << 53:
            return np.stack([np.asarray(y.to_pylist(), dtype=object) for y in columns], axis=1)  # exact comparison of mixed kinds
        parts.append(x.astype(np.float64))
    return np.stack(parts, axis=1)


def columns_of(batch: pa.RecordBatch, axes: Sequence[str]) -> list[np.ndarray]:
    """Each axis by itself: integers, floats, or objects."""
    out = []
    for x in axes:
        c = batch.column(batch.schema.get_field_index(x))
        if pa.types.is_integer(c.type) or pa.types.is_floating(c.type):
            out.append(c.to_numpy(zero_copy_only=False))
        else:
            out.append(np.asarray(c.to_pylist(), dtype=object))
    return out


def group_codes(batch: pa.RecordBatch, group: Sequence[str]) -> tuple[np.ndarray, list[tuple]]:
    """(number of each row's group, the groups) of a batch."""
    codes, names = np.zeros(batch.num_rows, dtype=np.int64), [()]
    for g in group:
        column = pc.dictionary_encode(batch.column(batch.schema.get_field_index(g)), null_encoding="encode")
        values = column.dictionary.to_pylist()
        wide = codes * len(values) + column.indices.to_numpy(zero_copy_only=False)
        used, codes = np.unique(wide, return_inverse=True)
        names = [(*names[u // len(values)], values[u % len(values)]) for u in used.tolist()]
    return codes, names


def _grouped(axes: Sequence[str], group: Sequence[str]):
    """Frontier of each group of adjacent rows; a group may span batches.  Rows come sorted by group, then axes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, window, sweep = None, None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            p = matrix(batch, axes)
            codes, names = group_codes(batch, group)
            cuts = [0, *(np.flatnonzero(codes[1:] != codes[:-1]) + 1).tolist(), len(codes)]
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                if names[codes[a]] != current:
                    current, window, sweep = names[codes[a]], None, Sweep()
                if p.shape[1] == 3:
                    left = sweep.feed(p[a:b])
                    if left.any():
                        yield batch.slice(a, b - a).filter(pa.array(left))
                    continue
                left = np.sort(frontier(p[a:b], window))
                if len(left):
                    own = p[a:b][left]
                    window = own if window is None else (np.concatenate([window, own]) if p.shape[1] > 2 else own[-1:])
                    yield batch.slice(a, b - a).take(pa.array(left))

    return run


def local_frontier(df: DataFrame, axes: Sequence[str], group: Sequence[str] = ()) -> DataFrame:
    """Frontier of each group within each partition; a group must lie in one partition."""
    ship(df.sparkSession)
    return df.sortWithinPartitions(*group, *axes).mapInArrow(_grouped(axes, group), df.schema)


def combined_batches(axes: Sequence[str], group: Sequence[str] = (), limit: int = COMBINE_LIMIT):
    """A generator over batches that drops points dominated within what it has seen.

    Keeps at most ``limit`` points in all and passes them on when there are more; if hardly
    any was dominated by then, it passes the rest on as they are.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[tuple, tuple[pa.Table, np.ndarray]] = {}
        size, given, useless = 0, 0, False
        for batch in batches:
            if not batch.num_rows:
                continue
            if useless:
                yield batch
                continue
            given += batch.num_rows
            p = matrix(batch, axes)
            codes, names = group_codes(batch, group)
            order = np.argsort(codes, kind="stable")
            cuts = np.flatnonzero(np.diff(codes[order])) + 1
            for rows in np.split(order, cuts):
                name, own = names[codes[rows[0]]], p[rows]
                before = held.get(name)
                new = frontier(own, before[1] if before else None)
                if not len(new):
                    continue
                table, q = pa.Table.from_batches([batch.take(pa.array(rows[new]))]), own[new]
                if before:
                    left = ~_dominated(before[1], q)
                    size -= int((~left).sum())
                    table, q = pa.concat_tables([before[0].filter(pa.array(left)), table]), np.concatenate([before[1][left], q])
                held[name] = (table, q)
                size += len(new)
            if size > limit:
                for table, _ in held.values():
                    yield from table.to_batches(max_chunksize=10_000)
                useless = size > 0.9 * given
                held, size, given = {}, 0, 0
        for table, _ in held.values():
            yield from table.to_batches(max_chunksize=10_000)

    return run


def combine(df: DataFrame, axes: Sequence[str], group: Sequence[str] = (), limit: int = COMBINE_LIMIT) -> DataFrame:
    """Drop points dominated within their own partition (and group), before any shuffle."""
    ship(df.sparkSession)
    return df.mapInArrow(combined_batches(axes, group, limit), df.schema)


def window_frontier_2d(df: DataFrame, axes: Sequence[str], group: Sequence[str]) -> DataFrame:
    """Two axes, built-in functions only: a point stays if it beats every earlier one on the second axis.

    ``group`` decides the parallelism.
    """
    a, b = axes
    earlier = Window.partitionBy(*group).orderBy(a, b).rowsBetween(Window.unboundedPreceding, -1)
    points = df.select(*group, a, b).distinct().withColumn("__least", F.min(b).over(earlier))
    return points.where(F.col("__least").isNull() | (F.col(b) < F.col("__least"))).drop("__least")


def window_frontier_slabs(points: DataFrame, axes: Sequence[str], bounds: list[tuple]) -> DataFrame:
    """Two axes, built-in functions only: a window for each slab of the first axis, and what the slabs before leave of it.

    A point of a later slab is not below one of an earlier slab on the first axis, so the
    least second coordinate of the earlier slabs decides: a table with a row for each slab.
    """
    a, b = axes
    slabs = points.select(bucket_id(axes, 0, bounds).alias("__slab"), a, b)
    local = cut(window_frontier_2d(slabs, axes, ["__slab"]))  # read three times below
    least = local.groupBy("__slab").agg(F.min(b).alias("__own"))
    later = F.broadcast(least.toDF("__before", "__own"))
    before = least.select("__slab").join(later, F.col("__before") < F.col("__slab")).groupBy("__slab").agg(F.min("__own").alias("__least"))
    met = local.join(F.broadcast(before), "__slab", "left")
    return met.where(F.col("__least").isNull() | (F.col(b) < F.col("__least"))).select(a, b)
