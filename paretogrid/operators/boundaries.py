"""Common bucket boundaries of all servers, by equi-depth points of their fragments.

A boundary is a rotated tuple (the axis, then the others in turn), so that equal values on
an axis still spread over buckets.  The exact way takes each fragment's M-1 local points
and every P-th of their union.  The sample way does the same to a sample of bounded size,
chosen by hash so that a retried task chooses the same; the sketch way uses approximate
percentiles of the raw axis.  Wrong boundaries change loads, never the answer.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
from pyspark.sql import Column, DataFrame, Window, functions as F

from ..functions.points import rotated

#: Rows of the sample, about; also the most that the driver gathers.
SAMPLE_ROWS = 50_000


def local_points(df: DataFrame, axes: Sequence[str], buckets: int, frag: str = "frag") -> DataFrame:
    """(axis, frag, rank, rot): of each fragment and axis the M-1 points that cut it evenly."""
    out = None
    total = F.count("*").over(Window.partitionBy(frag))
    for k in range(len(axes)):
        place = F.row_number().over(Window.partitionBy(frag).orderBy(rotated(axes, k))) - 1
        ranked = df.select(frag, rotated(axes, k).alias("rot"), place.alias("place"), total.alias("size"))
        # Position floor(size * i / M) for i = 1..M-1, once for each such i.
        cuts = F.filter(F.sequence(F.lit(1), F.lit(max(buckets - 1, 1))), lambda i: F.floor(F.col("size") * i / buckets) == F.col("place"))
        own = ranked.select(F.lit(k + 1).alias("axis"), frag, F.explode(cuts).alias("rank"), *[F.col("rot")[c].alias(c) for c in axes])
        out = own if out is None else out.unionByName(own)
    return out if buckets > 1 else out.limit(0)


def merge_points(local: DataFrame, axes: Sequence[str], servers: int) -> DataFrame:
    """(axis, bound, x1..xd): every P-th of the sorted local points of an axis.

    The input has M-1 rows for each fragment and axis, whatever the size of the data.
    """
    out = None
    for k in range(len(axes)):
        own = local.where(F.col("axis") == k + 1)
        place = F.row_number().over(Window.partitionBy("axis").orderBy(rotated(axes, k), "frag", "rank"))
        chosen = own.withColumn("place", place).where(F.col("place") % servers == 0).select("axis", (F.col("place") / servers).cast("int").alias("bound"), *axes)
        out = chosen if out is None else out.unionByName(chosen)
    return out


def sample_points(df: DataFrame, axes: Sequence[str], rows: int = SAMPLE_ROWS, total: int | None = None) -> DataFrame:
    total = df.count() if total is None else total
    if total <= rows:
        return df.select(*axes)
    return df.select(*axes).where(F.pmod(F.xxhash64(*axes), F.lit(1 << 30)) < int(rows / total * (1 << 30)))


def cut_evenly(points: list[tuple], axes: int, servers: int, buckets: int) -> list[list[tuple]]:
    """Boundaries of each axis (rotated tuples) from points on the driver: P fragments, local points, merge."""
    out = []
    for k in range(axes):
        union = []
        for s in range(servers):
            own = sorted(p[k:] + p[:k] for p in points[s::servers])
            union += [own[len(own) * i // buckets] for i in range(1, buckets)] if own else []
        union.sort()
        # With empty fragments there are fewer local points; keep the same share of them.
        step = max(1, len(union) // max(1, buckets - 1)) if len(union) != servers * (buckets - 1) else servers
        out.append(union[step - 1 :: step][: buckets - 1])
    return out


def sampled(df: DataFrame, axes: Sequence[str], total: int | None = None) -> list[tuple]:
    """Distinct points of the sample, in the order of a hash; at most four times ``SAMPLE_ROWS``."""
    # Equal points count once, so that one very frequent point can't fill the sample.
    return sorted((tuple(r) for r in sample_points(df, axes, total=total).distinct().limit(4 * SAMPLE_ROWS).collect()), key=hash_of)


def build(df: DataFrame, axes: Sequence[str], servers: int, buckets: int, method: str = "sample", points: list[tuple] | None = None) -> list[list[tuple]]:
    """Boundaries of each axis as sorted lists of rotated tuples (sketch: one-element tuples)."""
    if buckets <= 1:
        return [[] for _ in axes]
    if method == "sketch":
        shares = [i / buckets for i in range(1, buckets)]
        row = df.agg(*[F.percentile_approx(x, shares, 10_000).alias(x) for x in axes]).first()
        return [[(v,) for v in sorted(set(row[x] or []))] for x in axes]
    if method == "exact":
        parts = df.withColumn("frag", F.pmod(F.xxhash64(*axes), F.lit(servers)).cast("int"))
        rows = merge_points(local_points(parts, axes, buckets), axes, servers).orderBy("axis", "bound").collect()  # d * (M - 1) rows
        out: list[list[tuple]] = [[] for _ in axes]
        for r in rows:
            p = tuple(r[x] for x in axes)
            k = r["axis"] - 1
            out[k].append(p[k:] + p[:k])
        return out
    if method != "sample":
        raise ValueError(f"unknown method {method}")
    return cut_evenly(sampled(df, axes) if points is None else points, len(axes), servers, buckets)


def hash_of(p: tuple) -> int:
    import zlib

    return zlib.crc32(repr(p).encode())


def _below(axes: Sequence[str], k: int, bound: tuple) -> Column:
    """The rotated tuple of a row is less than the boundary."""
    order = [*axes[k:], *axes[:k]][: len(bound)]
    out = F.lit(False)
    for c, v in zip(reversed(order), reversed(bound), strict=True):
        out = (F.col(c) < F.lit(v)) | ((F.col(c) == F.lit(v)) & out)
    return out


def bucket_id(axes: Sequence[str], k: int, bounds: list[tuple]) -> Column:
    """1 + number of boundaries at or below the row, as a balanced tree of comparisons: for few boundaries (see ``Locator``)."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo + 1)
        mid = (lo + hi) // 2
        return F.when(_below(axes, k, bounds[mid]), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(bounds)).cast("int")


class Locator:
    """Bucket numbers of points, by binary search whatever the number of boundaries.

    A coordinate becomes its place among the boundaries' values of that coordinate, and a
    rotated tuple the number with these places as digits, which keeps the order.
    """

    def __init__(self, bounds: list[list[tuple]]):
        self.axes = []
        d = len(bounds)
        for k, own in enumerate(bounds):
            order = [(k + j) % d for j in range(len(own[0]))] if own else []
            values = [np.array(sorted({b[j] for b in own}), dtype=object) for j in range(len(order))]
            values = [v.astype(np.float64) if all(isinstance(x, float) for x in v) else v.astype(np.int64) if all(isinstance(x, int) for x in v) else v for v in values]
            weight, weights = 1, []
            for v in reversed(values):
                weights.insert(0, weight)
                weight *= 2 * len(v) + 1
            digits = list(zip(order, values, weights, strict=True))
            wide = weight >= 1 << 62  # exact whatever the number of digits
            self.axes.append((digits, wide, np.empty(0, dtype=np.int64)))
            if own:
                columns: list = [None] * d
                for j, axis in enumerate(order):
                    columns[axis] = np.array([b[j] for b in own], dtype=values[j].dtype)
                self.axes[-1] = (digits, wide, np.sort(self._number(digits, wide, columns)))

    @staticmethod
    def _number(digits, wide: bool, columns) -> np.ndarray:
        out = 0
        for axis, values, weight in digits:
            place = np.searchsorted(values, columns[axis], "left") + np.searchsorted(values, columns[axis], "right")
            out = out + (place.astype(object) if wide else place) * weight
        return out

    def __call__(self, columns: Sequence[np.ndarray]) -> np.ndarray:
        """(n x d) bucket numbers from 1: boundaries at or below the point, and one."""
        out = np.ones((len(columns[0]), len(self.axes)), dtype=np.int64)
        for k, (digits, wide, bounds) in enumerate(self.axes):
            if len(bounds):
                out[:, k] += np.searchsorted(bounds, self._number(digits, wide, columns), "right")
        return out


def tie_free(bounds: list[list[tuple]]) -> list[list[tuple]]:
    """Boundaries on the raw axis only; balance then fails with ties, answers do not."""
    return [sorted({b[:1] for b in own}) for own in bounds]


