"""Simple ways to the same frontier, for comparison, and the joins that the cost models speak of."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..functions.points import dominates
from ..functions.runtime import cut, ship
from .kernels import combine, dominated_counts, k_dominated, local_frontier, matrix, skyband


#: Distinct points that a join of all pairs may have.
ALL_PAIRS = 50_000


def _few(points: DataFrame, axes: Sequence[str], most: int) -> DataFrame:
    """The distinct points, counted before they are joined with each other."""
    p = cut(points.select(*axes).distinct())
    if p.count() > most:
        raise ValueError(f"more than {most} points for a join of all pairs; take a method on a grid")
    return p


def by_definition(points: DataFrame, axes: Sequence[str], most: int = ALL_PAIRS) -> DataFrame:
    """Points that no other point is at or below: an anti-join of all pairs, for at most ``most`` points."""
    p = _few(points, axes, most)
    q = p.toDF(*[f"__{x}" for x in axes])
    return p.join(q, dominates([F.col(f"__{x}") for x in axes], [F.col(x) for x in axes], strict_any=True), "left_anti")


def _held(points: DataFrame, axes: Sequence[str], most: int | None) -> DataFrame:
    """The distinct points, kept; counted first if the caller sets a limit."""
    return cut(points.select(*axes).distinct()) if most is None else _few(points, axes, most)


def _kept_rows(df: DataFrame, axes: Sequence[str], choose: Callable[[np.ndarray], np.ndarray], rounds: bool) -> DataFrame:
    """The rows of each partition that ``choose`` keeps: of all at once, or after each batch of those kept and new (``rounds``)."""
    ship(df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        p = None
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(batch)
            own = matrix(batch, axes)
            p = own if p is None else np.concatenate([p, own])
            if rounds:
                left = choose(p)
                held, p = pa.Table.from_batches(held).take(pa.array(left)).combine_chunks().to_batches(), p[left]
        if held:
            table = pa.Table.from_batches(held)
            yield from (table if rounds else table.take(pa.array(choose(p)))).to_batches(max_chunksize=10_000)

    return df.mapInArrow(run, df.schema)


def _merged(df: DataFrame, axes: Sequence[str], choose: Callable[[np.ndarray], np.ndarray], rounds: bool, fan_in: int = 16) -> DataFrame:
    """What ``choose`` keeps within partitions, met in a tree of the given fan-in down to one partition."""
    out = _kept_rows(df, axes, choose, rounds)
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while parts > 1:
        parts = -(-parts // fan_in)
        out = _kept_rows(out.repartition(parts), axes, choose, rounds)
    return out


def _numbered(df: DataFrame, axes: Sequence[str]) -> tuple[DataFrame, np.ndarray]:
    """The rows with a number (``__i``), kept, and their points in that order, on the driver."""
    kept = cut(df.repartition(1).sortWithinPartitions(*axes).withColumn("__i", F.monotonically_increasing_id()))
    batches = [b for b in kept.toArrow().combine_chunks().to_batches() if b.num_rows]
    if not batches:
        return kept, np.empty((0, len(axes)))
    at = np.concatenate([b.column(b.num_columns - 1).to_numpy() for b in batches])
    return kept, np.concatenate([matrix(b, axes) for b in batches])[np.argsort(at)]


def most_dominating(points: DataFrame, axes: Sequence[str], k: int, most: int | None = None) -> DataFrame:
    """The k points that dominate most others (``dominated``), ties by the axes; of at most ``most`` points, if set.

    Whatever dominates a point dominates more than it, so only points with fewer than k
    dominators can be among the first k.  Those are counted against all points.
    """
    p = _held(points, axes, most)
    few, q = _numbered(_merged(p, axes, lambda x: skyband(x, k), True), axes)
    ship(p.sparkSession)
    sent = p.sparkSession.sparkContext.broadcast(q)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = np.zeros(len(sent.value), dtype=np.int64)
        for batch in batches:
            if batch.num_rows:
                n += dominated_counts(sent.value, matrix(batch, axes))
        at = np.flatnonzero(n)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(n[at])], names=["__i", "__n"])

    # Each of the few is counted once at or above itself.
    counts = p.mapInArrow(count, "__i bigint, __n bigint").groupBy("__i").agg((F.sum("__n") - 1).alias("dominated"))
    return few.join(counts, "__i").select(*axes, "dominated").orderBy(F.desc("dominated"), *axes).limit(k)


def k_dominant(points: DataFrame, axes: Sequence[str], k: int, most: int | None = None) -> DataFrame:
    """Points that no other is at or below on k axes, below on one; of at most ``most`` points, if set.

    A point that another beats on all axes goes by that, and whatever it rules out the other
    rules out too; so partitions first drop such points.  Those left that are ruled out
    nowhere on the way are compared with all that are left.
    """
    p = _held(points, axes, most)
    if k > len(axes):
        return p
    left = cut(combine(p, axes))
    few, q = _numbered(_merged(left, axes, lambda x: np.flatnonzero(~k_dominated(x, x, k)), False), axes)
    sent = p.sparkSession.sparkContext.broadcast(q)

    def out(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gone = np.zeros(len(sent.value), dtype=bool)
        for batch in batches:
            at = np.flatnonzero(~gone)
            if batch.num_rows and len(at):
                gone[at] = k_dominated(sent.value[at], matrix(batch, axes), k)
        yield pa.RecordBatch.from_arrays([pa.array(np.flatnonzero(gone))], names=["__i"])

    return few.join(left.mapInArrow(out, "__i bigint").distinct(), "__i", "left_anti").select(*axes)


def single_server(points: DataFrame, axes: Sequence[str]) -> DataFrame:
    """All points to one server."""
    return local_frontier(points.select(*axes).repartition(1), axes)


def local_then_merge(points: DataFrame, axes: Sequence[str], fan_in: int = 16) -> DataFrame:
    """Frontiers of partitions, merged in a tree of the given fan-in from the session's shuffle partitions to one."""
    out = combine(points.select(*axes), axes)
    parts = int(points.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    while parts > fan_in:
        parts = -(-parts // fan_in)
        out = combine(out.repartition(parts), axes)
    return local_frontier(out.repartition(1), axes)


def not_exists(view: str, dims: Sequence[tuple[str, str]]) -> str:
    """The definition as SQL over a view, for bags too."""
    at = " AND ".join(f"q.{c} {'<=' if way == 'min' else '>='} p.{c}" for c, way in dims)
    better = " OR ".join(f"q.{c} {'<' if way == 'min' else '>'} p.{c}" for c, way in dims)
    return f"SELECT DISTINCT {', '.join('p.' + c for c, _ in dims)} FROM {view} p WHERE NOT EXISTS (SELECT 1 FROM {view} q WHERE {at} AND ({better}))"


def broadcast_join(left: DataFrame, right: DataFrame, on: str, most_bytes: int = 64 << 20) -> DataFrame:
    """Join whose right side goes to every server, if its measured size allows; else by a shuffle."""
    estimate = int(str(right._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return left.join(F.broadcast(right) if estimate <= most_bytes else right, on)


def skew_join(left: DataFrame, right: DataFrame, on: str, heavy: int = 1000, splits: int = 16) -> DataFrame:
    """Join that finds the frequent keys first and deals each of them over ``splits`` servers."""
    counts = left.groupBy(on).count().where(F.col("count") >= heavy).select(on, F.lit(splits).alias("__splits"))
    dealt = left.join(counts, on, "left").withColumn("__salt", F.pmod(F.xxhash64(*left.columns), F.coalesce("__splits", F.lit(1))))
    copies = right.join(counts, on, "left").withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("bigint"), (F.coalesce("__splits", F.lit(1)) - 1).cast("bigint"))))
    return dealt.drop("__splits").join(copies.drop("__splits"), [on, "__salt"]).drop("__salt")


def semi_join(left: DataFrame, right: DataFrame, on: str) -> DataFrame:
    """Rows of the left with a match, the right's keys being made distinct before they travel."""
    return left.join(right.select(on).distinct(), on, "left_semi")
