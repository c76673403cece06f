"""Frontier by slabs: the points of one bucket of one axis.

A dominating point's cell shares a bucket with the dominated point's cell, if both cells
are in the relaxed frontier.  So a point that survives within its slab on every axis is
final.  ``slab_intersect`` does all axes in one round and intersects in a second;
``slab_cascade`` takes one axis after another on the survivors, with no copies.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, functions as F

from .cells import Grid
from .kernels import local_frontier
from .routing import ship


def explode_axes(points: DataFrame, axes: Sequence[str], servers: int) -> DataFrame:
    """A copy of each point for each axis: axis, slab, server."""
    slabs = F.posexplode(F.array(*[F.col(f"b{k + 1}") for k in range(len(axes))])).alias("axis", "slab")
    return points.select(*axes, slabs).withColumn("server", ((F.col("slab") - 1) % servers).cast("int"))


def intersect_axes(survivors: DataFrame, axes: Sequence[str]) -> DataFrame:
    """Points that survive on all axes, by one hash aggregate; slabs of an axis are disjoint."""
    return survivors.groupBy(*axes).agg(F.count("*").alias("__n")).where(F.col("__n") == len(axes)).select(*axes)


def intersect_chain(survivors: DataFrame, axes: Sequence[str]) -> DataFrame:
    """The same by set operations, one for each further axis."""
    sets = [survivors.where(F.col("axis") == k).select(*axes) for k in range(len(axes))]
    out = sets[0].distinct()
    for s in sets[1:]:
        out = out.intersect(s)
    return out


def slab_intersect(grid: Grid, *, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """(frontier, shipped rows of each round)."""
    shipped = explode_axes(grid.located(combined), grid.axes, grid.servers)
    survivors = local_frontier(ship(shipped, grid.servers), grid.axes, ("axis", "slab"))
    return intersect_axes(survivors, grid.axes), [shipped, survivors.select(*grid.axes, F.pmod(F.xxhash64(*grid.axes), F.lit(grid.servers)).cast("int").alias("server"))]


def slab_cascade(grid: Grid, order: Sequence[int] | None = None, *, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """(frontier, shipped rows of each round); one round for each axis of ``order``."""
    buckets = [f"b{k + 1}" for k in range(len(grid.axes))]
    points = grid.located(combined).select(*grid.axes, *buckets)
    rounds = []
    for k in order if order is not None else range(len(grid.axes)):
        sent = points.withColumn("server", ((F.col(buckets[k]) - 1) % grid.servers).cast("int"))
        rounds.append(sent)
        points = local_frontier(ship(sent, grid.servers), grid.axes, (buckets[k],)).select(*grid.axes, *buckets)
    return points.select(*grid.axes), rounds
