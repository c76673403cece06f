"""Cost measures of a run, each with the bound it must keep."""

from __future__ import annotations

import math
import re

import numpy as np
from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators import axisgroups, cells as cells_
from .planner import Run

SCHEMA = "metric string, scope string, measured double, bound double, ok boolean"


def compare(a: DataFrame, b: DataFrame) -> tuple[int, int]:
    """Rows only in b (missing from a) and only in a; both are 0 for equal sets."""
    return b.subtract(a).count(), a.subtract(b).count()


def loads(sent: DataFrame) -> dict[int, int]:
    """Rows that each server receives."""
    return {r["server"]: r["count"] for r in sent.groupBy("server").count().collect()}  # a row for each server


def _shuffles(df: DataFrame) -> int:
    plan = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"(?<!Reused)(?<!Broadcast)Exchange (?!\[)", plan))


def executed_steps(run: Run) -> int:
    """Communication steps of the physical plan: its shuffles, broadcasts and those of the input aside."""
    return _shuffles(run.result) - _shuffles(run.grid.points_df)


def neighbour_data(cells: np.ndarray, counts: np.ndarray) -> int:
    """The most points in a frontier cell's lower neighbours, itself included."""
    most, step = 0, max(1, 4_000_000 // max(1, len(cells)))
    for a in range(0, len(cells), step):
        block = cells[a : a + step]
        below = np.ones((len(block), len(cells)), dtype=bool)
        for k in range(cells.shape[1]):
            below &= cells[None, :, k] <= block[:, None, k]
        most = max(most, int((below @ counts).max(initial=0)))
    return most


def random_bound(sizes: list[int], servers: int) -> float:
    """What the expected largest load of groups dealt at random can't exceed: mean and Bernstein's deviation over all servers."""
    total, largest = sum(sizes), max(sizes, default=0)
    mean, logs = total / servers, math.log(max(servers, 2))
    return mean + math.sqrt(2 * mean * largest * logs) + largest * logs / 3


def report(run: Run, seeds: int = 50) -> list[tuple[str, str, float, float | None, bool]]:
    """Steps, load, replication, broadcast volume, bucket balance, cells, groups; expectations over ``seeds`` placements."""
    grid, p = run.grid, run.servers
    out: list[tuple] = []

    def add(metric, scope, measured, bound=None, ok=None):
        measured = float(measured)
        bound = None if bound is None else float(bound)
        out.append((metric, scope, measured, bound, bool(measured <= bound + 1e-9 if ok is None and bound is not None else ok if ok is not None else True)))

    if grid is None:
        return out
    d, n, shape = len(run.axes), grid.total, grid.shape
    m = max(shape)
    steps = {"slab": 2, "cascade": d}.get(run.method, 1)
    add("steps", "run", executed_steps(run), steps)
    deep = 2 * p + 1
    bucket_bound = deep * math.ceil(math.ceil(n / p) / m) if n else 0
    of = cells_.unpack(grid.occupied, shape)
    for k in range(d):
        sizes = np.bincount(of[:, k], weights=grid.points, minlength=1)
        add("bucket_size", f"x{k + 1}", sizes.max(initial=0), None if grid.bounds and n < p * m else bucket_bound, True if n < p * m else None)
    load_bound = {"slab": d * bucket_bound * math.ceil(m / p), "cascade": bucket_bound * math.ceil(m / p)}.get(run.method)
    relaxed, counts = grid.cells, grid.points[grid.relaxed]
    copies_bound: float | None = {"slab": d, "cascade": 1, "minima": 1}.get(run.method)
    if run.method in ("cellrep", "naive", "shared2", "minima"):
        owned = max(1, math.ceil(len(relaxed) / p))
        load_bound = owned * d * bucket_bound
        if copies_bound is None and n:
            copies_bound = p * load_bound / n
    placed = None
    if run.method.startswith("axis"):
        groups = axisgroups.make_groups(relaxed)
        placed = axisgroups.place(groups, counts, p, n, "first_fit" if run.method == "axis_firstfit" else "random")
        c = max(placed.c1, placed.c2)
        load_bound = 2 * c * n / p if run.method == "axis_firstfit" else None
        copies_bound = 3 + 9 + 1  # planes, groups of corners and lines, its own
    for i, sent in enumerate(run.rounds, 1):
        got = loads(sent)
        total = sum(got.values())
        first = i == 1 or run.method == "cascade"
        add("max_load", f"round {i}", max(got.values(), default=0), load_bound if first else None)
        add("replication", f"round {i}", total / n if n else 0, copies_bound if first else None)
        add("exchanged_rows", f"round {i}", total, copies_bound * n if first and copies_bound is not None else None)
    add("broadcast_boundaries", "run", sum(len(b) for b in grid.bounds) * p, d * p * (m + 1))
    # What each server would announce: the cells its own fragment holds.
    fragments = grid.assigned.select(F.pmod(F.xxhash64(*grid.axes), F.lit(p)).alias("frag"), "cell").distinct().count()
    add("broadcast_cells", "run", fragments, p * math.prod(shape))
    add("occupied_cells", "run", len(grid.occupied), math.prod(shape))
    add("frontier_cells", "run", len(relaxed), cells_.relaxed_bound(shape))
    add("cell_size", "run", int(grid.points.max(initial=0)), None if n < p * m else bucket_bound, True if n < p * m else None)
    add("kept_points", "run", int(counts.sum()), n)
    if len(relaxed):
        add("neighbour_data", "cells", neighbour_data(relaxed, counts), None if n < p * m else d * bucket_bound)
    if placed:
        add("group_size_c1", "run", placed.c1)
        add("group_total_c2", "run", placed.c2)
        copies = np.bincount(placed.cell[~groups.interior[placed.group]], minlength=len(relaxed))
        add("corner_replication", "cells", int(copies[groups.upper].max(initial=0)), 9 + 1)
        add("resident_minima", "server", 3 * len(relaxed), 3 * cells_.relaxed_bound(shape))
        add("border_cells_of_a_line", "lines", max((sum(groups.border[i] for i in own) for own in groups.lines.values()), default=0), 2)
        per_line = [len({int(groups.number[i]) for i in own}) for own in groups.lines.values()]
        add("groups_that_meet_a_line", "lines", max(per_line, default=0), 3)
        if run.method == "axis_random":
            add("expected_max_load", f"{seeds} placements", expected_max_load(placed.sizes, p, seeds), random_bound(placed.sizes, p))
    return out


def report_frame(spark: SparkSession, runs: list[Run]) -> DataFrame:
    rows = [(r.method, *x) for r in runs for x in report(r)]
    return spark.createDataFrame(rows, "method string, " + SCHEMA)


def epsilon(max_loads: dict[int, int], n: int) -> dict[int, float]:
    """log(n / max load) / log P for each P: 1 is a balanced load."""
    return {p: math.log(n / load) / math.log(p) for p, load in max_loads.items() if p > 1 and load > 0 and n > 0}


def share_exponent(k: int) -> float:
    """Upper bound 1/k of the exponent of a one-step join of k relations."""
    return 1.0 / k


def expected_max_load(sizes: list[int], servers: int, seeds: int = 50) -> float:
    """Mean over seeds of the largest load when groups are placed at random."""
    from ..operators.allocate import at_random

    names = [str(i) for i in range(len(sizes))]
    worst = []
    for s in range(seeds):
        load = [0] * servers
        for size, at in zip(sizes, at_random(names, servers, s), strict=True):
            load[at] += size
        worst.append(max(load, default=0))
    return sum(worst) / max(1, len(worst))


def slab_sizes(run: Run) -> DataFrame:
    """Points of each slab of frontier cells beside the points of the whole bucket."""
    grid = run.grid
    kept = grid.kept.withColumn("in_frontier", F.lit(1))
    axes = [F.posexplode(F.array(*[F.col(f"b{k + 1}") for k in range(len(grid.axes))])).alias("axis", "slab")]
    slab = kept.select(*axes).groupBy("axis", "slab").agg(F.count("*").alias("slab_points"))
    whole = grid.assigned.select(*axes).groupBy("axis", "slab").agg(F.count("*").alias("bucket_points"))
    return whole.join(slab, ["axis", "slab"], "left").select((F.col("axis") + 1).alias("axis"), "slab", F.coalesce("slab_points", F.lit(0)).alias("slab_points"), "bucket_points")
