"""Choosing and running a method: the public entry points."""

from __future__ import annotations

import warnings
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, functions as F

from ..functions.points import orient, reattach
from ..operators import baselines, boundaries
from ..operators.allocate import buckets_for
from ..operators.axisgroups import axis_groups_3d
from ..operators.cellrep import cell_replicate, minima_2d, servers_above, shared_two
from ..operators.cells import LISTED_CELLS, Grid, TooManyCells, build_grid
from ..operators.kernels import frontier
from ..operators.slabs import slab_cascade, slab_intersect
from ..spec import FrontierSpec
from ..functions.runtime import settled, ship

#: Points of the sample that rule out others before anything else, and the sample points looked at for them.
WITNESSES, WITNESS_ROWS = 64, 4_000
#: Price of one synchronisation step, in rows; of the planner's comparison.
ROUND_ROWS = 1_000_000
#: Methods on a grid, and the rule for their number of buckets.
GRID_METHODS = {"slab": "all", "cascade": "all", "cellrep": "replicate", "naive": "all", "minima": "all", "shared2": "replicate", "axis_firstfit": "all", "axis_random": "random"}
METHODS = (*GRID_METHODS, "single", "definition", "local_merge")


@dataclass
class Run:
    """A frontier (oriented axes) and what its cost is measured from."""

    method: str
    result: DataFrame
    axes: list[str]
    servers: int
    grid: Grid | None = None
    rounds: list[DataFrame] = field(default_factory=list)
    wanted: int | None = None  # buckets on each axis that the method asks for, where the grid has fewer


def choose(d: int) -> str:
    """A method by the number of dimensions."""
    if d <= 2:
        return "minima" if d == 2 else "local_merge"
    return "axis_firstfit" if d == 3 else "shared2"


def estimate(grid: Grid, round_rows: int = ROUND_ROWS) -> dict[str, float]:
    """Rounds * round cost + largest load, for slab, cascade, cellrep and shared2, exactly from cell counts."""
    from ..operators.allocate import round_robin

    cells, counts, p = grid.cells, grid.points[grid.relaxed], grid.servers
    d = len(grid.axes)
    slab = np.zeros((d, p))
    for k in range(d):
        if len(cells):
            np.add.at(slab[k], (cells[:, k] - 1) % p, counts)
    out = {"slab": 2 * round_rows + slab.sum(axis=0).max(initial=0), "cascade": d * round_rows + slab.max(initial=0)}
    owner = np.array(round_robin(len(cells), p), dtype=np.int64)
    for name, least in (("cellrep", 1), ("shared2", 2)):
        load = counts @ servers_above(cells, owner, p, least) if len(cells) else np.zeros(p)
        out[name] = round_rows + load.max(initial=0)
    return out


def witnesses(sample: list[tuple], most: int = WITNESSES) -> np.ndarray | None:
    """Some frontier points of the sample, those of least rank sum: what they beat can't be in the frontier."""
    rows = sample[:WITNESS_ROWS]
    if not rows or any(isinstance(x, str) for x in rows[0]):
        return None
    p = np.array(rows, dtype=np.int64 if all(isinstance(x, int) for r in rows for x in r) else object)
    if p.dtype == object:  # mixed kinds: floats, where every integer among them is exact
        if any(isinstance(x, int) and abs(x) > 1 << 53 for r in rows for x in r):
            return None
        p = p.astype(np.float64)
    found = p[frontier(p)]
    rank = sum(np.searchsorted(np.sort(p[:, k]), found[:, k]) for k in range(p.shape[1]))
    return found[np.argsort(rank, kind="stable")[:most]]


def beside(points: DataFrame, axes: list[str], better: np.ndarray | None) -> DataFrame:
    """Points at least as good as the best witness on some axis, by built-in functions."""
    if better is None or not len(better):
        return points
    from functools import reduce
    from operator import or_

    return points.where(reduce(or_, [F.col(x) <= F.lit(v.item()) for x, v in zip(axes, better[0], strict=True)]))


def run_points(points: DataFrame, axes: list[str], method: str, servers: int, *, buckets: int | None = None, bounds: str = "sample", tie_break: bool = True, seed: int = 0, combined: bool = True, lean: bool = True, pruned: bool = True, listed: int = LISTED_CELLS, total: int | None = None) -> Run:
    """Run a method on oriented points.

    ``pruned``: witnesses of the sample rule points out first; a measured run goes without.  ``total``: about how
    many points there are, if known.  The grid has the method's own number of buckets unless its frontier cells are
    more than ``listed``; then they are halved until they fit, with a warning, and ``Run.wanted`` tells.
    """
    ship(points.sparkSession)
    d = len(axes)
    if method == "single":
        return Run(method, baselines.single_server(points, axes), axes, servers, rounds=[points.withColumn("server", F.lit(0))])
    if method == "definition":
        return Run(method, baselines.by_definition(points, axes), axes, servers)
    if method == "local_merge" or d == 1:
        if d == 1:
            return Run(method, points.agg(F.min(axes[0]).alias(axes[0])).where(F.col(axes[0]).isNotNull()), axes, servers)
        return Run(method, baselines.local_then_merge(points, axes), axes, servers)
    if method not in GRID_METHODS:
        raise ValueError(f"unknown method {method}; known: {', '.join(METHODS)}")
    m = buckets or buckets_for(GRID_METHODS[method], servers, d)
    sample = boundaries.sampled(points, axes, total) if pruned or bounds == "sample" else []
    better = witnesses(sample) if pruned else None
    cuts = boundaries.build(points, axes, servers, m, bounds, sample)
    if not tie_break:
        cuts = boundaries.tie_free(cuts)
    source, wanted = beside(points, axes, better), None
    while True:
        try:
            grid = build_grid(source, axes, cuts, servers, whole=not pruned, better=better, listed=listed)
            break
        except TooManyCells as many:
            wanted = wanted or m
            cuts = [own[1::2] for own in cuts]
            warnings.warn(f"{many}; taking every second boundary, {max(map(len, cuts)) + 1} buckets in place of {wanted}", stacklevel=2)
    if method == "slab":
        out = slab_intersect(grid, combined=combined)
    elif method == "cascade":
        out = slab_cascade(grid, combined=combined)
    elif method in ("cellrep", "naive"):
        out = cell_replicate(grid, combined=combined)
    elif method == "minima":
        out = minima_2d(grid, combined=combined)
    elif method == "shared2":
        out = shared_two(grid, combined=combined)
    else:
        out = axis_groups_3d(grid, method.removeprefix("axis_").replace("firstfit", "first_fit"), seed, lean=lean, combined=combined)
    return Run(method, out[0], axes, servers, grid, out[1], wanted)


def frontier_run(df: DataFrame, spec: FrontierSpec, method: str = "auto", servers: int = 8, **options) -> Run:
    """Orient and run; the result is in oriented axes x1..xd."""
    chosen = choose(spec.d) if method == "auto" else method
    if chosen in GRID_METHODS and spec.d > 1:
        options.setdefault("total", df.count())  # rows of the files, as no column is asked for; enough to size the sample
    return run_points(orient(df, spec), spec.axes, chosen, servers, **options)


def skyline(df: DataFrame, spec: FrontierSpec, method: str = "auto", servers: int = 8, **options) -> DataFrame:
    """The frontier of ``df``: points with key and multiplicity, or all rows at them, or one frontier for each ``by`` group."""
    df = settled(df)
    if spec.by:
        return grouped_skyline(df, spec)
    return reattach(df, spec, frontier_run(df, spec, method, servers, **options).result)


def grouped_skyline(df: DataFrame, spec: FrontierSpec) -> DataFrame:
    """A frontier for each combination of the ``by`` columns.

    Points dominated within their partition go before the shuffle, so a group of any
    size meets as the frontiers of its partitions.
    """
    from ..operators.kernels import combine, local_frontier

    ship(df.sparkSession)
    by = list(spec.by)
    points = combine(orient(df, spec, by), spec.axes, by)
    found = local_frontier(points.repartition(*by), spec.axes, by)
    key = {f"__{x}": x for x in spec.axes}
    source = df.select("*", *[o.alias(n) for n, o in zip(key, _oriented(df, spec), strict=True)])
    right = found.toDF(*key, *[f"__by{i}" for i in range(len(by))]).distinct()
    on = [source[n] == right[n] for n in key] + [source[b].eqNullSafe(right[f"__by{i}"]) for i, b in enumerate(by)]
    rows = source.join(right, on, "left_semi").select(*df.columns)
    if spec.ties == "all_rows":
        return rows
    least = [F.min(spec.key).alias(spec.key)] if spec.key else []
    return rows.groupBy(*by, *spec.columns).agg(*least, F.count("*").alias("mult"))


def _oriented(df: DataFrame, spec: FrontierSpec):
    from ..functions.points import oriented

    return [oriented(F.col(c), df.schema[c].dataType, way, spec.nulls) for c, way in spec.dims]


def frontier_layers(df: DataFrame, spec: FrontierSpec, layers: int, method: str = "local_merge", servers: int = 8) -> DataFrame:
    """The frontier, then the frontier of what is left, and so on: oriented axes and layer number."""
    from ..functions.runtime import cut

    left, out = cut(orient(df, spec).distinct()), None
    for n in range(1, layers + 1):
        own = cut(run_points(left, spec.axes, method, servers).result.distinct())
        tagged = own.withColumn("layer", F.lit(n))
        out = tagged if out is None else out.unionByName(tagged)
        left = cut(left.join(own, spec.axes, "left_anti"))
    return out


def frontier_topk(df: DataFrame, spec: FrontierSpec, weights: list[float], k: int, method: str = "auto", servers: int = 8) -> DataFrame:
    """The k frontier points of least weighted sum over the oriented axes, ties by the axes."""
    found = frontier_run(df, spec, method, servers).result
    score = sum((F.col(x).cast("double") * w for x, w in zip(spec.axes, weights, strict=True)), F.lit(0.0))
    return found.distinct().withColumn("score", score).orderBy("score", *spec.axes).limit(k)
