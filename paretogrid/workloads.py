"""Registered queries of the engine over the given tables, and their SQL twins for DuckDB."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from .functions.points import fragment, orient, reattach, rotated, to_set, unrotate
from .operators import axisgroups, baselines, boundaries, cells, slabs
from .operators.filters import witness_filter
from .operators.kernels import window_frontier_slabs
from .plans import meter, planner
from .sources.io import load
from .spec import FrontierSpec

SERVERS = 8
MICROS = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', {})"


@dataclass(frozen=True)
class Workload:
    """A frontier question: the rows (Spark and SQL), the dimensions and the row key.

    ``lead``: the dimension that the SQL reduces first (best value for each combination of the others).
    """

    rows: Callable[[SparkSession, str], DataFrame]
    sql: str
    dims: tuple
    key: str
    lead: int = 0

    @property
    def spec(self) -> FrontierSpec:
        return FrontierSpec(self.dims, key=self.key)


def _columns(table: str, *columns: str):
    return lambda spark, sf_dir: load(spark, sf_dir, table).selectExpr(*columns)


def _embeddings(d: int) -> Workload:
    columns = [f"e{k}" for k in range(1, d + 1)]
    spark_columns = [f"cast(element_at(embedding, {k}) as double) AS e{k}" for k in range(1, d + 1)]
    sql = ", ".join(f"CAST(embedding[{k}] AS DOUBLE) AS e{k}" for k in range(1, d + 1))
    return Workload(_columns("embeddings", "vec_id", *spark_columns), f"SELECT vec_id, {sql} FROM embeddings", tuple((c, "min") for c in columns), "vec_id")


def _customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n_orders"), F.sum(F.round(F.col("o_totalprice") * 100).cast("bigint")).alias("cents"))
    met = load(spark, sf_dir, "customer").join(orders, F.col("c_custkey") == F.col("o_custkey"), "left")
    return met.select("c_custkey", "c_acctbal", F.coalesce("n_orders", F.lit(0)).alias("n_orders"), F.coalesce("cents", F.lit(0)).alias("cents"))


def _suppliers(spark: SparkSession, sf_dir: str) -> DataFrame:
    cents, percent = "cast(round(l_extendedprice * 100) as bigint)", "cast(round(l_discount * 100) as bigint)"
    rows = load(spark, sf_dir, "lineitem").selectExpr("l_suppkey", f"{cents} * (100 - {percent}) AS r", f"{percent} AS p", "cast(l_quantity as bigint) AS q")
    return rows.groupBy("l_suppkey").agg(F.sum("r").alias("revenue"), (F.sum("p") / F.count("*")).alias("discount"), F.sum("q").alias("quantity"))


def _users(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "events").selectExpr("user_id", "cast(round(value * 1000000) as bigint) AS v", MICROS.format("ts") + " AS t")
    return rows.groupBy("user_id").agg(F.sum("v").alias("total"), F.count("*").alias("n"), F.max("t").alias("last"))


def _labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = load(spark, sf_dir, "documents").select("doc_id", "n_chars"), load(spark, sf_dir, "labels")
    return docs.join(labels, "doc_id", "left").select("doc_id", "n_chars", F.coalesce("quality", F.lit(0)).alias("quality"), F.coalesce("toxic", F.lit(0)).alias("toxic"))


_ORDER_T = MICROS.format("o_orderdate") + " AS t"
WORKLOADS: dict[str, Workload] = {
    "frontier2_part": Workload(_columns("part", "p_partkey", "p_size", "p_retailprice"), "SELECT p_partkey, p_size, p_retailprice FROM part", (("p_size", "max"), ("p_retailprice", "min")), "p_partkey"),
    "frontier2_lineitem": Workload(_columns("lineitem", "l_orderkey", "l_quantity", "l_extendedprice"), "SELECT l_orderkey, l_quantity, l_extendedprice FROM lineitem", (("l_quantity", "max"), ("l_extendedprice", "min")), "l_orderkey"),
    "frontier2_events": Workload(_columns("events", "event_id", MICROS.format("ts") + " AS t", "value"), "SELECT event_id, epoch_us(ts) AS t, value FROM events", (("t", "max"), ("value", "max")), "event_id"),
    "frontier2_orders": Workload(_columns("orders", "o_orderkey", _ORDER_T, "o_totalprice"), "SELECT o_orderkey, epoch_us(o_orderdate) AS t, o_totalprice FROM orders", (("t", "max"), ("o_totalprice", "min")), "o_orderkey"),
    "frontier3_lineitem": Workload(_columns("lineitem", "l_orderkey", "l_extendedprice", "l_quantity", "l_discount"), "SELECT l_orderkey, l_extendedprice, l_quantity, l_discount FROM lineitem", (("l_extendedprice", "min"), ("l_quantity", "max"), ("l_discount", "max")), "l_orderkey"),
    "frontier3_ship": Workload(
        lambda spark, d: load(spark, d, "lineitem").where("l_returnflag = 'R'").selectExpr("l_orderkey", "l_extendedprice", "l_quantity", MICROS.format("l_shipdate") + " AS t"),
        "SELECT l_orderkey, l_extendedprice, l_quantity, epoch_us(l_shipdate) AS t FROM lineitem WHERE l_returnflag = 'R'",
        (("l_extendedprice", "min"), ("l_quantity", "max"), ("t", "max")),
        "l_orderkey",
    ),
    "frontier3_customer": Workload(
        _customers,
        "SELECT c_custkey, c_acctbal, coalesce(n, 0) AS n_orders, coalesce(s, 0) AS cents FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS s FROM orders GROUP BY 1) ON c_custkey = o_custkey",
        (("c_acctbal", "max"), ("n_orders", "max"), ("cents", "max")),
        "c_custkey",
    ),
    "frontier3_supplier": Workload(
        _suppliers,
        "SELECT l_suppkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT))) AS BIGINT) AS revenue, CAST(sum(CAST(round(l_discount * 100) AS BIGINT)) AS DOUBLE) / count(*) AS discount, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem GROUP BY 1",
        (("revenue", "max"), ("discount", "min"), ("quantity", "max")),
        "l_suppkey",
    ),
    "frontier4_lineitem": Workload(
        _columns("lineitem", "l_orderkey", "l_quantity", "l_discount", "l_tax", "l_extendedprice"),
        "SELECT l_orderkey, l_quantity, l_discount, l_tax, l_extendedprice FROM lineitem",
        (("l_quantity", "max"), ("l_discount", "max"), ("l_tax", "min"), ("l_extendedprice", "min")),
        "l_orderkey",
        3,
    ),
    **{f"frontier{d}_embeddings": _embeddings(d) for d in range(2, 7)},
    "ties_constant_axis": Workload(_columns("orders", "o_orderkey", "7 AS seven", "o_totalprice", _ORDER_T), "SELECT o_orderkey, 7 AS seven, o_totalprice, epoch_us(o_orderdate) AS t FROM orders", (("seven", "min"), ("o_totalprice", "min"), ("t", "max")), "o_orderkey"),
    "diagonal_points": Workload(_columns("orders", "o_orderkey", "o_totalprice AS a", "o_totalprice AS b", "o_totalprice AS c"), "SELECT o_orderkey, o_totalprice AS a, o_totalprice AS b, o_totalprice AS c FROM orders", (("a", "min"), ("b", "min"), ("c", "min")), "o_orderkey", 2),
    "anticorrelated_orders": Workload(_columns("orders", "o_orderkey", "o_totalprice AS a", "-o_totalprice AS b"), "SELECT o_orderkey, o_totalprice AS a, -o_totalprice AS b FROM orders", (("a", "min"), ("b", "min")), "o_orderkey"),
    "anticorrelated3_orders": Workload(
        _columns("orders", "o_orderkey", *[x.format("timestampdiff(DAY, TIMESTAMP_NTZ '1970-01-01 00:00:00', o_orderdate)") for x in ("cast(round(o_totalprice * 100) as bigint) AS cents", "cast({} as bigint) AS day", "cast(round(o_totalprice * 100) as bigint) + 100000 * cast({} as bigint) AS level")]),
        "SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS cents, CAST(epoch_us(o_orderdate) // 86400000000 AS BIGINT) AS day, CAST(round(o_totalprice * 100) AS BIGINT) + 100000 * CAST(epoch_us(o_orderdate) // 86400000000 AS BIGINT) AS level FROM orders",
        (("cents", "min"), ("day", "min"), ("level", "max")),
        "o_orderkey",
        2,
    ),
    "frontier_documents": Workload(_labelled, "SELECT doc_id, n_chars, coalesce(quality, 0) AS quality, coalesce(toxic, 0) AS toxic FROM documents LEFT JOIN labels USING (doc_id)", (("n_chars", "min"), ("quality", "max"), ("toxic", "min")), "doc_id"),
    "frontier_users": Workload(_users, "SELECT user_id, CAST(sum(CAST(round(value * 1000000) AS BIGINT)) AS BIGINT) AS total, count(*) AS n, max(epoch_us(ts)) AS last FROM events GROUP BY 1", (("total", "max"), ("n", "max"), ("last", "max")), "user_id"),
}


def frontier_sql(w: Workload, by: tuple[str, ...] = (), source: str | None = None) -> str:
    """The frontier in SQL: reduced to the best lead value for each combination of the rest, then the definition."""
    names = [c for c, _ in w.dims]
    lead, way = w.dims[w.lead]
    rest = [(c, d) for k, (c, d) in enumerate(w.dims) if k != w.lead]
    keys = ", ".join([*by, *(c for c, _ in rest)])
    best = "min" if way == "min" else "max"
    head = f"WITH src AS ({source or w.sql}), p AS (SELECT {', '.join([*by, *names])}, min({w.key}) AS {w.key}, count(*) AS mult FROM src GROUP BY {', '.join([*by, *names])}), e AS (SELECT {keys}, {best}({lead}) AS {lead} FROM p GROUP BY {keys})"
    if len(w.dims) == 2 and not by:
        (c, d), sign = rest[0], "ASC" if rest[0][1] == "min" else "DESC"
        better = f"{lead} {'<' if way == 'min' else '>'} seen"
        kept = f"SELECT {c}, {lead} FROM (SELECT {c}, {lead}, {best}({lead}) OVER (ORDER BY {c} {sign} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS seen FROM e) WHERE seen IS NULL OR {better}"
    else:
        at = " AND ".join([*(f"q.{b} = e.{b}" for b in by), *(f"q.{c} {'<=' if d == 'min' else '>='} e.{c}" for c, d in w.dims)])
        less = " OR ".join(f"q.{c} {'<' if d == 'min' else '>'} e.{c}" for c, d in w.dims)
        kept = f"SELECT * FROM e WHERE NOT EXISTS (SELECT 1 FROM e q WHERE {at} AND ({less}))"
    return f"{head}, k AS ({kept}) SELECT p.* FROM p JOIN k USING ({', '.join([*by, *names])})"


def _frontier(spark: SparkSession, sf_dir: str, w: Workload, method: str, **options) -> DataFrame:
    return planner.skyline(w.rows(spark, sf_dir), w.spec, method, SERVERS, **options)


def _window(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """Slab by slab with built-in functions: windows within quantile slabs of the first axis."""
    df = w.rows(spark, sf_dir)
    points = orient(df, w.spec)
    return reattach(df, w.spec, window_frontier_slabs(points, w.spec.axes, boundaries.build(points, w.spec.axes, SERVERS, SERVERS)[0]))


TWO = ("slab", "cascade", "cellrep", "minima")
THREE = ("slab", "cascade", "cellrep", "axis_random", "axis_firstfit")
MORE = ("slab", "cascade", "cellrep", "shared2")


# ---- the grid's own tables, on W5 (P = 8, M = 4) and on embeddings in 3-D (P = 8, M = 8) ----

W5, EMB3, ANTI3 = WORKLOADS["frontier3_lineitem"], WORKLOADS["frontier3_embeddings"], WORKLOADS["anticorrelated3_orders"]


def _fragments(spark: SparkSession, sf_dir: str, w: Workload, servers: int = SERVERS) -> DataFrame:
    points = to_set(w.rows(spark, sf_dir), w.spec)
    return fragment(orient(points, w.spec, [w.key]), servers, w.key)


def _bounds(spark: SparkSession, sf_dir: str, w: Workload, m: int, servers: int = SERVERS) -> DataFrame:
    return boundaries.merge_points(boundaries.local_points(_fragments(spark, sf_dir, w, servers), w.spec.axes, m), w.spec.axes, servers)


def _grid(spark: SparkSession, sf_dir: str, w: Workload, m: int, servers: int = SERVERS) -> cells.Grid:
    axes = w.spec.axes
    cuts: list[list[tuple]] = [[] for _ in axes]
    for r in _bounds(spark, sf_dir, w, m, servers).orderBy("axis", "bound").collect():  # d * (M - 1) rows
        p, k = tuple(r[x] for x in axes), r["axis"] - 1
        cuts[k].append(p[k:] + p[:k])
    return cells.build_grid(_fragments(spark, sf_dir, w, servers), axes, cuts, servers)


def _axis_sql(w: Workload) -> str:
    return ", ".join(f"{c if d == 'min' else '-' + c} AS x{k}" for k, (c, d) in enumerate(w.dims, 1))


def _grid_sql(w: Workload, m: int, servers: int = SERVERS) -> str:
    """CTEs: pts, bounds, placed (points with b1..b3), occ (occupied cells), rel (relaxed frontier)."""
    names = ", ".join(c for c, _ in w.dims)
    rot = [["x1", "x2", "x3"], ["x2", "x3", "x1"], ["x3", "x1", "x2"]]
    local = " UNION ALL ".join(
        f"SELECT {k + 1} AS axis, frag, i AS rank, x1, x2, x3 FROM (SELECT *, row_number() OVER (PARTITION BY frag ORDER BY {', '.join(r)}) - 1 AS pos, count(*) OVER (PARTITION BY frag) AS size FROM pts), (SELECT unnest(range(1, {m})) AS i) WHERE pos = (size * i) // {m}" for k, r in enumerate(rot)
    )
    bounds = " UNION ALL ".join(
        f"SELECT axis, CAST(pos // {servers} AS INTEGER) AS bound, x1, x2, x3 FROM (SELECT *, row_number() OVER (ORDER BY {', '.join(r)}, frag, rank) AS pos FROM local WHERE axis = {k + 1}) WHERE pos % {servers} = 0" for k, r in enumerate(rot)
    )
    numbers = ", ".join(f"1 + (SELECT count(*) FROM bounds b WHERE b.axis = {k + 1} AND row({', '.join('b.' + x for x in r)}) <= row({', '.join('p.' + x for x in r)})) AS b{k + 1}" for k, r in enumerate(rot))
    return f"""WITH src AS ({w.sql}),
pts AS (SELECT {_axis_sql(w)}, {w.key}, {w.key} % {servers} AS frag FROM (SELECT {names}, min({w.key}) AS {w.key} FROM src GROUP BY ALL)),
local AS ({local}), bounds AS ({bounds}),
placed AS (SELECT p.*, {numbers} FROM pts p),
occ AS (SELECT CAST(b1 AS BIGINT) AS b1, CAST(b2 AS BIGINT) AS b2, CAST(b3 AS BIGINT) AS b3, count(*) AS points, min(x1) AS m1, min(x2) AS m2, min(x3) AS m3 FROM placed GROUP BY 1, 2, 3),
rel AS (SELECT * FROM occ WHERE NOT EXISTS (SELECT 1 FROM occ q WHERE q.b1 < occ.b1 AND q.b2 < occ.b2 AND q.b3 < occ.b3)),
edges AS (SELECT j.b1 AS a1, j.b2 AS a2, j.b3 AS a3, i.b1, i.b2, i.b3, CAST(j.b1 = i.b1 AS BIGINT) + CAST(j.b2 = i.b2 AS BIGINT) + CAST(j.b3 = i.b3 AS BIGINT) AS shared FROM rel j, rel i WHERE j.b1 <= i.b1 AND j.b2 <= i.b2 AND j.b3 <= i.b3),
col AS (SELECT *, CASE WHEN a1 < b1 THEN 0 WHEN a2 < b2 THEN 1 ELSE 2 END AS axis FROM edges WHERE shared = 2),
roles AS (SELECT r.b1, r.b2, r.b3, count(DISTINCT c.axis) = 3 AS corner, coalesce(bool_or(c.axis = 0), FALSE) AS v1, coalesce(bool_or(c.axis = 1), FALSE) AS v2 FROM rel r LEFT JOIN col c USING (b1, b2, b3) GROUP BY 1, 2, 3),
lines AS (SELECT 0 AS d, b1 AS f1, b2 AS f2, min(b3) AS lo, max(b3) AS hi FROM roles WHERE corner GROUP BY 2, 3 HAVING count(*) > 1 UNION ALL SELECT 1, b1, b3, min(b2), max(b2) FROM roles WHERE corner GROUP BY 2, 3 HAVING count(*) > 1 UNION ALL SELECT 2, b2, b3, min(b1), max(b1) FROM roles WHERE corner GROUP BY 2, 3 HAVING count(*) > 1),
members AS (SELECT l.d, l.f1, l.f2, r.b1, r.b2, r.b3, CASE l.d WHEN 0 THEN r.b3 WHEN 1 THEN r.b2 ELSE r.b1 END IN (l.lo, l.hi) AS at_end FROM lines l JOIN roles r ON r.corner AND ((l.d = 0 AND r.b1 = l.f1 AND r.b2 = l.f2) OR (l.d = 1 AND r.b1 = l.f1 AND r.b3 = l.f2) OR (l.d = 2 AND r.b2 = l.f1 AND r.b3 = l.f2))),
grp AS (SELECT r.b1, r.b2, r.b3, CASE WHEN NOT r.corner THEN concat('interior/', CASE WHEN NOT r.v1 THEN r.b1 WHEN NOT r.v2 THEN r.b2 ELSE r.b3 END) WHEN m.name IS NOT NULL THEN m.name ELSE concat('single/', r.b1, '/', r.b2, '/', r.b3) END AS name
 FROM roles r LEFT JOIN (SELECT b1, b2, b3, arg_min(concat('line/', d, '/', f1, '/', f2), row(d, f1, f2)) AS name FROM members GROUP BY 1, 2, 3) m USING (b1, b2, b3))
"""


def _cell_rows(grid: cells.Grid, relaxed: bool) -> DataFrame:
    b = cells.unpack(grid.occupied, grid.shape)
    rows = [(*map(int, c), int(n), *(x.item() for x in m)) for c, n, m, r in zip(b, grid.points, zip(*grid.low, strict=True), grid.relaxed, strict=True) if r or not relaxed]
    kinds = [grid.points_df.schema[x].dataType.simpleString() for x in grid.axes]
    return grid.points_df.sparkSession.createDataFrame(rows, "b1 bigint, b2 bigint, b3 bigint, points bigint, " + ", ".join(f"m{k} {t}" for k, t in enumerate(kinds, 1)))


def bucket_bounds(spark, sf_dir):
    return _bounds(spark, sf_dir, W5, 4)


def bucket_sizes(spark, sf_dir):
    grid = _grid(spark, sf_dir, W5, 4)
    return grid.assigned.select(F.posexplode(F.array("b1", "b2", "b3")).alias("k", "bucket")).groupBy((F.col("k") + 1).alias("axis"), "bucket").agg(F.count("*").alias("points"))


def cell_summary(spark, sf_dir):
    return _cell_rows(_grid(spark, sf_dir, W5, 4), False)


def nonempty_cells(spark, sf_dir):
    grid = _grid(spark, sf_dir, W5, 4)
    return grid.assigned.select(*[F.col(b).cast("bigint") for b in ("b1", "b2", "b3")]).distinct()


def relaxed_cells(spark, sf_dir):
    return _cell_rows(_grid(spark, sf_dir, W5, 4), True)


def kept_points(spark, sf_dir):
    return _grid(spark, sf_dir, W5, 4).kept.select("x1", "x2", "x3")


def _cell_frame(spark, rows, names) -> DataFrame:
    return spark.createDataFrame([tuple(int(x) if not isinstance(x, (bool, str)) else x for x in r) for r in rows], names)


def cell_skyline(spark, sf_dir):
    grid = _grid(spark, sf_dir, EMB3, 8)
    b = cells.unpack(grid.occupied, grid.shape)
    return _cell_frame(spark, b[cells.cell_skyline(b)], "b1 bigint, b2 bigint, b3 bigint")


EDGE = "a1 bigint, a2 bigint, a3 bigint, b1 bigint, b2 bigint, b3 bigint"


def neighbour_edges(spark, sf_dir):
    c = _grid(spark, sf_dir, W5, 4).cells
    return _cell_frame(spark, [(*c[j], *c[i], cells.shared(c[j], c[i])) for j, i in cells.neighbours(c)], EDGE + ", shared bigint")


def collinear_edges(spark, sf_dir):
    c = _grid(spark, sf_dir, EMB3, 8).cells
    return _cell_frame(spark, [(*c[j], *c[i], k) for j, i, k in axisgroups.collinear(c)], EDGE + ", axis int")


def _emb_groups(spark, sf_dir):
    grid = _grid(spark, sf_dir, EMB3, 8)
    return grid, grid.cells, axisgroups.make_groups(grid.cells)


def cell_roles(spark, sf_dir):
    _, c, g = _emb_groups(spark, sf_dir)
    return _cell_frame(spark, [(*x, corner, 0 in p if not corner else False) for x, corner, p in zip(c, g.corner, g.planes, strict=True)], "b1 bigint, b2 bigint, b3 bigint, corner boolean, first_plane boolean")


def line_members(spark, sf_dir):
    _, c, g = _emb_groups(spark, sf_dir)
    return _cell_frame(spark, [(*name, *c[i]) for name, own in g.lines.items() for i in own], "d int, f1 bigint, f2 bigint, b1 bigint, b2 bigint, b3 bigint")


def border_cells(spark, sf_dir):
    _, c, g = _emb_groups(spark, sf_dir)
    on_line = {i for own in g.lines.values() for i in own}
    return _cell_frame(spark, [c[i] for i in sorted(on_line) if g.border[i]], "b1 bigint, b2 bigint, b3 bigint")


def _name(group: tuple) -> str:
    return "/".join(map(str, group))


def corner_groups(spark, sf_dir):
    _, c, g = _emb_groups(spark, sf_dir)
    return _cell_frame(spark, [(*x, _name(n)) for x, n in zip(c, g.group, strict=True)], "b1 bigint, b2 bigint, b3 bigint, name string")


def group_data(spark, sf_dir):
    _, c, g = _emb_groups(spark, sf_dir)
    return _cell_frame(spark, [(_name(n), *c[i]) for n, own in g.data().items() for i in own], "name string, b1 bigint, b2 bigint, b3 bigint")


def _loads(spark, sf_dir, allocate):
    grid, c, g = _emb_groups(spark, sf_dir)
    placed = axisgroups.place(g, grid.points[grid.relaxed], SERVERS, grid.total, allocate)
    return spark.createDataFrame([(_name(n), int(s), int(at)) for n, s, at in zip(g.names, placed.sizes, placed.servers, strict=True)], "name string, points bigint, server int")


def loads_p256(spark, sf_dir):
    """Rows that each of 256 servers receives from the slabs of all axes, M = P: on points of which none can be ruled out."""
    grid = _grid(spark, sf_dir, ANTI3, 256, 256)
    sent = slabs.explode_axes(grid.kept, grid.axes, 256)
    return sent.groupBy("server").agg(F.count("*").alias("points"))


def slab_counts_cube(spark, sf_dir):
    grid = _grid(spark, sf_dir, W5, 4)
    grid.kept.createOrReplaceTempView("paretogrid_kept")
    return spark.sql("SELECT cast(b1 as bigint) b1, cast(b2 as bigint) b2, cast(b3 as bigint) b3, count(*) AS points FROM paretogrid_kept GROUP BY GROUPING SETS ((b1), (b2), (b3))")


def slab_sizes(spark, sf_dir):
    grid = _grid(spark, sf_dir, W5, 4)
    return meter.slab_sizes(planner.Run("slab", grid.kept, grid.axes, SERVERS, grid, []))


def axis_intersect(spark, sf_dir):
    grid = _grid(spark, sf_dir, W5, 4)
    from .operators.kernels import local_frontier
    from .operators.routing import ship

    survivors = local_frontier(ship(slabs.explode_axes(grid.kept, grid.axes, SERVERS), SERVERS), grid.axes, ("axis", "slab"))
    return slabs.intersect_chain(survivors, grid.axes)


def distinct_points(spark, sf_dir):
    return to_set(W5.rows(spark, sf_dir), W5.spec)


def frontier_topk(spark, sf_dir):
    w = WORKLOADS["frontier3_customer"]
    return planner.frontier_topk(w.rows(spark, sf_dir), w.spec, [1.0, 1.0, 0.0], 5, "axis_firstfit", SERVERS)


def frontier_layers(spark, sf_dir):
    return planner.frontier_layers(EMB3.rows(spark, sf_dir), EMB3.spec, 3)


def most_dominating(spark, sf_dir):
    return baselines.most_dominating(orient(EMB3.rows(spark, sf_dir), EMB3.spec), EMB3.spec.axes, 5)


def k_dominant(spark, sf_dir):
    w = WORKLOADS["frontier6_embeddings"]
    return baselines.k_dominant(orient(w.rows(spark, sf_dir), w.spec), w.spec.axes, 5)


def constrained_frontier(spark, sf_dir):
    return planner.skyline(W5.rows(spark, sf_dir).where("l_quantity <= 25"), W5.spec, "axis_firstfit", SERVERS)


def post_filter_frontier(spark, sf_dir):
    return _frontier(spark, sf_dir, W5, "axis_firstfit").where("l_quantity <= 25")


def witness_frontier(spark, sf_dir):
    df = witness_filter(W5.rows(spark, sf_dir), W5.spec)
    return planner.skyline(df, W5.spec, "axis_firstfit", SERVERS)


_BY = ("l_returnflag",)


def partitioned_frontier(spark, sf_dir):
    df = load(spark, sf_dir, "lineitem").select("l_returnflag", "l_orderkey", *[c for c, _ in W5.dims])
    return planner.skyline(df, FrontierSpec(W5.dims, key="l_orderkey", by=_BY))


_JSON = Workload(
    lambda spark, d: load(spark, d, "events").selectExpr("event_id", "value", "cast(get_json_object(props, '$.k') as bigint) AS k"),
    "SELECT event_id, value, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
    (("value", "max"), ("k", "min")),
    "event_id",
)


def events_json_frontier(spark, sf_dir):
    return _frontier(spark, sf_dir, _JSON, "minima")


def asof_orders_events(spark, sf_dir):
    """For each order the last event of the same user at or before it, by one ordered pass over both."""
    orders = load(spark, sf_dir, "orders").selectExpr("o_custkey AS u", MICROS.format("o_orderdate") + " AS t", "1 AS side", "o_orderkey AS k", "cast(null as bigint) AS e")
    events = load(spark, sf_dir, "events").selectExpr("user_id AS u", MICROS.format("ts") + " AS t", "0 AS side", "cast(null as bigint) AS k", "event_id AS e")
    last = F.last("e", ignorenulls=True).over(Window.partitionBy("u").orderBy("t", "side", "e").rowsBetween(Window.unboundedPreceding, 0))
    return orders.unionByName(events).withColumn("event_id", last).where("side = 1").select(F.col("k").alias("o_orderkey"), "event_id")


def bucket_range_join(spark, sf_dir):
    """Parts in price ranges: ranges cut to unit bins, an equi-join on the bin, then the exact test."""
    parts = load(spark, sf_dir, "part").selectExpr("p_partkey", "p_retailprice", "cast(floor(p_retailprice / 10) as bigint) AS bin")
    ranges = spark.range(8).selectExpr("id AS r", "900 + id * 12.5D AS lo", "900 + (id + 1) * 12.5D AS hi")
    bins = ranges.select("*", F.explode(F.sequence(F.floor(F.col("lo") / 10), F.floor(F.col("hi") / 10))).alias("bin"))
    return parts.join(bins, "bin").where("p_retailprice >= lo AND p_retailprice < hi").groupBy("r").agg(F.count("*").alias("parts"))


def broadcast_join_demo(spark, sf_dir):
    met = baselines.broadcast_join(load(spark, sf_dir, "events").withColumnRenamed("user_id", "c_custkey"), load(spark, sf_dir, "customer"), "c_custkey")
    return met.groupBy("c_mktsegment").agg(F.count("*").alias("n"))


def skew_join_demo(spark, sf_dir):
    events = load(spark, sf_dir, "events").select("user_id", "event_id")
    users = events.groupBy("user_id").agg(F.count("*").alias("n"))
    return baselines.skew_join(events, users, "user_id", heavy=50, splits=4).groupBy("user_id").agg(F.sum("n").cast("bigint").alias("s"))


def semi_join_demo(spark, sf_dir):
    met = baselines.semi_join(load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem").where("l_quantity >= 49").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey")
    return met.groupBy("o_orderstatus").agg(F.count("*").alias("n"))


#: Axes of ``relaxed_bound_table``, as whole numbers.
_BOUND_AXES = ("cast(l_quantity as bigint)", "cast(round(l_extendedprice * 100) as bigint)", "cast(round(l_discount * 100) as bigint)", "cast(round(l_tax * 100) as bigint)", "l_partkey", "l_suppkey")


def relaxed_bound_table(spark, sf_dir):
    """The most frontier cells a grid can have on the first d axes of the lines, each cut into m equal widths of which those with rows count."""
    points = load(spark, sf_dir, "lineitem").selectExpr(*[f"cast({x} as bigint) AS x{k}" for k, x in enumerate(_BOUND_AXES)])
    axes = range(len(_BOUND_AXES))
    ends = points.agg(*[f(f"x{k}").alias(f"{n}{k}") for k in axes for n, f in (("lo", F.min), ("hi", F.max))]).first()
    if ends["lo0"] is None:
        return spark.createDataFrame([], "d int, m int, bound bigint")
    # A bit for each bucket that holds a row.
    bit = "bit_or(shiftleft(1L, cast((x{k} - {lo}L) * {m} div {wide}L as int)))"
    used = points.agg(*[F.bit_count(F.expr(bit.format(k=k, m=m, lo=ends[f"lo{k}"], wide=ends[f"hi{k}"] - ends[f"lo{k}"] + 1))).alias(f"n{k}_{m}") for k in axes for m in range(1, 9)]).first()
    return spark.createDataFrame([(d, m, cells.relaxed_bound([int(used[f"n{k}_{m}"]) for k in range(d)])) for d in range(1, 7) for m in range(1, 9)], "d int, m int, bound bigint")


def cost_report(spark, sf_dir, name):
    w = WORKLOADS[name]
    methods = {2: TWO, 3: THREE}.get(w.spec.d, MORE)
    runs = [planner.frontier_run(w.rows(spark, sf_dir), w.spec, m, SERVERS, combined=False, pruned=False) for m in methods]
    return meter.report_frame(spark, runs)


def load_exponents(spark, sf_dir):
    """Largest load as the servers grow, beside its bound: log(n / load) / log P, and the exponent the method promises."""
    cases = [(W5, m) for m in ("slab", "cascade", "cellrep", "axis_firstfit")] + [(WORKLOADS["frontier4_lineitem"], "cellrep")]
    rows = []
    for w, method in cases:
        for p in (4, 8, 16, 32):
            run = planner.frontier_run(w.rows(spark, sf_dir), w.spec, method, p, combined=False, pruned=False)
            measured = {(metric, scope): (x, bound, ok) for metric, scope, x, bound, ok in meter.report(run)}
            load, bound, ok = measured["max_load", "round 1"]
            rows.append((method, w.spec.d, p, int(load), float(bound), float(math.log(run.grid.total / load) / math.log(p)), 1.0 / (w.spec.d - 1) if method == "cellrep" else 1.0, bool(ok)))
    return spark.createDataFrame(rows, "method string, d int, servers int, max_load bigint, bound double, epsilon double, promised double, ok boolean")


# ---- small cases on the tables' own cells, and single steps ----

#: Quantity, discount and tax in four buckets each.
_BOX = (
    "least(4, 1 + cast(l_quantity as bigint) div 13) AS b1",
    "least(4, 1 + cast(round(l_discount * 100) as bigint) div 3) AS b2",
    "least(4, 1 + cast(round(l_tax * 100) as bigint) div 2) AS b3",
)


def lower_face_cells(spark, sf_dir):
    """Cells of a 4 x 4 x 4 box over quantity, discount and tax that hold rows and are in the relaxed frontier: they fill its bound."""
    found = np.array([tuple(r) for r in load(spark, sf_dir, "lineitem").selectExpr(*_BOX).distinct().orderBy("b1", "b2", "b3").collect()], dtype=np.int64).reshape(-1, 3)  # at most 64 cells
    return _cell_frame(spark, found[cells.relaxed_frontier(found, (4, 4, 4))] if len(found) else [], "b1 bigint, b2 bigint, b3 bigint")


def two_plane_cells(spark, sf_dir):
    """Relaxed frontier cells that are interior to two planes or more, with those planes and the group that takes them."""
    c = _grid(spark, sf_dir, W5, 4).cells
    g = axisgroups.make_groups(c)
    rows = [(*map(int, x), ",".join(map(str, p)), _name(n)) for x, p, n in zip(c, g.planes, g.group, strict=True) if len(p) > 1]
    return spark.createDataFrame(rows, "b1 int, b2 int, b3 int, planes string, name string")


def strict_cell_pairs(spark, sf_dir):
    """Which of the occupied cells lie strictly below which."""
    grid = _grid(spark, sf_dir, W5, 4)
    own = [tuple(map(int, x)) for x in cells.unpack(grid.occupied, grid.shape)]
    rows = [(*a, *b) for a in own for b in own if cells.strictly_below(a, b)]
    return spark.createDataFrame(rows, "a1 int, a2 int, a3 int, b1 int, b2 int, b3 int")


def slid_cells(spark, sf_dir):
    """Relaxed frontier cells moved along the diagonal to a lower face: no two meet there."""
    c = _grid(spark, sf_dir, EMB3, 8).cells
    return _cell_frame(spark, [(*x, *cells.slide_to_face(x)) for x in c], "b1 bigint, b2 bigint, b3 bigint, f1 bigint, f2 bigint, f3 bigint")


def orient_points(spark, sf_dir):
    """Parts as points of which smaller is better."""
    return orient(WORKLOADS["frontier2_part"].rows(spark, sf_dir), WORKLOADS["frontier2_part"].spec, ["p_partkey"])


def rotated_points(spark, sf_dir):
    """Parts as rotated tuples of the second axis, and turned back."""
    points = orient_points(spark, sf_dir)
    turned = points.select("p_partkey", rotated(["x1", "x2"], 1).alias("t"))
    return turned.select("p_partkey", F.col("t.x2").alias("first"), *unrotate(F.col("t"), ["x1", "x2"]))


def logical_form(spark, sf_dir):
    """The definition in SQL over a view, with one level of negation."""
    w = WORKLOADS["frontier2_part"]
    w.rows(spark, sf_dir).createOrReplaceTempView("paretogrid_part")
    return spark.sql(baselines.not_exists("paretogrid_part", w.dims))


def frontier_all_rows(spark, sf_dir):
    """Every order at a frontier point of status and date, ties included."""
    df = load(spark, sf_dir, "orders").selectExpr("o_orderkey", "o_orderstatus", _ORDER_T)
    return planner.skyline(df, FrontierSpec((("o_orderstatus", "min"), ("t", "max")), key="o_orderkey", ties="all_rows"), "slab", SERVERS)


def interval_join(spark, sf_dir):
    """For each purchase the events of its user within the thirty days before it: days as bins, then the exact test."""
    day = 86_400_000_000
    events = load(spark, sf_dir, "events").selectExpr("event_id", "user_id", "event_type", f"{MICROS.format('ts')} AS t")
    spans = events.where("event_type = 'purchase'").selectExpr("event_id AS purchase_id", "user_id", f"t - 30 * {day}L AS lo", "t AS hi")
    spans = spans.withColumn("bin", F.explode(F.expr(f"sequence(lo div {day}, hi div {day})")))
    met = events.withColumn("bin", F.expr(f"t div {day}")).join(spans, ["user_id", "bin"]).where("t >= lo AND t < hi")
    return met.groupBy("purchase_id").agg(F.count("*").alias("events"))


def pivot_events(spark, sf_dir):
    """Events of each user by type, as columns."""
    kinds = ["click", "view", "purchase", "signup", "error"]
    return load(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", kinds).agg(F.count(F.lit(1))).na.fill(0, kinds).withColumnsRenamed({k: f"n_{k}" for k in kinds})


def hash_sample(spark, sf_dir):
    """A repeatable sample of a sixteenth of the orders: a sampling operator, by the first digit of a hash of the key."""
    return load(spark, sf_dir, "orders").where("substr(md5(cast(o_orderkey as string)), 1, 1) = '0'").select("o_orderkey")


def stream_tumbling_frontier(spark, sf_dir):
    """The events stream, one frontier for each day, run over what is there."""
    import uuid

    from .functions.runtime import checkpoint_dir
    from .streaming.frontiers import source, windowed

    place = f"{checkpoint_dir(spark)}/stream-{uuid.uuid4().hex}"
    events = load(spark, sf_dir, "events").selectExpr("*", f"{MICROS.format('ts')} AS t", f"timestamp_micros({MICROS.format('ts')}) AS day")
    events.write.parquet(f"{place}/in")
    # Days as written, whatever the session's time zone.
    rows = source(spark, f"{place}/in", events.schema, time="day", delay="0 seconds").select("day", "t", "value")
    found = windowed(rows.withColumns({"x1": -F.col("t"), "x2": -F.col("value")}), ["x1", "x2"], time="day", length="1 day")
    name = f"paretogrid_stream_{uuid.uuid4().hex[:8]}"
    run = found.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", f"{place}/state").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name).select((-F.col("x1")).alias("t"), (-F.col("x2")).alias("value"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {}
    for name, w in WORKLOADS.items():
        d = w.spec.d
        if name.startswith("frontier") and name[8].isdigit():
            for method in {2: TWO, 3: THREE}.get(d, MORE):
                out[f"{name}_{method}"] = partial(_frontier, w=w, method=method)
            if d == 2:
                out[f"{name}_window"] = partial(_window, w=w)
        else:
            out[name] = partial(_frontier, w=w, method="auto")
    out["ties_constant_axis_raw_bounds"] = partial(_frontier, w=WORKLOADS["ties_constant_axis"], method="slab", tie_break=False)
    small = WORKLOADS["frontier2_part"]
    for name, w, method, options in (
        ("single_server", W5, "single", {}),
        ("by_definition", small, "definition", {}),
        ("naive_neighbours", W5, "naive", {"buckets": 8}),
        ("local_then_merge", W5, "local_merge", {}),
        ("raw_bounds", W5, "slab", {"tie_break": False}),
        ("exact_bounds", W5, "axis_firstfit", {"bounds": "exact"}),
        ("sketch_bounds", W5, "axis_firstfit", {"bounds": "sketch"}),
        ("whole_planes", W5, "axis_firstfit", {"lean": False}),
        ("auto_method", W5, "auto", {}),
    ):
        out[name] = partial(_frontier, w=w, method=method, **options)
    for f in (
        bucket_bounds, bucket_sizes, cell_summary, nonempty_cells, relaxed_cells, kept_points, cell_skyline, neighbour_edges, collinear_edges, cell_roles, line_members, border_cells, corner_groups, group_data,
        loads_p256, lower_face_cells, two_plane_cells, strict_cell_pairs, slid_cells, orient_points, rotated_points, logical_form, frontier_all_rows, interval_join, pivot_events, hash_sample,
        slab_counts_cube, slab_sizes, axis_intersect, distinct_points, frontier_topk, frontier_layers, most_dominating, k_dominant, constrained_frontier, post_filter_frontier, witness_frontier, partitioned_frontier, events_json_frontier,
        asof_orders_events, bucket_range_join, broadcast_join_demo, skew_join_demo, semi_join_demo, relaxed_bound_table, load_exponents, stream_tumbling_frontier,
    ):
        out[f.__name__] = f
    out["firstfit_loads"] = partial(_loads, allocate="first_fit")
    out["random_loads"] = partial(_loads, allocate="random")
    out["cost_report_2d"] = partial(cost_report, name="frontier2_lineitem")
    out["cost_report_3d"] = partial(cost_report, name="frontier3_lineitem")
    out["cost_report_4d"] = partial(cost_report, name="frontier4_lineitem")
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for name, w in WORKLOADS.items():
        sql = frontier_sql(w)
        for q in queries():
            if q == name or (q.startswith(name + "_") and name.startswith("frontier") and name[8].isdigit()):
                out[q] = sql
    out["ties_constant_axis_raw_bounds"] = frontier_sql(WORKLOADS["ties_constant_axis"])
    out["by_definition"] = frontier_sql(WORKLOADS["frontier2_part"])
    for q in ("single_server", "naive_neighbours", "local_then_merge", "raw_bounds", "exact_bounds", "sketch_bounds", "whole_planes", "auto_method", "witness_frontier"):
        out[q] = frontier_sql(W5)
    g5, g8 = _grid_sql(W5, 4), _grid_sql(EMB3, 8)
    out["bucket_bounds"] = g5 + "SELECT * FROM bounds"
    out["bucket_sizes"] = g5 + " UNION ALL ".join(f"SELECT {k} AS axis, CAST(b{k} AS INTEGER) AS bucket, count(*) AS points FROM placed GROUP BY 2" for k in (1, 2, 3))
    out["cell_summary"] = g5 + "SELECT * FROM occ"
    out["nonempty_cells"] = g5 + "SELECT b1, b2, b3 FROM occ"
    out["relaxed_cells"] = g5 + "SELECT * FROM rel"
    out["kept_points"] = g5 + "SELECT p.x1, p.x2, p.x3 FROM placed p JOIN rel USING (b1, b2, b3)"
    out["slab_counts_cube"] = g5 + "SELECT k.b1, k.b2, k.b3, count(*) AS points FROM (SELECT r.b1, r.b2, r.b3 FROM placed p JOIN rel r USING (b1, b2, b3)) k GROUP BY GROUPING SETS ((k.b1), (k.b2), (k.b3))"
    slab = " UNION ALL ".join(f"SELECT {k} AS axis, CAST(p.b{k} AS INTEGER) AS slab, count(r.b1) AS slab_points, count(*) AS bucket_points FROM placed p LEFT JOIN rel r USING (b1, b2, b3) GROUP BY 2" for k in (1, 2, 3))
    out["slab_sizes"] = g5 + slab
    out["axis_intersect"] = f"SELECT {_axis_sql(W5)} FROM ({frontier_sql(W5)})"
    out["cell_skyline"] = g8 + "SELECT b1, b2, b3 FROM occ WHERE NOT EXISTS (SELECT 1 FROM occ q WHERE q.b1 <= occ.b1 AND q.b2 <= occ.b2 AND q.b3 <= occ.b3 AND (q.b1, q.b2, q.b3) <> (occ.b1, occ.b2, occ.b3))"
    out["neighbour_edges"] = g5 + "SELECT * FROM edges"
    out["collinear_edges"] = g8 + "SELECT a1, a2, a3, b1, b2, b3, axis FROM col"
    out["cell_roles"] = g8 + "SELECT b1, b2, b3, corner, NOT corner AND NOT v1 AS first_plane FROM roles"
    out["line_members"] = g8 + "SELECT d, f1, f2, b1, b2, b3 FROM members"
    out["border_cells"] = g8 + "SELECT b1, b2, b3 FROM members GROUP BY 1, 2, 3 HAVING bool_and(at_end)"
    out["corner_groups"] = g8 + "SELECT b1, b2, b3, name FROM grp"
    out["group_data"] = g8 + "SELECT name, b1, b2, b3 FROM grp UNION SELECT g.name, c.a1, c.a2, c.a3 FROM col c JOIN grp g USING (b1, b2, b3)"
    sized = g8 + """, need AS (SELECT name, b1, b2, b3 FROM grp UNION SELECT g.name, c.a1, c.a2, c.a3 FROM col c JOIN grp g USING (b1, b2, b3)),
sizes AS (SELECT name, CAST(sum(points) AS BIGINT) AS points FROM need JOIN rel USING (b1, b2, b3) GROUP BY 1)"""
    out["random_loads"] = f"{sized} SELECT name, points, CAST(CAST('0x' || substr(md5('0/' || name), 1, 8) AS BIGINT) % {SERVERS} AS INTEGER) AS server FROM sizes"
    # Groups by kind, then number; a server takes groups until it holds more than the limit.
    out["firstfit_loads"] = (
        "WITH RECURSIVE" + sized.removeprefix("WITH") + f""",
numbered AS (SELECT name, points, row_number() OVER (ORDER BY split_part(name, '/', 1), CAST(split_part(name, '/', 2) AS BIGINT), TRY_CAST(split_part(name, '/', 3) AS BIGINT) NULLS FIRST, TRY_CAST(split_part(name, '/', 4) AS BIGINT) NULLS FIRST) AS i FROM sizes),
lim AS (SELECT greatest(max(points) * {SERVERS} / (SELECT count(*) FROM pts), sum(points) / (SELECT count(*) FROM pts)) * (SELECT count(*) FROM pts) / {SERVERS} AS most FROM sizes),
placed_groups AS (SELECT i, name, points, 0 AS server, points AS load FROM numbered WHERE i = 1
 UNION ALL SELECT n.i, n.name, n.points, CASE WHEN p.load > most THEN p.server + 1 ELSE p.server END, CASE WHEN p.load > most THEN n.points ELSE p.load + n.points END FROM placed_groups p JOIN numbered n ON n.i = p.i + 1, lim)
SELECT name, points, server FROM placed_groups"""
    )
    out["loads_p256"] = _grid_sql(ANTI3, 256, 256) + "SELECT CAST((s - 1) % 256 AS INTEGER) AS server, count(*) AS points FROM (SELECT unnest([r.b1, r.b2, r.b3]) AS s FROM placed p JOIN rel r USING (b1, b2, b3)) GROUP BY 1"
    out["lower_face_cells"] = (
        "WITH c AS (SELECT DISTINCT least(4, 1 + CAST(l_quantity AS BIGINT) // 13) AS b1, least(4, 1 + CAST(round(l_discount * 100) AS BIGINT) // 3) AS b2, least(4, 1 + CAST(round(l_tax * 100) AS BIGINT) // 2) AS b3 FROM lineitem) "
        "SELECT * FROM c WHERE NOT EXISTS (SELECT 1 FROM c q WHERE q.b1 < c.b1 AND q.b2 < c.b2 AND q.b3 < c.b3)"
    )
    out["two_plane_cells"] = g5 + """, own AS (SELECT r.b1, r.b2, r.b3, v1, v2, EXISTS (SELECT 1 FROM col c WHERE c.axis = 2 AND c.b1 = r.b1 AND c.b2 = r.b2 AND c.b3 = r.b3) AS v3 FROM roles r)
SELECT CAST(b1 AS INTEGER) AS b1, CAST(b2 AS INTEGER) AS b2, CAST(b3 AS INTEGER) AS b3, concat_ws(',', CASE WHEN NOT v1 THEN '0' END, CASE WHEN NOT v2 THEN '1' END, CASE WHEN NOT v3 THEN '2' END) AS planes, concat('interior/', CASE WHEN NOT v1 THEN b1 WHEN NOT v2 THEN b2 ELSE b3 END) AS name
FROM own WHERE CAST(v1 AS INTEGER) + CAST(v2 AS INTEGER) + CAST(v3 AS INTEGER) <= 1"""
    out["strict_cell_pairs"] = g5 + "SELECT " + ", ".join(f"CAST({t}.b{k} AS INTEGER) AS {n}{k}" for t, n in (("p", "a"), ("q", "b")) for k in (1, 2, 3)) + " FROM occ p, occ q WHERE p.b1 < q.b1 AND p.b2 < q.b2 AND p.b3 < q.b3"
    out["slid_cells"] = g8 + "SELECT b1, b2, b3, b1 - least(b1, b2, b3) + 1 AS f1, b2 - least(b1, b2, b3) + 1 AS f2, b3 - least(b1, b2, b3) + 1 AS f3 FROM rel"
    out["orient_points"] = "SELECT -CAST(p_size AS BIGINT) AS x1, p_retailprice AS x2, p_partkey FROM part"
    out["rotated_points"] = "SELECT p_partkey, p_retailprice AS first, -CAST(p_size AS BIGINT) AS x1, p_retailprice AS x2 FROM part"
    out["logical_form"] = f"SELECT p_size, p_retailprice FROM ({frontier_sql(WORKLOADS['frontier2_part'])})"
    out["frontier_all_rows"] = "WITH s AS (SELECT o_orderkey, o_orderstatus, epoch_us(o_orderdate) AS t FROM orders), e AS (SELECT o_orderstatus, max(t) AS t FROM s GROUP BY 1), k AS (SELECT * FROM e WHERE NOT EXISTS (SELECT 1 FROM e q WHERE q.o_orderstatus < e.o_orderstatus AND q.t >= e.t)) SELECT s.* FROM s JOIN k USING (o_orderstatus, t)"
    out["interval_join"] = "SELECT p.event_id AS purchase_id, count(*) AS events FROM events p JOIN events e ON e.user_id = p.user_id AND e.ts >= p.ts - INTERVAL 30 DAY AND e.ts < p.ts WHERE p.event_type = 'purchase' GROUP BY 1"
    out["pivot_events"] = "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS n_{k}" for k in ("click", "view", "purchase", "signup", "error")) + " FROM events GROUP BY 1"
    out["hash_sample"] = "SELECT o_orderkey FROM orders WHERE substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 1) = '0'"
    names = ", ".join(c for c, _ in W5.dims)
    out["distinct_points"] = f"SELECT {names}, min(l_orderkey) AS l_orderkey, count(*) AS mult FROM lineitem GROUP BY ALL"
    w7 = WORKLOADS["frontier3_customer"]
    out["frontier_topk"] = f"SELECT x1, x2, x3, x1 + CAST(x2 AS DOUBLE) AS score FROM (SELECT {_axis_sql(w7)} FROM ({frontier_sql(w7)})) ORDER BY score, x1, x2, x3 LIMIT 5"
    at = " AND ".join(f"q.x{k} <= p.x{k}" for k in (1, 2, 3)) + " AND (" + " OR ".join(f"q.x{k} < p.x{k}" for k in (1, 2, 3)) + ")"
    rest = [f"l{n + 1} AS (SELECT * FROM r{n} p WHERE NOT EXISTS (SELECT 1 FROM r{n} q WHERE {at})), r{n + 1} AS (SELECT * FROM r{n} EXCEPT SELECT * FROM l{n + 1})" for n in range(3)]
    out["frontier_layers"] = f"WITH r0 AS (SELECT DISTINCT {_axis_sql(EMB3)} FROM ({EMB3.sql})), {', '.join(rest)} " + " UNION ALL ".join(f"SELECT *, {n} AS layer FROM l{n}" for n in (1, 2, 3))
    at = " AND ".join(f"p.x{k} <= q.x{k}" for k in (1, 2, 3)) + " AND (" + " OR ".join(f"p.x{k} < q.x{k}" for k in (1, 2, 3)) + ")"
    out["most_dominating"] = f"WITH r AS (SELECT DISTINCT {_axis_sql(EMB3)} FROM ({EMB3.sql})) SELECT p.x1, p.x2, p.x3, count(q.x1) AS dominated FROM r p LEFT JOIN r q ON {at} GROUP BY 1, 2, 3 ORDER BY dominated DESC, 1, 2, 3 LIMIT 5"
    w6 = WORKLOADS["frontier6_embeddings"]
    le, lt = (" + ".join(f"CAST(q.x{k} {op} p.x{k} AS INTEGER)" for k in range(1, 7)) for op in ("<=", "<"))
    out["k_dominant"] = f"WITH r AS (SELECT DISTINCT {_axis_sql(w6)} FROM ({w6.sql})) SELECT * FROM r p WHERE NOT EXISTS (SELECT 1 FROM r q WHERE {le} >= 5 AND {lt} >= 1)"
    out["constrained_frontier"] = frontier_sql(W5, source=W5.sql + " WHERE l_quantity <= 25")
    out["post_filter_frontier"] = f"SELECT * FROM ({frontier_sql(W5)}) WHERE l_quantity <= 25"
    out["partitioned_frontier"] = frontier_sql(W5, by=_BY, source=f"SELECT l_returnflag, l_orderkey, {names} FROM lineitem")
    out["events_json_frontier"] = frontier_sql(_JSON)
    out["asof_orders_events"] = "SELECT o_orderkey, event_id FROM (SELECT o.o_orderkey, e.event_id, row_number() OVER (PARTITION BY o.o_orderkey ORDER BY e.ts DESC, e.event_id DESC) AS n FROM orders o LEFT JOIN events e ON e.user_id = o.o_custkey AND e.ts <= o.o_orderdate) WHERE n = 1"
    out["bucket_range_join"] = "SELECT r, count(*) AS parts FROM part, (SELECT unnest(range(0, 8)) AS r) WHERE p_retailprice >= 900 + r * 12.5 AND p_retailprice < 900 + (r + 1) * 12.5 GROUP BY r"
    out["broadcast_join_demo"] = "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"
    out["skew_join_demo"] = "SELECT user_id, CAST(count(*) * count(*) AS BIGINT) AS s FROM events GROUP BY 1"
    out["semi_join_demo"] = "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity >= 49) GROUP BY 1"
    exact = [x.replace("cast(", "CAST(").replace(" as bigint", " AS BIGINT") for x in _BOUND_AXES]
    axes = " UNION ALL ".join(f"SELECT {k} AS k, CAST({x} AS BIGINT) AS x FROM lineitem" for k, x in enumerate(exact, 1))
    out["relaxed_bound_table"] = f"""WITH a AS ({axes}), e AS (SELECT k, min(x) AS lo, max(x) - min(x) + 1 AS wide FROM a GROUP BY k),
n AS (SELECT k, m, count(DISTINCT (x - lo) * m // wide) AS n FROM a JOIN e USING (k), (SELECT unnest(range(1, 9)) AS m) GROUP BY k, m)
SELECT CAST(d AS INTEGER) AS d, CAST(m AS INTEGER) AS m, CAST(round(product(n)) - round(product(n - 1)) AS BIGINT) AS bound FROM n JOIN (SELECT unnest(range(1, 7)) AS d) ON k <= d GROUP BY d, m"""
    out["stream_tumbling_frontier"] = "WITH e AS (SELECT DISTINCT epoch_us(ts) AS t, value, date_trunc('day', ts) AS d FROM events), m AS (SELECT t, value, d, max(value) OVER (PARTITION BY d ORDER BY t DESC RANGE BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW EXCLUDE GROUP) AS later, max(value) OVER (PARTITION BY d, t) AS same FROM e) SELECT t, value FROM m WHERE value = same AND (later IS NULL OR value > later)"
    return out
