"""The engine against brute force, worked examples and its cost bounds."""

import math
import random

import numpy as np
import pytest
from hypothesis import given, settings, strategies as st
from pyspark.sql import functions as F

from paretogrid.functions import points as P
from paretogrid.operators import allocate, axisgroups, baselines, boundaries, cellrep, cells
from paretogrid.operators.kernels import combine, frontier, local_frontier
from paretogrid.plans import meter, planner
from paretogrid.spec import FrontierSpec


def brute(points):
    s = set(map(tuple, points))
    return {p for p in s if not any(q != p and all(a <= b for a, b in zip(q, p)) for q in s)}


def shapes(d, n, seed):
    rng = random.Random(seed)
    return {
        "uniform": [[rng.random() for _ in range(d)] for _ in range(n)],
        "ties": [[float(rng.randrange(4)) for _ in range(d)] for _ in range(n)],
        "constant": [[7.0, *(rng.random() for _ in range(d - 1))] for _ in range(n)],
        "anti": [[x, *(-x + rng.random() / 9 for _ in range(d - 1))] for x in (rng.random() for _ in range(n))],
        "diagonal": [[float(i)] * d for i in range(n)],
    }


# ---- kernels and cells, without Spark ----


@settings(max_examples=150, deadline=None)
@given(st.integers(1, 5), st.lists(st.lists(st.integers(0, 5), min_size=5, max_size=5), max_size=60))
def test_kernel(d, rows):
    p = np.array([r[:d] for r in rows], dtype=np.int64).reshape(-1, d)
    got = frontier(p)
    assert {tuple(map(int, x)) for x in p[got]} == brute(p.tolist()) and len(got) == len(brute(p.tolist()))


@settings(max_examples=100, deadline=None)
@given(st.integers(2, 4), st.lists(st.lists(st.integers(1, 5), min_size=4, max_size=4), min_size=1, max_size=40))
def test_relaxed_frontier_of_cells(d, rows):
    c = np.unique(np.array([r[:d] for r in rows]), axis=0)
    mask = cells.relaxed_frontier(c, [5] * d)
    assert mask.tolist() == [not any((j < i).all() for j in c) for i in c]
    assert mask.sum() <= cells.relaxed_bound([5] * d)
    slid = [cells.slide_to_face(x) for x in c[mask]]
    assert len(set(slid)) == len(slid) and all(min(x) == 1 for x in slid)
    assert set(np.flatnonzero(cells.cell_skyline(c))) <= set(np.flatnonzero(mask))


def test_worked_cells():
    j = np.array([(1, 4), (1, 5), (2, 3), (3, 2), (4, 3), (5, 1), (5, 5), (4, 1), (2, 5)])
    assert {tuple(map(int, x)) for x in j[cells.relaxed_frontier(j, (5, 5))]} == {(1, 4), (1, 5), (2, 3), (3, 2), (4, 1), (5, 1)}
    assert {tuple(map(int, x)) for x in j[cells.cell_skyline(j)]} == {(1, 4), (2, 3), (3, 2), (4, 1)}
    for shape in ((2, 3, 4), (4, 4, 4), (3, 3)):
        faces = cells.lower_faces(shape)
        assert len(faces) == cells.relaxed_bound(shape) and cells.relaxed_frontier(faces, shape).all()
    assert cells.relaxed_bound((2, 3, 4)) == 18 and cells.relaxed_bound((4, 4, 4)) == 37
    packed = cells.pack(faces, shape)
    assert (cells.unpack(packed, shape) == faces).all()


def test_two_planes_corners_and_singles():
    g = axisgroups.make_groups(np.array([(1, 1, 1), (1, 1, 2)]))
    assert g.edges == [(0, 1, 2)] and g.planes[1] == [0, 1] and g.group[1] == ("interior", 1)
    c = np.array([(2, 2, 1), (2, 2, 2), (2, 2, 3), (1, 2, 2), (2, 1, 2), (1, 2, 3), (2, 1, 3)])
    assert cells.relaxed_frontier(c, (3, 3, 3)).all()
    g = axisgroups.make_groups(c)
    assert [i for i, x in enumerate(g.corner) if x] == [1, 2] and list(g.lines.values()) == [[1, 2]]
    assert g.border[1] and g.border[2] and g.group[1] == g.group[2] == ("line", 0, 2, 2)
    c = np.array([(2, 2, 2), (1, 2, 2), (2, 1, 2), (2, 2, 1)])
    g = axisgroups.make_groups(c)
    assert g.corner == [True, False, False, False] and not g.lines and g.group[0] == ("single", 2, 2, 2)
    assert g.data()[g.group[0]] == {0, 1, 2, 3}


@settings(max_examples=80, deadline=None)
@given(st.lists(st.tuples(*[st.integers(1, 5)] * 3), min_size=1, max_size=60))
def test_group_properties(rows):
    c = np.array(sorted(set(rows)))
    c = c[cells.relaxed_frontier(c, (5, 5, 5))]
    g = axisgroups.make_groups(c)
    names = {n: own for n, own in g.lines.items()}
    for i, x in enumerate(c):
        lower = [j for j, k, _ in g.edges if k == i]
        one_plane = any(all(c[j][a] == x[a] for j in lower) for a in range(3))
        assert g.corner[i] == (not one_plane)
        if g.corner[i]:  # a lower collinear neighbour along every axis
            assert {a for j, k, a in g.edges if k == i} == {0, 1, 2}
        if sum(i in own for own in names.values()) > 1:
            assert g.border[i]
    for own in names.values():
        assert sum(g.border[i] for i in own) == 2 and len({g.group[i] for i in own}) <= 3
    copies = {}
    for n, own in g.data().items():
        if n[0] != "interior":
            for i in own:
                copies.setdefault(i, set()).add(n)
    for i, groups in copies.items():
        assert len(groups - {g.group[i]}) <= 9


def test_first_fit():
    c1, c2 = allocate.constants([4, 4, 3, 2, 2], 2, 10)
    assert (c1, c2) == (0.8, 1.5)
    assert allocate.first_fit([4, 4, 3, 2, 2], 2, 10) == [0, 0, 1, 1, 1]
    rng = random.Random(1)
    for _ in range(50):
        n, p = 1000, rng.randint(1, 9)
        sizes = [rng.randint(0, 100) for _ in range(rng.randint(1, 40))]
        at = allocate.first_fit(sizes, p, n)
        c = max(allocate.constants(sizes, p, n))
        assert max(sum(s for s, a in zip(sizes, at) if a == k) for k in range(p)) <= 2 * c * n / p + 1e-9
    assert allocate.at_random(["a", "b"], 5, 3) == allocate.at_random(["a", "b"], 5, 3)
    assert [allocate.buckets_for(m, 8, 3) for m in ("all", "random", "replicate")] == [8, 24, 2] and allocate.buckets_for("all", 256, 3) == 256
    assert meter.expected_max_load([10] * 64, 8) < 2.2 * 80


def test_specs_are_checked():
    for bad in ([], [("a", "up")], [("a", "min"), ("a", "max")]):
        with pytest.raises(ValueError):
            FrontierSpec(bad)
    with pytest.raises(ValueError):
        FrontierSpec([("a", "min")], nulls="x")
    assert meter.share_exponent(3) == 1 / 3
    assert math.isclose(meter.epsilon({4: 25, 10: 10}, 100)[10], 1.0)


@settings(max_examples=120, deadline=None)
@given(st.integers(1, 4), st.integers(1, 4), st.lists(st.lists(st.integers(0, 4), min_size=4, max_size=4), min_size=1, max_size=30), st.integers(0, 10**6))
def test_points_are_located_as_by_comparison(d, length, rows, seed):
    rng = random.Random(seed)
    points = [tuple(r[:d]) for r in rows]
    bounds = [sorted({(p[k:] + p[:k])[: min(length, d)] for p in rng.sample(points, rng.randint(0, len(points)))}) for k in range(d)]
    got = boundaries.Locator(bounds)([np.array([p[k] for p in points]) for k in range(d)])
    for p, b in zip(points, got, strict=True):
        assert b.tolist() == [1 + sum(x <= (p[k:] + p[:k])[: len(x)] for x in bounds[k]) for k in range(d)]


@settings(max_examples=80, deadline=None)
@given(st.integers(2, 4), st.lists(st.lists(st.integers(1, 9), min_size=4, max_size=4), min_size=1, max_size=60), st.integers(4, 300))
def test_sparse_grids_have_the_same_frontier_and_limits(d, rows, most):
    c = np.unique(np.array([r[:d] for r in rows]), axis=0)
    assert (cells.relaxed_frontier(c, [9] * d, most) == cells.relaxed_frontier(c, [9] * d)).all()
    rank = np.arange(len(c))[::-1].copy()
    for i, least in enumerate(cellrep._least_below(c, rank, 999)):
        below = [rank[j] for j in range(len(c)) if (c[j] < c[i]).all()]
        assert least == min(below, default=999)
    owner = np.arange(len(c)) % 3
    exact, boxes = cellrep.servers_above(c, owner, 3), cellrep.servers_above(c, owner, 3, exact=0)
    for j in range(len(c)):
        assert {int(s) for s in np.flatnonzero(exact[j])} == {int(owner[i]) for i in range(len(c)) if (c[j] <= c[i]).all()}
    assert not (exact & ~boxes).any()


# ---- on Spark ----


def frame(spark, rows, d):
    return spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(rows)], "id bigint, " + ", ".join(f"c{k} double" for k in range(1, d + 1)))


def spec(d, **more):
    return FrontierSpec([(f"c{k}", "min") for k in range(1, d + 1)], key="id", **more)


CASES = [(2, m) for m in ("slab", "cascade", "cellrep", "minima", "naive")] + [(3, m) for m in ("slab", "cascade", "cellrep", "shared2", "axis_firstfit", "axis_random", "naive")] + [(4, m) for m in ("slab", "cascade", "cellrep", "shared2")]


@pytest.mark.parametrize(("d", "method"), CASES)
def test_methods_agree_with_brute_force(spark, d, method):
    for name in ("ties", "anti", "constant") if d == 3 else ("ties", "uniform"):
        rows = shapes(d, 150, d)[name]
        df = frame(spark, rows, d)
        run = planner.frontier_run(df, spec(d), method, 4, combined=name == "ties", pruned=name != "anti", buckets=3 if d == 4 else None)
        assert {tuple(r) for r in run.result.collect()} == brute(rows), (name, method)


@pytest.mark.parametrize("options", [{"bounds": "exact"}, {"bounds": "sketch"}, {"tie_break": False}, {"lean": False}, {"buckets": 1}, {"combined": False}, {"pruned": False}, {"buckets": 40, "listed": 20}])
def test_options_never_change_the_answer(spark, options):
    rows = [r for shape in shapes(3, 40, 9).values() for r in shape]
    run = planner.frontier_run(frame(spark, rows, 3), spec(3), "axis_firstfit", 4, **options)
    assert {tuple(r) for r in run.result.collect()} == brute(rows)


@pytest.mark.parametrize("method", ["single", "definition", "local_merge", "auto"])
def test_baselines(spark, method):
    for d in (1, 2, 3):
        rows = [r[:d] for shape in shapes(max(d, 2), 40, 4).values() for r in shape]
        run = planner.frontier_run(frame(spark, rows, d).repartition(5), spec(d), method, 4)
        assert {tuple(r) for r in run.result.distinct().collect()} == brute(rows)


def test_degenerate_inputs(spark):
    for method in ("slab", "cascade", "cellrep", "shared2", "axis_firstfit", "axis_random", "local_merge", "single"):
        empty = frame(spark, [[1.0, 1, 1]], 3).limit(0)
        assert planner.skyline(empty, spec(3), method, 4).count() == 0
        one = planner.skyline(frame(spark, [[1.0, 2, 3]] * 5, 3), spec(3), method, 4).collect()
        assert [(r.c1, r.c2, r.c3, r.id, r.mult) for r in one] == [(1.0, 2.0, 3.0, 0, 5)]
    with pytest.raises(ValueError):
        planner.frontier_run(frame(spark, [[1.0, 2]], 2), spec(2), "axis_firstfit", 4)
    with pytest.raises(ValueError):
        planner.frontier_run(frame(spark, [[1.0, 2]], 2), spec(2), "nothing", 4)


def test_four_dimensions_need_more_than_collinear_cells(spark):
    """Copies of neighbours sharing two or more buckets suffice; those sharing d - 1 only do not."""
    wrong = 0
    for seed in range(30):
        rng = random.Random(seed)
        rows = [[rng.random() for _ in range(4)] for _ in range(60)]
        cell = lambda p: tuple(int(x * 3) for x in p)
        low = {c: [min(p[k] for p in rows if cell(p) == c) for k in range(4)] for c in set(map(cell, rows))}
        kept = [c for c in low if not any(all(a < b for a, b in zip(q, c)) for q in low)]
        out = set()
        for p in rows:
            c = cell(p)
            if c not in kept:
                continue
            below = [q for q in kept if q != c and all(a <= b for a, b in zip(q, c))]
            one = [q for q in below if sum(a == b for a, b in zip(q, c)) == 1]
            if any(p[k] >= low[q][k] for q in one for k in range(4) if q[k] == c[k]):
                continue
            near = [q for q in below if sum(a == b for a, b in zip(q, c)) == 3] + [c]
            if not any(r != p and cell(r) in near and all(a <= b for a, b in zip(r, p)) for r in rows):
                out.add(tuple(p))
        wrong += out != brute(rows)
    assert wrong > 0


def test_directions_types_nulls_and_ties(spark):
    df = spark.sql(
        "SELECT * FROM VALUES (1, 5, DATE '2020-01-02', CAST(1.50 AS DECIMAL(6,2)), TIMESTAMP_NTZ '2020-01-01 00:00:01', TRUE), (2, 7, DATE '2020-01-01', CAST(1.25 AS DECIMAL(6,2)), TIMESTAMP_NTZ '2020-01-01 00:00:00', FALSE),"
        " (3, 7, DATE '2020-01-01', CAST(1.25 AS DECIMAL(6,2)), TIMESTAMP_NTZ '2020-01-01 00:00:00', FALSE), (4, NULL, DATE '2019-01-01', CAST(0.5 AS DECIMAL(6,2)), TIMESTAMP_NTZ '2021-01-01 00:00:00', TRUE) AS t(id, n, d, m, t, b)"
    )
    two = FrontierSpec([("n", "max"), ("d", "min")], key="id")
    assert [(r.n, r.id, r.mult) for r in planner.skyline(df, two, "minima", 2).collect()] == [(7, 2, 2)]
    rows = planner.skyline(df, FrontierSpec([("n", "max"), ("d", "min")], key="id", ties="all_rows"), "slab", 2)
    assert sorted(r.id for r in rows.collect()) == [2, 3] and rows.columns == df.columns
    worst = planner.skyline(df, FrontierSpec([("n", "max"), ("d", "min")], key="id", nulls="worst"), "cellrep", 2)
    assert sorted(r.id for r in worst.collect()) == [2, 4]
    with pytest.raises(Exception, match="null in x1"):
        planner.skyline(df, FrontierSpec([("n", "max"), ("d", "min")], nulls="error"), "slab", 2).collect()
    mixed = planner.skyline(df, FrontierSpec([("m", "min"), ("t", "max"), ("b", "max")], key="id"), "axis_firstfit", 2)
    assert [r.id for r in mixed.collect()] == [4]
    nan = spark.createDataFrame([(1, float("nan"), 1.0), (2, 3.0, 2.0), (3, -0.0, 5.0), (4, 0.0, 5.0)], "id bigint, c1 double, c2 double")
    assert sorted(r.id for r in planner.skyline(nan, spec(2), "minima", 2).collect()) == [2, 3]
    by = planner.skyline(df.withColumn("g", F.col("id") % 2), FrontierSpec([("m", "min"), ("d", "min")], key="id", by=["g"]))
    assert sorted((r.g, r.id) for r in by.collect()) == [(0, 4), (1, 3)]


def test_boundaries_of_the_worked_example(spark):
    rows = [(x, 0) for x in (1, 4, 6, 9, 12, 15)] + [(x, 1) for x in (2, 3, 7, 8, 20, 30)]
    df = spark.createDataFrame(rows, "x1 int, frag int")
    local = boundaries.local_points(df, ["x1"], 3)
    assert sorted((r.frag, r.x1) for r in local.collect()) == [(0, 6), (0, 12), (1, 7), (1, 20)]
    cuts = [(r.x1,) for r in boundaries.merge_points(local, ["x1"], 2).orderBy("bound").collect()]
    assert cuts == [(7,), (20,)]
    sizes = df.select(boundaries.bucket_id(["x1"], 0, cuts).alias("b")).groupBy("b").count().orderBy("b").collect()
    assert [r["count"] for r in sizes] == [5, 5, 2] and max(r["count"] for r in sizes) <= (2 * 2 + 1) * 12 / (3 * 2)


def test_rotated_tuples_keep_dominance_and_break_ties(spark):
    df = spark.createDataFrame([(1, 2), (1, 5), (2, 1)], "x1 int, x2 int")
    order = lambda k: [tuple(r) for r in df.orderBy(P.rotated(["x1", "x2"], k)).collect()]
    assert order(0) == [(1, 2), (1, 5), (2, 1)] and order(1) == [(2, 1), (1, 2), (1, 5)]
    back = df.select(P.rotated(["x1", "x2"], 1).alias("t")).select(*P.unrotate(F.col("t"), ["x1", "x2"]))
    assert sorted(map(tuple, back.collect())) == [(1, 2), (1, 5), (2, 1)]
    rng = random.Random(6)
    for _ in range(300):
        p, q = ([rng.randrange(3) for _ in range(3)] for _ in range(2))
        below = all(a <= b for a, b in zip(p, q))
        turned = all(tuple(p[k:] + p[:k]) <= tuple(q[k:] + q[:k]) for k in range(3))
        assert turned or not below


@pytest.mark.parametrize("shape", ["uniform", "anti"])
def test_every_cost_keeps_its_bound(spark, shape):
    for d, methods in ((2, ("slab", "cascade", "cellrep", "minima")), (3, ("slab", "cascade", "cellrep", "axis_firstfit", "axis_random")), (4, ("slab", "shared2"))):
        rows = shapes(d, 400, 12)[shape]
        df = frame(spark, rows, d).dropDuplicates([f"c{k}" for k in range(1, d + 1)])
        runs = [planner.frontier_run(df, spec(d), m, 4, combined=False, pruned=False, bounds="exact", buckets=3 if d == 4 else None) for m in methods]
        table = meter.report_frame(spark, runs)
        assert table.where("NOT ok").collect() == [], (d, shape)
        for run in runs:
            assert {tuple(r) for r in run.result.collect()} == brute(rows)
            assert set(planner.estimate(run.grid)) == {"slab", "cascade", "cellrep", "shared2"}


def test_pruning_keeps_dominators_and_servers_get_their_own_partition(spark):
    rows = shapes(3, 300, 2)["uniform"]
    df = P.orient(frame(spark, rows, 3), spec(3))
    grid = cells.build_grid(df, ["x1", "x2", "x3"], boundaries.build(df, ["x1", "x2", "x3"], 4, 4), 4)
    assert meter.compare(df, df) == (0, 0) and meter.compare(df.limit(1), df)[0] > 0
    kept = {tuple(r) for r in grid.kept.select("x1", "x2", "x3").collect()}
    assert brute(kept) == brute(rows) and len(kept) < 300
    from paretogrid.operators.routing import ship

    sent = ship(grid.kept.withColumn("server", (F.col("b1") - 1).cast("int")), 4).withColumn("at", F.spark_partition_id())
    assert sent.where("at <> server").count() == 0
    edges = cellrep.lower_neighbours(grid.cells)
    counts = grid.points[grid.relaxed]
    for i in range(len(grid.cells)):
        assert sum(counts[j] for j, k in edges if k == i) <= 3 * 9 * math.ceil(math.ceil(300 / 4) / 4)
    assert combine(df, ["x1", "x2", "x3"], limit=3).count() <= 300
    assert {tuple(r) for r in local_frontier(combine(df, ["x1", "x2", "x3"], limit=3).coalesce(1), ["x1", "x2", "x3"]).collect()} == brute(rows)


def test_many_servers_get_the_published_grid_and_share_the_load(spark):
    rng = random.Random(2)
    rows = [[float(a), float(b), float(-a - b)] for a, b in ((rng.randrange(10**6), rng.randrange(10**6)) for _ in range(4000))]
    df = frame(spark, rows, 3).repartition(5)
    for method in ("slab", "axis_firstfit", "axis_random"):
        run = planner.frontier_run(df, spec(3), method, 256)
        assert max(run.grid.shape) == (2048 if method == "axis_random" else 256) and run.wanted is None
        got = meter.loads(run.rounds[0])
        assert len(got) >= 250 or method == "axis_firstfit"
        assert run.result.distinct().count() == 4000
        if method == "slab":
            assert max(got.values()) <= 3 * (2 * 256 + 1) * math.ceil(math.ceil(4000 / 256) / 256)
    with pytest.warns(UserWarning, match="every second boundary"):
        run = planner.frontier_run(df, spec(3), "slab", 64, listed=1000)
    assert run.wanted == 64 and max(run.grid.shape) < 64 and run.result.distinct().count() == 4000


def test_joins_of_all_pairs_are_bounded(spark):
    df = P.orient(frame(spark, shapes(2, 60, 1)["uniform"], 2), spec(2))
    for f in (lambda: baselines.by_definition(df, ["x1", "x2"], most=10), lambda: baselines.k_dominant(df, ["x1", "x2"], 1, most=10)):
        with pytest.raises(ValueError, match="more than 10 points"):
            f()


@pytest.mark.parametrize("shape", ["uniform", "ties", "anti"])
def test_dominating_points_of_any_number(spark, monkeypatch, shape):
    monkeypatch.setattr(baselines, "ALL_PAIRS", 10)  # no limit of theirs
    for d, k in ((3, 5), (2, 1)):
        rows = shapes(d, 900, 4)[shape] + [[0.0] * d, [0.0] * d]
        own = sorted(set(map(tuple, rows)))
        n = {p: sum(q != p and all(a <= b for a, b in zip(p, q)) for q in own) for p in own}
        want = sorted(((*p, c) for p, c in n.items()), key=lambda r: (-r[-1], r[:-1]))[:k]
        df = P.orient(frame(spark, rows, d).repartition(5), spec(d))
        assert [tuple(r) for r in baselines.most_dominating(df, [f"x{i + 1}" for i in range(d)], k).collect()] == want
    for d, k in ((5, 4), (3, 3), (2, 1), (2, 3)):
        rows = shapes(d, 700, 5)[shape]
        own = sorted(set(map(tuple, rows)))
        want = [p for p in own if not any(sum(a <= b for a, b in zip(q, p)) >= k and any(a < b for a, b in zip(q, p)) for q in own)]
        df = P.orient(frame(spark, rows, d).repartition(5), spec(d))
        assert sorted(map(tuple, baselines.k_dominant(df, [f"x{i + 1}" for i in range(d)], k).collect())) == want


def test_dominating_points_without_any(spark):
    df = P.orient(frame(spark, shapes(3, 5, 1)["uniform"], 3), spec(3)).limit(0)
    assert baselines.most_dominating(df, ["x1", "x2", "x3"], 5).count() == 0 == baselines.k_dominant(df, ["x1", "x2", "x3"], 2).count()


def test_more_points_than_a_join_of_pairs_takes(spark):
    rng = np.random.default_rng(3)
    rows = rng.random((60_000, 3))
    df = P.orient(frame(spark, rows.tolist(), 3), spec(3))
    got = baselines.most_dominating(df, ["x1", "x2", "x3"], 5).collect()
    counts = [int((rows >= np.array(r[:3])).all(axis=1).sum()) - 1 for r in got]
    assert [r.dominated for r in got] == counts == sorted(counts, reverse=True)
    assert baselines.k_dominant(df, ["x1", "x2", "x3"], 3).count() == len(frontier(rows))


@pytest.mark.parametrize("fmt", ["parquet", "orc", "csv", "json", "text"])
def test_formats_round_trip(spark, tmp_path, fmt):
    from paretogrid.sources.io import read, write

    df = spark.range(20).selectExpr("cast(id as string) AS value", "id % 2 AS g") if fmt != "text" else spark.range(20).selectExpr("cast(id as string) AS value")
    write(df, f"{tmp_path}/t", fmt)
    back = read(spark, f"{tmp_path}/t", fmt, schema=df.schema if fmt in ("csv", "json") else None)
    assert sorted(map(tuple, back.select(*df.columns).collect())) == sorted(map(tuple, df.collect()))
    with pytest.raises(Exception, match="already exists"):
        write(df, f"{tmp_path}/t", fmt)


def test_sql_surface(spark):
    from paretogrid.functions.udtf import frontier_agg, register

    register(spark)
    df = spark.createDataFrame([("a", 1.0, 4.0), ("a", 2.0, 2.0), ("a", 2.0, 5.0), ("b", 3.0, 3.0), ("b", 3.0, 3.0)], "g string, x1 double, x2 double")
    df.createOrReplaceTempView("given")
    rows = spark.sql("SELECT * FROM frontier(TABLE(given) PARTITION BY g ORDER BY (x1, x2))").collect()
    assert sorted((r.g, *r.point) for r in rows) == [("a", 1.0, 4.0), ("a", 2.0, 2.0), ("b", 3.0, 3.0)]
    for d in (1, 3, 4):
        given_rows = shapes(max(d, 2), 60, 5)["ties"]
        frame(spark, [r[:d] for r in given_rows], d).toDF("id", *[f"x{k}" for k in range(1, d + 1)]).withColumn("g", F.lit("a")).createOrReplaceTempView("many")
        order = ", ".join(f"x{k}" for k in range(1, d + 1))
        got = spark.sql(f"SELECT * FROM frontier(TABLE(many) PARTITION BY g ORDER BY ({order}))").collect()
        assert {tuple(r.point) for r in got} == brute([r[:d] for r in given_rows]) and len(got) == len(brute([r[:d] for r in given_rows]))
    assert spark.sql("SELECT dominates2(1, 1, 1, 2), dominates2(1, 1, 1, 1)").first()[:] == (True, False)
    assert {r.g: r.points for r in frontier_agg(df, ["g"], ["x1", "x2"]).collect()} == {"a": [[1.0, 4.0], [2.0, 2.0]], "b": [[3.0, 3.0]]}
    got = {tuple(r) for r in spark.sql(baselines.not_exists("given", [("x1", "min"), ("x2", "max")])).collect()}
    assert got == {(1.0, 4.0), (2.0, 5.0)}


def test_witness_reaches_the_parquet_reader(spark, tmp_path):
    from paretogrid.operators.filters import witness_filter
    from paretogrid.sources.io import read, write, write_clustered

    rows = shapes(2, 500, 3)["uniform"]
    write_clustered(frame(spark, rows, 2), f"{tmp_path}/t", ["c1", "c2"], 3)
    df = spark.read.parquet(f"{tmp_path}/t")
    best = FrontierSpec([("c1", "min"), ("c2", "max")], key="id")
    cut = witness_filter(df, best)
    assert cut.count() < 500 and "PushedFilters: [Or(LessThanOrEqual(c1" in cut._jdf.queryExecution().executedPlan().toString()
    assert planner.skyline(cut, best).subtract(planner.skyline(df, best)).count() == 0 == planner.skyline(df, best).subtract(planner.skyline(cut, best)).count()
    write(df.withColumn("g", F.col("id") % 2), f"{tmp_path}/o", "orc", ["g"])
    assert read(spark, f"{tmp_path}/o", "orc").count() == 500
    for bad in (lambda: read(spark, "x", "csv"), lambda: read(spark, "x", "xml")):
        with pytest.raises(ValueError):
            bad()


def test_layers_and_topk(spark):
    rows = [[1.0, 3], [3, 1], [2, 4], [4, 2], [5, 5]]
    got = {(r.x1, r.x2): r.layer for r in planner.frontier_layers(frame(spark, rows, 2), spec(2), 3).collect()}
    assert got == {(1, 3): 1, (3, 1): 1, (2, 4): 2, (4, 2): 2, (5, 5): 3}
    assert [(r.x1, r.x2) for r in planner.frontier_topk(frame(spark, rows, 2), spec(2), [1, 3], 1).collect()] == [(3, 1)]


def test_joins(spark):
    left = spark.createDataFrame([(i % 3 if i < 90 else 7, i) for i in range(100)], "k int, v int")
    right = spark.createDataFrame([(0, "a"), (7, "b"), (7, "c"), (9, "d")], "k int, w string")
    plain = sorted(map(tuple, left.join(right, "k").collect()))
    assert sorted(map(tuple, baselines.skew_join(left, right, "k", heavy=20, splits=4).select("k", "v", "w").collect())) == plain
    assert sorted(map(tuple, baselines.broadcast_join(left, right, "k").collect())) == plain
    assert sorted(map(tuple, baselines.broadcast_join(left, right, "k", most_bytes=0).collect())) == plain
    assert baselines.semi_join(left, right, "k").count() == 40
