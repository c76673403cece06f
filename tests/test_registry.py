"""Registered queries against their SQL twins on the smallest tables."""

import glob
import os

import duckdb
import pytest

import __spark_entry__

FOLDER = "/root/testdata/sf0.001"
NAMES = ["frontier2_part_slab", "frontier3_customer_axis_firstfit", "frontier4_embeddings_shared2", "bucket_bounds", "relaxed_cells", "corner_groups", "group_data", "partitioned_frontier", "asof_orders_events", "frontier_layers", "most_dominating", "k_dominant", "ties_constant_axis", "loads_p256", "firstfit_loads", "random_loads", "two_plane_cells", "strict_cell_pairs", "slid_cells", "logical_form", "frontier_all_rows", "interval_join", "pivot_events", "anticorrelated3_orders", "frontier2_lineitem_window"]


def rows(cursor):
    return sorted((tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in cursor), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, name):
    db = duckdb.connect()
    for f in glob.glob(f"{FOLDER}/*.parquet"):
        db.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    got = __spark_entry__.queries()[name](spark, FOLDER)
    columns = sorted(got.columns)
    answer = db.sql(__spark_entry__.oracle_sql()[name])
    assert sorted(answer.columns) == columns
    place = [answer.columns.index(c) for c in columns]
    assert rows(map(tuple, got.select(*columns).collect())) == rows(tuple(r[i] for i in place) for r in answer.fetchall())


@pytest.mark.parametrize("name", ["lower_face_cells", "relaxed_bound_table", "strict_cell_pairs", "two_plane_cells"])
def test_cells_come_from_the_lines(spark, tmp_path, name):
    query, sql = __spark_entry__.queries()[name], __spark_entry__.oracle_sql()[name]
    found = []
    for n in (3 if name == "relaxed_bound_table" else 60, 100_000):
        folder = f"{tmp_path}/{n}"
        spark.read.parquet(f"{FOLDER}/lineitem.parquet").orderBy("l_orderkey", "l_linenumber", "l_partkey").limit(n).write.parquet(f"{folder}/lineitem.parquet")
        db = duckdb.connect()
        db.sql(f"CREATE VIEW lineitem AS SELECT * FROM '{folder}/lineitem.parquet/*.parquet'")
        got, answer = query(spark, folder), db.sql(sql)
        place = [answer.columns.index(c) for c in got.columns]
        found.append(rows(map(tuple, got.collect())))
        assert found[-1] == rows(tuple(r[i] for i in place) for r in answer.fetchall())
    assert found[0] != found[1]


def test_entry_and_names(spark):
    assert __spark_entry__.entry(spark).count() == 5
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
