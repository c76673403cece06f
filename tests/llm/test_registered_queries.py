"""Every registered query of the subpackage on empty tables and on rows with nulls in all columns."""

import pytest
from pyspark.sql import functions as F

import __spark_entry__

NAMES = [n for n in __spark_entry__.queries() if n.startswith("op") or n == "pipeline"]
TABLES = ("documents", "benchmark", "labels", "conversations")
SMALL = "/root/testdata/sf0.001"
#: Names that operators use themselves.
CLASHES = ("n_words", "n_hit", "score", "predicted", "kept", "spans", "size", "target", "copies", "label", "label_id", "row_key", "node", "h", "uid", "held", "words", "shingles", "bucket", "k0", "o0")


@pytest.fixture(scope="module")
def folders(spark, tmp_path_factory):
    empty, odd = (str(tmp_path_factory.mktemp(x)) for x in ("empty", "odd"))
    for t in TABLES:
        df = spark.read.parquet(f"{SMALL}/{t}.parquet")
        df.limit(0).write.parquet(f"{empty}/{t}.parquet")
        key = df.columns[0]
        blank = df.limit(1).select(*[F.lit(None).cast(df.schema[c].dataType).alias(c) for c in df.columns])
        no_key = df.limit(2).withColumn(key, F.lit(None).cast("bigint"))
        again = df.where(F.col(key) < 3)
        rows = df.unionByName(blank).unionByName(blank).unionByName(no_key).unionByName(again)
        for c in df.columns[1:]:
            rows = rows.unionByName(df.where(F.col(key) == 7).withColumn(c, F.lit(None).cast(df.schema[c].dataType)).withColumn(key, F.lit(100_000 + len(c))))
        rows.select("*", *[F.lit("clash").alias(c) for c in CLASHES]).write.parquet(f"{odd}/{t}.parquet")
    return empty, odd


@pytest.mark.parametrize("name", NAMES)
def test_empty_and_odd_tables(spark, folders, name):
    empty, odd = folders
    query = __spark_entry__.queries()[name]
    assert query(spark, empty).count() == (1 if name.startswith("op4") else 0)
    rows = query(spark, odd).count()
    if name.startswith("op4"):
        assert rows == spark.read.parquet(f"{odd}/conversations.parquet").select("conv_id").distinct().count() + 1
    elif name != "pipeline":
        assert rows == spark.read.parquet(f"{odd}/documents.parquet").count()
    else:
        assert 0 < rows < spark.read.parquet(f"{odd}/documents.parquet").count()
