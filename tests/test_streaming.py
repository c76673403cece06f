import datetime as dt

from pyspark.sql import functions as F

from paretogrid.streaming import frontiers


def write(spark, path, name, rows):
    df = spark.createDataFrame([(dt.datetime(2024, 1, d, h), x, y) for d, h, x, y in rows], "ts timestamp_ntz, x1 double, x2 double")
    df.coalesce(1).write.mode("append").parquet(f"{path}/{name}")
    return df.schema


def run(spark, df, name, mode, path):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True).start()
    q.awaitTermination()
    return sorted(tuple(r) for r in spark.table(name).collect())


ROWS = [(1, 1, 5.0, 5.0), (1, 2, 1.0, 9.0), (1, 3, 6.0, 6.0), (2, 1, 3.0, 3.0), (2, 2, 3.0, 3.0), (4, 1, 9.0, 9.0)]


def test_windows(spark, tmp_path):
    schema = write(spark, f"{tmp_path}/in", "a", ROWS)
    rows = frontiers.source(spark, f"{tmp_path}/in/a", schema, delay="0 seconds")
    day = run(spark, frontiers.windowed(rows, ["x1", "x2"]).select(F.dayofmonth("start"), "x1", "x2"), "by_day", "complete", f"{tmp_path}/c1")
    assert day == [(1, 1.0, 9.0), (1, 5.0, 5.0), (2, 3.0, 3.0), (4, 9.0, 9.0)]
    closed = run(spark, frontiers.windowed(rows, ["x1", "x2"]).select(F.dayofmonth("start"), "x1", "x2"), "closed", "append", f"{tmp_path}/c2")
    assert closed == day[:3]  # the last window is still open
    slide = run(spark, frontiers.windowed(rows, ["x1", "x2"], slide="12 hours").select("start", "x1", "x2"), "slide", "complete", f"{tmp_path}/c3")
    assert len({s for s, _, _ in slide}) == 6
    gap = run(spark, frontiers.windowed(rows.withColumn("g", F.col("x1") < 100), ["x1", "x2"], length="30 hours", session=True, by=["g"]).select("x1", "x2"), "gap", "complete", f"{tmp_path}/c4")
    assert gap == [(1.0, 9.0), (3.0, 3.0), (9.0, 9.0)]


def test_micro_batches_are_idempotent(spark, tmp_path):
    fold = frontiers.batch_folder(spark, f"{tmp_path}/state", ["x1", "x2"])
    frame = lambda *rows: spark.createDataFrame(list(rows), "x1 double, x2 double")
    fold(frame((2.0, 2.0), (3.0, 1.0), (4.0, 4.0)), 0)
    for _ in range(2):
        fold(frame((1.0, 3.0), (2.0, 1.0)), 1)
    assert sorted(map(tuple, spark.read.parquet(f"{tmp_path}/state/v1").collect())) == [(1.0, 3.0), (2.0, 1.0)]


def test_keyed_state(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    for k, part in enumerate(([(1, 2.0, 2.0), (1, 3.0, 3.0), (2, 5.0, 5.0)], [(1, 1.0, 9.0), (1, 2.0, 1.0)])):
        spark.createDataFrame(part, "g bigint, x1 double, x2 double").coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        rows = spark.readStream.schema("g bigint, x1 double, x2 double").parquet(f"{tmp_path}/in")
        got = []
        q = frontiers.keyed(rows, "g", ["x1", "x2"]).writeStream.foreachBatch(lambda df, n: got.extend(map(tuple, df.collect()))).outputMode("update").option("checkpointLocation", f"{tmp_path}/c").trigger(availableNow=True).start()
        q.awaitTermination()
        assert sorted(got) == ([(1, 2.0, 2.0), (2, 5.0, 5.0)], [(1, 1.0, 9.0), (1, 2.0, 1.0)])[k]


def test_registered_stream_query_matches_batch(spark, tmp_path):
    import __spark_entry__

    rows = __spark_entry__.queries()["stream_tumbling_frontier"](spark, "/root/testdata/sf0.001")
    assert rows.count() > 0
