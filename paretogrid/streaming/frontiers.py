"""Frontiers of streams: by window, by key with kept state, and by micro-batch."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T
from pyspark.sql.streaming import StatefulProcessor

from ..operators.kernels import frontier


def source(spark: SparkSession, folder: str, schema: T.StructType, time: str = "ts", delay: str = "1 hour") -> DataFrame:
    """A stream of Parquet files with a watermark; time without zone is read in the session's zone."""
    rows = spark.readStream.schema(schema).parquet(folder)
    return rows.withColumn(time, F.col(time).cast("timestamp")).withWatermark(time, delay)


def windowed(rows: DataFrame, axes: Sequence[str], time: str = "ts", length: str = "1 day", slide: str | None = None, session: bool = False, by: Sequence[str] = ()) -> DataFrame:
    """The frontier of each window (and ``by`` group): tumbling, sliding, or by session gaps, which need a group.

    The points of a window are first reduced to distinct ones by an aggregate, which
    holds the state; its frontier is taken when the window closes.
    """
    window = F.session_window(time, length) if session else F.window(time, length, slide) if slide else F.window(time, length)
    if session and not by:
        raise ValueError("session windows of a stream need a group")
    sets = rows.groupBy(*by, window.alias("w")).agg(F.array_sort(F.collect_set(F.struct(*axes))).alias("points"))
    # In lexicographic order only earlier points can beat later ones: one pass against what is kept so far.
    at = " AND ".join(f"q.{x} <= p.{x}" for x in axes)
    kind = f"array<struct<{','.join(f'{x}:{rows.schema[x].dataType.simpleString()}' for x in axes)}>>"
    kept = F.expr(f"aggregate(points, cast(array() as {kind}), (kept, p) -> CASE WHEN exists(kept, q -> {at}) THEN kept ELSE concat(kept, array(p)) END)")
    return sets.select(*by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), F.explode(kept).alias("p")).select(*by, "start", "end", "p.*")


class KeyedFrontier(StatefulProcessor):
    """Keeps each key's frontier; emits points as they enter it."""

    def __init__(self, key: str, axes: Sequence[str]):
        self.key, self.axes = key, list(axes)

    def init(self, handle) -> None:
        self.state = handle.getListState("frontier", ", ".join(f"{x} double" for x in self.axes))

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        known = pd.DataFrame(list(self.state.get()), columns=self.axes) if self.state.exists() else pd.DataFrame(columns=self.axes)
        new = pd.concat([p[self.axes].astype(float) for p in rows], ignore_index=True)
        both = pd.concat([known.astype(float), new], ignore_index=True)
        left = sorted(frontier(both.to_numpy()))
        self.state.put([tuple(map(float, r)) for r in both.iloc[left].itertuples(index=False)])
        entered = both.iloc[[i for i in left if i >= len(known)]]
        if len(entered):
            yield entered.assign(**{self.key: key[0]})[[self.key, *self.axes]]

    def close(self) -> None:
        pass


def keyed(rows: DataFrame, key: str, axes: Sequence[str]) -> DataFrame:
    """Points entering their key's frontier, with state in the store; needs the RocksDB provider."""
    out = T.StructType([rows.schema[key], *[T.StructField(x, T.DoubleType()) for x in axes]])
    return rows.groupBy(key).transformWithStateInPandas(KeyedFrontier(key, axes), outputStructType=out, outputMode="Update", timeMode="None")


def batch_folder(spark: SparkSession, path: str, axes: Sequence[str]):
    """A foreachBatch function: the frontier of what is stored and the batch, stored as a version for each batch.

    A batch that is run again reads the version before its own and writes its own anew.
    """
    from ..operators.baselines import local_then_merge

    def fold(batch: DataFrame, number: int) -> None:
        points = batch.select(*axes)
        if number > 0:
            points = points.unionByName(batch.sparkSession.read.parquet(f"{path}/v{number - 1}"))
        local_then_merge(points, axes).distinct().write.mode("overwrite").parquet(f"{path}/v{number}")

    return fold


def deduplicated(rows: DataFrame, keys: Sequence[str]) -> DataFrame:
    return rows.dropDuplicatesWithinWatermark(list(keys))
