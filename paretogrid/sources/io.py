"""Reading and writing tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

FORMATS = ("parquet", "orc", "csv", "json", "text", "jdbc")


def load(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """A Parquet table of a folder."""
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """A table in any format; text formats need a schema, so that nothing is read to guess one."""
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}; known: {', '.join(FORMATS)}")
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    return reader.load() if fmt == "jdbc" else reader.load(path)


def write(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None, mode: str = "errorifexists", **options) -> None:
    """Write, with a folder for each value of ``by``."""
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_clustered(df: DataFrame, path: str, axes: list[str], files: int) -> None:
    """Parquet in range order of the axes, so that later frontier queries can skip row groups."""
    df.repartitionByRange(files, *[F.col(a) for a in axes]).sortWithinPartitions(*axes).write.parquet(path)
