"""What every distributed step needs from the session: code on the executors, lineage cuts."""

from __future__ import annotations

import gc
import io
import os
import re
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = Path(__file__).resolve().parents[1]


def ship(spark: SparkSession) -> None:
    """Make this package importable in Python workers, once per Spark context."""
    context = spark.sparkContext
    if getattr(context, "_paretogrid_shipped", False):
        return
    packed = io.BytesIO()
    with zipfile.ZipFile(packed, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(_PACKAGE.rglob("*.py")):
            z.write(f, f.relative_to(_PACKAGE.parent))
    folder = tempfile.mkdtemp(prefix="paretogrid-")
    path = os.path.join(folder, f"paretogrid-{uuid.uuid4().hex[:8]}.zip")
    Path(path).write_bytes(packed.getvalue())
    context.addPyFile(path)
    context._paretogrid_shipped = True


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``; where that is unset, a temporary one in local mode, and an error on a cluster."""
    context = spark.sparkContext
    current = context._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get()
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir", None)
    if not named and not re.fullmatch(r"local(\[.*\])?", context.master):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    context.setCheckpointDir(named or tempfile.mkdtemp(prefix="paretogrid-checkpoint-"))
    return context._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """Run ``df`` now and cut its lineage with a reliable checkpoint in the shared folder."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def settled(df: DataFrame) -> DataFrame:
    """``df``, kept first if reading it again would join, aggregate or shuffle again; plain scans are read again."""
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    return cut(df) if any(x in plan for x in ("Join", "Aggregate", "Window", "Repartition", "Generate")) else df


def release(spark: SparkSession) -> None:
    """Let go of shuffle files that no live table needs: Spark removes them when the driver collects its garbage."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def cut_table(df: DataFrame, name: str) -> DataFrame:
    """Run ``df`` now and keep it as a compressed Parquet table in the shared folder."""
    spark = df.sparkSession
    path = f"{checkpoint_dir(spark)}/tables/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)
