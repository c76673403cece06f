"""Frontiers from SQL: a table function, an aggregate for small groups, and dominance as a SQL function."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F, types as T

from ..operators.kernels import Sweep, frontier


class _Frontier:
    """Rows of a partition that no other row is at or below on all numeric columns given as ``x1..xd``.

    Called with TABLE(...) PARTITION BY ... ORDER BY (x1, ..., xd), so one pass is enough.
    Rows are gathered and decided ``ROWS`` at a time by the kernel; what it holds between
    is a staircase for up to three axes, else the frontier so far.
    """

    ROWS = 4096

    def __init__(self):
        self.rows: list[tuple] = []
        self.names: list[str] | None = None
        self.sweep, self.known = Sweep(), None

    def eval(self, row) -> Iterator[tuple]:
        if self.names is None:
            self.names = sorted((k for k in row.asDict() if k[:1] == "x" and k[1:].isdigit()), key=lambda k: int(k[1:]))
        self.rows.append((row["g"] if "g" in row else None, *(row[k] for k in self.names)))
        if len(self.rows) >= self.ROWS:
            yield from self.decided()

    def terminate(self) -> Iterator[tuple]:
        yield from self.decided()

    def decided(self) -> Iterator[tuple]:
        if not self.rows:
            return
        p = np.array([r[1:] for r in self.rows], dtype=np.float64)
        if p.shape[1] <= 3:
            kept = np.flatnonzero(self.sweep.feed(np.hstack([np.zeros((len(p), 3 - p.shape[1])), p])))
        else:
            kept = np.sort(frontier(p, self.known))
            self.known = p[kept] if self.known is None else np.concatenate([self.known, p[kept]])
        for i in kept.tolist():
            yield self.rows[i][0], p[i].tolist()
        self.rows = []


def register(spark: SparkSession) -> None:
    """``frontier(TABLE(t) PARTITION BY g ORDER BY (x1, x2))`` and ``dominates2(a1, a2, b1, b2)``."""
    from .runtime import ship

    ship(spark)
    spark.udtf.register("frontier", F.udtf(_Frontier, returnType="g string, point array<double>"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dominates2(a1 DOUBLE, a2 DOUBLE, b1 DOUBLE, b2 DOUBLE) RETURNS BOOLEAN RETURN a1 <= b1 AND a2 <= b2 AND (a1 < b1 OR a2 < b2)")


def frontier_agg(df: DataFrame, by: Sequence[str], axes: Sequence[str]) -> DataFrame:
    """One row for each small group: its frontier as an array of points."""
    out = T.StructType([*[df.schema[b] for b in by], T.StructField("points", T.ArrayType(T.ArrayType(T.DoubleType())))])

    def fold(pdf: pd.DataFrame) -> pd.DataFrame:
        p = pdf[list(axes)].to_numpy(dtype=np.float64)
        p = p[~np.isnan(p).any(axis=1)]
        own = p[np.sort(frontier(p))]
        return pd.DataFrame([{**{b: pdf[b].iloc[0] for b in by}, "points": sorted(map(list, own.tolist()))}])

    return df.groupBy(*by).applyInPandas(fold, out)
