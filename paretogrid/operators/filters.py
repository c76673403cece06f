"""Filters that drop dominated rows at the scan.

Any point w of the data rules out all that are worse on every axis, so a row of the
frontier is at or better than w on some axis.  Written on the raw columns this reaches
the Parquet reader, which then skips row groups.
"""

from __future__ import annotations

from functools import reduce
from operator import or_

from pyspark.sql import DataFrame, functions as F

from ..spec import FrontierSpec


def witness(df: DataFrame, spec: FrontierSpec, rows: int = 20_000) -> tuple | None:
    """A point of a sample that is good on all axes: the least sum of ranks."""
    sample = df.select(*spec.columns).where(" AND ".join(f"`{c}` IS NOT NULL" for c in spec.columns))
    share = min(1.0, rows / max(1, df.count()))
    points = [tuple(r) for r in sample.where(F.pmod(F.xxhash64(*spec.columns), F.lit(1 << 20)) <= int(share * (1 << 20))).limit(rows).collect()]
    if not points:
        return None
    score = [0] * len(points)
    for k, (_, way) in enumerate(spec.dims):
        values = sorted({p[k] for p in points}, reverse=way == "max")
        rank = {v: i for i, v in enumerate(values)}
        for i, p in enumerate(points):
            score[i] += rank[p[k]]
    return points[min(range(len(points)), key=lambda i: (score[i], points[i]))]


def witness_filter(df: DataFrame, spec: FrontierSpec, point: tuple | None = None) -> DataFrame:
    """Rows at least as good as the witness on some axis."""
    point = witness(df, spec) if point is None else point
    if point is None:
        return df
    return df.where(reduce(or_, [(F.col(c) <= F.lit(v)) if way == "min" else (F.col(c) >= F.lit(v)) for (c, way), v in zip(spec.dims, point, strict=True)]))
