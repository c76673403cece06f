"""Points as columns: orientation, dominance, rotated tuples, fragments."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from operator import and_, or_

from pyspark.sql import Column, DataFrame, functions as F, types as T

from ..spec import FrontierSpec
from .runtime import cut


def oriented(column: Column, kind: T.DataType, way: str, nulls: str = "drop") -> Column:
    """The column as a value of which smaller is better; null where it must go."""
    if isinstance(kind, T.DateType):
        x = F.unix_date(column).cast("bigint")
    elif isinstance(kind, T.TimestampNTZType):
        x = F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), column)
    elif isinstance(kind, T.TimestampType):
        x = F.unix_micros(column)
    elif isinstance(kind, T.DecimalType):
        x = (column * 10**kind.scale).cast("bigint")
    elif isinstance(kind, T.BooleanType):
        x = column.cast("bigint")
    elif isinstance(kind, (T.FloatType, T.DoubleType)):
        x = column.cast("double")
        x = F.when(~F.isnan(x), x + 0.0)  # NaN goes with the nulls, -0.0 becomes 0.0
    elif isinstance(kind, T.StringType):
        x = column
    else:
        x = column.cast("bigint")
    if way == "max":
        x = -x
    if nulls == "worst" and not isinstance(kind, T.StringType):
        top = F.lit(float("inf")) if isinstance(kind, (T.FloatType, T.DoubleType)) else F.lit(2**63 - 1)
        x = F.coalesce(x, top)
    return x


def orient(df: DataFrame, spec: FrontierSpec, keep: Sequence[str] = ()) -> DataFrame:
    """Columns x1..xd (smaller is better) and ``keep``; null policy applied."""
    spec.validate(df)
    axes = [oriented(F.col(c), df.schema[c].dataType, way, spec.nulls).alias(x) for (c, way), x in zip(spec.dims, spec.axes, strict=True)]
    out = df.select(*axes, *keep)
    present = reduce(and_, [F.col(x).isNotNull() for x in spec.axes])
    if spec.nulls == "error":
        for x in spec.axes:
            out = out.withColumn(x, F.coalesce(F.col(x), F.raise_error(F.lit(f"null in {x}")).cast(out.schema[x].dataType)))
        return out
    return out.where(present)


def to_set(df: DataFrame, spec: FrontierSpec) -> DataFrame:
    """One row for each point: the dimensions as given, the least key and the multiplicity."""
    clean = reduce(and_, [F.col(c).isNotNull() for c in spec.columns])
    key = [F.min(spec.key).alias(spec.key)] if spec.key else []
    return df.where(clean).groupBy(*spec.columns).agg(*key, F.count("*").alias("mult"))


def dominates(a: Sequence[Column], b: Sequence[Column], strict_any: bool = False) -> Column:
    """a is at least as good as b on every axis (and better on one, if ``strict_any``)."""
    out = reduce(and_, [x <= y for x, y in zip(a, b, strict=True)])
    return out & reduce(or_, [x < y for x, y in zip(a, b, strict=True)]) if strict_any else out


def rotated(axes: Sequence[str], k: int) -> Column:
    """The tuple that starts at axis k (0-based) and goes round; compared lexicographically it breaks ties."""
    order = [*axes[k:], *axes[:k]]
    return F.struct(*[F.col(c).alias(c) for c in order])


def unrotate(tuple_: Column, axes: Sequence[str]) -> list[Column]:
    """The point of a rotated tuple, in axis order."""
    return [tuple_[c].alias(c) for c in axes]


def fragment(df: DataFrame, servers: int, by: str | None = None) -> DataFrame:
    """Column ``frag``: the fragment a row starts in; by a key it can be told again, else by partition."""
    return df.withColumn("frag", (F.pmod(F.col(by), F.lit(servers)) if by else F.pmod(F.spark_partition_id(), F.lit(servers))).cast("int"))


def reattach(df: DataFrame, spec: FrontierSpec, frontier: DataFrame, broadcast_rows: int = 200_000) -> DataFrame:
    """The rows of ``df`` at the frontier's points (x1..xd); points once, with key and mult, if ties are distinct.

    The frontier is broadcast if its counted rows are few, else met by a shuffle.
    """
    source = df.select(*[F.col(c) for c in df.columns], *[oriented(F.col(c), df.schema[c].dataType, way, spec.nulls).alias(f"__{x}") for (c, way), x in zip(spec.dims, spec.axes, strict=True)])
    # Kept, since its rows are counted first.
    points = cut(frontier.select(*[F.col(x).alias(f"__{x}") for x in spec.axes]).distinct())
    small = points.limit(broadcast_rows + 1).count() <= broadcast_rows
    rows = source.join(F.broadcast(points) if small else points, [f"__{x}" for x in spec.axes], "left_semi").select(*df.columns)
    if spec.ties == "all_rows":
        return rows
    key = [F.min(spec.key).alias(spec.key)] if spec.key else []
    return rows.groupBy(*spec.columns).agg(*key, F.count("*").alias("mult"))
