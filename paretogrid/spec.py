"""What a frontier is asked over: columns, directions, key, treatment of nulls and ties."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, types as T

_NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType)
_TIMES = (T.DateType, T.TimestampType, T.TimestampNTZType)


@dataclass(frozen=True)
class FrontierSpec:
    """``dims``: (column, "min" or "max") in axis order.  ``key``: identifies rows, for ties.

    ``nulls``: rows with a null or NaN in a dimension are dropped ("drop"), refused
    ("error") or taken as the worst value there ("worst").  ``ties``: "distinct" gives
    each point once, "all_rows" every row at a frontier point.
    """

    dims: Sequence[tuple[str, str]]
    key: str | None = None
    nulls: str = "drop"
    ties: str = "distinct"
    by: Sequence[str] = field(default_factory=tuple)

    def __post_init__(self):
        object.__setattr__(self, "dims", tuple(tuple(d) for d in self.dims))
        if not self.dims:
            raise ValueError("at least one dimension is needed")
        if any(way not in ("min", "max") for _, way in self.dims):
            raise ValueError("a direction is min or max")
        if len({c for c, _ in self.dims}) != len(self.dims):
            raise ValueError("a column may be a dimension once")
        if self.nulls not in ("drop", "error", "worst") or self.ties not in ("distinct", "all_rows"):
            raise ValueError("unknown policy for nulls or ties")

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def columns(self) -> list[str]:
        return [c for c, _ in self.dims]

    @property
    def axes(self) -> list[str]:
        """Names of the oriented axes; smaller is better on each."""
        return [f"x{k}" for k in range(1, self.d + 1)]

    def validate(self, df: DataFrame) -> None:
        for name in [*self.columns, *([self.key] if self.key else []), *self.by]:
            if name not in df.columns:
                raise ValueError(f"no column {name}")
        for name, way in self.dims:
            kind = df.schema[name].dataType
            exact = isinstance(kind, T.DecimalType) and kind.precision <= 18
            if not (isinstance(kind, (*_NUMBERS, *_TIMES, T.BooleanType)) or exact or (isinstance(kind, T.StringType) and way == "min")):
                raise ValueError(f"{name}: {kind.simpleString()} can't be ordered this way here")
