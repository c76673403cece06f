"""Running a text kernel over a DataFrame in Arrow batches."""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions.runtime import ship
from .textkernel import text_slices

#: (slice bytes, slice boundaries) -> one array per output field, an entry for each text.
Kernel = Callable[[np.ndarray, np.ndarray], Sequence]


def give_back() -> None:
    """Return freed memory to the system: workers are kept for later tasks, and share an executor's memory."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def _selected(df: DataFrame, text: str, keep: list[str]) -> tuple[DataFrame, int]:
    """The kept columns and the text, and the text's place; a kept text column travels once."""
    columns = [F.col(f"`{c}`").alias(f"k{i}") for i, c in enumerate(keep)]
    if text in keep and isinstance(df.schema[text].dataType, T.StringType):
        return df.select(*columns), keep.index(text)
    return df.select(*columns, F.col(f"`{text}`").cast("string").alias("text")), len(keep)


def schema_of(ddl: str) -> T.StructType:
    return T.StructType.fromDDL(ddl)


def column_array(values, kind: pa.DataType) -> pa.Array:
    if isinstance(values, (pa.Array, pa.ChunkedArray)):
        return values.cast(kind)
    return pa.array(values, type=kind, from_pandas=False)


def map_texts(df: DataFrame, text: str, keep: Sequence[str], out: str, make: Callable[[], Kernel]) -> DataFrame:
    """One row per row of ``df``: the ``keep`` columns as they are, then the kernel's fields.

    ``make`` runs once in each task and returns the kernel.  A null text counts as empty.
    """
    ship(df.sparkSession)
    keep = list(keep)
    added = schema_of(out)
    source, place = _selected(df, text, keep)
    # Names of their own on the way, as a kept column may be called like a field.
    schema = T.StructType([T.StructField(f"k{i}", df.schema[c].dataType) for i, c in enumerate(keep)] + [T.StructField(f"o{i}", f.dataType) for i, f in enumerate(added.fields)])
    kinds = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = make()
        for batch in batches:
            for a, b, data, at in text_slices(batch.column(place)):
                fields = kernel(data, at)
                kept = [batch.column(i).slice(a, b - a) for i in range(len(keep))]
                made = [column_array(v, kinds.field(len(keep) + i).type) for i, v in enumerate(fields)]
                yield pa.RecordBatch.from_arrays(kept + made, names=kinds.names)
        give_back()

    return source.mapInArrow(run, schema).toDF(*keep, *added.names)


def map_chunks(df: DataFrame, text: str, keep: Sequence[str], out: str, make: Callable[[], Callable]) -> DataFrame:
    """Rows made from whole slices: the kernel gets (kept arrays, bytes, boundaries) and yields record batches' columns.

    Unlike ``map_texts`` the output rows need not match the input rows.
    """
    ship(df.sparkSession)
    keep = list(keep)
    source, place = _selected(df, text, keep)
    kinds = to_arrow_schema(schema_of(out))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = make()

        def packed(columns):
            return pa.RecordBatch.from_arrays([column_array(v, f.type) for v, f in zip(columns, kinds, strict=True)], names=kinds.names)

        for batch in batches:
            for a, b, data, at in text_slices(batch.column(place)):
                kept = [batch.column(i).slice(a, b - a) for i in range(len(keep))]
                for columns in kernel(kept, data, at):
                    yield packed(columns)
        if hasattr(kernel, "finish"):
            for columns in kernel.finish():
                yield packed(columns)
        del kernel
        give_back()

    return source.mapInArrow(run, schema_of(out))


def ragged(flat: pa.Array | np.ndarray, sizes: np.ndarray) -> pa.Array:
    """A list array with ``sizes[i]`` of the flat values in row i."""
    at = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), flat if isinstance(flat, pa.Array) else pa.array(flat))
