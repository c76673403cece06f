"""Shipping rows to logical servers: one shuffle that puts each server's rows in its own partition."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from .cells import Grid
from .kernels import columns_of, combined_batches


@dataclass
class Routes:
    """Where the points of each frontier cell go, cells in the order of the grid's, and what rules points out before.

    ``limits``: for each axis, which cells have a limit and the limits; a point at or above one is dominated.
    """

    cell: np.ndarray  # packed, ascending
    first: np.ndarray  # start of each cell's share of the next two, one more than cells
    server: np.ndarray
    home: np.ndarray
    limits: list[tuple[np.ndarray, np.ndarray]] | None = None


def routes(grid: Grid, at: Sequence[int], server: Sequence[int], home: Sequence[bool], limits=None) -> Routes:
    """Routes from (place of a frontier cell, server, home); a server is home if any of its routes says so."""
    at, server, home = np.asarray(at, dtype=np.int64), np.asarray(server, dtype=np.int64), np.asarray(home, dtype=bool)
    order = np.lexsort((~home, server, at))
    at, server, home = at[order], server[order], home[order]
    fresh = np.append(True, (at[1:] != at[:-1]) | (server[1:] != server[:-1])) if len(at) else np.empty(0, dtype=bool)
    at, server, home = at[fresh], server[fresh], home[fresh]
    cell = grid.occupied[grid.relaxed]
    return Routes(cell, np.searchsorted(at, np.arange(len(cell) + 1)), server.astype(np.int32), home, limits)


def send(grid: Grid, table: Routes, combined: bool) -> DataFrame:
    """A row for each server that a point goes to: axes, server, home.  One step over the points, no join."""
    shared = grid.points_df.sparkSession.sparkContext.broadcast(table)
    kinds = grid.points_df.select(*grid.axes).schema
    schema = T.StructType([*kinds.fields, T.StructField("server", T.IntegerType()), T.StructField("home", T.BooleanType())])
    axes = grid.axes

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t: Routes = shared.value

        def allowed() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                if t.limits is not None and batch.num_rows:
                    i = np.searchsorted(t.cell, batch.column(batch.num_columns - 1).to_numpy())
                    ok = np.ones(batch.num_rows, dtype=bool)
                    for x, (has, limit) in zip(columns_of(batch, axes), t.limits, strict=True):
                        at = np.flatnonzero(has[i])
                        ok[at] &= x[at] < limit[i[at]]
                    batch = batch.filter(pa.array(ok))
                if batch.num_rows:
                    yield batch

        for batch in combined_batches(axes)(allowed()) if combined else allowed():
            i = np.searchsorted(t.cell, batch.column(batch.num_columns - 1).to_numpy())
            n = t.first[i + 1] - t.first[i]
            row = np.repeat(np.arange(len(i)), n)
            to = np.repeat(t.first[i] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
            taken = batch.select(axes).take(pa.array(row))
            made = pa.RecordBatch.from_arrays([*taken.columns, pa.array(t.server[to]), pa.array(t.home[to])], names=[*axes, "server", "home"])
            for k in range(0, made.num_rows, 10_000):
                yield made.slice(k, 10_000)

    return grid.stream(work, schema)


def ship(rows: DataFrame, servers: int) -> DataFrame:
    """Rows with a ``server`` column, each server's in one partition of its own."""
    return rows.repartitionById(servers, F.col("server").cast("int"))
