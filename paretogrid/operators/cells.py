"""Grid cells: numbers of points, which are occupied, and the relaxed frontier of cells.

A cell is an array of 1-based bucket numbers, packed into one number when it travels.
Rows are located in Arrow batches.  Only cells that hold points are listed, so a grid may
have any number of cells; tasks leave out cells that lie strictly above another of theirs.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from ..functions.runtime import cut, ship
from .boundaries import Locator
from .kernels import _dominated, columns_of, combined_batches, frontier, matrix

#: Cells that the driver lists; a grid with more is told so before they are collected.
LISTED_CELLS = 4_000_000
#: Cells of a dense table of the grid.
DENSE_CELLS = 1 << 24
#: Cells that a task gathers before it adds them up.
GATHERED_CELLS = 1_000_000


class TooManyCells(ValueError):
    """The relaxed frontier has more cells than the driver lists."""


class Batches:
    """Locating the points of Arrow batches: columns b1..bd and the packed ``cell``, without points worse than ``better``."""

    def __init__(self, axes: Sequence[str], bounds: list[list[tuple]], better: np.ndarray | None = None):
        self.axes, self.locate, self.better = list(axes), Locator(bounds), better
        self.shape = tuple(len(b) + 1 for b in bounds)
        self.weight = np.cumprod([1, *self.shape[:-1]]).astype(np.int64)

    def keep(self, batch: pa.RecordBatch) -> pa.RecordBatch:
        """The batch without points that some of ``better`` beats; those equal to one of them stay."""
        if self.better is None or not len(self.better) or not batch.num_rows:
            return batch
        p = matrix(batch, self.axes)
        worse = _dominated(p, self.better)
        if worse.any():
            at = np.flatnonzero(worse)
            equal = np.zeros(len(at), dtype=bool)
            for b in self.better:
                equal |= (p[at] == b).all(axis=1)
            worse[at[equal]] = False
            return batch.filter(pa.array(~worse))
        return batch

    def located(self, batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        b = self.locate(columns_of(batch, self.axes))
        return b, (b - 1) @ self.weight

    def with_cells(self, batch: pa.RecordBatch) -> pa.RecordBatch:
        b, cell = self.located(batch)
        added = [pa.array(b[:, k].astype(np.int32)) for k in range(b.shape[1])] + [pa.array(cell)]
        return pa.RecordBatch.from_arrays([*batch.columns, *added], names=[*batch.schema.names, *[f"b{k + 1}" for k in range(b.shape[1])], "cell"])


def with_cells(schema: T.StructType, d: int) -> T.StructType:
    return T.StructType([*schema.fields, *[T.StructField(f"b{k + 1}", T.IntegerType()) for k in range(d)], T.StructField("cell", T.LongType())])


def assign(df: DataFrame, axes: Sequence[str], bounds: list[list[tuple]]) -> DataFrame:
    """Columns b1..bd and the packed ``cell``."""
    if float(np.prod([float(len(b) + 1) for b in bounds])) >= 2.0**62:
        raise ValueError("cells of this grid can't be numbered in 62 bits; take fewer buckets")
    ship(df.sparkSession)
    at = Batches(axes, bounds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield at.with_cells(batch)

    return df.mapInArrow(run, with_cells(df.schema, len(axes)))


def unpack(cells: np.ndarray, shape: Sequence[int]) -> np.ndarray:
    """Bucket numbers (n x d, 1-based) of packed cells."""
    out = np.empty((len(cells), len(shape)), dtype=np.int64)
    left = np.asarray(cells, dtype=np.int64).copy()
    for k, m in enumerate(shape):
        out[:, k] = left % m + 1
        left //= m
    return out


def pack(cells: np.ndarray, shape: Sequence[int]) -> np.ndarray:
    weight = np.cumprod([1, *shape[:-1]])
    return ((np.asarray(cells) - 1) * weight).sum(axis=1)


def strictly_below(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cell a is less than cell b on every axis."""
    return (np.asarray(a) < np.asarray(b)).all(axis=-1)


def coarsely_above(cells: np.ndarray, shape: Sequence[int], most: int = DENSE_CELLS) -> np.ndarray:
    """Cells that lie strictly above another, as far as a dense table of at most ``most`` blocks of cells shows it."""
    step = 0
    while any((m - 1) >> step for m in shape) and float(np.prod([float(((m - 1) >> step) + 2) for m in shape])) > most:
        step += 1
    q = (np.asarray(cells, dtype=np.int64) - 1) >> step
    # seen[i]: some occupied block at or below i on every axis; shifted by one, strictly below.
    seen = np.zeros([((m - 1) >> step) + 2 for m in shape], dtype=bool)
    seen[tuple((q + 1).T)] = True
    for k in range(len(shape)):
        np.logical_or.accumulate(seen, axis=k, out=seen)
    return seen[tuple(q.T)]


def relaxed_frontier(cells: np.ndarray, shape: Sequence[int], most: int = DENSE_CELLS) -> np.ndarray:
    """Which occupied cells have no occupied cell strictly below them."""
    if not len(cells):
        return np.empty(0, dtype=bool)
    out = ~coarsely_above(cells, shape, most)
    if float(np.prod([float(m + 1) for m in shape])) > most:
        # Below a cell strictly: at or below the cell less one on each axis; the least cells decide.
        left = np.asarray(cells)[out]
        out[out] = ~_dominated(left - 1, left[frontier(left)])
    return out


def cell_skyline(cells: np.ndarray) -> np.ndarray:
    """Which cells no other cell is at or below on every axis."""
    cells = np.asarray(cells)
    return np.array([not ((cells <= c).all(axis=1) & (cells != c).any(axis=1)).any() for c in cells], dtype=bool)


def neighbours(cells: np.ndarray) -> list[tuple[int, int]]:
    """(lower cell, cell) by index: the lower at or below on every axis, a cell being its own."""
    cells = np.asarray(cells)
    out = []
    for i, c in enumerate(cells):
        out += [(int(j), i) for j in np.flatnonzero((cells <= c).all(axis=1))]
    return out


def shared(a: Iterable[int], b: Iterable[int]) -> int:
    return sum(x == y for x, y in zip(a, b, strict=True))


def slide_to_face(cell: Sequence[int]) -> tuple[int, ...]:
    """The cell moved along the diagonal until some axis is 1."""
    least = min(cell) - 1
    return tuple(int(x) - least for x in cell)


def lower_faces(shape: Sequence[int]) -> np.ndarray:
    """All cells of a box that touch a lower face: the most a relaxed frontier can have."""
    grid = np.stack(np.meshgrid(*[np.arange(1, m + 1) for m in shape], indexing="ij"), axis=-1).reshape(-1, len(shape))
    return grid[(grid == 1).any(axis=1)]


def relaxed_bound(shape: Sequence[int]) -> int:
    whole, inner = 1, 1
    for m in shape:
        whole *= m
        inner *= m - 1
    return whole - inner


@dataclass
class Grid:
    """A grid over the points: boundaries, occupied cells, and those of the relaxed frontier.

    Unless it is ``whole``, cells that tasks could rule out are not listed, and points worse than ``better`` are not counted.
    """

    axes: list[str]
    bounds: list[list[tuple]]
    servers: int
    points_df: DataFrame
    total: int
    occupied: np.ndarray  # packed
    points: np.ndarray
    low: list[np.ndarray]  # least coordinates of the cells, an array for each axis
    relaxed: np.ndarray  # mask over occupied
    better: np.ndarray | None = None

    @property
    def shape(self) -> tuple[int, ...]:
        return tuple(len(b) + 1 for b in self.bounds)

    @property
    def assigned(self) -> DataFrame:
        return assign(self.points_df, self.axes, self.bounds)

    @property
    def cells(self) -> np.ndarray:
        """Bucket numbers of the relaxed frontier's cells."""
        return unpack(self.occupied[self.relaxed], self.shape)

    @property
    def kept(self) -> DataFrame:
        """Points of the relaxed frontier's cells, with b1..bd and ``cell``."""
        return self.located()

    def located(self, combined: bool = False) -> DataFrame:
        """The same; with ``combined`` without points that are dominated within their partition."""
        schema = with_cells(self.points_df.select(*self.axes).schema, len(self.axes))
        return self.stream(combined_batches(self.axes) if combined else iter, schema)

    def stream(self, work, schema) -> DataFrame:
        """``work`` over batches of the located points of frontier cells, as one step over the points."""
        spark = self.points_df.sparkSession
        ship(spark)
        shared = spark.sparkContext.broadcast((Batches(self.axes, self.bounds, self.better), np.sort(self.occupied[self.relaxed])))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            at, cells = shared.value

            def here() -> Iterator[pa.RecordBatch]:
                for batch in batches:
                    batch = at.keep(batch)
                    if not batch.num_rows or not len(cells):
                        continue
                    batch = at.with_cells(batch)
                    cell = batch.column(batch.num_columns - 1).to_numpy()
                    i = np.searchsorted(cells, cell)
                    yield batch.filter(pa.array(cells[np.minimum(i, len(cells) - 1)] == cell))

            yield from work(here())

        return self.points_df.select(*self.axes).mapInArrow(run, schema)


class _Cells:
    """Counts and least coordinates of the cells that a task sees."""

    def __init__(self):
        self.parts: list[tuple] = []
        self.size = 0

    def add(self, cell: np.ndarray, points: np.ndarray, low: list[np.ndarray]) -> None:
        self.parts.append(self.united(cell, points, low))
        self.size += len(self.parts[-1][0])
        if self.size > GATHERED_CELLS:
            self.merge()

    def merge(self) -> None:
        if len(self.parts) > 1:
            cell, points, *low = (np.concatenate(x) for x in zip(*((c, n, *m) for c, n, m in self.parts), strict=True))
            self.parts = [self.united(cell, points, low)]
            self.size = len(self.parts[0][0])

    @staticmethod
    def united(cell: np.ndarray, points: np.ndarray, low: list[np.ndarray]) -> tuple:
        order = np.argsort(cell, kind="stable")
        cell = cell[order]
        at = np.flatnonzero(np.append(True, cell[1:] != cell[:-1])) if len(cell) else np.empty(0, dtype=np.int64)
        least = []
        for m in low:
            if m.dtype == object:
                values, code = np.unique(m, return_inverse=True)
                least.append(values[np.minimum.reduceat(code[order], at)] if len(at) else m)
            else:
                least.append(np.minimum.reduceat(m[order], at) if len(at) else m)
        return cell[at], np.add.reduceat(points[order], at) if len(at) else points, least


def _summary(points: DataFrame, at: Batches, whole: bool) -> DataFrame:
    """(cell, points, m1..md) for each task and cell; cell -1 counts all of a task's points."""
    ship(points.sparkSession)
    axes = at.axes
    kinds = [points.schema[x].dataType for x in axes]
    schema = T.StructType([T.StructField("cell", T.LongType()), T.StructField("points", T.LongType()), *[T.StructField(f"m{k + 1}", t) for k, t in enumerate(kinds)]])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have, total, kept = _Cells(), 0, None
        for batch in batches:
            total += batch.num_rows
            batch = at.keep(batch)
            if batch.num_rows:
                kept = batch.schema
                have.add(at.located(batch)[1], np.ones(batch.num_rows, dtype=np.int64), columns_of(batch, axes))
        have.merge()
        names = ["cell", "points", *[f"m{k + 1}" for k in range(len(axes))]]
        if have.parts:
            cell, count, low = have.parts[0]
            if not whole:
                left = ~coarsely_above(unpack(cell, at.shape), at.shape)
                cell, count, low = cell[left], count[left], [m[left] for m in low]
            types = [kept.field(kept.get_field_index(x)).type for x in axes]
            made = pa.RecordBatch.from_arrays([pa.array(cell), pa.array(count), *[pa.array(m, type=t) for m, t in zip(low, types, strict=True)]], names=names)
            for i in range(0, made.num_rows, 10_000):
                yield made.slice(i, 10_000)
            yield pa.RecordBatch.from_arrays([pa.array([-1]), pa.array([total]), *[pa.nulls(1, t) for t in types]], names=names)

    return points.select(*axes).mapInArrow(run, schema)


def build_grid(points: DataFrame, axes: Sequence[str], bounds: list[list[tuple]], servers: int, *, whole: bool = True, better: np.ndarray | None = None, listed: int = LISTED_CELLS) -> Grid:
    """Locate and summarise in one pass, and find the relaxed frontier; no shuffle of the data."""
    shape = tuple(len(b) + 1 for b in bounds)
    if float(np.prod([float(m) for m in shape])) >= 2.0**62:
        raise TooManyCells(f"cells of a grid of {shape} can't be numbered in 62 bits")
    d = len(axes)
    at = Batches(axes, bounds, None if whole else better)
    summary = _summary(points, at, whole).groupBy("cell").agg(F.sum("points").alias("points"), *[F.min(f"m{k + 1}").alias(f"m{k + 1}") for k in range(d)])
    if float(np.prod([float(m) for m in shape])) > listed:  # else the grid itself bounds the list
        summary = cut(summary)
        if summary.count() > listed + 1:
            raise TooManyCells(f"more than {listed} cells of a grid of {shape} to list")
    table = summary.toArrow().sort_by("cell")
    cell = table.column("cell").to_numpy()
    counts = table.column("points").to_numpy()
    low = columns_of(pa.RecordBatch.from_arrays([table.column(f"m{k + 1}").combine_chunks() if table.num_rows else pa.array([], type=table.schema.field(f"m{k + 1}").type) for k in range(d)], names=[str(k) for k in range(d)]).slice(1 if len(cell) and cell[0] < 0 else 0), [str(k) for k in range(d)])
    total = int(counts[0]) if len(cell) and cell[0] < 0 else 0
    if len(cell) and cell[0] < 0:
        cell, counts = cell[1:], counts[1:]
    relaxed = relaxed_frontier(unpack(cell, shape), shape)
    return Grid(list(axes), bounds, servers, points, total, cell, counts, low, relaxed, at.better)
