"""Balanced frontier in three dimensions, in one round.

Neighbours that share one bucket are settled by broadcast minima.  Those that share two,
the collinear ones, ship data.  Frontier cells are put in groups with little data each:
a cell whose lower collinear neighbours all lie in one plane is interior and joins that
plane's group; the others are corners, grouped by the lines they form.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from .allocate import at_random, constants, first_fit
from .cellrep import _ship_and_decide, thresholds
from .cells import Grid
from .routing import routes


@dataclass
class Runs:
    """Cells that differ on one axis only, in its order: a run is a line of collinear cells."""

    order: np.ndarray  # places of the cells
    first: np.ndarray  # start of each run, one more than runs

    @property
    def run(self) -> np.ndarray:
        """The run of each cell in order."""
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    @property
    def place(self) -> np.ndarray:
        """Each cell's place within its run, in order."""
        return np.arange(len(self.order)) - self.first[self.run]


def runs_of(cells: np.ndarray, axis: int, only: np.ndarray | None = None) -> Runs:
    """Runs along an axis of the cells, or of some of them."""
    own = np.arange(len(cells)) if only is None else np.flatnonzero(only)
    a, b = (k for k in range(3) if k != axis)
    c = cells[own].reshape(-1, 3)
    order = np.lexsort((c[:, axis], c[:, b], c[:, a]))
    c = c[order]
    fresh = np.append(True, (c[1:, a] != c[:-1, a]) | (c[1:, b] != c[:-1, b])) if len(c) else np.empty(0, dtype=bool)
    return Runs(own[order], np.append(np.flatnonzero(fresh), len(c)))


def collinear(cells: np.ndarray) -> list[tuple[int, int, int]]:
    """(lower cell, cell, axis on which they differ), sharing exactly the two other buckets: all pairs, for looking at."""
    out = []
    for k in range(3):
        r = runs_of(cells, k)
        for u, v in zip(r.first[:-1].tolist(), r.first[1:].tolist(), strict=True):
            own = r.order[u:v].tolist()
            out += [(own[a], own[b], k) for b in range(len(own)) for a in range(b)]
    return out


class Groups:
    """Groups of the frontier's cells and the parts they come from."""

    def __init__(self, cells: np.ndarray):
        self.cells = cells = np.asarray(cells, dtype=np.int64).reshape(-1, 3)
        n = len(cells)
        self.runs = [runs_of(cells, k) for k in range(3)]
        #: Does a cell have a lower collinear neighbour along each axis, and an upper one?
        self.moves, self.upper = np.zeros((n, 3), dtype=bool), np.zeros(n, dtype=bool)
        for k, r in enumerate(self.runs):
            self.moves[r.order, k] = r.place > 0
            self.upper[r.order] |= r.place < np.diff(r.first)[r.run] - 1
        # Neighbours along axis k lie in the planes of the two other axes: one plane holds them all unless all three axes occur.
        self._corner = self.moves.all(axis=1)
        #: Of each axis along which lines run: those of corner cells, of two cells at least.
        self.line_runs = {}
        on, ends = np.full((n, 3), -1), np.ones(n, dtype=bool)
        for k in range(3):
            r = runs_of(cells, k, self._corner)
            size = np.diff(r.first)[r.run]
            on[r.order, k] = np.where(size > 1, r.run, -1)
            ends[r.order] &= (size < 2) | (r.place == 0) | (r.place == size - 1)
            self.line_runs[k] = r
        self._border = self._corner & ends
        # A cell's group: the plane it is interior to, else the first of its lines, else itself.
        plane = np.argmin(self.moves, axis=1)
        first = np.where(on[:, 2] >= 0, 2, np.where(on[:, 1] >= 0, 1, np.where(on[:, 0] >= 0, 0, -1)))
        name = np.zeros((n, 4), dtype=np.int64)  # kind (interior, line, single), then what tells groups of a kind apart
        if n:
            inner, lined = ~self._corner, self._corner & (first >= 0)
            name[inner, 1] = cells[np.flatnonzero(inner), plane[inner]]
            for k in range(3):
                own = lined & (first == k)
                fixed = [a for a in range(3) if a != k]
                name[own] = np.column_stack([np.ones(own.sum()), np.full(own.sum(), 2 - k), cells[own][:, fixed]]).astype(np.int64)
            alone = self._corner & (first < 0)
            name[alone] = np.column_stack([np.full(alone.sum(), 2), cells[alone]])
        self.keys, self.number = np.unique(name, axis=0, return_inverse=True) if n else (name, np.empty(0, dtype=np.int64))
        self.number = self.number.reshape(-1)

    @staticmethod
    def _named(key) -> tuple:
        kind, *rest = (int(x) for x in key)
        return ("interior", rest[0]) if kind == 0 else ("line", *rest) if kind == 1 else ("single", *rest)

    @property
    def names(self) -> list[tuple]:
        return [self._named(k) for k in self.keys]

    @property
    def interior(self) -> np.ndarray:
        """Which groups are those of planes."""
        return self.keys[:, 0] == 0

    @property
    def group(self) -> list[tuple]:
        names = self.names
        return [names[i] for i in self.number]

    @property
    def corner(self) -> list[bool]:
        return self._corner.tolist()

    @property
    def border(self) -> list[bool]:
        return self._border.tolist()

    @property
    def planes(self) -> list[list[int]]:
        """Axes of the planes a cell is interior to."""
        return [[k for k in range(3) if not m[k]] for m in self.moves.tolist()]

    @property
    def edges(self) -> list[tuple[int, int, int]]:
        return collinear(self.cells)

    @property
    def lines(self) -> dict[tuple, list[int]]:
        """(axis, fixed buckets) -> corner cells in order."""
        out = {}
        for k, r in self.line_runs.items():
            fixed = [a for a in range(3) if a != k]
            for u, v in zip(r.first[:-1].tolist(), r.first[1:].tolist(), strict=True):
                if v - u > 1:
                    out[(2 - k, *(int(x) for x in self.cells[r.order[u]][fixed]))] = r.order[u:v].tolist()
        return out

    def needs(self, lean: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """(group, cell) of all cells whose points a group needs: its own and their lower collinear neighbours.

        Within a run a group needs all cells up to its last one.  Without ``lean`` the
        groups of planes get their whole planes.
        """
        n = len(self.cells)
        groups, members = [self.number], [np.arange(n)]
        for r in self.runs:
            g, run = self.number[r.order], r.run
            order = np.lexsort((np.arange(n), g, run))
            last = np.append((run[order][1:] != run[order][:-1]) | (g[order][1:] != g[order][:-1]), True)[:n] if n else np.empty(0, dtype=bool)
            at = order[last]
            start, size = r.first[run[at]], at - r.first[run[at]]
            take = np.repeat(start - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
            groups.append(np.repeat(g[at], size))
            members.append(r.order[take])
        if not lean and n:
            plane = {int(k[1]): i for i, k in enumerate(self.keys) if k[0] == 0}
            for axis in range(3):
                to = np.array([plane.get(int(b), -1) for b in self.cells[:, axis]])
                groups.append(to[to >= 0])
                members.append(np.flatnonzero(to >= 0))
        both = np.unique(np.concatenate(groups) * max(n, 1) + np.concatenate(members))
        return both // max(n, 1), both % max(n, 1)

    def data(self, lean: bool = True) -> dict[tuple, set[int]]:
        """The same by name."""
        names, out = self.names, {}
        for g, i in zip(*(x.tolist() for x in self.needs(lean)), strict=True):
            out.setdefault(names[g], set()).add(i)
        return out


def make_groups(cells: np.ndarray) -> Groups:
    return Groups(cells)


@dataclass
class Placed:
    """Servers of groups, and what was placed."""

    servers: np.ndarray
    sizes: list[int]
    c1: float
    c2: float
    group: np.ndarray  # of each needed cell
    cell: np.ndarray


def place(groups: Groups, counts: np.ndarray, servers: int, total: int, allocate: str, seed: int = 0, lean: bool = True) -> Placed:
    """Place each group with the points of all cells it needs."""
    group, cell = groups.needs(lean)
    sizes = np.bincount(group, weights=counts[cell], minlength=len(groups.keys)).astype(np.int64).tolist() if len(cell) else []
    if allocate == "first_fit":
        servers_of = first_fit(sizes, servers, total)
    elif allocate == "random":
        servers_of = at_random(["/".join(map(str, g)) for g in groups.names], servers, seed)
    else:
        raise ValueError("allocate is first_fit or random")
    return Placed(np.array(servers_of, dtype=np.int64), sizes, *constants(sizes, servers, total), group, cell)


def axis_groups_3d(grid: Grid, allocate: str = "first_fit", seed: int = 0, *, lean: bool = True, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """(frontier, shipped rows)."""
    if len(grid.axes) != 3:
        raise ValueError("three dimensions only: with more, collinear cells and minima do not decide")
    groups = make_groups(grid.cells)
    placed = place(groups, grid.points[grid.relaxed], grid.servers, grid.total, allocate, seed, lean)
    home = groups.number[placed.cell] == placed.group
    return _ship_and_decide(grid, routes(grid, placed.cell, placed.servers[placed.group], home, thresholds(grid)), combined)
