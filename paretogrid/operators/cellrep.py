"""Frontier by copying neighbour cells, in one round.

Each cell of the relaxed frontier has an owner; the owner also gets every frontier cell
at or below it and reports the survivors of the cells it owns.  Since a server takes one
frontier of all it holds, extra rows can only remove points that are truly dominated.

``minima_2d`` ships no copies in two dimensions: proper neighbours share exactly one
bucket there, and their least coordinates decide.  ``shared_two`` does the same in more
dimensions for neighbours that share one bucket and copies those that share two or more.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .allocate import round_robin
from .cells import Grid
from .kernels import local_frontier
from .routing import Routes, routes, send, ship

#: Frontier cells whose neighbours are found one by one; with more, a server's cells are taken as the box they span.
EXACT_CELLS = 20_000
_BLOCK = 4_000_000


def lower_neighbours(cells: np.ndarray, least_shared: int = 1) -> list[tuple[int, int]]:
    """(lower, cell) by index, the lower sharing at least so many buckets; itself included."""
    out = []
    for i, c in enumerate(cells):
        below = np.flatnonzero((cells <= c).all(axis=1) & ((cells == c).sum(axis=1) >= least_shared))
        out += [(int(j), i) for j in below]
    return out


def servers_above(cells: np.ndarray, owner: np.ndarray, servers: int, least_shared: int = 1, exact: int = EXACT_CELLS) -> np.ndarray:
    """Which servers need each cell (cells x servers): those that own a cell it is a lower neighbour of.

    Cells at or below share a bucket anyway, as none of a relaxed frontier is strictly
    below another.  With more than ``exact`` cells a server needs all below the upper
    corner of its own: more copies, and the same answer.
    """
    n, d = cells.shape if len(cells) else (0, 0)
    out = np.zeros((n, servers), dtype=bool)
    if not n:
        return out
    order = np.argsort(owner, kind="stable")
    used, first = np.unique(owner[order], return_index=True)
    above = cells[order]
    if n > exact:
        above, first = np.maximum.reduceat(above, first, axis=0), np.arange(len(used))
        least_shared = 0
    step = max(1, _BLOCK // len(above))
    for a in range(0, n, step):
        block = cells[a : a + step]
        hit = np.ones((len(block), len(above)), dtype=bool)
        same = np.zeros((len(block), len(above)), dtype=np.int8)
        for k in range(d):
            hit &= block[:, None, k] <= above[None, :, k]
            if least_shared > 1:
                same += block[:, None, k] == above[None, :, k]
        if least_shared > 1:
            hit &= same >= least_shared
        out[a : a + step, used] = np.logical_or.reduceat(hit, first, axis=1)
    out[np.arange(n), owner] = True
    return out


def _ship_and_decide(grid: Grid, table: Routes, combined: bool) -> tuple[DataFrame, list[DataFrame]]:
    sent = send(grid, table, combined)
    decided = local_frontier(ship(sent, grid.servers), grid.axes, ("server",))
    return decided.where("home").select(*grid.axes), [sent]


def _replicated(grid: Grid, least_shared: int, limits, combined: bool) -> tuple[DataFrame, list[DataFrame]]:
    cells = grid.cells
    owner = np.array(round_robin(len(cells), grid.servers), dtype=np.int64)
    need = servers_above(cells, owner, grid.servers, least_shared)
    at, server = np.nonzero(need)
    return _ship_and_decide(grid, routes(grid, at, server, owner[at] == server, limits), combined)


def cell_replicate(grid: Grid, *, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """(frontier, shipped rows)."""
    return _replicated(grid, 1, None, combined)


def _least_below(sub: np.ndarray, rank: np.ndarray, none: int) -> np.ndarray:
    """For each point of ``sub`` the least rank of the points strictly below it on every axis."""
    s, d = sub.shape
    if d == 0:
        return np.full(s, none)
    places = np.stack([np.unique(sub[:, k], return_inverse=True)[1] for k in range(d)], axis=1)
    size = [int(places[:, k].max()) + 2 for k in range(d)]
    if float(np.prod([float(x) for x in size])) <= 2 * _BLOCK:
        table = np.full(size, none, dtype=np.int64)
        np.minimum.at(table, tuple((places + 1).T), rank)
        for k in range(d):
            np.minimum.accumulate(table, axis=k, out=table)
        return table[tuple(places.T)]
    out = np.full(s, none)
    step = max(1, _BLOCK // s)
    for a in range(0, s, step):
        below = np.ones((len(places[a : a + step]), s), dtype=bool)
        for k in range(d):
            below &= places[None, :, k] < places[a : a + step, None, k]
        out[a : a + step] = np.where(below, rank[None, :], none).min(axis=1)
    return out


def thresholds(grid: Grid) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each axis k: which frontier cells have a limit, and the limits.

    A limit is the least coordinate k of the lower frontier cells that share exactly axis
    k.  Two points of such cells differ on the other axes in the right direction, so a
    point at or above the limit is dominated.
    """
    cells, out = grid.cells, []
    d = len(grid.axes)
    for k in range(d):
        low = grid.low[k][grid.relaxed]
        values, rank = np.unique(low, return_inverse=True)
        best = np.full(len(cells), len(values))
        if len(cells):
            order = np.argsort(cells[:, k], kind="stable")
            others = [a for a in range(d) if a != k]
            for own in np.split(order, np.flatnonzero(np.diff(cells[order, k])) + 1):
                if len(own) > 1:
                    best[own] = _least_below(cells[own][:, others], rank[own], len(values))
        has = best < len(values)
        limit = values[np.where(has, best, 0)] if len(values) else low
        out.append((has, limit))
    return out


def minima_2d(grid: Grid, *, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """Two dimensions without copies: (frontier, shipped rows)."""
    if len(grid.axes) != 2:
        raise ValueError("two dimensions only")
    cells = grid.cells
    owner = np.array(round_robin(len(cells), grid.servers), dtype=np.int64)
    return _ship_and_decide(grid, routes(grid, np.arange(len(cells)), owner, np.ones(len(cells), dtype=bool), thresholds(grid)), combined)


def shared_two(grid: Grid, *, combined: bool = True) -> tuple[DataFrame, list[DataFrame]]:
    """Minima for neighbours sharing one bucket, copies for those sharing two or more."""
    return _replicated(grid, 2, thresholds(grid), combined)
