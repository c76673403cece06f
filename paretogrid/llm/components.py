"""Connected components of a links table.

Each task first contracts its own share of the links (at most about ``TASK_LINKS``) to one
link from each node to the least node it reaches there.  If that took several tasks, star
contractions over all of them follow until nothing changes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..functions.runtime import cut, ship

#: Links that a task contracts in memory, about.
TASK_LINKS = 500_000


def _state(edges: DataFrame) -> tuple:
    r = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    return r[0], r[1]


def _larger_to_least(edges: DataFrame) -> DataFrame:
    """Each node hands the least of itself and its neighbours to its larger neighbours."""
    both = edges.union(edges.select(F.col("b"), F.col("a"))).toDF("a", "b")
    least = both.groupBy("a").agg(F.least(F.first("a"), F.min("b")).alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _smaller_to_least(edges: DataFrame) -> DataFrame:
    """Each node hands the least of its smaller neighbours to the others and to itself."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    return down.join(least, "a").select("b", "m").toDF("a", "b").union(least.toDF("a", "b"))


def least_reached(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, least node of each one's component) of links held in memory."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(nodes))
    while True:
        low, high = np.minimum(root[x], root[y]), np.maximum(root[x], root[y])
        open_ = low < high
        if not open_.any():
            return nodes, nodes[root]
        np.minimum.at(root, high[open_], low[open_])
        while True:  # point every node at the end of its chain
            further = root[root]
            if (further == root).all():
                break
            root = further


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held = [(b.column(0).to_numpy(), b.column(1).to_numpy()) for b in batches if b.num_rows]
    if held:
        nodes, root = least_reached(*(np.concatenate(x) for x in zip(*held, strict=True)))
        moved = nodes != root
        nodes, root = nodes[moved], root[moved]
        for k in range(0, len(nodes), 10_000):
            yield pa.RecordBatch.from_arrays([pa.array(nodes[k : k + 10_000]), pa.array(root[k : k + 10_000])], names=["a", "b"])


def components(links: DataFrame, *, task_links: int = TASK_LINKS) -> DataFrame:
    """(node, least node of its component) for every node of ``links`` (columns a, b).

    A hub of any degree is handled by aggregates and joins that combine before the
    shuffle or can be split; no component is gathered in one place.
    """
    ship(links.sparkSession)
    given = cut(links.select("a", "b").where("a <> b"))
    tasks = max(1, -(-given.count() // task_links))
    edges = cut(given.coalesce(tasks).mapInArrow(_contract, "a bigint, b bigint"))
    before = None
    while tasks > 1:  # each round brings every node nearer to its least, so this ends
        now = _state(edges)
        if now == before or now[0] == 0:
            break
        before = now
        edges = cut(_smaller_to_least(_larger_to_least(edges)).where("a <> b").distinct())
    roots = edges.select(F.col("b").alias("a"), F.col("b")).distinct()
    return edges.union(roots).toDF("node", "root")
