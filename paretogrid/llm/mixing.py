"""Mixing sources to target weights by entropy balancing.

Each document gets a rate exp(sum of the multipliers of its constraints), the weights
of least relative entropy (per word) that meet every word target.  The multipliers
solve the convex dual by Newton steps; each step takes its gradient and Hessian from
one distributed aggregate over the cells, a cell being all documents with the same
constraint memberships.  Rates are then rounded to whole copies: within each shard of a
source, documents are visited from the longest to the shortest and the words still owed
are carried along, so a shard ends within its shortest documents of its target, unless
one document is most of it.

State on the driver: the constraint totals and multipliers, at most ``MAX_CONSTRAINTS``
(checked).  A source of any size is split into shards of about ``SHARD_ROWS`` rows, by a
hash of the id; ids that repeat more often than that are split by row.

Defined results: a null text has size 0; null is a source like any other and comes
last; sources of size 0 get target 0; repeated document rows are separate documents; an
empty table gives an empty mix.  Reruns agree: sums are of integers, order is by hash.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F, types as T

from ..functions.runtime import cut
from .base import map_texts
from .textkernel import SPACED, tokenize

MAX_CONSTRAINTS = 100_000
SHARD_ROWS = 4_000
MAX_COPIES = 3


def word_sizes(docs: DataFrame, *, text: str = "text", keep: Sequence[str] = ("doc_id", "source")) -> DataFrame:
    """``keep`` columns and ``size``, the number of words."""

    def make():
        return lambda data, at: [tokenize(data, at, SPACED).counts]

    return map_texts(docs, text, keep, "size bigint", make)


def capped_shares(sizes: Sequence[int], weights: Sequence[float], cap: float) -> list[float]:
    """Split the total size by weight; no share above ``cap`` times its size, the excess shared again."""
    left, active, share = float(sum(sizes)), list(range(len(sizes))), [0.0] * len(sizes)
    while active:
        w = math.fsum(weights[i] for i in active)
        over = [i for i in active if left * weights[i] / w > cap * sizes[i]]
        if not over:
            for i in active:
                share[i] = left * weights[i] / w
            break
        for i in over:
            share[i] = float(cap * sizes[i])
        left -= math.fsum(share[i] for i in over)
        active = [i for i in active if i not in set(over)]
    return share


def solve_multipliers(cells: DataFrame, members: str, mass: str, targets: dict[int, float], *, steps: int = 60, tolerance: float = 1e-12) -> dict[int, float]:
    """Multipliers with sum over cells of mass * exp(sum of members' multipliers) = target.

    ``cells``: an array of constraint numbers (``members``) and the words of the cell.
    """
    if len(targets) > MAX_CONSTRAINTS:
        raise ValueError(f"more than {MAX_CONSTRAINTS} constraints")
    ids = sorted(targets)
    place = {c: i for i, c in enumerate(ids)}
    goal = np.array([targets[c] for c in ids])
    value = np.zeros(len(ids))
    spark = cells.sparkSession
    schema = T.StructType([T.StructField("c", T.IntegerType()), T.StructField("v", T.DoubleType())])
    base = cells.select(F.monotonically_increasing_id().alias("cell"), F.col(members).alias("m"), F.col(mass).cast("double").alias("mass"))
    flat = base.select("cell", "mass", F.explode("m").alias("c"), F.col("m"))
    for _ in range(steps):
        current = F.broadcast(spark.createDataFrame([(c, float(v)) for c, v in zip(ids, value, strict=True)], schema))
        tilted = flat.join(current, "c").groupBy("cell", "mass", "m").agg((F.first("mass") * F.exp(F.sum("v"))).alias("t"))
        pairs = tilted.select("t", F.explode("m").alias("a"), "m").select("t", "a", F.explode("m").alias("b")).groupBy("a", "b").agg(F.sum("t").alias("h")).collect()
        diagonal, off = np.zeros(len(ids)), {}
        for r in pairs:
            if r.a in place and r.b in place:
                if r.a == r.b:
                    diagonal[place[r.a]] += r.h
                else:
                    off[place[r.a], place[r.b]] = r.h
        gradient = diagonal - goal
        live = diagonal > 0
        miss = np.max(np.abs(gradient[live]) / np.maximum(goal[live], 1.0), initial=0.0)
        if miss < tolerance:
            break
        if off:
            hessian = np.diag(np.where(live, diagonal, 1.0))
            for (i, j), h in off.items():
                hessian[i, j] = h
            step = np.linalg.lstsq(hessian, np.where(live, gradient, 0.0), rcond=None)[0]
        else:
            step = np.where(live, gradient / np.where(live, diagonal, 1.0), 0.0)
        value = value - np.clip(step, -2.0, 2.0)
    else:
        if miss > 1e-6:
            raise ValueError(f"the multipliers do not converge: a target is missed by {miss:.2g} of itself after {steps} steps; the targets may contradict each other")
    return {c: float(v) for c, v in zip(ids, value, strict=True)}


def whole_copies(sizes: Sequence[int], rates: Sequence[float], cap: int) -> list[int]:
    """Copies of documents given from the longest to the shortest.

    Each takes its rate with the words still owed carried along, but no more than are
    left to take and no fewer than the shorter ones could not make up for.
    """
    rest, left, owed, out = sum(sizes), sum(r * s for r, s in zip(rates, sizes, strict=True)), 0.0, []
    for s, rate in zip(sizes, rates, strict=True):
        rest -= s
        if not s:
            out.append(min(cap, int(rate + 1e-9)))
            continue
        owed += rate * s
        most, least = math.floor(left / s + 1e-9), max(0, math.ceil((left - cap * rest) / s - 1e-9))
        c = int(owed / s + 0.5) if owed > 0 else 0
        c = int(left / s + 0.5) if least > most else min(max(c, least), most)
        c = min(max(c, 0), cap)
        out.append(c)
        owed -= c * s
        left -= c * s
    return out


def _round_shard(rows: pd.DataFrame, cap: int) -> pd.DataFrame:
    rows = rows.sort_values(["size", "h", "tie"], ascending=[False, True, True], kind="stable")
    rows["copies"] = np.array(whole_copies(rows["size"].tolist(), rows["rate"].tolist(), cap), dtype=np.int64)
    return rows


def mix_sources(
    sized: DataFrame,
    *,
    source: str = "source",
    size: str = "size",
    row_id: str = "doc_id",
    weights: Sequence[float] = (1, 2, 3),
    cap: int = MAX_COPIES,
    shard_rows: int = SHARD_ROWS,
) -> DataFrame:
    """The rows of ``sized`` with source_size, target, copies and taken (copies * size).

    Sources in code-point order, null last, take ``weights`` in turn.
    """
    sized = cut(sized)
    totals = sized.groupBy(source).agg(F.sum(size).cast("bigint").alias("words"), F.count("*").alias("rows"))
    found = totals.limit(MAX_CONSTRAINTS + 1).collect()
    if len(found) > MAX_CONSTRAINTS:
        raise ValueError(f"more than {MAX_CONSTRAINTS} sources")
    found.sort(key=lambda r: (r[0] is None, r[0] or ""))
    words = [int(r["words"] or 0) for r in found]
    target = capped_shares(words, [weights[i % len(weights)] for i in range(len(found))], cap)
    spark = sized.sparkSession
    number = T.StructType([T.StructField("src", T.StringType()), T.StructField("c", T.IntegerType()), T.StructField("source_size", T.LongType()), T.StructField("target", T.DoubleType())])
    table = F.broadcast(spark.createDataFrame([(r[0], i, words[i], target[i]) for i, r in enumerate(found)], number))
    cells = totals.join(table, totals[source].eqNullSafe(table["src"])).select(F.array("c").alias("members"), "words")
    lam = solve_multipliers(cells, "members", "words", dict(enumerate(target)))
    rated = T.StructType([*number.fields, T.StructField("rate", T.DoubleType()), T.StructField("shards", T.LongType())])
    rates = [min(float(cap), round(math.exp(lam[i]), 12)) if words[i] else 1.0 for i in range(len(found))]
    rows = [(r[0], i, words[i], target[i], rates[i], max(1, -(-r["rows"] // shard_rows))) for i, r in enumerate(found)]
    sources = F.broadcast(spark.createDataFrame(rows, rated))
    kept = sized.columns
    # An id of more rows than a shard holds, null included, is dealt by row: its rows are told apart by their place in the kept table.
    many = cut(sized.groupBy(F.col(row_id).alias("many")).agg(F.count("*").alias("n")).where(F.col("n") > shard_rows).select("many", F.lit(True).alias("dealt")))
    place, dealt = F.monotonically_increasing_id(), F.lit(None).cast("boolean")
    numbered = sized.select(*[F.col(c).alias(f"k{i}") for i, c in enumerate(kept)], place.alias("place"))
    at = {c: F.col(f"k{i}") for i, c in enumerate(kept)}
    if many.limit(1).count():  # at most a row for each ``shard_rows`` rows
        numbered, dealt = numbered.join(F.broadcast(many), at[row_id].eqNullSafe(F.col("many")), "left"), F.col("dealt")
    h = F.xxhash64(at[row_id].cast("string"), F.lit(17))
    work = numbered.join(sources, at[source].eqNullSafe(F.col("src"))).select(
        *[at[c].alias(c) for c in kept],
        "source_size",
        "target",
        "rate",
        F.when(dealt, F.xxhash64(h, F.col("place"))).otherwise(h).alias("h"),
        F.coalesce(at[row_id].cast("string"), F.lit("")).alias("tie"),
        "shards",
    )
    work = work.withColumn("shard", F.pmod(F.col("h"), F.col("shards"))).drop("shards")
    out = T.StructType([*[work.schema[c] for c in kept], work.schema["source_size"], work.schema["target"], T.StructField("copies", T.LongType())])
    order = [*kept, "source_size", "target", "copies"]
    done = work.groupBy(source, "shard").applyInPandas(lambda rows: _round_shard(rows, cap)[order], out)
    return done.withColumn("taken", F.col("copies") * F.col(size))
