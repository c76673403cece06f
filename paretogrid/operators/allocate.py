"""Placing cells and groups on servers."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Sequence


def round_robin(n: int, servers: int) -> list[int]:
    """Owners of n cells, as even as can be."""
    return [i % servers for i in range(n)]


def at_random(groups: Sequence[str], servers: int, seed: int = 0) -> list[int]:
    """A server for each group by a seeded hash: random, and the same when a task is retried."""
    return [int(hashlib.md5(f"{seed}/{g}".encode()).hexdigest()[:8], 16) % servers for g in groups]


def constants(sizes: Sequence[int], servers: int, n: int) -> tuple[float, float]:
    """c1 = largest group * P / n and c2 = total / n."""
    if not n:
        return 0.0, 0.0
    return max(sizes, default=0) * servers / n, sum(sizes) / n


def first_fit(sizes: Sequence[int], servers: int, n: int, c: float | None = None) -> list[int]:
    """Each group to the first server that holds at most c * n / P.

    Servers fill in order, so the search goes on from where it last ended.
    """
    c = max(constants(sizes, servers, n)) if c is None else c
    limit, loads, out, at = c * n / servers, [0] * servers, [], 0
    for size in sizes:
        while loads[at] > limit:
            at += 1
            if at == servers:
                raise ValueError("no server left: c is too small")
        out.append(at)
        loads[at] += size
    return out


def buckets_for(method: str, servers: int, d: int, log_base: float = 2.0) -> int:
    """Buckets on each axis: P, ceil(P log P) or floor(P^(1/(d-1)))."""
    if method == "random":
        return max(1, math.ceil(servers * math.log(servers, log_base))) if servers > 1 else 1
    if method == "replicate":
        return servers if d < 2 else max(1, math.floor(servers ** (1 / (d - 1)) + 1e-9))
    return max(1, servers)
