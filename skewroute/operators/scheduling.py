"""Largest-first greedy placement of items on instances.

Items go, heaviest first, each to the currently lightest instance. Ties have a
total order (heavy keys before buckets, then smaller ids; smaller instance
numbers), so that the driver's heap, SQL and any rerun agree. The number of items is
that of buckets and heavy keys, not that of keys: a driver-side heap does.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterable, Sequence
from dataclasses import dataclass
from itertools import product

HEAVY, BUCKET = 0, 1


@dataclass(frozen=True)
class Item:
    kind: int
    id: int
    load: float


def greedy_schedule(items: Iterable[Item], k: int, zero_buckets: str = "lightest") -> tuple[dict[tuple[int, int], int], list[float]]:
    """Instance of each (kind, id), and the loads.

    ``zero_buckets``: buckets without load all go to one lightest instance
    ("lightest"), or ties also look at how many items an instance has ("spread").
    """
    heap = [(0, 0, j) for j in range(k)]
    at: dict[tuple[int, int], int] = {}
    loads: list[float] = [0] * k
    for x in sorted(items, key=lambda x: (-x.load, x.kind, x.id)):
        load, count, j = heapq.heappop(heap)
        at[x.kind, x.id] = j
        loads[j] = load + x.load
        heapq.heappush(heap, (loads[j], count + 1 if zero_buckets == "spread" else 0, j))
    return at, loads


def brute_force(loads: Sequence[float], k: int) -> float:
    """The least makespan, by trying every placement (tiny inputs only)."""
    best = float("inf")
    for where in product(range(k), repeat=len(loads)):
        sums = [0.0] * k
        for x, j in zip(loads, where, strict=True):
            sums[j] += x
        best = min(best, max(sums))
    return best


def schedule_sql(items: str, out: str, load: str = "BIGINT") -> str:
    """Recursive SQL for the same schedule, as two relations.

    ``items(c, k, kind, id, load)`` holds one problem for each c; ``out`` gets their
    instances (and starts with a row of rn = 0 for each c).
    """
    return f"""
{items}_ranked AS (
  SELECT *, row_number() OVER (PARTITION BY c ORDER BY load DESC, kind, id) AS rn FROM {items}
), {out} AS (
  SELECT c, CAST(0 AS BIGINT) AS rn, CAST(-1 AS BIGINT) AS kind, CAST(-1 AS BIGINT) AS id, CAST(0 AS {load}) AS load, CAST(-1 AS BIGINT) AS instance,
    list_transform(range(0, k), lambda x: CAST(0 AS {load})) AS loads
  FROM (SELECT DISTINCT c, k FROM {items})
  UNION ALL
  SELECT p.c, r.rn, CAST(r.kind AS BIGINT), CAST(r.id AS BIGINT), CAST(r.load AS {load}), CAST(list_position(p.loads, list_min(p.loads)) - 1 AS BIGINT),
    list_transform(p.loads, lambda x, i: CAST(CASE WHEN i = list_position(p.loads, list_min(p.loads)) THEN x + r.load ELSE x END AS {load}))
  FROM {out} p JOIN {items}_ranked r ON r.c = p.c AND r.rn = p.rn + 1
)"""
