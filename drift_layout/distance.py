"""Distance between queries and workloads, and the drift threshold of a log.

The gap of two queries is the largest difference of any of their bounds, in
fractions of the domain.  Two workloads are similar within ``delta`` when every
past query can be given an equal share of the future ones, each within
``delta``: a matching with capacities.
"""

from __future__ import annotations

from collections import deque

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .domain import Domain
from .workload import Workload


MOST_QUERIES = 100_000


def query_gap(lo1, hi1, lo2, hi2, length=1.0):
    """Gap of boxes (broadcasts over leading axes)."""
    lo = np.abs(np.asarray(lo1, float) - lo2) / length
    hi = np.abs(np.asarray(hi1, float) - hi2) / length
    return np.maximum(lo, hi).max(axis=-1)


def gap_column(lo1, hi1, lo2, hi2):
    """Array-column form of the gap."""
    side = lambda a, b: F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y)))
    return F.greatest(side(lo1, lo2), side(hi1, hi2))


def clipped(w: Workload, domain: Domain) -> tuple[np.ndarray, np.ndarray]:
    """Bounds with unbounded sides at the domain's edge, so that two of them differ by nothing."""
    return np.clip(w.lo, domain.lo, domain.hi), np.clip(w.hi, domain.lo, domain.hi)


def gap_matrix(past: Workload, future: Workload, domain: Domain) -> np.ndarray:
    lo1, hi1 = clipped(past, domain)
    lo2, hi2 = clipped(future, domain)
    return query_gap(lo1[:, None], hi1[:, None], lo2[None], hi2[None], domain.length)


def gaps(past: DataFrame, future: DataFrame, limit: float | None = None) -> DataFrame:
    """(i, j, gap) of all pairs of two workload frames, or of those within ``limit``; a matrix by definition, so the second has ``MOST_QUERIES`` rows at most."""
    if future.limit(MOST_QUERIES + 1).count() > MOST_QUERIES:
        raise ValueError(f"more than {MOST_QUERIES} queries for a matrix of gaps")
    a = past.select(F.col("query_id").alias("i"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1"))
    b = future.select(F.col("query_id").alias("j"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    out = a.crossJoin(F.broadcast(b)).select("i", "j", gap_column(F.col("lo1"), F.col("hi1"), F.col("lo2"), F.col("hi2")).alias("gap"))
    return out if limit is None else out.where(F.col("gap") <= limit)


def matching(allowed: np.ndarray, capacity: int) -> list[list[int]] | None:
    """Give each column to an allowed row, at most ``capacity`` a row; None if some column is left over."""
    n, m = allowed.shape
    near = [np.flatnonzero(allowed[:, j]) for j in range(m)]
    held: list[list[int]] = [[] for _ in range(n)]
    for j in range(m):
        # shortest alternating path from column j to a row with room
        came, queue, end = {}, deque([j]), None
        while queue and end is None:
            c = queue.popleft()
            for r in near[c]:
                if r in came:
                    continue
                came[r] = c
                if len(held[r]) < capacity:
                    end = r
                    break
                queue.extend(held[r])
        if end is None:
            return None
        r = end
        while True:
            c = came[r]
            old = next((x for x in range(n) if c in held[x]), None)
            held[r].append(c)
            if c == j:
                break
            held[old].remove(c)
            r = old
    return held


def _capacity(n_past: int, n_future: int) -> int:
    if not n_past or n_future % n_past:
        raise ValueError(f"the future ({n_future} queries) must be a multiple of the past ({n_past})")
    return n_future // n_past


def similar(past: Workload, future: Workload, delta: float, domain: Domain) -> bool:
    """Are the workloads similar within ``delta``?"""
    k = _capacity(len(past), len(future))
    return matching(gap_matrix(past, future, domain) <= delta, k) is not None


def bottleneck(past: Workload, future: Workload, domain: Domain) -> float:
    """Least threshold that makes the workloads similar: binary search over the gaps that occur."""
    k = _capacity(len(past), len(future))
    gap = gap_matrix(past, future, domain)
    values = np.unique(gap)
    lo, hi = 0, len(values) - 1
    while lo < hi:
        mid = (lo + hi) // 2
        if matching(gap <= values[mid], k) is not None:
            hi = mid
        else:
            lo = mid + 1
    return float(values[lo])


def halves(log: DataFrame) -> DataFrame:
    """The log with ``half`` 1 or 2 by time; of an odd log the oldest query is dropped (half 0)."""
    ordered = W.orderBy("log_ts", "query_id")
    n = F.count("*").over(W.partitionBy())
    place = F.row_number().over(ordered) - F.pmod(n, F.lit(2))
    return log.withColumn("half", F.when(place < 1, 0).otherwise(F.when(place <= F.floor(n / 2), 1).otherwise(2)).cast("int"))


def estimate_delta(log: Workload | DataFrame, domain: Domain) -> float:
    """The threshold between the older and the newer half of a query log."""
    w = Workload.from_df(log) if isinstance(log, DataFrame) else log
    order = np.arange(len(w)) if w.ts is None else np.lexsort((w.ids, np.array(w.ts, "datetime64[us]")))
    order = order[len(order) % 2:]
    half = len(order) // 2
    if not half:
        return 0.0
    return bottleneck(w.take(order[:half]), w.take(order[half:]), domain)
