"""Fine descriptors: several bounding boxes for each partition of any layout."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.stats import LocalStats, each
from ..plans.tree import Layout


def factors(n: int, d: int) -> list[int]:
    """``n`` tiles over d dimensions: prime factors dealt to the dimension with fewest slabs."""
    slabs, rest, p = [1] * d, n, 2
    primes = []
    while rest > 1:
        while rest % p == 0:
            primes.append(p)
            rest //= p
        p += 1
    for p in reversed(primes):
        slabs[slabs.index(min(slabs))] *= p
    return slabs


def fine(df: DataFrame, dims: list[str], n_mbr: int, packing: str = "str", by: str = "part_id") -> DataFrame:
    """(part_id, fine: array of lo, hi closed): ``n_mbr`` boxes a partition.

    ``str``: tiles of equal size, dimension after dimension; ties are broken by
    all dimensions, so row order does not matter.  ``greedy``: the box whose
    halving saves most volume is halved until there are enough.
    """
    if packing == "greedy":
        return df.select(by, *dims).groupBy(by).applyInPandas(
            lambda pdf: _greedy(pdf, dims, n_mbr, by), f"{by} int, fine array<struct<lo: array<double>, hi: array<double>>>")
    tile = F.lit(0)
    rows = df.select(by, *[F.col(d).cast("double").alias(d) for d in dims]).withColumn("_t", tile)
    for d, s in zip(dims, factors(n_mbr, len(dims)), strict=True):
        if s > 1:
            w = W.partitionBy(by, "_t").orderBy(d, *[x for x in dims if x != d])
            rows = rows.withColumn("_t", F.col("_t") * s + F.ntile(s).over(w) - 1)
    boxes = rows.groupBy(by, "_t").agg(F.array(*[F.min(d) for d in dims]).alias("lo"), F.array(*[F.max(d) for d in dims]).alias("hi"))
    return boxes.groupBy(by).agg(F.array_sort(F.collect_list(F.struct("lo", "hi"))).alias("fine"))


def _greedy(pdf, dims, n_mbr, by):
    import pandas as pd

    x = pdf[dims].to_numpy(float)
    parts = [x]
    while len(parts) < n_mbr:
        best = None
        for i, p in enumerate(parts):
            if len(p) < 2:
                continue
            span = np.ptp(p, axis=0)
            volume = np.prod(np.where(span > 0, span, 1e-12))
            for d in range(x.shape[1]):
                order = np.lexsort((*[p[:, k] for k in range(x.shape[1]) if k != d], p[:, d]))
                a, b = p[order[: len(p) // 2]], p[order[len(p) // 2:]]
                saved = volume - sum(np.prod(np.where(np.ptp(s, axis=0) > 0, np.ptp(s, axis=0), 1e-12)) for s in (a, b))
                if best is None or saved > best[0]:
                    best = saved, i, a, b
        if best is None:
            break
        parts[best[1]:best[1] + 1] = best[2:]
    return pd.DataFrame({by: [pdf[by].iloc[0]], "fine": [[{"lo": p.min(axis=0).tolist(), "hi": p.max(axis=0).tolist()} for p in parts]]})


def attach(layout: Layout, boxes: DataFrame, by: str = "part_id") -> Layout:
    """The layout with fine boxes from ``fine``; a partition without rows has none."""
    d = len(layout.dims)
    layout.fine = [(np.zeros((0, d)), np.zeros((0, d)))] * len(layout.regions)
    for r in boxes.where(F.col(by) >= 0).collect():  # one row a partition
        lo, hi = np.array([b["lo"] for b in r["fine"]]), np.array([b["hi"] for b in r["fine"]])
        layout.fine[r[by]] = lo, np.nextafter(hi, np.inf)
    return layout


def tiles(x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """``str`` tiles of rows in memory: closed boxes."""
    return _tiles(np.asarray(x, float).T, n)


def _tiles(columns: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    d = len(columns)
    parts = [columns]
    for k, s in enumerate(factors(n, d)):
        if s > 1:
            parts = [t for p in parts for t in slabs(p, k, s)]
    parts = [p for p in parts if p.shape[1]]
    return (np.array([p.min(axis=1) for p in parts]).reshape(-1, d), np.array([p.max(axis=1) for p in parts]).reshape(-1, d))


def slabs(columns: np.ndarray, k: int, s: int) -> list[np.ndarray]:
    """Rows in order of dimension k, ties by all the others, in ``s`` parts of equal size; only ties across the end of a part are looked at."""
    x, n = columns[k], columns.shape[1]
    order = np.arange(n) if (x[1:] >= x[:-1]).all() else np.argsort(x)
    x = x[order]
    ends = np.cumsum([0, *[n // s + (i < n % s) for i in range(s)]])
    done = 0
    for end in ends[1:-1]:
        if done <= end < n and end and x[end - 1] == x[end]:
            first, done = np.searchsorted(x, x[end], side="left"), np.searchsorted(x, x[end], side="right")
            tied = order[first:done]
            order[first:done] = tied[np.lexsort([columns[j][tied] for j in reversed(range(len(columns)))])]
    return [columns[:, order[a:b]] for a, b in zip(ends[:-1], ends[1:], strict=True)]


def attach_local(layout: Layout, x: np.ndarray, n_mbr: int, columns: np.ndarray | None = None) -> Layout:
    """Fine boxes from rows in memory (``columns``: the same in order of the first dimension)."""
    held = LocalStats(x, layout.tree, columns)
    held.place(layout.tree)
    parts = [held.held[i] for i, n in sorted(((i, n) for i, n in enumerate(layout.tree.nodes) if not n.children), key=lambda e: e[1].leaf)]
    boxes = each(lambda p: _tiles(p, n_mbr), parts, [p.shape[1] for p in parts])
    layout.fine = [(lo, np.nextafter(hi, np.inf)) for lo, hi in boxes]
    return layout
