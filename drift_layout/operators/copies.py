"""Covering copies: redundant extra partitions that hold the result of a stretched query.

A copy serves every query it contains.  Its gain is what those queries save,
per row of the copy; copies are picked greedily under a space budget and gains
are refreshed after every pick.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import encoded
from ..geometry import covers
from ..plans.tree import Copy, Layout
from ..workload import Workload
from .joins import range_join


def containment(w: Workload) -> np.ndarray:
    """[i, j]: does query i contain query j?"""
    return covers(w.lo[:, None], w.hi[:, None], w.lo[None], w.hi[None])


def gains(current: np.ndarray, sizes: np.ndarray, contains: np.ndarray, clamp: bool = False) -> np.ndarray:
    """Gain of each candidate for the current costs; ``clamp`` drops queries that would lose."""
    saved = current[None, :] - sizes[:, None]
    if clamp:
        saved = np.maximum(saved, 0)
    return np.where(contains, saved, 0).sum(axis=1) / np.maximum(sizes, 1)


def choose(current: np.ndarray, sizes: np.ndarray, contains: np.ndarray, budget: float, clamp: bool = False, min_rows: int = 0) -> tuple[list[int], np.ndarray]:
    """(picks in order, final cost of each query); what does not fit or gain is passed over."""
    current, left = current.astype(float).copy(), float(budget)
    open_ = set(np.flatnonzero(sizes >= max(min_rows, 1)).tolist())
    picks = []
    while open_:
        gain = gains(current, sizes, contains, clamp)
        fitting = [i for i in open_ if sizes[i] <= left and gain[i] > 0]
        if not fitting:
            break
        best = max(fitting, key=lambda i: (gain[i], -i))
        picks.append(best)
        open_.discard(best)
        left -= sizes[best]
        # a query that a smaller copy serves already stays with it
        current = np.where(contains[best], np.minimum(current, sizes[best]), current)
    return picks, current


def select(layout: Layout, stretched: Workload, sizes: np.ndarray, budget_share: float, clamp: bool = False, min_rows: int = 0) -> Layout:
    """The layout with copies worth at most ``budget_share`` of its rows."""
    from .cost import query_costs

    wide = stretched.over(layout.dims)
    picks, _ = choose(query_costs(layout, wide), np.asarray(sizes), containment(wide), budget_share * layout.total, clamp, min_rows)
    layout.copies = [Copy(wide.box(i), int(sizes[i]), int(wide.ids[i])) for i in picks]
    return layout


def space_used(layout: Layout) -> float:
    return sum(c.rows for c in layout.copies) / max(layout.total, 1)


def rows_of_copies(df: DataFrame, layout: Layout) -> DataFrame:
    """Rows of all copies with ``copy_id``; a row may go to several.  One scan, copies broadcast."""
    dims = layout.dims
    boxes = df.sparkSession.createDataFrame(
        [(i, c.box.lo.tolist(), np.nextafter(c.box.hi, -np.inf).tolist()) for i, c in enumerate(layout.copies)], "copy_id int, lo array<double>, hi array<double>")
    coded = df.select("*", *[encoded(df, d).alias(f"_e_{d}") for d in dims])
    return range_join(coded, boxes, [f"_e_{d}" for d in dims]).drop("lo", "hi", *[f"_e_{d}" for d in dims])


def write(df: DataFrame, layout: Layout, path: str, mode: str = "overwrite") -> None:
    """Store the rows of the copies below ``path``."""
    rows_of_copies(df, layout).repartition(F.col("copy_id"), F.floor(F.rand(7) * 4)).write.partitionBy("copy_id").mode(mode).parquet(path)
