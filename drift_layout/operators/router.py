"""From queries to partitions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..geometry import Box, covers, meets, region_meets
from ..plans.tree import Layout


def plan(layout: Layout, boxes: list[Box]) -> dict:
    """``{'copy': i}`` if one query box lies in a cheaper copy, else ``{'parts': ids}``: the union over the boxes."""
    ids = sorted({i for b in boxes for i in layout.touched(b)})
    if len(boxes) == 1:
        copy = layout.copy_number(boxes[0])
        if copy is not None and layout.copies[copy].rows < layout.rows[ids].sum():
            return {"copy": copy}
    return {"parts": ids}


def runs(ids: list[int]) -> list[tuple[int, int]]:
    """Ids as closed runs: leaves are numbered depth first, so neighbours in space make long runs."""
    out: list[list[int]] = []
    for i in ids:
        if out and i == out[-1][1] + 1:
            out[-1][1] = i
        else:
            out.append([i, i])
    return [tuple(r) for r in out]


def part_filter(ids: list[int], column: str = "part_id") -> Column:
    """A static filter on the partition column: IN for few ids, BETWEEN runs for many."""
    if len(ids) <= 200:
        return F.col(column).isin([int(i) for i in ids]) if ids else F.lit(False)
    out = F.lit(False)
    for a, b in runs(ids):
        out = out | F.col(column).between(a, b)
    return out


def skip_by_fine(layout: Layout, q: Box, ids: list[int]) -> list[int]:
    """Partitions of ``ids`` with a fine box that meets the query."""
    if layout.fine is None:
        return ids
    return [i for i in ids if bool(meets(q.lo, q.hi, *layout.fine[i]).any())]


def region_test(q_lo: str, q_hi: str, lo: str, hi: str, holes: str) -> Column:
    """Does a closed query meet a box without its holes (arrays of struct lo, hi)?  Exact, Arrow-batched."""

    @F.pandas_udf("boolean")
    def test(a: pd.Series, b: pd.Series, c: pd.Series, d: pd.Series, h: pd.Series) -> pd.Series:
        out = []
        for ql, qh, bl, bh, hs in zip(a, b, c, d, h, strict=True):
            q = Box.closed(ql, qh)
            out.append(region_meets(q, Box(bl, bh), [Box(x["lo"], x["hi"]) for x in (hs if hs is not None else [])]))
        return pd.Series(out)

    return test(q_lo, q_hi, lo, hi, holes)


def covering(layout: Layout, q: Box) -> np.ndarray:
    """Copies that contain the query."""
    return np.array([i for i, c in enumerate(layout.copies) if bool(covers(c.box.lo, c.box.hi, q.lo, q.hi))], int)
