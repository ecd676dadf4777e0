"""Axis-parallel boxes, half-open: ``lo <= x < hi`` in every dimension; faces may be infinite.

Sets of boxes are two arrays of shape (boxes, dimensions).  All tests broadcast,
so one call relates every box of one set to every box of another.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass
class Box:
    lo: np.ndarray
    hi: np.ndarray

    def __post_init__(self):
        self.lo, self.hi = np.asarray(self.lo, float), np.asarray(self.hi, float)

    @property
    def empty(self) -> bool:
        return bool((self.lo >= self.hi).any())

    def clip(self, other: Box) -> Box:
        return Box(np.maximum(self.lo, other.lo), np.minimum(self.hi, other.hi))

    @staticmethod
    def everything(d: int) -> Box:
        return Box(np.full(d, -np.inf), np.full(d, np.inf))

    @staticmethod
    def closed(lo, hi) -> Box:
        """The box of the closed ranges lo <= x <= hi."""
        return Box(lo, np.nextafter(np.asarray(hi, float), np.inf))


@dataclass
class Region:
    """A box without some holes."""

    box: Box
    holes: list[Box] = field(default_factory=list)

    def clipped(self, box: Box) -> Region:
        inner = self.box.clip(box)
        return Region(inner, [h.clip(inner) for h in self.holes if not h.clip(inner).empty])

    def meets(self, q: Box) -> bool:
        return region_meets(q, self.box, self.holes)

    def contains(self, x: np.ndarray) -> np.ndarray:
        """Which rows of x lie in the region."""
        out = inside(x, self.box.lo, self.box.hi)
        for h in self.holes:
            out &= ~inside(x, h.lo, h.hi)
        return out


def inside(x: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    return ((x >= lo) & (x < hi)).all(axis=-1)


def meets(lo1, hi1, lo2, hi2) -> np.ndarray:
    """Do the boxes share a point (touching faces do not count)?"""
    lo1, hi1, lo2, hi2 = map(np.asarray, (lo1, hi1, lo2, hi2))
    return (np.maximum(lo1, lo2) < np.minimum(hi1, hi2)).all(axis=-1)


def covers(lo1, hi1, lo2, hi2) -> np.ndarray:
    """Does the first box contain the second?"""
    lo1, hi1, lo2, hi2 = map(np.asarray, (lo1, hi1, lo2, hi2))
    return ((lo1 <= lo2) & (hi2 <= hi1)).all(axis=-1)


def subtract(box: Box, hole: Box) -> list[Box]:
    """Disjoint boxes that make up ``box`` outside ``hole``."""
    common = box.clip(hole)
    if common.empty:
        return [] if box.empty else [box]
    out, lo, hi = [], box.lo.copy(), box.hi.copy()
    for d in range(len(lo)):
        if lo[d] < common.lo[d]:
            cut = hi.copy()
            cut[d] = common.lo[d]
            out.append(Box(lo.copy(), cut))
            lo[d] = common.lo[d]
        if common.hi[d] < hi[d]:
            cut = lo.copy()
            cut[d] = common.hi[d]
            out.append(Box(cut, hi.copy()))
            hi[d] = common.hi[d]
    return out


def region_meets(q: Box, box: Box, holes: list[Box]) -> bool:
    """Is any part of ``q`` left inside ``box`` once the holes are taken out?"""
    left = q.clip(box)
    if left.empty:
        return False
    near = [h for h in holes if not left.clip(h).empty]
    if any(covers(h.lo, h.hi, left.lo, left.hi) for h in near):
        return False
    pieces = [left]
    for h in near:
        pieces = [p for piece in pieces for p in subtract(piece, h)]
        if not pieces:
            return False
    return True


def mbr(lo: np.ndarray, hi: np.ndarray) -> Box:
    """Least box that contains all given boxes."""
    return Box(np.min(lo, axis=0), np.max(hi, axis=0))


def centre(box: Box) -> np.ndarray:
    return (box.lo + box.hi) / 2


def radius(box: Box) -> np.ndarray:
    return (box.hi - box.lo) / 2


def enlarge(box: Box, f: float) -> Box:
    """The box scaled by f around its centre."""
    c, r = centre(box), radius(box) * f
    return Box(c - r, c + r)


# --- the same on columns ------------------------------------------------------

def meets_columns(lo1: Column, hi1: Column, lo2: Column, hi2: Column) -> Column:
    """Array-column form of ``meets``."""
    low = F.zip_with(lo1, lo2, lambda a, b: F.greatest(a, b))
    high = F.zip_with(hi1, hi2, lambda a, b: F.least(a, b))
    return F.forall(F.arrays_zip(low.alias("l"), high.alias("h")), lambda p: p["l"] < p["h"])


def open_upper(hi: Column) -> Column:
    """Upper sides of closed boxes as half-open ones: at most two steps above (array column)."""
    return F.transform(hi, lambda x: x + F.abs(x) * 2.3e-16 + 5e-324)


def covers_columns(lo1: Column, hi1: Column, lo2: Column, hi2: Column) -> Column:
    """Array-column form of ``covers``."""
    low = F.forall(F.zip_with(lo1, lo2, lambda a, b: a <= b), lambda x: x)
    return low & F.forall(F.zip_with(hi1, hi2, lambda a, b: a >= b), lambda x: x)


def mbr_of_rows(df: DataFrame, dims: list[str], by: list[str]) -> DataFrame:
    """Bounding box of the rows of each group: closed ranges as arrays lo, hi."""
    return df.groupBy(*by).agg(
        F.array(*[F.min(F.col(d).cast("double")) for d in dims]).alias("lo"), F.array(*[F.max(F.col(d).cast("double")) for d in dims]).alias("hi"))
