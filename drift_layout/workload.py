"""Range-query workloads: closed ranges, one row a query, and their generators."""

from __future__ import annotations

from dataclasses import dataclass, replace
from datetime import datetime, timedelta

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from .domain import Domain
from .geometry import Box, Region, meets

SCHEMA = "query_id bigint, log_ts timestamp, phase string, dims array<string>, lo array<double>, hi array<double>"


@dataclass
class Workload:
    """``lo[i], hi[i]``: the closed ranges of query i over ``dims``; unbounded sides are infinite."""

    dims: list[str]
    lo: np.ndarray
    hi: np.ndarray
    ids: np.ndarray | None = None
    ts: list | None = None
    phase: str = "past"

    def __post_init__(self):
        self.lo, self.hi = np.atleast_2d(np.asarray(self.lo, float)), np.atleast_2d(np.asarray(self.hi, float))
        if self.lo.size == 0:
            self.lo, self.hi = self.lo.reshape(0, len(self.dims)), self.hi.reshape(0, len(self.dims))
        if self.ids is None:
            self.ids = np.arange(len(self.lo))

    def __len__(self) -> int:
        return len(self.lo)

    def box(self, i: int) -> Box:
        return Box.closed(self.lo[i], self.hi[i])

    @property
    def half_open(self) -> tuple[np.ndarray, np.ndarray]:
        return self.lo, np.nextafter(self.hi, np.inf)

    def take(self, index) -> Workload:
        return replace(self, lo=self.lo[index], hi=self.hi[index], ids=self.ids[index], ts=None if self.ts is None else [self.ts[i] for i in np.arange(len(self))[index]])

    def over(self, dims: list[str]) -> Workload:
        """The same queries with more dimensions, unbounded where they had none."""
        lo, hi = np.full((len(self), len(dims)), -np.inf), np.full((len(self), len(dims)), np.inf)
        for i, d in enumerate(self.dims):
            lo[:, dims.index(d)], hi[:, dims.index(d)] = self.lo[:, i], self.hi[:, i]
        return replace(self, dims=list(dims), lo=lo, hi=hi)

    def to_df(self, spark: SparkSession) -> DataFrame:
        ts = self.ts or [None] * len(self)
        rows = [(int(i), t, self.phase, list(self.dims), lo.tolist(), hi.tolist()) for i, t, lo, hi in zip(self.ids, ts, self.lo, self.hi, strict=True)]
        return spark.createDataFrame(rows, SCHEMA)

    @classmethod
    def from_df(cls, df: DataFrame) -> Workload:
        rows = df.select("query_id", "log_ts", "phase", "dims", "lo", "hi").orderBy("log_ts", "query_id").collect()
        if not rows:
            return cls([], np.zeros((0, 0)), np.zeros((0, 0)))
        return cls(list(rows[0]["dims"]), [r["lo"] for r in rows], [r["hi"] for r in rows], np.array([r["query_id"] for r in rows]), [r["log_ts"] for r in rows], rows[0]["phase"] or "past")


def stretch(w: Workload, delta, domain: Domain, clip: bool = True) -> Workload:
    """Every side moved outward by ``delta`` (a fraction of the domain, or one for each dimension)."""
    by = np.broadcast_to(np.asarray(delta, float), (len(w.dims),)) * domain.length
    lo, hi = w.lo - by, w.hi + by
    if clip:
        lo, hi = np.clip(lo, domain.lo, domain.hi), np.clip(hi, domain.lo, domain.hi)
        # a query outside the domain stays outside
        off = (w.hi + by < domain.lo) | (w.lo - by > domain.hi)
        lo, hi = np.where(off, w.lo - by, lo), np.where(off, w.hi + by, hi)
    return replace(w, lo=lo, hi=hi, phase="stretched")


def within(w: Workload, region: Region) -> np.ndarray:
    """Positions of the queries that meet the region."""
    lo, hi = w.half_open
    some = np.flatnonzero(meets(lo, hi, region.box.lo, region.box.hi))
    if not region.holes:
        return some
    return np.array([i for i in some if region.meets(Box(lo[i], hi[i]))], int)


# --- generators ---------------------------------------------------------------

def _clipped(domain: Domain, lo, hi, width_of=None) -> tuple[np.ndarray, np.ndarray]:
    return np.clip(lo, domain.lo, domain.hi), np.clip(hi, domain.lo, domain.hi)


def _widths(rng, m, domain, gamma, law):
    share = rng.uniform(0, gamma, (m, len(domain.dims))) if law == "uniform" else np.full((m, len(domain.dims)), gamma)
    return share * domain.length


def uniform(domain: Domain, m: int = 50, gamma: float = 0.1, seed: int = 42, width_law: str = "uniform") -> Workload:
    """Centres uniform on the domain, widths at most ``gamma`` of it."""
    rng = np.random.default_rng(seed)
    mid = domain.lo + rng.random((m, len(domain.dims))) * (domain.hi - domain.lo)
    half = _widths(rng, m, domain, gamma, width_law) / 2
    return Workload(domain.dims, *_clipped(domain, mid - half, mid + half))


def skewed(domain: Domain, m: int = 50, gamma: float = 0.1, centres: int = 10, sigma: float = 0.1, sigma_on: str = "centre", seed: int = 42, width_law: str = "uniform") -> Workload:
    """Centres scattered around ``centres`` points with deviation ``sigma * gamma`` of the domain; ``sigma_on='width'`` varies the widths instead."""
    rng = np.random.default_rng(seed)
    d = len(domain.dims)
    points = domain.lo + rng.random((centres, d)) * (domain.hi - domain.lo)
    pick = rng.integers(0, centres, m)
    spread = sigma * gamma * domain.length
    if sigma_on == "centre":
        mid = points[pick] + rng.normal(0, 1, (m, d)) * spread
        half = _widths(rng, m, domain, gamma, width_law) / 2
    else:
        mid = points[pick]
        half = np.clip(_widths(rng, m, domain, gamma, "fixed") / 2 + rng.normal(0, 1, (m, d)) * spread, 0, gamma * domain.length) / 2
    return Workload(domain.dims, *_clipped(domain, mid - half, mid + half))


def drifted(past: Workload, delta, domain: Domain, k: int = 1, seed: int = 43) -> Workload:
    """Each past query spawns k whose bounds moved by at most ``delta`` of the domain."""
    rng = np.random.default_rng(seed)
    by = np.broadcast_to(np.asarray(delta, float), (len(past.dims),)) * domain.length
    lo, hi = np.repeat(past.lo, k, axis=0), np.repeat(past.hi, k, axis=0)
    lo, hi = lo + rng.uniform(-1, 1, lo.shape) * by, hi + rng.uniform(-1, 1, hi.shape) * by
    lo, hi = np.minimum(lo, hi), np.maximum(lo, hi)
    lo, hi = _clipped(domain, lo, hi)
    return Workload(past.dims, lo, hi, phase="future")


def contaminate(future: Workload, share: float, domain: Domain, gamma: float = 0.1, seed: int = 44) -> Workload:
    """A share of the queries replaced by uniform ones."""
    rng = np.random.default_rng(seed)
    n = round(share * len(future))
    at = rng.permutation(len(future))[:n]
    other = uniform(domain, len(future), gamma, seed + 1)
    lo, hi = future.lo.copy(), future.hi.copy()
    lo[at], hi[at] = other.lo[at], other.hi[at]
    return replace(future, lo=lo, hi=hi)


def as_log(w: Workload, start: datetime = datetime(2024, 1, 1), step: timedelta = timedelta(minutes=1)) -> Workload:
    """The queries in order, one every ``step``."""
    return replace(w, ts=[start + i * step for i in range(len(w))])


def from_sql(spark: SparkSession, predicates: list[str], domain: Domain) -> Workload:
    """Boxes of SQL predicates (each may give several)."""
    from .sources.predicate import to_boxes

    lo, hi = [], []
    for text in predicates:
        for box in to_boxes(spark, text, domain.dims, kinds=domain.kinds).boxes:
            lo.append(np.clip(box.lo, domain.lo, domain.hi))
            hi.append(np.clip(np.nextafter(box.hi, -np.inf), domain.lo, domain.hi))
    return Workload(domain.dims, np.array(lo), np.array(hi))
