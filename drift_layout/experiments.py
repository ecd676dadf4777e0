"""The experiments: sweeps of one parameter over all methods, on lineitem (uniform) and on events and embeddings (skewed).

``run`` returns one row a (method, sweep value, seed).  Layouts are built on a
sample and judged on the future workload; the floor is measured on the same
rows.  ``figure`` pivots methods into columns, ``sensitivity`` is the spread of
a method over a sweep.
"""

from __future__ import annotations

import time
from copy import deepcopy
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workload as wl
from .domain import Domain
from .operators import copies, cost, descriptor
from .operators.rows import assign
from .plans import builder
from .plans.splits import SplitPolicy

UNIFORM_DIMS = ["l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax"]
SKEWED_DIMS = ["ts", "value"]
TWO_DIMS = ["l_partkey", "l_extendedprice"]
BLOCKS = 600
SEEDS = (42, 43, 44)
ROW = "exp string, dataset string, method string, sweep string, sweep_value double, seed int, mean_cost double, scan_ratio double, floor double, over_floor double, touched double, empty_share double, past_cost double, layout_s double, partitions int"


@dataclass
class Setting:
    """Defaults of an experiment; every sweep changes one of them."""

    queries: int = 50
    dims: int = 4
    delta: float = 0.01
    gamma: float = 0.1
    centres: int = 10
    sigma: float = 0.1
    sigma_on: str = "centre"
    workload: str = "uniform"
    random_share: float = 0.0
    policy: SplitPolicy | None = None
    fine: int = 0
    space: float = 0.0
    built_delta: float | None = None
    sample: int | None = None


class Data:
    """A dataset held ready: its rows over the dimensions in use, and its block size."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, blocks: int = BLOCKS):
        self.name, self.blocks = name, blocks
        if name == "lineitem":
            self.frame, self.dims = spark.read.parquet(f"{sf_dir}/lineitem.parquet"), ["l_partkey", "l_extendedprice", "l_suppkey", "l_quantity", "l_discount", "l_tax", "l_linenumber"]
        elif name == "events":
            self.frame, self.dims = spark.read.parquet(f"{sf_dir}/events.parquet"), SKEWED_DIMS
        elif name == "embeddings":
            raw = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
            self.frame = raw.select(*[F.get("embedding", F.lit(i)).cast("double").alias(f"e{i + 1}") for i in range(2)])
            self.dims = ["e1", "e2"]
        else:
            raise ValueError(name)
        self.cache: dict = {}
        self.layouts: dict = {}
        self.widest: list[str] = []  # dimensions to read at once, where their first ones will be asked for as well

    def sample(self, d: int, order: list[str] | None = None, rows: int | None = None, whole: bool = False) -> builder.Sample:
        """Rows to build from, or (``whole``) all rows, to judge with."""
        dims = (order or self.dims)[:d]
        if len(dims) < len(self.widest) and dims == self.widest[:d]:
            wide = self.sample(len(self.widest), self.widest, rows, whole)
            if wide.dense:
                return wide.first(d)
            self.widest = []  # rows with a null in another dimension count here
        rows = None if whole else rows or builder.SAMPLE_ROWS
        key = tuple(dims), rows
        if key not in self.cache:
            self.cache = {k: s for k, s in self.cache.items() if k[0] == key[0]}  # others would fill the memory
            # a sample of all rows is the table itself
            same = (s for (held, _), s in self.cache.items() if held == key[0] and s.fraction == 1 and (whole or s.total <= rows))
            self.cache[key] = next(same, None) or builder.Sample(self.frame.select(*dims), dims, rows)
        return self.cache[key]


def floors_of(full: builder.Sample, w: wl.Workload) -> np.ndarray:
    """Result sizes over all rows: in memory, or one pass on the executors."""
    if full.local:
        return cost.floor_in_order(full.ordered, w, full.domain.dims)
    coded = cost.result_floor(full.coded, w)
    return np.array([r["rows"] for r in coded.orderBy("query_id").collect()])


def fine_of(full: builder.Sample, layout, boxes: int):
    """The layout with fine boxes of all rows."""
    if full.local:
        return descriptor.attach_local(layout, full.x, boxes, full.ordered)
    return descriptor.attach(layout, descriptor.fine(assign(full.coded, layout), full.domain.dims, boxes))


def workloads(s: Setting, domain: Domain, seed: int) -> tuple[wl.Workload, wl.Workload]:
    """(past, future) of a setting."""
    if s.workload == "uniform":
        past = wl.uniform(domain, s.queries, s.gamma, seed)
    else:
        past = wl.skewed(domain, s.queries, s.gamma, s.centres, s.sigma, s.sigma_on, seed)
    future = wl.drifted(past, s.delta, domain, 1, seed + 1000)
    if s.random_share:
        future = wl.contaminate(future, s.random_share, domain, s.gamma, seed + 2000)
    return wl.as_log(past), future


def laid_out(data: Data, method: str, sample: builder.Sample, past: wl.Workload, b_min: int, delta=0.01, policy: SplitPolicy | None = None) -> tuple[builder.Layout, float]:
    """A layout, without fine boxes and copies, and the seconds of its building: only once for the same rows and all that its method looks at."""
    looks = {"kd_median": (), "none": (), "str_pack": (), "query_edge": ("past",), "drift_est": ("past", "policy")}.get(method, ("past", "policy", "delta"))
    told = {"past": (past.lo.tobytes(), past.hi.tobytes(), tuple(past.ts or ())), "policy": repr(policy), "delta": delta}
    key = method, tuple(sample.domain.dims), sample.share, b_min, *[told[k] for k in looks]
    if key not in data.layouts:
        before = 0.0
        if method == "drift_refined":
            base, before = laid_out(data, "drift", sample, past, b_min, delta, policy)
        begun = time.perf_counter()
        layout = builder.refine(deepcopy(base), sample, b_min) if method == "drift_refined" else builder.build(method, sample, past, b_min, delta, policy)
        took = before + time.perf_counter() - begun
        if sample.fraction < 1:
            data.sample(len(sample.domain.dims), sample.domain.dims, whole=True).measured(layout)
        data.layouts[key] = layout, took
    layout, took = data.layouts[key]
    return replace(layout, fine=None, copies=[]), took


def measure(data: Data, s: Setting, methods: tuple, seed: int, order: list[str] | None = None, kept: dict | None = None) -> list[dict]:
    """All methods under one setting and seed, and the floor; the layouts themselves go into ``kept``."""
    sample = data.sample(min(s.dims, len(data.dims)), order, s.sample)
    b_min = max(1, sample.total // data.blocks)
    past, future = workloads(s, sample.domain, seed)
    full = data.sample(min(s.dims, len(data.dims)), order, whole=True)
    floors = floors_of(full, future)
    floor = float(floors.mean())
    out = [{"method": "floor", "mean_cost": floor, "scan_ratio": floor / sample.total, "over_floor": 1.0, "touched": None, "past_cost": None, "layout_s": None, "partitions": None},
           {"method": "block_floor", "mean_cost": float(np.maximum(floors, b_min).mean()), "scan_ratio": float(np.maximum(floors, b_min).mean()) / sample.total, "over_floor": None, "touched": None, "past_cost": None, "layout_s": None, "partitions": None}]
    for method in methods:
        layout, took = laid_out(data, method, sample, past, b_min, s.delta if s.built_delta is None else s.built_delta, s.policy)
        if s.fine:
            fine_of(full, layout, s.fine)
        if s.space:
            wide = wl.stretch(past, s.delta, sample.domain)
            copies.select(layout, wide, floors_of(full, wide), s.space)
        if kept is not None:
            kept[method] = layout
        mean = cost.mean_cost(layout, future)
        out.append({"method": method, "mean_cost": mean, "scan_ratio": mean / layout.total, "over_floor": mean / floor if floor else None, "touched": float(cost.touched(layout, future).mean()),
                    "past_cost": cost.mean_cost(layout, past), "layout_s": took, "partitions": len(layout.regions)})
    for row in out:
        row |= {"empty_share": float((floors == 0).mean()), "seed": seed, "dataset": data.name}
    return out


_MAIN = ("kd_median", "query_edge", "drift")
# id -> (datasets, sweep, values, setting changes, methods)
SWEEPS = {
    "E04": (("lineitem",), "dims", (1, 2, 3, 4, 5, 6, 7), {}, _MAIN),
    "E05": (("lineitem", "events"), "gamma", (0.01, 0.02, 0.05, 0.1, 0.2, 0.3), {}, _MAIN),
    "E06": (("lineitem", "events"), "queries", (10, 20, 50, 100, 200, 500, 1000), {}, _MAIN),
    "E07": (("lineitem", "events"), "delta", (0.0, 0.005, 0.01, 0.02, 0.05, 0.1), {}, _MAIN),
    "E08": (("lineitem", "events"), "workload", ("uniform", "skewed"), {}, _MAIN),
    "E09": (("lineitem",), "centres", (1, 5, 10, 20, 50), {"workload": "skewed"}, _MAIN),
    "E10": (("lineitem",), "sigma", (0.01, 0.05, 0.1, 0.2, 0.5), {"workload": "skewed"}, _MAIN),
    "E10b": (("lineitem",), "sigma", (0.01, 0.05, 0.1, 0.2, 0.5), {"workload": "skewed", "sigma_on": "width"}, _MAIN),
    "E11": (("lineitem",), "workload", ("uniform", "skewed"), {}, ("drift", "drift_est")),
    "E12": (("lineitem",), "random_share", (0.0, 0.2, 0.4, 0.6, 0.8, 1.0), {}, (*_MAIN, "drift_refined")),
    "E13": (("events", "embeddings"), "fine", (0, 1, 2, 3, 5, 10), {}, _MAIN),
    "E14": (("events",), "space", (0.0, 0.05, 0.1, 0.2, 0.5), {}, _MAIN),
    "E15": (("lineitem",), "delta", (0.0,), {}, _MAIN),
    "E16a": (("lineitem",), "dims", (1, 2, 3, 4, 5, 6, 7), {"delta": 0.0}, _MAIN),
    "E16b": (("lineitem",), "gamma", (0.01, 0.02, 0.05, 0.1, 0.2, 0.3), {"delta": 0.0}, _MAIN),
    "E16c": (("lineitem",), "queries", (10, 20, 50, 100, 200, 500), {"delta": 0.0}, _MAIN),
    "E16d": (("lineitem",), "workload", ("uniform", "skewed"), {"delta": 0.0}, _MAIN),
    "E17a": (("events",), "fine", (0, 1, 2, 3, 5, 10), {"delta": 0.0}, _MAIN),
    "E17b": (("events",), "space", (0.0, 0.05, 0.1, 0.2, 0.5, 1.0), {"delta": 0.0}, _MAIN),
    "E18": (("lineitem", "events"), "alpha", (2, 4, 8, 16, 32, 1e9), {}, ("drift",)),
    "E18b": (("lineitem", "events"), "alpha_at_most", (2, 4, 8, 16, 32, 1e9), {}, ("drift",)),
    "E19a": (("lineitem", "events"), "ablation", ("full", "axis_only", "grouped_only", "edges_only", "fixpoint", "beam"), {}, ("drift",)),
    "E19b": (("lineitem", "events"), "built_delta", (0.0, 0.005, 0.01, 0.02), {}, ("drift",)),
    "E19c": (("lineitem",), "sample", (2_000, 5_000, 10_000, 20_000), {}, ("drift",)),
}
_ABLATIONS = {
    "full": SplitPolicy(1), "axis_only": SplitPolicy(1, grouped_when="never"), "grouped_only": SplitPolicy(1, axis=False, grouped_when="always"),
    "edges_only": SplitPolicy(1, candidates=("edges",)), "fixpoint": SplitPolicy(1, merge="fixpoint"), "beam": SplitPolicy(1, beam=4),
}


def settings(sweep: str, value, base: Setting) -> tuple[Setting, float]:
    """(setting, number that stands for the value)."""
    if sweep == "workload":
        return replace(base, workload=value), float(value == "skewed")
    if sweep in ("alpha", "alpha_at_most"):
        return replace(base, policy=SplitPolicy(1, alpha=float(value), grouped_when="at_least" if sweep == "alpha" else "at_most")), float(value)
    if sweep == "ablation":
        return replace(base, policy=_ABLATIONS[value]), float(list(_ABLATIONS).index(value))
    return replace(base, **{sweep: value}), float(value)


def run(spark: SparkSession, sf_dir: str, exp: str, seeds: tuple = SEEDS, methods: tuple | None = None, dims: int = 4, values: tuple | None = None) -> DataFrame:
    """One experiment as rows."""
    if exp == "E01":
        return drawn(spark, sf_dir)
    datasets, sweep, default, changes, kinds = SWEEPS[exp]
    rows = []
    for name in datasets:
        data = Data(spark, sf_dir, name)
        order = UNIFORM_DIMS if sweep == "dims" else None
        if order:
            data.widest = order[:max(values or default)]
        for value in values or default:
            setting, number = settings(sweep, value, replace(Setting(dims=dims), **changes))
            for seed in seeds:
                for r in measure(data, setting, methods or kinds, seed, order):
                    rows.append({"exp": exp, "sweep": sweep, "sweep_value": number, **r})
    # rows made as Arrow are a local relation: to collect them takes no job
    fields = [f.split() for f in ROW.split(", ")]
    kinds = {"string": pa.string(), "double": pa.float64(), "int": pa.int32()}
    return spark.createDataFrame(pa.table({name: pa.array([_plain(r.get(name)) for r in rows], kinds[kind]) for name, kind in fields}), ROW)


def _plain(v):
    return v.item() if isinstance(v, np.generic) else v


def drawn(spark: SparkSession, sf_dir: str, seed: int = 42) -> DataFrame:
    """E01: regions of three layouts with the queries they were built for and judged on, as rows to draw."""
    data = Data(spark, sf_dir, "lineitem")
    sample = data.sample(2)
    past, future = workloads(Setting(dims=2), sample.domain, seed)
    rows = []
    for method in _MAIN:
        layout = builder.build(method, sample, past, max(1, sample.total // data.blocks))
        for region in layout.regions:
            rows.append((method, "remainder" if region.holes else "box", region.box.lo.tolist(), region.box.hi.tolist()))
    for w, kind in ((past, "past"), (future, "future")):
        rows += [(kind, "query", lo.tolist(), hi.tolist()) for lo, hi in zip(w.lo, w.hi, strict=True)]
    return spark.createDataFrame(rows, "layer string, kind string, lo array<double>, hi array<double>")


def build_times(spark: SparkSession, sf_dir: str, path: str, methods: tuple = _MAIN, seed: int = 42, dims: int = 4, shares: tuple = (1.0,)) -> DataFrame:
    """E02: seconds to lay out (on the sample) and to route and write all rows, at several sizes of the table."""
    from .sources import store

    rows = []
    for share in shares:
        data = Data(spark, sf_dir, "lineitem")
        data.frame = data.frame if share >= 1 else data.frame.sample(share, seed=seed)
        sample = data.sample(dims)
        past, _ = workloads(Setting(dims=dims), sample.domain, seed)
        for method in methods:
            begun = time.perf_counter()
            layout = builder.build(method, sample, past, max(1, sample.total // data.blocks))
            laid = time.perf_counter()
            store.write(data.frame, layout, f"{path}/{method}" if share >= 1 else f"{path}/{method}_{share}")
            took = time.perf_counter() - laid
            rows.append((method, sample.total, laid - begun, took, took / max(took + laid - begun, 1e-9), len(layout.regions)))
    return spark.createDataFrame(rows, "method string, rows bigint, layout_s double, routing_s double, routing_share double, partitions int")


def scalability(spark: SparkSession, sf_dir: str, path: str, shares: tuple = (0.25, 0.5, 1.0), seed: int = 42, dims: int = 4, timed: int = 3, delta: float = 0.01, methods: tuple = _MAIN) -> DataFrame:
    """E03, and E15 with delta 0: rows and bytes a query reads, and seconds to its answer, through stored layouts at several sizes.

    Rows are means over the whole future workload; bytes and seconds over its first ``timed`` queries.
    """
    from .sources import store

    rows = []
    for share in shares:
        data = Data(spark, sf_dir, "lineitem")
        data.frame = data.frame if share >= 1 else data.frame.sample(share, seed=seed)
        setting = Setting(dims=dims, delta=delta)
        layouts: dict = {}
        found = {r["method"]: r for r in measure(data, setting, methods, seed, kept=layouts)}
        sample = data.sample(dims)
        _, future = workloads(setting, sample.domain, seed)
        some = future.take(np.arange(min(timed, len(future))))
        for method in methods:
            layout = layouts[method]
            at = f"{path}/{method}_{share}_{delta}"
            store.write(data.frame, layout, at)
            times = time_queries(spark, at, some)
            held = store.file_bytes(spark, at)
            layout = store.load(spark, at)
            read = [store.bytes_read(spark, at, text, layout, held) for text in predicates(some)]
            rows.append((sample.total, method, float(found[method]["mean_cost"]), float(found["floor"]["mean_cost"]), float(found[method]["scan_ratio"]),
                         float(np.mean(read)), float(np.mean(read)) / max(sum(held.values()), 1), float(times.pruned_s.mean()), float(times.full_s.mean())))
    return spark.createDataFrame(rows, "rows bigint, method string, mean_cost double, floor double, scan_ratio double, bytes_read double, bytes_ratio double, query_s double, full_scan_s double")


def predicates(w: wl.Workload) -> list[str]:
    """The queries as SQL."""
    return [" AND ".join(f"{d} BETWEEN {float(lo)!r}D AND {float(hi)!r}D" for d, lo, hi in zip(w.dims, w.lo[i], w.hi[i], strict=True)) for i in range(len(w))]


def time_queries(spark: SparkSession, path: str, w: wl.Workload, repeat: int = 1) -> pd.DataFrame:
    """E03, E15: seconds from a query to its answer through a stored layout, and by a full scan."""
    from .sources import store

    layout = store.load(spark, path)
    rows = []
    for i, where in enumerate(predicates(w)):
        for _ in range(repeat):
            begun = time.perf_counter()
            n = store.read(spark, path, where, layout).count()
            pruned = time.perf_counter() - begun
            begun = time.perf_counter()
            m = store.stored_rows(spark, path).where(where).count()
            rows.append((int(w.ids[i]), n, m, pruned, time.perf_counter() - begun))
    return pd.DataFrame(rows, columns=["query_id", "rows", "rows_full", "pruned_s", "full_s"])


def figure(rows: DataFrame, value: str = "mean_cost") -> DataFrame:
    """Methods as columns, one row a (dataset, sweep value), averaged over seeds."""
    return rows.groupBy("exp", "dataset", "sweep_value").pivot("method").agg(F.round(F.avg(value), 6)).orderBy("exp", "dataset", "sweep_value")


def sensitivity(rows: DataFrame) -> DataFrame:
    """Largest over smallest mean cost of each method over a sweep."""
    mean = rows.groupBy("exp", "dataset", "method", "sweep_value").agg(F.avg("mean_cost").alias("c"))
    return mean.groupBy("exp", "dataset", "method").agg((F.max("c") / F.nullif(F.min("c"), F.lit(0.0))).alias("spread"))


def report(rows: DataFrame, how: str = "cube") -> DataFrame:
    """Means by method and dataset with subtotals: ``cube``, ``rollup``, or ``sets`` (each alone, and all)."""
    means = F.avg("mean_cost").alias("mean_cost"), F.avg("scan_ratio").alias("scan_ratio")
    if how == "sets":
        columns = F.col("method"), F.col("dataset")
        return rows.groupingSets([[columns[0]], [columns[1]], []], *columns).agg(*means)
    return getattr(rows, how)("method", "dataset").agg(*means)
