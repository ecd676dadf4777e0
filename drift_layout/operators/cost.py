"""What queries read.

Costs of a layout touch only its regions and the workload.  The result floor is
the one measure that needs the rows: one pass with the workload broadcast.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import Domain, encoded
from ..plans.stats import each, in_order, inside
from ..plans.tree import Layout
from ..workload import Workload, stretch
from .joins import range_join, small


def query_costs(layout: Layout, w: Workload, unit: str = "rows") -> np.ndarray:
    """Rows (or bytes) each query reads: all partitions whose region it meets, or a covering copy if that is cheaper."""
    wide = w.over(layout.dims)
    out = np.zeros(len(w))
    for i in range(len(w)):
        q = wide.box(i)
        cost = layout.rows[layout.touched(q)].sum()
        copy = layout.copy_for(q)
        out[i] = min(cost, copy.rows) if copy else cost
    return out * (layout.row_bytes if unit == "bytes" else 1)


def workload_cost(layout: Layout, w: Workload, unit: str = "rows") -> float:
    return float(query_costs(layout, w, unit).sum())


def mean_cost(layout: Layout, w: Workload, unit: str = "rows") -> float:
    return float(query_costs(layout, w, unit).mean()) if len(w) else 0.0


def scan_ratio(layout: Layout, w: Workload) -> float:
    return mean_cost(layout, w) / max(layout.total, 1)


def worst_case(layout: Layout, past: Workload, delta) -> float:
    """Largest mean cost any workload within ``delta`` can have: that of the stretched one."""
    return mean_cost(layout, stretch(past.over(layout.dims), delta, layout.domain))


def touched(layout: Layout, w: Workload) -> np.ndarray:
    """Partitions each query reads."""
    wide = w.over(layout.dims)
    return np.array([len(layout.touched(wide.box(i))) for i in range(len(w))], int)


def single_share(layout: Layout, w: Workload) -> float:
    """Share of the queries answered from exactly one partition."""
    return float((touched(layout, w) == 1).mean()) if len(w) else 0.0


def generalisation(layout: Layout, past: Workload, future: Workload) -> float:
    return mean_cost(layout, future) / max(mean_cost(layout, past), 1e-12)


def over_floor(cost: float, floor: float) -> float:
    return cost / floor if floor else float("inf")


def times_better(baseline: float, ours: float) -> float:
    return baseline / ours if ours else float("inf")


def floor_of_matrix(x: np.ndarray, w: Workload, dims: list[str]) -> np.ndarray:
    """Result size of each query over rows that are already a matrix."""
    return floor_in_order(in_order(list(np.asarray(x, float).T)), w, dims)


def floor_in_order(columns: np.ndarray, w: Workload, dims: list[str]) -> np.ndarray:
    """The same over rows in order of the first dimension, one dimension after the other."""
    boxes = list(zip(*w.over(dims).half_open, strict=True))
    return np.array(each(lambda box: inside(columns, *box, count=True), boxes, [columns.shape[1]] * len(boxes)), np.int64)


def result_floor(df: DataFrame, w: Workload, block: int = 0, cells: int | None = None) -> DataFrame:
    """(query_id, rows) of every query, zeros included; ``block``: no less than one block."""
    spark = df.sparkSession
    asked = w.to_df(spark).select("query_id", "lo", "hi")
    coded = df.select(*[encoded(df, d).alias(d) for d in w.dims])
    domain = Domain.fit(df, w.dims) if cells else None
    hits = range_join(coded, asked, w.dims, cells=cells, domain=domain).groupBy("query_id").agg(F.count("*").alias("rows"))
    zero = F.lit(block).cast("long")
    return asked.select("query_id").join(hits, "query_id", "left").select("query_id", F.greatest(F.coalesce("rows", F.lit(0).cast("long")), zero).alias("rows"))


def full_scan(df: DataFrame, w: Workload) -> DataFrame:
    """What every query reads without partitions."""
    return w.to_df(df.sparkSession).select("query_id").crossJoin(df.agg(F.count("*").alias("rows")))


def manifest_costs(manifest: DataFrame, w: Workload) -> DataFrame:
    """(query_id, cost_rows, parts_touched) from a stored manifest, as a join: box test in SQL, exact holes on the survivors."""
    from ..geometry import meets_columns, open_upper
    from .router import region_test

    asked = small(w.to_df(manifest.sparkSession).select("query_id", F.col("lo").alias("q_lo"), F.col("hi").alias("q_hi")))
    near = manifest.where("kind <> 'copy'").join(asked, meets_columns(F.col("lo"), F.col("hi"), F.col("q_lo"), open_upper(F.col("q_hi"))))
    hit = near.where(region_test("q_lo", "q_hi", "lo", "hi", "holes"))
    got = hit.groupBy("query_id").agg(F.sum("rows").alias("cost_rows"), F.count("*").cast("int").alias("parts_touched"))
    every = w.to_df(manifest.sparkSession).select("query_id")
    return every.join(got, "query_id", "left").na.fill(0)


def wasted(costs: DataFrame, floor: DataFrame) -> DataFrame:
    """Rows read beyond the result."""
    return costs.join(floor, "query_id").select("query_id", (F.col("cost_rows") - F.col("rows")).alias("wasted_rows"))


def descriptor_bytes(d: int, boxes: int) -> int:
    """Memory of a partition's descriptor: two doubles a dimension and box."""
    return 16 * d * boxes
