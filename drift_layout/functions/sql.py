"""SQL-visible functions: box predicates as SQL functions (inlined by the optimiser), tables of boxes and partitions as UDTFs."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..sources import store
from ..sources.predicate import to_boxes

_SCALAR = {
    "box_meets(lo1 ARRAY<DOUBLE>, hi1 ARRAY<DOUBLE>, lo2 ARRAY<DOUBLE>, hi2 ARRAY<DOUBLE>) RETURNS BOOLEAN":
        "forall(zip_with(zip_with(lo1, lo2, (a, b) -> greatest(a, b)), zip_with(hi1, hi2, (a, b) -> least(a, b)), (l, h) -> l < h), x -> x)",
    "box_covers(lo1 ARRAY<DOUBLE>, hi1 ARRAY<DOUBLE>, lo2 ARRAY<DOUBLE>, hi2 ARRAY<DOUBLE>) RETURNS BOOLEAN":
        "forall(zip_with(lo1, lo2, (a, b) -> a <= b), x -> x) AND forall(zip_with(hi1, hi2, (a, b) -> a >= b), x -> x)",
    "query_gap(lo1 ARRAY<DOUBLE>, hi1 ARRAY<DOUBLE>, lo2 ARRAY<DOUBLE>, hi2 ARRAY<DOUBLE>) RETURNS DOUBLE":
        "greatest(array_max(zip_with(lo1, lo2, (a, b) -> abs(a - b))), array_max(zip_with(hi1, hi2, (a, b) -> abs(a - b))))",
}


def register(spark: SparkSession) -> None:
    """``box_meets`` (half-open), ``box_covers`` and ``query_gap``."""
    for head, body in _SCALAR.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")


def register_tables(spark: SparkSession, layouts: dict) -> None:
    """``layout_partitions(name, lo, hi)``: ids of the partitions a closed box meets."""
    from pyspark.sql.functions import udtf

    texts = {n: store.to_json(x) for n, x in layouts.items()}

    @udtf(returnType="part_id int")
    class LayoutPartitions:
        def eval(self, name: str, lo: list, hi: list):
            from drift_layout.geometry import Box
            from drift_layout.sources import store as s

            for i in s.from_json(texts[name]).touched(Box.closed(lo, hi)):
                yield (i,)

    spark.udtf.register("layout_partitions", LayoutPartitions)


def pack_boxes(df, dims: list[str], n_mbr: int, by: str = "part_id"):
    """Greedy packing of each partition's rows into ``n_mbr`` boxes (grouped pandas)."""
    from ..operators.descriptor import fine

    return fine(df, dims, n_mbr, "greedy", by)


def predicate_boxes(spark: SparkSession, where: str, dims: list[str]):
    """The rewriter as a table: (box, lo, hi, exact), sides closed, null where unbounded."""
    found = to_boxes(spark, where, dims)
    side = lambda v, to: [None if not np.isfinite(x) else float(np.nextafter(x, to)) if to is not None else float(x) for x in v]
    rows = [(i, side(b.lo, None), side(b.hi, -np.inf), found.exact) for i, b in enumerate(found.boxes)]
    return spark.createDataFrame(rows, "box int, lo array<double>, hi array<double>, exact boolean")


def nth_smallest(df, by: list[str], column: str, k: int):
    """(by, value): the k-th smallest value of each group (no row where there are fewer).

    A row number with a bound on it: Spark keeps k rows a group and task before the exchange.
    """
    order = W.partitionBy(*by).orderBy(column)
    ranked = df.where(F.col(column).isNotNull()).select(*by, column, F.row_number().over(order).alias("_k")).where(F.col("_k") <= k)
    return ranked.where(F.col("_k") == k).select(*by, F.col(column).alias("value"))
