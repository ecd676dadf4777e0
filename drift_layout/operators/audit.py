"""Does a layout hold together?"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..domain import encoded
from ..plans.tree import Layout
from .rows import assign


def sizes(df: DataFrame, layout: Layout) -> DataFrame:
    """(part_id, rows) as routed."""
    return assign(df, layout).groupBy("part_id").agg(F.count("*").alias("rows"))


def coverage(df: DataFrame, layout: Layout) -> DataFrame:
    """One row: total_rows, null_rows, rows_outside (of their region), rows_elsewhere (in another region too)."""
    shared = df.sparkSession.sparkContext.broadcast(layout.regions)
    dims = layout.dims

    @F.pandas_udf("struct<outside: int, elsewhere: int>")
    def test(part: pd.Series, *values: pd.Series) -> pd.DataFrame:
        x = np.column_stack([v.to_numpy(dtype=float, na_value=np.nan) for v in values])
        held = np.zeros(len(x), int)
        own = np.zeros(len(x), bool)
        for i, region in enumerate(shared.value):
            hit = region.contains(x)
            held += hit
            own |= hit & (part.to_numpy() == i)
        good = part.to_numpy() >= 0
        return pd.DataFrame({"outside": (good & ~own).astype(int), "elsewhere": (good & (held > own)).astype(int)})

    routed = assign(df, layout).select("part_id", *[encoded(df, d).alias(f"_{i}") for i, d in enumerate(dims)])
    tested = routed.select("part_id", test("part_id", *[f"_{i}" for i in range(len(dims))]).alias("t"))
    return tested.agg(
        F.count("*").alias("total_rows"), F.count_if(F.col("part_id") < 0).alias("null_rows"),
        F.coalesce(F.sum("t.outside"), F.lit(0)).alias("rows_outside"), F.coalesce(F.sum("t.elsewhere"), F.lit(0)).alias("rows_elsewhere"))


def undersized(df: DataFrame, layout: Layout, b_min: int) -> DataFrame:
    """Partitions that came out smaller than ``b_min`` (a sample only estimates sizes)."""
    return sizes(df, layout).where((F.col("rows") < b_min) & (F.col("part_id") >= 0))


def merged_siblings(layout: Layout, counts: dict[int, int], b_min: int) -> Layout:
    """Repair: two sibling leaves of a cut of which one is undersized become one leaf again."""
    tree = layout.tree
    measured = {i: counts.get(n.leaf, 0) for i, n in enumerate(tree.nodes) if not n.children}
    again = True
    while again:
        again = False
        for i, n in enumerate(tree.nodes):
            if n.children and n.split.kind == "axis" and all(c in measured for c in n.children) and min(measured[c] for c in n.children) < b_min:
                measured[i] = sum(measured.pop(c) for c in n.children)
                n.size, n.children, n.split, again = measured[i], [], None, True
    live, todo = set(), [0]
    while todo:
        i = todo.pop()
        live.add(i)
        todo += tree.nodes[i].children
    number = {old: new for new, old in enumerate(sorted(live))}
    tree.nodes = [tree.nodes[i] for i in sorted(live)]
    for n in tree.nodes:
        n.children = [number[c] for c in n.children]
    return Layout.of(tree, layout.name)
