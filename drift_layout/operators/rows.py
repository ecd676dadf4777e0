"""Routing rows to partitions.

Small trees become one nested CASE, which stays inside generated code; large
ones travel as flat data to an Arrow function that descends whole batches.
Both compare the same doubles as the planner.  Rows with a null (or NaN)
dimension get ``-1 - mask``, where bit i of the mask marks a null in dimension i.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..domain import encoded
from ..plans.tree import Layout, Tree

CASE_LEAVES = 200


def case_expression(tree: Tree, columns: list[Column], at: int = 0) -> Column:
    """The tree as nested CASE."""
    node = tree.nodes[at]
    if not node.children:
        return F.lit(node.leaf)
    below = [case_expression(tree, columns, c) for c in node.children]
    if node.split.kind == "axis":
        return F.when(columns[node.split.dim] < F.lit(float(node.split.cut)), below[0]).otherwise(below[1])
    out = None
    for lo, hi, child in zip(node.split.lo, node.split.hi, below[:-1], strict=True):
        hit = F.lit(True)
        for d, c in enumerate(columns):
            if np.isfinite(lo[d]):
                hit = hit & (c >= F.lit(float(lo[d])))
            if np.isfinite(hi[d]):
                hit = hit & (c < F.lit(float(hi[d])))
        out = F.when(hit, child) if out is None else out.when(hit, child)
    return out.otherwise(below[-1])


def arrow_function(df: DataFrame, tree: Tree):
    """Vectorised descent over a broadcast tree."""
    shared = df.sparkSession.sparkContext.broadcast(tree)

    @F.pandas_udf("int")
    def route_rows(*values: pd.Series) -> pd.Series:
        x = np.column_stack([v.to_numpy(dtype=float, na_value=np.nan) for v in values])
        return pd.Series(shared.value.assign(np.where(np.isnan(x), 0.0, x)).astype(np.int32))

    return route_rows


def assign(df: DataFrame, layout: Layout | Tree, how: str = "auto", column: str = "part_id") -> DataFrame:
    """``df`` with the partition of each row."""
    tree = layout if isinstance(layout, Tree) else layout.tree
    coded = [encoded(df, d) for d in tree.domain.dims]
    leaves = sum(not n.children for n in tree.nodes)
    if how == "auto":
        how = "case" if leaves <= CASE_LEAVES else "arrow"
    part = case_expression(tree, coded) if how == "case" else arrow_function(df, tree)(*coded)
    mask = F.lit(0)
    for i, c in enumerate(coded):
        mask = mask + F.when(c.isNull(), F.lit(1 << i)).otherwise(0)
    return df.withColumn(column, F.when(mask > 0, -1 - mask).otherwise(part).cast("int"))


def null_parts(dims: list[str], bounded: list[bool]) -> list[int]:
    """Null partitions a query must read: those whose null dimensions it leaves unbounded."""
    out = []
    for mask in range(1, 1 << len(dims)):
        if not any(mask >> i & 1 and bounded[i] for i in range(len(dims))):
            out.append(-1 - mask)
    return out
