"""SQL over stored layouts: the WHERE clause of a query decides what is read."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from . import store

_WHERE = re.compile(r"(?is)\bwhere\b(.*?)(?=\bgroup\s+by\b|\border\s+by\b|\bhaving\b|\blimit\b|\bunion\b|\Z)")


class Catalog:
    """Names of stored layouts."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths, self.layouts = spark, {}, {}

    def register(self, name: str, path: str) -> None:
        self.paths[name], self.layouts[name] = path, store.load(self.spark, path)
        self.spark.read.parquet(f"{path}/data").drop("part_id").createOrReplaceTempView(name)


def sql(catalog: Catalog, text: str) -> DataFrame:
    """Run one SELECT; every registered table in it is read through its layout.

    A table's own conjuncts are those of the WHERE clause that mention only its
    dimensions; the rest (joins, other columns) stays with the query, which is
    run as written over the pruned views.
    """
    spark = catalog.spark
    found = _WHERE.search(text)
    named = [n for n in catalog.paths if re.search(rf"(?i)\b{re.escape(n)}\b", text)]
    for name in named:
        path, layout = catalog.paths[name], catalog.layouts[name]
        data = spark.read.parquet(f"{path}/data")
        if found and text.lower().count("select") == 1:
            _, ids = store.parts_for(spark, layout, found[1])
            if "copy" not in _:
                data = data.where(store.part_filter(ids))
        data.drop("part_id").createOrReplaceTempView(name)
    return spark.sql(text)
