"""Joins that relate rows, boxes and times."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..domain import encoded
from ..geometry import covers_columns

BROADCAST_BOXES = 100_000  # rows of a box table that are broadcast; beyond, grid cells


def range_join(rows: DataFrame, boxes: DataFrame, dims: list[str], how: str = "inner", cells: int | None = None, domain=None) -> DataFrame:
    """Rows with every closed box (arrays lo, hi over ``dims``) that contains them.

    Small box tables are broadcast against the scan, which moves no row.  With
    ``cells`` the first two dimensions are cut into that many slabs each; boxes
    are listed once a cell, rows fall in one, and an equi-join on cells with the
    exact test as residual replaces the nested loop.
    """
    inside = [F.col(d).between(F.get("lo", F.lit(i)), F.get("hi", F.lit(i))) for i, d in enumerate(dims)]
    exact = inside[0]
    for c in inside[1:]:
        exact = exact & c
    if cells is None:
        size = boxes.limit(BROADCAST_BOXES + 1).count()
        if size > BROADCAST_BOXES:
            raise ValueError("too many boxes to broadcast: give cells and a domain")
        return rows.join(F.broadcast(boxes), exact, how)
    gridded = min(2, len(dims))

    def slab(value, i):
        step = float(domain.length[i]) / cells
        return F.least(F.greatest(F.floor((value - F.lit(float(domain.lo[i]))) / F.lit(step)), F.lit(0)), F.lit(cells - 1)).cast("int")

    for i in range(gridded):
        rows = rows.withColumn(f"_c{i}", slab(F.col(dims[i]), i))
        boxes = boxes.withColumn(f"_c{i}", F.explode(F.sequence(slab(F.get("lo", F.lit(i)), i), F.greatest(slab(F.get("lo", F.lit(i)), i), slab(F.get("hi", F.lit(i)), i)))))
    keys = [f"_c{i}" for i in range(gridded)]
    left = rows.select("*")
    cond = exact
    for k in keys:
        boxes = boxes.withColumnRenamed(k, f"b{k}")
        cond = cond & (F.col(k) == F.col(f"b{k}"))
    return left.join(boxes, cond, how).drop(*keys, *[f"b{k}" for k in keys])


def semi_in_boxes(rows: DataFrame, boxes: DataFrame, dims: list[str], anti: bool = False) -> DataFrame:
    """Rows in some box, or (``anti``) in none."""
    return range_join(rows, boxes, dims, "left_anti" if anti else "left_semi")


def small(df: DataFrame, limit: int = BROADCAST_BOXES) -> DataFrame:
    """``df`` for a broadcast, or an error if it has more rows than that is for."""
    if df.limit(limit + 1).count() > limit:
        raise ValueError(f"more than {limit} rows to broadcast")
    return F.broadcast(df)


def containment_join(boxes: DataFrame, key: str = "query_id", domain=None, cells: int = 256) -> DataFrame:
    """(outer, inner) of all boxes that contain another, themselves included; boxes carry arrays lo, hi.

    Up to ``BROADCAST_BOXES`` boxes one side is broadcast; beyond, with a ``domain``, outer boxes are listed in the slabs of the
    first dimension that they cover, and an inner box meets them in the slab of its lower side.
    """
    a = boxes.select(F.col(key).alias("outer"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1"))
    b = boxes.select(F.col(key).alias("inner"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    inside = covers_columns(F.col("lo1"), F.col("hi1"), F.col("lo2"), F.col("hi2"))
    if domain is None:
        return a.join(small(b), inside).select("outer", "inner")
    step = float(domain.length[0]) / cells
    slab = lambda c: F.least(F.greatest(F.floor((F.get(c, F.lit(0)) - F.lit(float(domain.lo[0]))) / F.lit(step)), F.lit(0)), F.lit(cells - 1)).cast("int")
    listed = a.withColumn("slab", F.explode(F.sequence(slab("lo1"), F.greatest(slab("lo1"), slab("hi1")))))
    return listed.join(b.withColumn("slab", slab("lo2")), "slab").where(inside).select("outer", "inner")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str] | None = None, take: list[str] | None = None, buckets: int = 1024) -> DataFrame:
    """Each left row with the columns ``take`` of the last right row at or before it (within ``by``).

    One union and one window.  Without ``by`` the window is keyed by ``buckets`` equal ranges of ``on``, and what holds at the
    beginning of a bucket is carried over from the buckets before it: one row a bucket.
    """
    by = by or []
    take = take or [c for c in right.columns if c not in (on, *by)]
    l = left.select("*", F.lit(1).alias("_side"), *[F.lit(None).cast(dict(right.dtypes)[c]).alias(f"_r_{c}") for c in take])  # noqa: E741
    r = right.select(*[F.col(c) if c in (on, *by) else F.lit(None).cast(t).alias(c) for c, t in left.dtypes], F.lit(0).alias("_side"), *[F.col(c).alias(f"_r_{c}") for c in take])
    both = l.unionByName(r)
    value = F.struct(*[f"_r_{c}" for c in take])
    keys = by
    if not by:
        place = encoded(left, on)
        ends = left.agg(F.min(place).alias("a"), F.max(place).alias("b")).first()
        low, step = float(ends["a"] or 0.0), max((float(ends["b"] or 0.0) - float(ends["a"] or 0.0)) / buckets, 1e-9)
        both = both.withColumn("_bucket", F.least(F.greatest(F.floor((encoded(both, on) - F.lit(low)) / F.lit(step)), F.lit(0)), F.lit(buckets - 1)).cast("int"))
        keys = ["_bucket"]
    w = W.partitionBy(*keys).orderBy(on, "_side", *[f"_r_{c}" for c in take]).rowsBetween(W.unboundedPreceding, 0)
    found = both.withColumn("_last", F.last(F.when(F.col("_side") == 0, value), ignorenulls=True).over(w)).where("_side = 1")
    if not by:
        last = both.where((F.col("_side") == 0) & F.col(on).isNotNull()).groupBy("_bucket").agg(F.max(F.struct(F.col(on), *[f"_r_{c}" for c in take])).alias("m"))
        every = left.sparkSession.range(buckets).select(F.col("id").cast("int").alias("_bucket")).join(last, "_bucket", "left")
        before = W.partitionBy(F.lit(0)).orderBy("_bucket").rowsBetween(W.unboundedPreceding, -1)  # ``buckets`` rows
        carried = every.select("_bucket", F.last("m", ignorenulls=True).over(before).alias("_before"))
        found = found.join(F.broadcast(carried), "_bucket").withColumn("_last", F.when(F.col(on).isNotNull(), F.coalesce("_last", F.when(F.col("_before").isNotNull(), F.struct(*[F.col(f"_before._r_{c}").alias(f"_r_{c}") for c in take])))))
    return found.select(*left.columns, *[F.col("_last")[f"_r_{c}"].alias(c if c not in left.columns else f"{c}_right") for c in take])


def interval_join(points: DataFrame, spans: DataFrame, on: str, start: str = "start", end: str = "end") -> DataFrame:
    """Points with every closed span of time that holds them (spans broadcast behind a check of their number)."""
    if spans.limit(BROADCAST_BOXES + 1).count() > BROADCAST_BOXES:
        bucket = 86_400
        p = points.withColumn("_b", F.floor(F.unix_seconds(F.col(on).cast("timestamp")) / bucket))
        first, last = (F.floor(F.unix_seconds(F.col(c).cast("timestamp")) / bucket) for c in (start, end))
        s = spans.withColumn("_b", F.explode(F.sequence(first, last)))
        return p.join(s, "_b").where((F.col(on) >= F.col(start)) & (F.col(on) <= F.col(end))).drop("_b")
    return points.join(F.broadcast(spans), (F.col(on) >= F.col(start)) & (F.col(on) <= F.col(end)))


def cells_for(n_boxes: int) -> int:
    """Slabs a dimension for a box table of this size."""
    return int(np.clip(np.sqrt(n_boxes), 4, 256))


def touching_groups(boxes: DataFrame, dims: int, path: str, key: str = "query_id", cells: int = 64, domain=None) -> DataFrame:
    """(key, label): smallest key each box reaches through boxes that touch (closed arrays lo, hi), for workloads too large for one machine.

    Pairs come from an equi-join on slabs of the first dimension; labels spread
    along them until nothing changes.  Each round is written below ``path``, so
    plans stay short and lost executors cost one round.
    """
    spark = boxes.sparkSession
    first, last = float(domain.lo[0]), float(domain.length[0])

    def slab(c):
        return F.least(F.greatest(F.floor((F.get(c, F.lit(0)) - F.lit(first)) / F.lit(last / cells)), F.lit(0)), F.lit(cells - 1)).cast("int")

    listed = boxes.select(key, "lo", "hi", F.explode(F.sequence(slab("lo"), F.greatest(slab("lo"), slab("hi")))).alias("slab"))
    a = listed.select(F.col(key).alias("a"), F.col("lo").alias("lo1"), F.col("hi").alias("hi1"), "slab")
    b = listed.select(F.col(key).alias("b"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"), "slab")
    near = None
    for k in range(dims):
        here = (F.get("lo1", F.lit(k)) <= F.get("hi2", F.lit(k))) & (F.get("lo2", F.lit(k)) <= F.get("hi1", F.lit(k)))
        near = here if near is None else near & here
    a.join(b, "slab").where(near & (F.col("a") != F.col("b"))).select("a", "b").distinct().write.parquet(f"{path}/pairs")
    pairs = spark.read.parquet(f"{path}/pairs")
    boxes.select(key, F.col(key).alias("label")).write.parquet(f"{path}/0")
    turn = 0
    while True:
        now = spark.read.parquet(f"{path}/{turn}")
        heard = pairs.join(now.select(F.col(key).alias("b"), "label"), "b").groupBy(F.col("a").alias(key)).agg(F.min("label").alias("heard"))
        new = now.join(heard, key, "left").select(key, F.least("label", F.coalesce("heard", "label")).alias("label"), (F.coalesce("heard", "label") < F.col("label")).alias("moved"))
        turn += 1
        new.write.parquet(f"{path}/{turn}")
        done = spark.read.parquet(f"{path}/{turn}")
        if done.where("moved").isEmpty():
            return done.select(key, "label")
