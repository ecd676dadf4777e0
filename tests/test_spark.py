"""Storage, rewriting, routing, streams and data source on Spark."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from drift_layout import shared
from drift_layout import workload as wl
from drift_layout.domain import Domain
from drift_layout.operators import audit, cost, joins, rows
from drift_layout.plans import builder
from drift_layout.plans.splits import SplitPolicy
from drift_layout.sources import datasource, front, store
from drift_layout.sources.predicate import to_boxes

DIMS = ["l_partkey", "l_extendedprice"]


@pytest.fixture(scope="module")
def lineitem(spark, sf):
    return spark.read.parquet(f"{sf}/lineitem.parquet")


@pytest.fixture(scope="module")
def with_nulls(lineitem):
    return lineitem.withColumn("l_partkey", F.when(F.col("l_orderkey") % 97 != 0, F.col("l_partkey")))


@pytest.fixture(scope="module")
def stored(spark, with_nulls):
    sample = builder.Sample(with_nulls.select(*DIMS), DIMS)
    layout = builder.drift(sample, wl.uniform(sample.domain, 30, 0.2, 1), 0.01, 60)
    path = shared.folder(spark, "t")
    store.write(with_nulls, layout, path)
    return path


WHERES = [
    "l_partkey >= 20 AND l_extendedprice < 30000",
    "l_partkey < 10 OR l_extendedprice > 90000 OR l_partkey BETWEEN 100 AND 110",
    "NOT (l_partkey IN (3, 4, 5) OR l_extendedprice <= 50000)",
    "l_partkey <> 7 AND 12 > l_partkey",
    "l_partkey IS NULL AND l_extendedprice < 20000",
    "l_partkey IS NOT NULL AND l_quantity > 10 AND l_extendedprice BETWEEN 1e4 AND 2e4",
    "l_partkey = 5 OR l_quantity = 3",
    "l_partkey = l_suppkey AND l_extendedprice < 40000",
    "l_partkey > 5 AND l_partkey < 5",
    "NOT (l_partkey > 50 AND l_extendedprice > 20000) AND l_partkey > 40",
    "true",
]


@pytest.mark.parametrize("where", WHERES)
def test_pruned_equals_full(spark, with_nulls, stored, where):
    got, want = store.read(spark, stored, where), with_nulls.where(where)
    assert got.count() == want.count()
    columns = sorted(want.columns)
    assert got.select(columns).exceptAll(want.select(columns)).isEmpty()


@pytest.mark.parametrize("where", WHERES)
def test_boxes_of_a_predicate_are_disjoint(spark, where):
    boxes = to_boxes(spark, where, DIMS).boxes
    for i, a in enumerate(boxes):
        for b in boxes[:i]:
            assert a.clip(b).empty


def test_rewriter_counts(spark):
    assert len(to_boxes(spark, "A >= 10 AND B <= 50", ["A", "B"]).boxes) == 1
    assert len(to_boxes(spark, "A >= 10 OR B <= 50", ["A", "B"]).boxes) == 2
    many = to_boxes(spark, "A IN (" + ", ".join(map(str, range(0, 200, 2))) + ")", ["A"])
    assert len(many.boxes) == 1 and not many.exact


def test_filters_reach_the_scan(spark, stored):
    plan = store.read(spark, stored, "l_partkey BETWEEN 10 AND 12 AND l_extendedprice < 5000")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [part_id" in plan.replace("isnotnull(part_id", "part_id").replace("[isnotnull", "[") or "part_id" in plan.split("PartitionFilters")[1][:200]
    assert "PushedFilters" in plan


@pytest.mark.parametrize("zone", ["UTC", "America/New_York"])
def test_dates_in_any_session_zone(spark, sf, zone):
    old = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", zone)
    try:
        orders = spark.read.parquet(f"{sf}/orders.parquet").select("o_orderkey", "o_orderdate", "o_totalprice")
        orders = orders.withColumn("day", F.to_date("o_orderdate")).withColumn("moment", F.col("o_orderdate").cast("timestamp"))
        for dim in ("o_orderdate", "day", "moment"):
            sample = builder.Sample(orders.select(dim, "o_totalprice"), [dim, "o_totalprice"])
            path = shared.folder(spark, "d")
            store.write(orders, builder.kd_median(sample, 60), path)
            for where in (f"{dim} >= DATE '1996-03-01' AND {dim} < DATE '1996-09-01'", f"{dim} = TIMESTAMP '1996-05-05 00:00:00'", f"{dim} < '1996-01-01' AND o_totalprice > 1e5"):
                assert store.read(spark, path, where).count() == orders.where(where).count()
    finally:
        spark.conf.set("spark.sql.session.timeZone", old)


def test_front(spark, with_nulls, stored):
    catalog = front.Catalog(spark)
    catalog.register("stored_items", stored)
    text = "SELECT count(*) AS n FROM {t} WHERE l_partkey < 50 AND l_extendedprice > 20000"
    with_nulls.createOrReplaceTempView("all_items")
    assert front.sql(catalog, text.format(t="stored_items")).first() == spark.sql(text.format(t="all_items")).first()


def test_append_keeps_every_row(spark, with_nulls, stored):
    path = shared.folder(spark, "a")
    layout = store.load(spark, stored)
    store.write(with_nulls, layout, path)
    extra = with_nulls.limit(5).withColumn("l_partkey", F.lit(10**6).cast("bigint"))
    store.append(extra, path)
    assert store.read(spark, path, "l_partkey = 1000000").count() == 5


def test_layouts_without_rows_are_read(spark, with_nulls, stored):
    """A first write without rows leaves no files: appended rows are found, and before them an empty table of the same columns."""
    path = shared.folder(spark, "e")
    store.write(with_nulls.limit(0), store.load(spark, stored), path)
    assert store.stored_rows(spark, path).columns == [*with_nulls.columns, "part_id"]
    assert store.read(spark, path, "l_partkey < 50").columns == with_nulls.columns and store.read(spark, path, "l_partkey < 50").isEmpty()
    store.append(with_nulls.limit(0), path)
    assert store.stored_rows(spark, path).isEmpty()
    store.append(with_nulls, path, "b")
    store.append(with_nulls, path, "b")
    assert store.stored_rows(spark, path).count() == with_nulls.count()
    assert store.read(spark, path, "l_partkey < 50").count() == with_nulls.where("l_partkey < 50").count()
    ddl = ", ".join(f"{n} {t}" for n, t in with_nulls.dtypes)
    assert datasource.read(spark, path, ddl, "l_partkey < 50").count() == with_nulls.where("l_partkey < 50").count()


def test_write_replaces_appended_rows(spark, with_nulls, stored):
    path = shared.folder(spark, "w")
    store.write(with_nulls, store.load(spark, stored), path)
    layout = store.append(with_nulls.limit(5), path, "b")
    assert store.stored_rows(spark, path).count() == with_nulls.count() + 5
    assert store.write(with_nulls, layout, path).batches == []
    assert store.stored_rows(spark, path).count() == with_nulls.count()


def test_stored_layout_round_trip(spark, stored):
    layout = store.load(spark, stored)
    again = store.from_json(store.to_json(layout))
    x = np.random.default_rng(0).uniform([0, 0], [300, 1e5], (500, 2))
    assert (layout.tree.assign(x) == again.tree.assign(x)).all() and (layout.rows == again.rows).all()
    assert store.manifest(spark, layout).count() == len(layout.regions)


def test_audits(spark, with_nulls):
    sample = builder.Sample(with_nulls.select(*DIMS), DIMS)
    layout = builder.query_edge(sample, wl.uniform(sample.domain, 20, 0.2, 4), 50)
    r = audit.coverage(with_nulls, layout).first()
    assert r["total_rows"] == 6000 and r["rows_outside"] == 0 and r["rows_elsewhere"] == 0 and r["null_rows"] == with_nulls.where("l_partkey IS NULL").count()
    assert audit.undersized(with_nulls, layout, 50).isEmpty()
    counts = {r["part_id"]: r["rows"] for r in audit.sizes(with_nulls, layout).collect()}
    merged = audit.merged_siblings(layout, counts, 80)
    assert merged.rows.sum() == sum(n for i, n in counts.items() if i >= 0)


def test_sampled_layout_covers_the_table(spark, lineitem):
    sample = builder.Sample(lineitem.select(*DIMS), DIMS, rows=1500)
    assert 0.15 < sample.fraction < 0.35
    layout = builder.drift(sample, wl.uniform(sample.domain, 20, 0.2, 4), 0.01, 200)
    assert audit.coverage(lineitem, layout).first()["rows_outside"] == 0


def test_cluster_statistics_grow_the_same_trees(spark, lineitem):
    df = lineitem.select(*DIMS)
    for policy in (SplitPolicy(1), SplitPolicy(1, merge="fixpoint"), SplitPolicy(1, candidates=("edges",))):
        found = []
        for kind in ("local", "spark"):
            sample = builder.Sample(df, DIMS, back_end=kind)
            layout = builder.drift(sample, wl.uniform(sample.domain, 12, 0.2, 4), 0.01, 400, policy)
            found.append([(n.size, None if n.split is None else (n.split.kind, n.split.dim, n.split.cost)) for n in layout.tree.nodes])
        assert found[0] == found[1]
    a, b = (builder.kd_median(builder.Sample(df, DIMS, back_end=k), 500).rows.tolist() for k in ("local", "spark"))
    assert a == b


def test_case_and_arrow_route_alike(spark, with_nulls):
    sample = builder.Sample(with_nulls.select(*DIMS), DIMS)
    layout = builder.drift(sample, wl.uniform(sample.domain, 20, 0.2, 4), 0.01, 60)
    both = rows.assign(rows.assign(with_nulls, layout, "case", "a"), layout, "arrow", "b")
    assert both.where("a <> b").isEmpty() and both.where("a = -2").count() == with_nulls.where("l_partkey IS NULL").count()


def test_range_join_with_cells(spark, lineitem):
    domain = Domain.fit(lineitem, DIMS)
    w = wl.uniform(domain, 30, 0.3, 2)
    plain = {r["query_id"]: r["rows"] for r in cost.result_floor(lineitem, w).collect()}
    celled = {r["query_id"]: r["rows"] for r in cost.result_floor(lineitem, w, cells=8).collect()}
    assert plain == celled and sum(plain.values()) > 0


def test_asof_join(spark):
    left = spark.createDataFrame([("a", 5), ("a", 1), ("b", 9)], "k string, t int")
    right = spark.createDataFrame([("a", 2, "x"), ("a", 5, "y"), ("b", 10, "z")], "k string, t int, v string")
    got = {(r["k"], r["t"]): r["v"] for r in joins.asof_join(left, right, "t", ["k"]).collect()}
    assert got == {("a", 5): "y", ("a", 1): None, ("b", 9): None}


def test_domain_encodes_and_refuses(spark):
    df = spark.sql("SELECT DATE '1970-01-03' AS d, TIMESTAMP_NTZ '1970-01-01 00:00:01' AS t, CAST(-0.0 AS DOUBLE) AS z, CAST('NaN' AS DOUBLE) AS n, 'x' AS s")
    r = Domain(["d", "t", "z", "n"], np.zeros(4), np.ones(4)).encode(df).first()
    assert r["d"] == 2 * 86_400e6 and r["t"] == 1e6 and str(r["z"]) == "0.0" and r["n"] is None
    with pytest.raises(TypeError):
        Domain.fit(df, ["s"])
    assert Domain.dictionary(spark.createDataFrame([("b",), ("a",), (None,)], "s string"), "s") == {"a": 0, "b": 1}
    with pytest.raises(ValueError):
        Domain.fit(spark.sql("SELECT 9007199254740993 AS big"), ["big"])


def test_tiny_and_empty_tables(spark, lineitem):
    for df, n in ((lineitem.limit(3), 3), (lineitem.where("false"), 0)):
        sample = builder.Sample(df.select(*DIMS), DIMS)
        for method in ("kd_median", "query_edge", "drift", "str_pack"):
            layout = builder.build(method, sample, wl.uniform(Domain(DIMS, np.zeros(2), np.ones(2)), 4, 0.5, 1), 10)
            assert layout.rows.tolist() == [n]


def test_python_data_source(spark, stored, with_nulls):
    ddl = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in with_nulls.select("l_orderkey", *DIMS).schema.fields)
    where = "l_partkey > 40 AND l_partkey <= 60 AND l_extendedprice < 20000"
    assert datasource.read(spark, stored, ddl, where).count() == with_nulls.where(where).count()
    assert datasource.read(spark, stored, ddl).count() == 6000


def test_drift_signal_stream(spark):
    from drift_layout.streaming import log as streams

    folder = shared.folder(spark, "log")
    log = [("u", i, [float(i % 4 * 10)], [float(i % 4 * 10 + 2)]) for i in range(8)] + [("u", 8 + i, [float(i * 10 + 5)], [float(i * 10 + 7)]) for i in range(4)]
    spark.createDataFrame([(a, b, lo, hi) for a, b, lo, hi in log], "layout string, log_ts int, lo array<double>, hi array<double>").coalesce(1).write.parquet(folder)
    stream = spark.readStream.schema("layout string, log_ts int, lo array<double>, hi array<double>").parquet(folder)
    signals = streams.drift_signals(stream, Domain(["x"], np.array([0.0]), np.array([100.0])), 0.02, keep=8)
    q = signals.writeStream.format("memory").queryName("signals").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    r = spark.sql("SELECT * FROM signals").first()
    assert r["n"] == 8 and r["delta"] == pytest.approx(0.05) and r["rebuild"]


def test_stream_windows_late_rows_and_dedup(spark):
    from drift_layout.streaming import log as streams

    rows_ = spark.createDataFrame([(1, "2024-01-01 00:10:00"), (1, "2024-01-01 00:10:00"), (2, "2024-01-01 03:00:00")], "event_id int, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    assert streams.deduplicated(streams.event_time(rows_)).count() == 2
    on_time, late = streams.late_split(rows_, "2024-01-01 01:00:00")
    assert (on_time.count(), late.count()) == (1, 2)
    assert streams.tumbling(rows_, "1 hour").count() == 2 and streams.sliding(rows_, "2 hours", "1 hour").count() == 4


def test_two_tier_equals_one_partitioning(spark, lineitem):
    sample = builder.Sample(lineitem.select(*DIMS), DIMS)
    past = wl.uniform(sample.domain, 30, 0.2, 1)
    layout = builder.two_tier(lineitem.select(*DIMS), DIMS, past, 0.01, 20, coarse_blocks=16)
    r = audit.coverage(lineitem, layout).first()
    assert r["rows_outside"] == 0 and r["rows_elsewhere"] == 0 and layout.rows.sum() == 6000 and layout.rows.min() >= 20
    assert cost.mean_cost(layout, past) < cost.mean_cost(builder.unsplit(sample), past)


def test_touching_groups_on_the_cluster(spark):
    from drift_layout.plans.splits import components

    domain = Domain(["a", "b"], np.zeros(2), np.full(2, 100.0))
    w = wl.uniform(domain, 60, 0.15, 3)
    got = {r["query_id"]: r["label"] for r in joins.touching_groups(w.to_df(spark), 2, shared.folder(spark, "g"), domain=domain).collect()}
    assert got == dict(enumerate(components(*w.half_open).tolist()))


def test_copies_are_stored_and_read(spark, lineitem):
    from drift_layout.operators import copies

    sample = builder.Sample(lineitem.select(*DIMS), DIMS)
    layout = builder.kd_median(sample, 500)
    w = wl.Workload(DIMS, [[20, 20000]], [[60, 40000]])
    copies.select(layout, w, cost.floor_of_matrix(sample.x, w, DIMS), 0.5)
    path = shared.folder(spark, "c")
    store.write(lineitem, layout, path)
    where = "l_partkey BETWEEN 30 AND 50 AND l_extendedprice BETWEEN 25000 AND 30000"
    assert "copy" in store.parts_for(spark, store.load(spark, path), where)[0]
    assert store.read(spark, path, where).count() == lineitem.where(where).count()
    assert store.bytes_read(spark, path, "l_partkey < 5") < sum(store.file_bytes(spark, path).values())
    store.export(store.manifest(spark, layout), f"{path}/csv", "csv")
    assert spark.read.option("header", True).csv(f"{path}/csv").count() == len(layout.regions) + 1
