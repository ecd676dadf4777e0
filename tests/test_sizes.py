"""Queries on tables of other sizes and spreads than the fixed workloads were made for."""

import duckdb
import numpy as np
import pandas as pd
import pytest

from drift_layout import catalogue


def same_as_sql(spark, d, name, *tables):
    """The query's rows equal DuckDB's; how many there are."""
    con = duckdb.connect()
    for t in tables:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    got, want = catalogue.QUERIES[name](spark, str(d)).toPandas(), con.execute(catalogue.SQL[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    a, b = (x[columns].astype(str).sort_values(columns).reset_index(drop=True) for x in (got, want))
    assert a.equals(b)
    return len(want)


@pytest.fixture(scope="module")
def wide(tmp_path_factory):
    """Parts far beyond those of the fixed workloads, so that their boxes hold few of the rows."""
    rng = np.random.default_rng(1)
    n = 20_000
    d = tmp_path_factory.mktemp("wide")
    pd.DataFrame({"l_partkey": rng.permutation(1_200_000)[:n], "l_extendedprice": rng.integers(90_068, 10_499_991, n) / 100,
                  "l_quantity": rng.integers(1, 51, n).astype(float), "l_linenumber": rng.integers(1, 8, n).astype("int32")}).to_parquet(d / "lineitem.parquet")
    return d


def test_groups_below_the_least_size(spark, wide):
    """Groups of few rows are counted as they are."""
    assert same_as_sql(spark, wide, "grouped_root_split", "lineitem") > 1


def test_groups_that_must_grow(spark, wide):
    """No grouped split of the groups as they are: nothing below it."""
    assert same_as_sql(spark, wide, "drift_levels", "lineitem") == 0


def test_expansion_of_all_rows(spark, monkeypatch):
    """Also of a table larger than a sample."""
    from drift_layout.plans import builder

    monkeypatch.setattr(builder.Sample.__init__, "__defaults__", (20_000, *builder.Sample.__init__.__defaults__[1:]))
    assert same_as_sql(spark, "/root/testdata/sf0.01", "expand_factor_cluster", "lineitem") == 8


def test_samples_lie_in_memory(spark):
    """Experiments build from a matrix at every size, and judge with the same rows where the sample is the table."""
    from drift_layout import experiments
    from drift_layout.plans import builder

    assert builder.LOCAL_ROWS >= builder.SAMPLE_ROWS
    data = experiments.Data(spark, "/root/testdata/sf0.001", "lineitem")
    assert data.sample(2, whole=True) is data.sample(2)
    assert data.sample(2, rows=1000) is not data.sample(2)


def test_rows_in_order(spark):
    """Counts over rows in order of the first dimension equal plain ones, ties and flat boxes included."""
    from drift_layout.operators import cost
    from drift_layout.plans.stats import in_order
    from drift_layout.workload import Workload

    rng = np.random.default_rng(3)
    for d in (1, 2, 3):
        x = rng.integers(0, 6, (300, d)).astype(float)
        lo = rng.integers(0, 6, (40, d)).astype(float)
        w = Workload([f"d{i}" for i in range(d)], lo, lo + rng.integers(0, 3, (40, d)))
        want = [int(((x >= a) & (x <= b)).all(axis=1).sum()) for a, b in zip(w.lo, w.hi, strict=True)]
        assert cost.floor_of_matrix(x, w, w.dims).tolist() == cost.floor_in_order(in_order(list(x.T)), w, w.dims).tolist() == want


@pytest.mark.parametrize("name", ["box_shapes", "copy_containment", "query_gap_matrix"])
def test_boxes_of_the_table(spark, wide, name):
    """Boxes come from the rows, not from fixed values."""
    assert "lineitem" in catalogue.SQL[name] and same_as_sql(spark, wide, name, "lineitem") >= 50


def test_numbers_need_no_job(spark):
    """Plain numbers of a predicate are read from its tree; expressions, and null, as Spark folds them."""
    from drift_layout.sources import predicate

    class Idle:
        _jsparkSession = spark._jsparkSession

        def sql(self, text):
            raise AssertionError(text)

    found = predicate.to_boxes(Idle(), "a BETWEEN 1 AND 2.5D AND b < -3L", ["a", "b"], kinds=["int", "double"])
    assert found.exact and found.boxes[0].lo[0] == 1 and found.boxes[0].hi[0] == np.nextafter(2.5, np.inf) and found.boxes[0].hi[1] == -3
    assert predicate.to_boxes(spark, "a <= 1 + 1", ["a"], kinds=["int"]).boxes[0].hi[0] == np.nextafter(2.0, np.inf)
    assert not predicate.to_boxes(spark, "a <= 5", ["a"], kinds=["date"]).exact


def test_rows_dealt_to_writers(spark, tmp_path, monkeypatch):
    """Each partition is written by one task, a very large one by several, about equally many rows a task; routed twice, not three times."""
    from drift_layout.plans import builder
    from drift_layout.sources import store

    df = spark.read.parquet("/root/testdata/sf0.01/lineitem.parquet").select("l_orderkey", *catalogue.PARTS)
    layout = builder.kd_median(builder.Sample(df, catalogue.PARTS), 25_000)
    monkeypatch.setattr(type(df), "repartitionByRange", None)  # which would read all rows once more
    for salt, most in ((4_000_000, 1), (1000, 4)):
        monkeypatch.setattr(store, "SALT_ROWS", salt)
        path = f"{tmp_path}/{salt}"
        store.write(df, layout, path)
        files = [len(list((tmp_path / str(salt) / "data" / f"part_id={i}").glob("*.parquet"))) for i in range(len(layout.regions))]
        assert max(files) <= most and (salt > 1000 or max(files) > 1)
        assert store.stored_rows(spark, path).select(*df.columns).exceptAll(df).count() == 0 and layout.total == df.count()


@pytest.mark.parametrize("name, least", [("bottleneck_delta", 1), ("bottleneck_multi", 1), ("similar_flag", 5), ("descriptor_memory", 21), ("gen_drifted", 20), ("group_boxes", 5), ("group_components", 10), ("policy_table", 21), ("predicate_boxes", 14)])
def test_jobs_on_a_table(spark, name, least):
    """What was made up before comes from the rows, at another size than that of the fixed workloads."""
    assert "lineitem" in catalogue.SQL[name] and same_as_sql(spark, "/root/testdata/sf0.001", name, "lineitem") >= least


def _same(a, b):
    """Rows of an experiment without the seconds."""
    drop = lambda rows: [{k: v for k, v in r.items() if k != "layout_s"} for r in rows]
    assert drop(a) == drop(b)


def test_layouts_built_once(spark, monkeypatch):
    """A sweep builds anew only what its value changes, and finds what fresh layouts give."""
    from drift_layout import experiments
    from drift_layout.plans import builder

    built, build = [], builder.build
    monkeypatch.setattr(builder, "build", lambda method, *a: built.append(method) or build(method, *a))
    settings = [experiments.Setting(random_share=r, built_delta=b, fine=f) for r, b, f in ((0.0, None, 0), (0.6, None, 3), (0.6, 0.02, 0))]
    methods = (*experiments._MAIN, "drift_refined", "drift_est")
    held = experiments.Data(spark, "/root/testdata/sf0.001", "lineitem")
    got = [experiments.measure(held, s, methods, 42) for s in settings]
    assert sorted(built) == ["drift", "drift", "drift_est", "kd_median", "query_edge"]
    for s, rows in zip(settings, got, strict=True):
        fresh = experiments.Data(spark, "/root/testdata/sf0.001", "lineitem")
        fresh.layouts = type("Never", (dict,), {"__contains__": lambda self, key: False})()
        _same(rows, experiments.measure(fresh, s, methods, 42))


def test_order_by_ranges():
    """Long columns are ordered by ranges of values, side by side, as a stable sort does."""
    from drift_layout.plans import stats

    rng = np.random.default_rng(5)
    n = 4 * stats.THREADS * stats.THREADED // 4
    for x in (rng.random(n), rng.integers(0, 3, n).astype(float), np.ones(n), np.append(rng.random(n), [np.inf, -np.inf, 0.5])):
        assert (stats.places(x) == np.argsort(x, kind="stable")).all()


def test_samples_in_two_jobs(spark, monkeypatch, tmp_path):
    """Domain, rows and rows without nulls in one pass, and one more for the rows."""
    from drift_layout.plans import builder

    pd.DataFrame({"a": [1.0, None, 3.0, np.nan, 5.0], "b": pd.array([1, 2, None, 4, 5], "Int64")}).to_parquet(tmp_path / "t.parquet")
    df = spark.read.parquet(str(tmp_path / "t.parquet"))
    monkeypatch.setattr(type(df), "count", None)
    sample = builder.Sample(df, ["a", "b"])
    assert sample.total == sample.rows == 2 and not sample.dense and sample.domain.lo.tolist() == [1, 1] and sample.domain.hi.tolist() == [5, 5]
    assert builder.Sample(df.na.drop(), ["a", "b"]).dense


def test_median_trees_look_at_one_dimension(spark, monkeypatch):
    """Of a node, the medians of further dimensions are found only where the first one gives no cut; either way the tree is that of SparkStats."""
    from drift_layout.domain import Domain
    from drift_layout.plans import builder
    from drift_layout.plans.stats import LocalStats

    asked, medians = [], LocalStats.medians
    monkeypatch.setattr(LocalStats, "medians", lambda self, nodes, dims=None: asked.append(sum(len(dims[n]) for n in nodes)) or medians(self, nodes, dims))
    x = np.random.default_rng(6).random((4096, 3))
    layout = builder.kd_median(builder.Sample.of(x, Domain(["a", "b", "c"], np.zeros(3), np.ones(3))), 512)
    assert asked == [1, 2, 4] and layout.rows.tolist() == [512] * 8
    few = np.column_stack([x[:, 0] > 0.9, x[:, 1] * 4 // 1, x[:, 2]]).astype(float)
    df = spark.createDataFrame(pd.DataFrame(few, columns=["a", "b", "c"]))
    trees = [builder.kd_median(builder.Sample(df, ["a", "b", "c"], back_end=b), 300) for b in ("local", "spark")]
    assert trees[0].rows.tolist() == trees[1].rows.tolist() and [r.box.lo.tolist() for r in trees[0].regions] == [r.box.lo.tolist() for r in trees[1].regions]


def test_dimensions_read_once(spark, monkeypatch, tmp_path):
    """A sweep over dimensions reads them once; where a further one holds nulls, the first ones are read on their own, with all their rows."""
    from drift_layout import experiments
    from drift_layout.plans import builder

    read, start = [], builder.Sample.__init__
    monkeypatch.setattr(builder.Sample, "__init__", lambda self, df, dims, *a, **k: read.append(len(dims)) or start(self, df, dims, *a, **k))
    run = lambda d: [r.asDict() | {"layout_s": None} for r in experiments.run(spark, str(d), "E16a", (42,), ("query_edge",), values=(1, 2, 4)).collect()]
    rows = run("/root/testdata/sf0.001")
    assert read == [4]
    whole = spark.read.parquet("/root/testdata/sf0.001/lineitem.parquet").toPandas()
    whole["l_quantity"] = whole["l_quantity"].where(whole.index % 3 > 0)
    whole.to_parquet(tmp_path / "lineitem.parquet", coerce_timestamps="us")
    data = experiments.Data(spark, str(tmp_path), "lineitem")
    data.widest = experiments.UNIFORM_DIMS[:4]
    assert [data.sample(d, experiments.UNIFORM_DIMS).total for d in (2, 4, 1)] == [len(whole), whole["l_quantity"].notna().sum(), len(whole)]
    for d in (1, 2, 4):  # each on its own
        alone = experiments.Data(spark, "/root/testdata/sf0.001", "lineitem")
        want = experiments.measure(alone, experiments.Setting(dims=d, delta=0.0), ("query_edge",), 42, experiments.UNIFORM_DIMS)
        got = [r for r in rows if r["sweep_value"] == d]
        assert [(r["method"], r["mean_cost"], r["past_cost"]) for r in got] == [(r["method"], r["mean_cost"], r["past_cost"]) for r in want]


def test_tiles_sort_only_ties(monkeypatch):
    """Tiles of rows in order of the first dimension: as if all rows were sorted by all dimensions, but only ties across an end are."""
    from drift_layout.operators import descriptor
    from drift_layout.plans.stats import in_order

    rng, sort, rows = np.random.default_rng(8), np.lexsort, []
    monkeypatch.setattr(np, "lexsort", lambda keys: rows.append(len(keys[0])) or sort(keys))
    for most in (3, 50, 10**9):
        for n, d, k in ((1000, 2, 3), (1000, 3, 10), (7, 2, 10), (0, 2, 2), (1, 1, 2), (500, 1, 5)):
            x = in_order(list(rng.integers(0, most, (n, d)).astype(float).T)).T
            rows.clear()
            lo, hi = descriptor.tiles(x, k)
            assert most < 10**9 or not rows
            parts = [x]
            for j, s in enumerate(descriptor.factors(k, d)):
                if s > 1:
                    parts = [t for p in parts for t in np.array_split(p[sort((*[p[:, i] for i in reversed(range(d)) if i != j], p[:, j]))], s)]
            parts = [p for p in parts if len(p)]
            assert lo.tolist() == [p.min(axis=0).tolist() for p in parts] and hi.tolist() == [p.max(axis=0).tolist() for p in parts]


def test_colliding_boxes_first(monkeypatch):
    """A grouped split fails on the two boxes that collide once grown, without growing the others; without them it is found as before."""
    from drift_layout.domain import Domain
    from drift_layout.plans import splits
    from drift_layout.plans.stats import LocalStats
    from drift_layout.plans.tree import Tree

    grown, reach = [], LocalStats.reach
    monkeypatch.setattr(LocalStats, "reach", lambda self, wanted, k: grown.append(sum(len(c) for c, _ in wanted.values())) or reach(self, wanted, k))
    x = np.random.default_rng(9).random((100_000, 2))
    tree = Tree(Domain(["a", "b"], np.zeros(2), np.ones(2)), len(x))
    at = np.array([(a, b) for a in np.arange(0.05, 1, 0.1) for b in np.arange(0.05, 1, 0.2)])
    far = at - 0.001, at + 0.001
    near = np.vstack([far[0], [[0.46, 0.455]]]), np.vstack([far[1], [[0.461, 0.456]]])
    stats = LocalStats(x, tree)
    assert splits.grouped_splits(tree, stats, {0: near}, splits.SplitPolicy(50))[0] is None and grown == [2]
    grown.clear()
    split = splits.grouped_splits(tree, stats, {0: far}, splits.SplitPolicy(50))[0]
    assert sum(grown) == len(at) and len(split.lo) == len(at) and min(split.sizes) >= 50 and sum(split.sizes) == len(x)
    assert stats.likely(0, at, np.full(at.shape, 0.001), 50) == pytest.approx([f for f, _, _ in reach(stats, {0: (at, np.full(at.shape, 0.001))}, 50)[0]], rel=1.5)


def test_splits_of_a_sample_remembered(monkeypatch):
    """Trees of one sample share the splits of nodes with the same rows, queries and least size, and equal those of fresh samples."""
    from drift_layout import workload as wl
    from drift_layout.domain import Domain
    from drift_layout.plans import builder
    from drift_layout.plans.splits import SplitPolicy
    from drift_layout.plans.stats import LocalStats

    counted, count = [], LocalStats.box_counts
    monkeypatch.setattr(LocalStats, "box_counts", lambda self, boxes: counted.append(len(boxes)) or count(self, boxes))
    domain = Domain(["a", "b"], np.zeros(2), np.ones(2))
    x = np.random.default_rng(10).random((20_000, 2))
    sample, past = builder.Sample.of(x, domain), wl.uniform(domain, 20)
    for least, policy in ((200, SplitPolicy(1)), (200, SplitPolicy(1, alpha=8.0)), (200, SplitPolicy(1, alpha=8.0, merge="fixpoint")), (300, SplitPolicy(1)), (300, SplitPolicy(1, beam=2)), (300, SplitPolicy(1, candidates=("edges",)))):
        for w in (past, wl.uniform(domain, 20, seed=1)):
            counted.clear()
            got = builder.drift(sample, w, 0.01, least, policy)
            again = sum(counted)
            counted.clear()
            want = builder.drift(builder.Sample.of(x, domain), w, 0.01, least, policy)
            assert got.rows.tolist() == want.rows.tolist() and [(r.box.lo.tolist(), len(r.holes)) for r in got.regions] == [(r.box.lo.tolist(), len(r.holes)) for r in want.regions]
            assert again <= sum(counted) and (policy != SplitPolicy(1, alpha=8.0) or again < sum(counted))


def test_rows_go_only_where_asked(monkeypatch):
    """Rows of a split node are not handed to children that are never looked at again: final leaves, and those without queries."""
    from drift_layout import workload as wl
    from drift_layout.domain import Domain
    from drift_layout.plans import builder, stats

    moved, gathered = [], stats.gathered
    monkeypatch.setattr(stats, "gathered", lambda x, at, out: moved.append(len(at)) or gathered(x, at, out))
    sample = builder.Sample.of(np.random.default_rng(6).random((4096, 3)), Domain(["a", "b", "c"], np.zeros(3), np.ones(3)))
    moved.clear()
    assert builder.kd_median(sample, 512).rows.tolist() == [512] * 8 and sum(moved) == 3 * 4096  # of three levels the first is a slice, the last is not moved
    moved.clear()
    past = wl.Workload(["a", "b", "c"], [[0.0, 0.0, 0.0]], [[1.0, 0.1, 1.0]])
    layout = builder.query_edge(sample, past, 64)
    assert len(layout.rows) == 2 and sum(layout.rows) == 4096 and sum(moved) == 3 * layout.rows.min()


def test_sides_that_cover_a_node():
    """Sides of a box beyond all rows of a node are not looked at; counts and places stay as they are."""
    from drift_layout.domain import Domain
    from drift_layout.plans import stats
    from drift_layout.plans.tree import Tree

    rng = np.random.default_rng(11)
    x = stats.in_order(list(rng.integers(0, 20, (3, 2000)).astype(float)))
    ends = x.min(axis=1), np.nextafter(x.max(axis=1), np.inf)
    for _ in range(300):
        lo = np.where(rng.random(3) < 0.4, -np.inf, rng.integers(-2, 22, 3))
        hi = np.where(rng.random(3) < 0.4, np.inf, lo + rng.integers(0, 12, 3))
        want = np.flatnonzero(((x >= lo[:, None]) & (x < hi[:, None])).all(axis=0)).tolist()
        assert stats.inside(x, lo, hi).tolist() == stats.inside(x, lo, hi, ends).tolist() == want
        assert stats.inside(x, lo, hi, count=True) == stats.inside(x, lo, hi, ends, count=True) == len(want)
    local = stats.LocalStats(x.T, Tree(Domain(["a", "b", "c"], np.zeros(3), np.full(3, 19.0)), 2000), x)
    local.held[0] = np.vstack([x[0], np.full((2, 2000), np.nan)])
    assert local.box_counts({0: (np.zeros((1, 3)), np.full((1, 3), 20.0))})[0].tolist() == [2000]


def test_small_tables_read_once(spark, monkeypatch, tmp_path):
    """A table no larger than a sample gives its domain and its rows in one pass over its columns, as two passes do."""
    from drift_layout.domain import Domain
    from drift_layout.plans import builder

    frames = {"nulls": {"a": [1.0, None, -3.0, np.nan, 5.0], "b": pd.array([1, 2, None, 4, 9], "Int64")}, "empty": {"a": pd.array([], "float64"), "b": pd.array([], "Int64")},
              "none": {"a": [1.0, 2.0], "b": pd.array([None, None], "Int64")}, "dense": {"a": [2.0, 1.0, 1.0], "b": pd.array([7, 8, 9], "Int64")}}
    for name, columns in frames.items():
        pd.DataFrame(columns).to_parquet(tmp_path / f"{name}.parquet")
        df = spark.read.parquet(str(tmp_path / f"{name}.parquet"))
        want, every, without = Domain.counted(df, ["a", "b"])
        with monkeypatch.context() as m:
            m.setattr(Domain, "counted", None)
            got = builder.Sample(df, ["a", "b"])
        assert (got.domain.lo.tolist(), got.domain.hi.tolist(), got.domain.kinds) == (want.lo.tolist(), want.hi.tolist(), want.kinds)
        assert (got.total, got.rows, got.dense) == (without, without, every == without) and got.x.shape == (without, 2)
        held = df.toPandas().dropna().sort_values("a", kind="stable")
        assert got.x.tolist() == held.to_numpy(float).tolist()
        with monkeypatch.context() as m:  # a larger table is not read whole
            m.setattr(type(df), "toArrow", lambda self, f=type(df).toArrow: f(self.limit(1)))
            few = builder.Sample(df, ["a", "b"], 1)
        assert few.total == without and few.rows <= 1
    pd.DataFrame({"a": [2**53], "b": [1]}).to_parquet(tmp_path / "far.parquet")
    with pytest.raises(ValueError, match="2\\^53"):
        builder.Sample(spark.read.parquet(str(tmp_path / "far.parquet")), ["a", "b"])


def test_rows_of_experiments_need_no_job(spark):
    """The rows of an experiment are a local relation of the same columns."""
    from drift_layout import experiments

    rows = experiments.run(spark, "/root/testdata/sf0.001", "E11", (42,), ("drift",), values=("skewed",))
    assert rows.isLocal() and [f"{n} {t}" for n, t in rows.dtypes] == experiments.ROW.split(", ")
    assert [r["method"] for r in rows.collect()] == ["floor", "block_floor", "drift"] and rows.where("layout_s IS NULL").count() == 2


def test_counts_of_the_larger_child():
    """Cuts counted in the parent: the larger of two children has what the smaller one has not, without a look at its rows; new cuts are counted."""
    from drift_layout.domain import Domain
    from drift_layout.plans.stats import LocalStats, in_order
    from drift_layout.plans.tree import Split, Tree

    rng = np.random.default_rng(12)
    for dim, cut in ((1, 6.0), (2, 13.0), (0, 4.0), (1, 10.0)):
        x = in_order(list(rng.integers(0, 20, (3, 3000)).astype(float)))
        tree = Tree(Domain(["a", "b", "c"], np.zeros(3), np.full(3, 19.0)), 3000)
        stats = LocalStats(x.T, tree, x)
        cuts = [np.unique(rng.integers(0, 20, 12)).astype(float) for _ in range(3)]
        cuts[dim] = np.union1d(cuts[dim], [cut])
        first = stats.cut_counts({0: cuts})[0]
        n = int(first[dim][cuts[dim] == cut][0])
        children = tree.split(0, Split("axis", 0.0, dim=dim, cut=cut, sizes=[n, 3000 - n]))
        stats.settle([0])
        held = {c: stats.held[c] for c in children}
        plain = lambda c, asked: [[int((held[c][d] < v).sum()) for v in asked[d]] for d in range(3)]
        asked = {}
        for c in children:
            box = tree.nodes[c].region.box
            asked[c] = [v[(v > box.lo[d]) & (v < box.hi[d])][c % 2::1 + c % 2] for d, v in enumerate(cuts)]
        more = {c: [np.union1d(v, [7.5]) for v in by_dim] for c, by_dim in asked.items()}
        for some in ({c: more[c] for c in children}, {children[0]: more[children[0]]}, {children[1]: asked[children[1]]}):
            got = stats.cut_counts(some)
            assert {c: [v.tolist() for v in got[c]] for c in some} == {c: plain(c, some[c]) for c in some}
        large = max(children, key=lambda c: (tree.nodes[c].size, c))
        stats.held[large] = np.vstack([held[large][0], np.full((2, held[large].shape[1]), np.nan)])
        assert [v.tolist() for v in stats.cut_counts(asked)[large]] == plain(large, asked[large])
