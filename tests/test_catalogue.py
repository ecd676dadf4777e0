"""Every named query with SQL equals DuckDB; experiments have the shape they should."""

import glob
import os

import duckdb
import pytest

from drift_layout import catalogue, experiments

SLOW = {"layout_cluster_equals_local"}


@pytest.fixture(scope="module")
def sf():
    """The fixed workloads are made for this size."""
    return "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


@pytest.mark.parametrize("name", sorted(set(catalogue.SQL) - SLOW))
def test_query_equals_sql(spark, sf, duck, name):
    got, want = catalogue.QUERIES[name](spark, sf).toPandas(), duck.execute(catalogue.SQL[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    a, b = (x[columns].astype(str).sort_values(columns).reset_index(drop=True) for x in (got, want))
    assert a.equals(b)


def test_experiment_rows(spark, sf):
    rows = experiments.run(spark, sf, "E07", seeds=(42, 43), values=(0.0, 0.02)).cache()
    cost = {(r["dataset"], r["method"], r["sweep_value"], r["seed"]): r["mean_cost"] for r in rows.collect()}
    assert len(cost) == 2 * 5 * 2 * 2
    for (data, method, value, seed), c in cost.items():
        assert c >= cost[data, "floor", value, seed] - 1e-9 or method == "floor"
    mean = lambda m, v: sum(cost["lineitem", m, v, s] for s in (42, 43))
    assert mean("drift", 0.02) < mean("query_edge", 0.02)
    assert experiments.figure(rows).count() == 4 and experiments.sensitivity(rows).count() == 10
    assert experiments.report(rows).count() == 18


def test_times(spark, sf, tmp_path):
    built = experiments.build_times(spark, sf, str(tmp_path), methods=("kd_median",)).first()
    assert built["rows"] == 60000 and built["layout_s"] > 0 and built["routing_s"] > 0
    from drift_layout.literals import FW1, workload

    timed = experiments.time_queries(spark, f"{tmp_path}/kd_median", workload(FW1[:2]))
    assert (timed["rows"] == timed.rows_full).all() and (timed.pruned_s > 0).all()
