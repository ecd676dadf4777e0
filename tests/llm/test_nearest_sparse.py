"""Nearest neighbours of queries that lie in sparse leaves."""

import numpy as np
from pyspark.sql import functions as F

from drift_layout.llm import nearest


def test_every_query_gets_k_rows_on_skewed_vectors(spark):
    rng = np.random.default_rng(3)
    centre = rng.normal(size=8)
    vectors = [centre.tolist()] * 2000 + (10 * rng.normal(size=(60, 8))).tolist()
    df = spark.createDataFrame(list(enumerate(vectors)), "vec_id long, embedding array<double>")
    got = nearest.search(df, is_query=F.col("id") >= 1990).groupBy("query_id").count().collect()
    assert {r["query_id"]: r["count"] for r in got} == {i: nearest.K for i in range(1990, 2060)}


def test_leaves_are_visited_until_enough_rows_are_held():
    rng = np.random.default_rng(3)
    tree = nearest.MeansTree(rng.normal(size=(400, 4)), leaf_rows=8)
    held = np.ones(tree.n_leaves, np.int64)
    assert len(tree.best_first(rng.normal(size=4), 1, held, 21)) == 21
    assert len(tree.best_first(rng.normal(size=4), 1, held, 10_000)) == tree.n_leaves
