"""Weighted vocabularies of the URL filter, given or read from a table."""

import pytest

from drift_layout.llm import url_filter


def test_weights_add_up_over_distinct_terms(spark):
    urls = ["http://a.org/lotto", "http://a.org/lotto/lotto/lotto", "http://a.org/lotto-tips", "http://a.org/lotto-tips-odds", "http://a.org/heavy", "http://a.org/lottotips", "http://a.org/BAD", None]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    judged = url_filter.judge_urls(df, strict=("Bad",), soft={"lotto": 0.4, "TIPS": 0.4, "odds": 0.2, "heavy": 1.0, "": 9.0}, soft_limit=1.0).orderBy("page_id").collect()
    assert [r["verdict"] for r in judged] == ["allow", "allow", "allow", "block", "block", "allow", "block", "allow"]
    assert [r["n_soft"] for r in judged] == [1, 1, 2, 3, 1, 0, 0, 0]
    assert [round(r["soft_weight"], 9) for r in judged] == [0.4, 0.4, 0.8, 1.0, 1.0, 0.0, 0.0, 0.0]


def test_vocabulary_from_a_table(spark):
    rows = [("Lotto", "soft", 0.4), ("lotto", "soft", 0.6), ("tips", "soft", None), ("bad", "strict", None), ("bad", "soft", 0.1), (None, "soft", 1.0), ("", "strict", 1.0), ("x", "other", 1.0)]
    table = spark.createDataFrame(rows, "term string, kind string, weight double")
    strict, soft = url_filter.read_vocabulary(table)
    assert strict == ["bad"] and soft == {"lotto": 0.6, "tips": 1.0, "bad": 0.1}
    found = url_filter.automaton(strict, soft)
    assert url_filter.found_terms(found, "bad lotto") == (1, {"lotto": 0.6})
    with pytest.raises(ValueError):
        url_filter.read_vocabulary(table, most=2)
    assert url_filter.read_vocabulary(table.where("false")) == ([], {})
