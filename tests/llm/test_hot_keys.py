"""Keys that many documents hold are settled where they are read, and nothing is lost by it."""

import random

import numpy as np
import pytest
from llm_cases import frame, prose
from test_dedup import brute_components, brute_spans, brute_substrings

from drift_layout.llm import common, jaccard_join, repeated_spans, suffix_dedup


@pytest.fixture(scope="module")
def hot(spark):
    """Passages that most documents hold, with edits, twice in one document, and in ids of no order; small batches, so that a task has many blocks."""
    rng = random.Random(12)
    common_, second = prose(rng, 45), prose(rng, 60)
    texts = []
    for i in range(240):
        own = prose(rng, rng.randrange(3, 30))
        words = common_.split()
        if i % 7 == 0:
            words[rng.randrange(len(words))] = f"edit{i}"
        texts.append({0: own, 1: f"{own} {second}", 2: f"{second} {own} {second}"}.get(i % 5, f"{own} {' '.join(words)} {prose(rng, 4)}"))
    order = list(range(len(texts)))
    rng.shuffle(order)
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, 16)
    yield texts, frame(spark, [texts[i] for i in order], order).repartition(3)
    spark.conf.set(key, before)


def test_jaccard(hot):
    texts, df = hot
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_documents(df).collect()}
    assert got == dict(enumerate(brute_components(texts)))


def test_spans(hot):
    texts, df = hot
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in repeated_spans.remove_repeats(df).collect()}
    assert got == brute_spans(list(enumerate(texts)))


def test_substrings(hot):
    texts, df = hot
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_substrings(df).collect()}
    assert got == dict(enumerate(brute_substrings(list(enumerate(texts)))))


def test_range_gets_one_entry_a_task(hot):
    """Of an n-gram that a third of all documents hold, a range task reads what is told once, not its holders."""
    import pyarrow as pa

    text = "one two three four five"
    batches = [pa.RecordBatch.from_pydict({"doc_id": list(range(i, i + 50)), "text": [text] * 50}) for i in range(0, 2000, 50)]
    dealt = list(jaccard_join._deal(iter(batches), 5, 256))
    ranged = [r for b in dealt for r in b.to_pylist() if r["bucket"] >= 0]
    assert sum(len(r["grams"]) for r in ranged) == 0 and sum(len(r["told"]) for r in ranged) == 8
    assert sum(len(r["docs"]) // 8 for b in dealt for r in b.to_pylist() if r["bucket"] < 0) == 2000
    rows = [{"doc_id": b.column("doc_id"), "text": ["a b c d e f g h i j k l m"] * 50} for b in batches]
    dealt = list(repeated_spans._deal((pa.RecordBatch.from_pydict(r) for r in rows), 13, 256, 0, True))
    assert sum(len(r["docs"]) // 8 for b in dealt for r in b.to_pylist() if r["bucket"] >= 0) == 1


def test_forgotten_keys_are_found_again(monkeypatch):
    monkeypatch.setattr(common, "TOLD", 64)
    rng = np.random.default_rng(3)
    keys = rng.integers(0, 2**63, 500).astype(np.uint64)
    memory = common.HotKeys()
    for _ in range(20):
        block = np.concatenate([np.repeat(rng.choice(keys, 30, replace=False), 9), rng.integers(0, 2**63, 200).astype(np.uint64)])
        mask, _ = common.settled(memory, block)
        values, counts = np.unique(block, return_counts=True)
        assert set(values[counts >= common.HOLDERS]) <= set(block[mask])
        assert len(memory.told) <= 64 and (np.diff(memory.told.astype(object)) > 0).all()
