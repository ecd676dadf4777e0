"""Decontamination of large benchmarks and long items."""

import random

from llm_cases import prose
from test_search import exact_scores

from drift_layout.llm import decontaminate


def test_common_terms_alone_are_found_in_large_inputs():
    rng = random.Random(6)
    vocabulary = [f"common{i}" for i in range(120)]
    items = [" ".join(rng.sample(vocabulary, 8)) for _ in range(16_000)]
    index = decontaminate.Index(list(range(len(items))), items)
    words = [f"noise{i}" for i in range(270_000)]
    for i in range(3):
        words[1000 + 70_000 * i:1008 + 70_000 * i] = items[i].split()
    hashes, first = decontaminate._words([" ".join(words)])
    assert len(words) // decontaminate.STRIDE * index.n_blocks > 8_000_000
    got = {(r, i, s): score for r, i, score, _, _, s in index.search(hashes, first, decontaminate.THRESHOLD, 0.0)}
    want = exact_scores(index, hashes, first)
    assert got.keys() == want.keys() and {0, 1, 2} <= {i for _, i, _ in got}


def test_copies_of_long_items_are_found(spark):
    rng = random.Random(8)
    items = [" ".join(f"item{i}word{rng.randrange(10_000)}" for _ in range(500)) for i in range(3)] + [prose(rng, 40) for _ in range(20)]
    edited = items[1].split()
    for i in range(0, 500, 50):
        edited[i] = "changed"
    texts = [prose(rng, 77) + " " + items[0] + " " + prose(rng, 60), prose(rng, 10) + " " + " ".join(edited), items[2][:1500], prose(rng, 900)]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.find_leaks(docs, bench).collect()} == {(0, 0), (1, 1)}
    assert [r["doc_id"] for r in decontaminate.without_leaks(docs, bench).collect()] == [2, 3]
