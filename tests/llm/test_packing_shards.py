"""Packing: documents are dealt to shards by content."""

import numpy as np

from drift_layout.llm import packing


def test_documents_alike_share_a_shard(spark):
    """Of the true top neighbours of a seed, dealing by hash keeps about 1 / shards."""
    rng = np.random.default_rng(4)
    topics = rng.permutation(np.arange(100, 30_000))[:40 * 60].reshape(40, 60)
    texts = [np.append(np.concatenate([rng.choice(topics[i % 40], 30), rng.integers(3, 100, 30)]), 2).astype(np.uint16) for i in range(1200)]
    rows = spark.createDataFrame([(i, len(x), bytearray(x.tobytes())) for i, x in enumerate(texts)], "doc_id long, n long, ids binary").repartition(3)
    df = np.bincount(np.concatenate([np.unique(x) for x in texts]), minlength=packing.VOCABULARY)
    idf = np.log1p((1200 - df + 0.5) / (df + 0.5)).astype(np.float32)
    dealt, _ = packing.deal(rows, idf, 61.0, 1200 * 61, 12)
    got = {r["doc_id"]: r["shard"] for r in dealt.select("doc_id", "shard").collect()}
    shard = np.array([got[i] for i in range(1200)])
    assert np.bincount(shard, minlength=12).max() <= 3 * 1200 / 12
    index = packing.Index(texts, idf, 61.0)
    kept = [np.mean(shard[np.argsort(-np.where(np.arange(1200) == i, -1, index.scores(i)), kind="stable")[:10]] == shard[i]) for i in range(0, 1200, 10)]
    assert np.mean(kept) > 0.7


def test_a_hot_group_is_split_over_shards(spark):
    texts = [np.array([7, 8, 9, 2], np.uint16)] * 900 + [np.array([10 + i, 11 + i, 2], np.uint16) for i in range(100)]
    rows = spark.createDataFrame([(i, len(x), bytearray(x.tobytes())) for i, x in enumerate(texts)], "doc_id long, n long, ids binary")
    dealt, _ = packing.deal(rows, np.ones(packing.VOCABULARY, np.float32), 4.0, 3900, 10)
    sizes = [r["count"] for r in dealt.groupBy("shard").count().collect()]
    assert sum(sizes) == 1000 and max(sizes) <= 200


def test_one_encoder_a_worker(spark):
    """Pieces are learned once a process, not once a task; ids stay those of a fresh encoder."""
    import numpy as np

    path = packing.default_tokenizer()
    data = np.frombuffer(b"kept from task to task", np.uint8)
    first = packing.encoder_of(path)
    first.encode(data, np.array([0, len(data)]))
    used = first.used
    again = packing.encoder_of(path)
    ids, _ = again.encode(data, np.array([0, len(data)]))
    assert again is first and again.used == used
    assert ids.tolist() == packing.Encoder(path).encode(data, np.array([0, len(data)]))[0].tolist()
