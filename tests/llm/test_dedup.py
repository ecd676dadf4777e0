"""Jaccard join, repeated spans and substring removal against brute force."""

import collections
import hashlib
import re

import numpy as np
import pytest
from pyspark import cloudpickle

from drift_layout.llm import common, jaccard_join, repeated_spans, suffix_dedup

WORD = re.compile("[^\x20\x09-\x0d]+")
LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingles(text):
    w = WORD.findall((text or "").translate(LOW))
    return frozenset(tuple(w[i:i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute_components(texts):
    sets = [shingles(t) for t in texts]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            x = len(a & b)
            if a and b and 100 * x >= 75 * (len(a) + len(b) - x):
                p, q = find(i), find(j)
                root[max(p, q)] = min(p, q)
    return [(len(s), find(i)) for i, s in enumerate(sets)]


def test_jaccard_equals_brute_force(docs, texts):
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_documents(docs).collect()}
    assert got == dict(enumerate(brute_components(texts)))


def test_jaccard_large_group_of_near_copies(spark):
    from llm_cases import frame

    rng = np.random.default_rng(2)
    base = [f"w{i}" for i in range(100)]
    texts = []
    for i in range(300):
        t = list(base)
        for k in rng.integers(0, 100, rng.integers(0, 6)):
            t[k] = f"v{rng.integers(1000)}"
        texts.append(" ".join(t))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_documents(frame(spark, texts)).collect()}
    assert got == dict(enumerate(brute_components(texts)))


def brute_spans(rows, k=13):
    starts = collections.defaultdict(list)
    words = {i: WORD.findall(t or "") for i, t in rows}
    for i, w in words.items():
        for p in range(len(w) - k + 1):
            starts[tuple(w[p:p + k])].append(i)
    out = {}
    for i, w in words.items():
        gone = set()
        for p in range(len(w) - k + 1):
            if min(starts[tuple(w[p:p + k])]) < i:
                gone |= set(range(p, p + k))
        out[i] = len(w), len(gone), hashlib.sha256(" ".join(x for p, x in enumerate(w) if p not in gone).encode()).hexdigest()
    return out


def test_repeated_spans_equal_brute_force(docs, texts):
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in repeated_spans.remove_repeats(docs).collect()}
    assert got == brute_spans(list(enumerate(texts)))


def test_repeated_spans_return_texts(docs):
    for r in repeated_spans.remove_repeats(docs, with_text=True).where("kept is not null").collect():
        assert hashlib.sha256(r["kept"].encode()).hexdigest() == r["kept_sha256"]


def test_hash_collision_is_noticed(docs, texts, monkeypatch):
    """With a first hash that takes many k-mers for one, verification makes it start again with another."""
    real, seeds = repeated_spans.word_hashes, []
    paths = repeated_spans.repeated_paths
    monkeypatch.setattr(repeated_spans, "word_hashes", lambda data, starts, ends, seed=0: (ends - starts).astype(np.uint64) if seed == 0 else real(data, starts, ends, seed=seed))
    monkeypatch.setattr(repeated_spans, "repeated_paths", lambda core, k, seed, split: seeds.append(seed) or paths(core, k, seed, split))
    cloudpickle.register_pickle_by_value(repeated_spans)  # executors get the module as changed here
    try:
        got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in repeated_spans.remove_repeats(docs).collect()}
    finally:
        cloudpickle.unregister_pickle_by_value(repeated_spans)
    assert seeds == [0, 1] and got == brute_spans(list(enumerate(texts)))


def test_words_that_collide_in_polynomial_hashes(spark):
    """Two words of 1,024 bytes whose polynomial hashes modulo 2^64 are equal for every odd base and all byte values."""
    from llm_cases import frame

    a = "".join("ab"[bin(i).count("1") % 2] for i in range(1024))
    b = a.translate(str.maketrans("ab", "ba"))
    rest = " ".join(f"w{i}" for i in range(12))
    texts = [f"{a} {rest}", f"{b} {rest}", f"{a} {rest}"]
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in repeated_spans.remove_repeats(frame(spark, texts)).collect()}
    assert got == brute_spans(list(enumerate(texts))) and [got[i][1] for i in range(3)] == [0, 0, 13]
    texts = [f"{w} one two three" for w in (a, b, a)]
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.join_documents(frame(spark, texts)).collect()}
    assert found == dict(enumerate(brute_components(texts))) and [found[i][1] for i in range(3)] == [0, 1, 0]


def test_word_hashes_are_of_the_words():
    rng = np.random.default_rng(8)
    words = [bytes(rng.integers(33, 126, n).astype(np.uint8)) for n in rng.integers(1, 70, 3000)]
    words += [w.swapcase() for w in words[:500]] + words[:200]
    data = np.frombuffer(b" ".join(words), np.uint8)
    start = np.cumsum([0, *[len(w) + 1 for w in words[:-1]]])
    end = start + [len(w) for w in words]
    for lower in (False, True):
        h = common.word_hashes(data, start, end, lower).tolist()
        seen = {}
        for w, x in zip(words, h, strict=True):
            assert seen.setdefault(w.lower() if lower else w, x) == x
        assert len(set(seen.values())) == len(seen)


def brute_substrings(rows, n=200):
    raw = [(t or "").encode() for _, t in rows]
    count = collections.Counter(b[p:p + n] for b in raw for p in range(len(b) - n + 1))
    out = []
    for b in raw:
        gone = np.zeros(len(b) + 1, bool)
        for p in range(len(b) - n + 1):
            if count[b[p:p + n]] > 1:
                gone[p:p + n] = True
        gone = gone[:-1] if len(b) else gone[:0]
        runs = int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum())
        out.append((len(b), int(gone.sum()), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return out


def test_substrings_equal_brute_force(docs, texts):
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_substrings(docs).collect()}
    assert got == dict(enumerate(brute_substrings(list(enumerate(texts)))))


def test_suffix_order_is_the_sorted_order():
    rng = np.random.default_rng(4)
    text = rng.integers(97, 99, (60, 30)).astype(np.uint8)
    length = rng.integers(0, 31, 60)
    text[np.arange(30) >= length[:, None]] = 0
    start, end = np.repeat([0, 7, 40], [7, 33, 20]), np.repeat([7, 40, 60], [7, 33, 20])
    s = suffix_dedup.Suffixes(text, length)
    order, common = s.exact(s.order(start, end), start, end)
    for a, b in ((0, 7), (7, 40), (40, 60)):
        found = [text[i, :length[i]].tobytes() for i in order[a:b]]
        assert found == sorted(found) and sorted(order[a:b]) == list(range(a, b))
        for x, y, n in zip(found, found[1:], common[a + 1:b], strict=False):
            assert x[:n] == y[:n] and (n == min(len(x), len(y)) or x[n] != y[n])


def test_spoiled_order_is_repaired():
    text = np.frombuffer(b"bbaaccab", np.uint8).reshape(4, 2)
    s = suffix_dedup.Suffixes(text, np.full(4, 2))
    start, end = np.zeros(4, int), np.full(4, 4)
    order, _ = s.exact(np.arange(4), start, end)
    assert [text[i].tobytes() for i in order] == [b"aa", b"ab", b"bb", b"cc"]


@pytest.fixture(scope="module")
def shared_ids(spark):
    """One id with several texts, and rows that repeat whole."""
    import random

    from llm_cases import prose

    rng = random.Random(31)
    a, b, c = prose(rng, 90), prose(rng, 70), prose(rng, 500)
    rows = [(7, a), (7, b), (7, b), (7, None), (3, b), (9, a + " " + b), (9, c), (9, c), (2, c + " end"), (5, prose(rng, 40)), (5, ""), (11, "tiny"), (11, "tiny")]
    return rows, spark.createDataFrame(rows, "doc_id long, text string").repartition(3)


def test_repeated_spans_of_shared_ids(shared_ids):
    rows, df = shared_ids
    starts = collections.defaultdict(list)
    for i, t in rows:
        w = WORD.findall(t or "")
        for p in range(len(w) - 12):
            starts[tuple(w[p:p + 13])].append(i)
    want = []
    for i, t in rows:
        w, gone = WORD.findall(t or ""), set()
        for p in range(len(w) - 12):
            if min(starts[tuple(w[p:p + 13])]) < i:
                gone |= set(range(p, p + 13))
        want.append((i, len(w), len(gone), hashlib.sha256(" ".join(x for p, x in enumerate(w) if p not in gone).encode()).hexdigest()))
    got = [(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in repeated_spans.remove_repeats(df).collect()]
    assert sorted(got) == sorted(want)


def test_substrings_of_shared_ids(shared_ids):
    rows, df = shared_ids
    got = [(r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in suffix_dedup.remove_substrings(df).collect()]
    assert sorted(got) == sorted((i, *x) for (i, _), x in zip(rows, brute_substrings(rows), strict=True))


def test_jaccard_of_shared_ids(shared_ids):
    rows, df = shared_ids
    order = sorted(range(len(rows)), key=lambda i: rows[i][0])  # the smallest place of a group has its smallest id
    found = brute_components([rows[i][1] for i in order])
    want = sorted((rows[order[i]][0], n, rows[order[root]][0]) for i, (n, root) in enumerate(found))
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in jaccard_join.join_documents(df).collect())
    assert got == want
    kept = [(r["doc_id"], r["text"]) for r in jaccard_join.one_of_each(df).collect()]
    roots = {rows[order[i]] for i, (_, root) in enumerate(found) if root == i}
    assert len(kept) == len(set(kept)) and set(kept) == roots


@pytest.mark.parametrize("operator", [jaccard_join.join_documents, repeated_spans.remove_repeats, suffix_dedup.remove_substrings])
def test_empty_and_null_ids(operator, empty, null_ids):
    assert operator(empty).count() == 0
    got = operator(null_ids).collect()
    assert len(got) >= 5 and sum(r["doc_id"] is None for r in got) == 2


def test_components(spark):
    edges = [(i, i + 1) for i in range(50)] + [(100, 101), (101, 102), (102, 100), (5, 5)]
    got = {r["node"]: r["component"] for r in common.components(spark.createDataFrame(edges, "a long, b long"), "t").collect()}
    assert got == {**dict.fromkeys(range(51), 0), 100: 100, 101: 100, 102: 100}
    assert common.components(spark.createDataFrame([], "a long, b long"), "t").count() == 0
