"""Nearest neighbours, URL rules, decontamination, packing, the pipeline."""

import random
import zlib

import numpy as np
import pytest
from llm_cases import frame, prose
from pyspark.sql import functions as F

from drift_layout.llm import decontaminate, nearest, packing, url_filter
from drift_layout.llm.common import table

SF = "/root/testdata/sf0.01"


def test_recall_against_brute_force(spark):
    got = nearest.query(spark, SF).toPandas()
    e = table(spark, SF, "embeddings").toPandas()
    a, ids = np.array([np.array(x, float) for x in e.embedding]), e.vec_id.to_numpy()
    hits = total = 0
    for q in np.flatnonzero(ids % 20 == 0):
        score = (a * a[q]).sum(axis=1)
        score[q] = -np.inf
        best = ids[np.lexsort((ids, -score))[:20]]
        mine = got[got.query_id == ids[q]].sort_values("rank")
        assert mine["rank"].tolist() == list(range(1, 21))
        assert (np.lexsort((mine.vec_id, -mine.score)) == np.arange(20)).all()
        hits += len(set(best) & set(mine.vec_id))
        total += 20
    assert hits / total >= 0.9


def test_nearest_with_awkward_rows(spark):
    rng = np.random.default_rng(0)
    rows = [(i, rng.normal(size=4).tolist()) for i in range(30)] + [(30 + i, [1.0, 0.0, 0.0, 0.0]) for i in range(60)]
    rows += [(100, None), (120, [0.0] * 4), (140, [1.0, None, 0.0, 0.0]), (160, [float("nan"), 0.0, 0.0, 1.0]), (180, [float("inf"), 0.0, 0.0, 1.0]), (None, [1.0] * 4), (200, [1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("leaf", F.lit(1)).withColumn("score", F.lit("x"))
    got = nearest.search(df, is_query=F.pmod(F.col("id"), F.lit(20)) == 0, block=16).toPandas()
    good = {i: v for i, v in rows[:90]}
    assert set(got.query_id) == {0, 20, 40, 60, 80} and set(got.vec_id) <= set(good)
    # forty is one of sixty equal vectors: smaller ids first
    same = got[got.query_id == 40].sort_values("rank")
    assert same.score.iloc[0] == max(np.dot(good[40], good[i]) for i in good if i != 40)
    tied = same[same.score == 1.0].vec_id.tolist()
    assert tied == sorted(tied)
    # ids that several rows share are reported once, by the nearest of their vectors
    more = [(1, good[20]), (1, good[20]), (2, [-x for x in good[20]]), (20, [0.0, 0.0, 0.0, 2.0])]
    both = nearest.search(df.unionByName(spark.createDataFrame(more, "vec_id long, embedding array<double>").withColumn("leaf", F.lit(1)).withColumn("score", F.lit("x"))), is_query=F.col("id") == 20, block=16, target=1.01).toPandas()
    asked = [good[20], [0.0, 0.0, 0.0, 2.0]]
    held = [(i, v) for i, v in good.items() if i != 20] + [r for r in more if r[0] != 20]
    want = {}
    for i, v in held:
        want[i] = max(want.get(i, -9.0), *(float((np.array(v) * q).sum()) for q in asked))
    top = sorted(want, key=lambda i: (-want[i], i))[:20]
    assert both.sort_values("rank").vec_id.tolist() == top and both["rank"].tolist() == list(range(1, 21))
    few = nearest.search(df.where("vec_id < 5"), is_query=F.col("id") == 0).toPandas()
    assert len(few) == 4
    assert nearest.search(df.where("false")).count() == 0


def test_share_of_rows_scored_follows_the_clusters():
    """Recall is reached with few rows where vectors cluster, and with about half of them where they have no structure."""
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(100, 64))
    for name, rows, most in (("clusters", centres[rng.integers(0, 100, 6000)] + 0.3 * rng.normal(size=(6000, 64)), 0.1), ("none", rng.normal(size=(6000, 64)), 0.75)):
        rows /= np.linalg.norm(rows, axis=1)[:, None]
        tree = nearest.MeansTree(rows)
        visits = nearest.calibrated_visits(tree, rows, 20, nearest.TARGET, 200)
        leaf = tree.assign(rows)
        held = np.bincount(leaf, minlength=tree.n_leaves)
        found = []
        for q in range(0, 6000, 60):
            near = rows @ rows[q]
            near[q] = -np.inf
            found.append(np.isin(leaf[np.argsort(-near)[:20]], tree.best_first(rows[q], visits, held, 21)).mean())
        assert np.mean(found) >= 0.9, name
        assert nearest.share_scored(tree, held, rows[::60], visits) <= most, name


def test_urls(spark):
    urls = [(1, "http://WWW.Example.com/en/x?q#f"), (2, "https://example.com/en/"), (3, "http://a.b.net/fr/casino-poker"), (4, "http://x.org/warez"), (5, "http://x.org/casino?poker"),
            (6, "http://x.org/casinos/poker"), (7, None), (8, "no scheme"), (9, ""), (10, "ftp://host"), (11, "http://example.com?x"), (12, "http://notexample.com/en/"), (13, "a://b://c/d")]
    df = spark.createDataFrame(urls, "page_id long, url string").withColumn("host", F.lit(3))
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(df).collect()}
    assert got[1] == ("www.example.com", "/en/x", "www.example.com/en/", "allow")
    assert got[2] == ("example.com", "/en/", "example.com/en/", "block")
    assert got[3] == ("a.b.net", "/fr/casino-poker", "net/fr/", "block")
    assert got[4] == ("x.org", "/warez", None, "block") and got[5] == ("x.org", "/casino", None, "block")
    assert got[6] == ("x.org", "/casinos/poker", None, "allow")
    assert got[7] == got[8] == got[9] == ("", "", None, "allow")
    assert got[10] == ("host", "", None, "allow") and got[11] == ("example.com", "", None, "allow")
    assert got[12] == ("notexample.com", "/en/", "com/", "allow") and got[13] == ("b:", "//c/d", None, "allow")
    assert url_filter.judge_urls(df.where("false")).count() == 0


def test_term_boundaries():
    m = url_filter.automaton(("ab",), ("bc", "cd"))
    assert url_filter.term_hits(m, "ab") == (1, 0) and url_filter.term_hits(m, "abc.bc-cd_bc") == (0, 2)
    assert url_filter.term_hits(m, "AB/ab") == (2, 0) and url_filter.term_hits(m, None) == (0, 0)


# --- decontamination ---------------------------------------------------------------

def exact_scores(index, words, first):
    """Score of every passage with every item, straight from the weights."""
    term = index.lookup(words)
    out = {}
    for row in range(len(first) - 1):
        n = first[row + 1] - first[row]
        starts = range(0, max(1, -(-(n - decontaminate.PASSAGE) // decontaminate.STRIDE) * decontaminate.STRIDE + 1), decontaminate.STRIDE) if n else ()
        for s in starts:
            held = np.unique(term[first[row] + s:min(first[row] + s + decontaminate.PASSAGE, first[row + 1])])
            score = np.zeros(index.n)
            for t in held[held >= 0]:
                a, b = index.at[t], index.at[t + 1]
                score[index.item[a:b]] += index.weight[a:b]
            for i in np.flatnonzero(score >= decontaminate.THRESHOLD):
                out[row, int(i), s] = score[i]
    return out


def test_retrieval_equals_exhaustive_scoring():
    rng = random.Random(1)
    items = [prose(rng, rng.randrange(8, 60)) for _ in range(90)]
    index = decontaminate.Index(list(range(90)), items)
    texts = [prose(rng, rng.randrange(1, 500)) for _ in range(40)]
    for i in range(30):
        w = texts[i].split()
        at = rng.randrange(len(w) + 1)
        part = items[i].split()[: 60 if i % 3 else len(items[i].split()) * 2 // 3]
        texts[i] = " ".join(w[:at] + part + w[at:])
    words, first = decontaminate._words([*texts, "", " "])
    got = {(r, i, s): score for r, i, score, _, _, s in index.search(words, first, decontaminate.THRESHOLD, 0.0)}
    want = exact_scores(index, words, first)
    assert got.keys() == want.keys() and len(want) >= 30
    assert all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_leaks_are_found_and_clean_texts_left(spark, empty, null_ids):
    rng = random.Random(2)
    items = [prose(rng, 40) for _ in range(20)] + ["too short", "", None]
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string").withColumn("score", F.lit(1))
    texts = [prose(rng, 200) for _ in range(20)] + [prose(rng, 90) + " " + items[i].upper() + ". " + prose(rng, 150) for i in range(10)] + [None, "", "too short"]
    docs = frame(spark, texts)
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.find_leaks(docs, bench).collect()}
    assert got == {(20 + i, i) for i in range(10)}
    assert decontaminate.without_leaks(docs, bench).count() == len(texts) - 10
    for frame_, n in ((empty, 0), (null_ids, 5)):
        assert decontaminate.without_leaks(frame_, bench).count() == n
    assert decontaminate.find_leaks(docs, bench.where("false")).count() == 0
    # a benchmark over the limit is cut into groups: the same rows and scores
    whole = sorted(map(tuple, decontaminate.find_leaks(docs, bench).collect()))
    cut = sorted(map(tuple, decontaminate.find_leaks(docs, bench, limit=1500).collect()))
    assert [r[:2] for r in cut] == [r[:2] for r in whole] and np.allclose([r[2:] for r in cut], [r[2:] for r in whole])
    assert decontaminate.without_leaks(docs, bench, limit=1500).count() == len(texts) - 10


def plain_leaks(docs, items, passage=128, stride=64, part=64):
    """The whole query in plain Python: weights, passages, parts of long items, trigram overlaps."""
    import math
    import re
    import string

    strip = string.punctuation
    words = lambda t: [w for w in (x.lower().strip(strip) or x.lower()[:1] for x in re.findall(r"[^\x20\x09-\x0D]+", t or ""))]
    held = {i: words(t) for i, t in items if t is not None and len(words(t)) >= 3}
    n, mean = len(held), sum(map(len, held.values())) / max(len(held), 1)
    df = {}
    for w in held.values():
        for t in set(w):
            df[t] = df.get(t, 0) + 1

    def weight(w):
        out = {}
        for t in set(w):
            tf = w.count(t)
            out[t] = math.log1p((n - df[t] + 0.5) / (df[t] + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * len(w) / mean))
        total = sum(out.values())
        return {t: x / total for t, x in out.items()}

    units = []
    for i, w in held.items():
        units.append((i, weight(w)))
        if len(w) > part:
            units += [(i, weight(w[a:a + part])) for a in [*range(0, len(w) - part, part // 2), len(w) - part]]
    found = set()
    grams = lambda w, k: {tuple(w[j:j + k]) for j in range(len(w) - k + 1)}
    texts = dict(items)
    for doc, text in docs:
        w = words(text)
        starts = range(0, max(1, -(-(len(w) - passage) // stride) * stride + 1), stride) if w else ()
        for s in starts:
            end = min(s + passage, len(w))
            inside = set(w[s:end])
            for i, weights in units:
                if sum(x for t, x in weights.items() if t in inside) >= decontaminate.THRESHOLD - 1e-9:
                    region = w[max(0, s - len(held[i])):end + len(held[i])]
                    shares = []
                    for half in decontaminate.split_item(texts[i]):
                        h = words(half)
                        k = min(3, len(h))
                        shares.append(len(grams(h, k) & grams(region, k)) / len(grams(h, k)) if k else 1.0)
                    if min(shares) >= decontaminate.OVERLAP:
                        found.add((doc, i))
    return found


def test_whole_query_equals_plain_python(spark):
    rng = random.Random(17)
    items = [(i, prose(rng, n)) for i, n in enumerate([3, 3, 4, 8, 20, 40, 60, 64, 65, 90, 250, 1000, 30, 30])] + [(50, prose(rng, 25) + ". " + prose(rng, 9)), (51, "yes"), (52, ""), (53, None)]
    docs = [(i, prose(rng, rng.randrange(1, 600))) for i in range(25)]
    for i, t in items:
        w = (t or "").split()
        if w:
            a = prose(rng, rng.randrange(200)).split()
            docs.append((100 + i, " ".join([*a, *w, *prose(rng, 90).split()])))
            for k in range(0, len(w), 6):  # a changed copy
                w[k] = "other"
            docs.append((200 + i, " ".join([*a, *w])))
    docs += [(300, None), (301, ""), (302, items[5][1].upper() + "!")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.find_leaks(spark.createDataFrame(docs, "doc_id long, text string"), bench).collect()}
    want = plain_leaks(docs, items)
    assert got == want and {(100, 0), (110, 10), (111, 11), (302, 5)} <= got


# --- packing ------------------------------------------------------------------------

def whole_ids(texts):
    from drift_layout import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    return [np.array([*e.ids, 2], "<u4") for e in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


ODD = ["It's we've ''s x's*** don't", "a<|endoftext|>b <|startoftext|> <|EndOfText|>", "a...b a.b.c!!! 12ab34 ab_cd", "ÀÉ ﬁ İ ẞ ǅ", "a\u00a0b\u2003c", "e\u0301 e\u0301. a\u0301.", "q\x1cq", "—. —-x"]


def test_pieces_join_to_the_whole_encoding(spark, texts):
    all_texts = [*texts, *ODD]
    got = packing.pack(frame(spark, all_texts), shard_tokens=5000, window=256).toPandas()
    for i, ids in enumerate(whole_ids(all_texts)):
        at = 0
        for r in got[got.doc_id == i].sort_values("start").itertuples():
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == zlib.crc32(ids[at:at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    for _, g in got.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert g.offset.tolist() == [0, *np.cumsum(g.length)[:-1]] and g.length.sum() <= 256
    full = got.groupby("sequence_id").length.sum()
    assert (full < 256).sum() <= 1 + got.length.sum() // 5000


def test_neighbours_come_by_score():
    docs = [np.array(x, np.uint16) for x in ([5, 6, 7, 2], [50, 51, 52, 2], [5, 6, 8, 2], [50, 53, 54, 2], [7, 6, 5, 2])]
    df = np.zeros(packing.VOCABULARY)
    for d in docs:
        df[np.unique(d)] += 1
    idf = np.log1p((5 - df + 0.5) / (df + 0.5)).astype(np.float32)
    order = [p[0] for p in packing.pack_shard(docs, idf, 4.0, window=12)]
    assert order[:3] == [0, 4, 2] and sorted(order) == [0, 1, 2, 3, 4]


def test_packing_awkward_rows(empty, null_ids):
    assert packing.pack(empty).count() == 0
    got = packing.pack(null_ids).toPandas()
    assert len(got) == 5 and got.doc_id.isna().sum() == 2


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = table(spark, SF, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_copies", "benchmark_leaks", "personal_data", "packing"]
    before = docs
    for name, step in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.stage(step(spark, before, SF), name)
        assert after.columns == docs.columns and 0 < after.count() <= before.count()
        assert after.select("doc_id").exceptAll(before.select("doc_id")).isEmpty()
        if name == "near_copies":
            from test_dedup import brute_components

            rows = before.select("doc_id", "text").orderBy("doc_id").collect()
            keep = {rows[i]["doc_id"] for i, (_, root) in enumerate(brute_components([r["text"] for r in rows])) if root == i}
            assert {r["doc_id"] for r in after.select("doc_id").collect()} == keep
        if name == "benchmark_leaks":
            leaked = {r["doc_id"] for r in decontaminate.find_leaks(before, table(spark, SF, "benchmark")).collect()}
            assert leaked and not leaked & {r["doc_id"] for r in after.select("doc_id").collect()}
        before = after
    got = corpus_pipeline.run(spark, SF).toPandas()
    assert set(got.doc_id) == {r["doc_id"] for r in before.select("doc_id").collect()}
    rows = before.collect()
    ids = {r["doc_id"]: x for r, x in zip(rows, whole_ids([r["text"] for r in rows]), strict=True)}
    assert got.groupby("doc_id").length.sum().to_dict() == {i: len(x) for i, x in ids.items()}
