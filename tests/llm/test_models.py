"""Toxicity, quality, personal data: gradients, held-out accuracy, awkward rows."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from drift_layout.llm import personal_data, quality, toxicity
from drift_layout.llm.common import remainder, table, text_blocks

SF = "/root/testdata/sf0.01"


def area(score, y):
    order = np.argsort(score, kind="stable")
    rank = np.empty(len(order))
    rank[order] = np.arange(1, len(order) + 1)
    n = y.sum()
    return (rank[y == 1].sum() - n * (n + 1) / 2) / max(n * (len(y) - n), 1)


def test_gradient_of_the_recurrent_network():
    text = pa.array(["one two three, four five six", "seven EIGHT nine ten " * 12, "é ü"])
    _, data, bounds = next(text_blocks(text))
    words = toxicity.Words(data, bounds)
    index, row = words.windows()
    assert row.tolist() == [0, 1, 1, 2] and index.max() == words.number.max()
    net = toxicity.Network()
    net.w = [w.astype(np.float64) for w in net.w]
    target = np.array([1.0, 0, 0, 1])
    some = toxicity._Subset(words, index)
    grads = net.gradient(some, net.vectors(some), some.index, target)

    def loss():
        z = net.logits(net.vectors(words).astype(np.float64), index)
        return np.mean(np.logaddexp(0, z) - target * z)

    rng = np.random.default_rng(0)
    for w, g in zip(net.w[2:], grads[2:], strict=True):
        at = tuple(rng.integers(0, n) for n in w.shape)
        keep = w[at]
        w[at] = keep + 1e-3
        up = loss()
        w[at] = keep - 1e-3
        down = loss()
        w[at] = keep
        assert g[at] == pytest.approx((up - down) / 2e-3, abs=2e-4)


@pytest.mark.parametrize("query,label,modulus,held,least", [(toxicity.query, "toxic", 4, 2, 0.93), (quality.query, "quality", 5, 0, 0.98)])
def test_held_out_accuracy(spark, query, label, modulus, held, least):
    """On rows that training never saw; sf0.1, as sf0.01 has some forty toxic rows to learn from."""
    sf = SF.replace("0.01", "0.1")
    got = query(spark, sf).cache()
    assert got.count() == table(spark, sf, "documents").count()
    both = got.join(table(spark, sf, "labels").select("doc_id", label), "doc_id").toPandas()
    part = both[both.held_out]
    assert len(part) and ((part.score >= 0) & (part.score <= 1)).all() and ((part.score >= 0.3) == (part.predicted == 1)).all()
    assert area(part.score.to_numpy(), part[label].to_numpy()) >= least
    folds = spark.range(int(both.doc_id.max()) + 1).select(F.col("id"), (remainder(F.col("id"), modulus) == held).alias("h")).toPandas().set_index("id").h
    assert (both.held_out.to_numpy() == folds[both.doc_id].to_numpy()).all()


def test_scores_of_awkward_rows(spark, docs, empty, null_ids, texts):
    labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(len(texts))], "doc_id long, quality int, toxic int")
    none = labels.where("false")
    for found in (labels, none):
        net = toxicity.fit(docs, found)
        got = toxicity.score_toxicity(docs, net, ["doc_id"]).collect()
        assert len(got) == len(texts) and all(0 <= r["score"] <= 1 for r in got)
        assert {r["doc_id"]: r["score"] for r in got}[0] == 0
        scored = quality.score_quality(docs, found).collect()
        assert len(scored) == len(texts) and all(0 <= r["score"] <= 1 for r in scored)
    net = toxicity.fit(docs, labels)
    assert toxicity.score_toxicity(empty, net, ["doc_id"]).count() == 0 and quality.score_quality(empty, labels).count() == 0
    assert toxicity.score_toxicity(null_ids, net, ["doc_id"]).count() == 5 and quality.score_quality(null_ids, labels).count() == 5


def test_prior_and_non_negative_risk():
    rng = np.random.default_rng(1)
    n = quality.N_FEATURES
    good, bad = rng.normal(0, 1, (1500, n)), rng.normal(0, 1, (600, n)) + 3
    net, prior = quality.train(good[:700], np.concatenate([good[700:], bad]))
    assert 0.35 < prior < 0.75
    assert area(np.concatenate([net.probability(good), net.probability(bad)]), np.repeat([1, 0], [1500, 600])) > 0.98


# --- personal data ---------------------------------------------------------------

def naive_base(text):
    import re

    found = [(m.start(), m.end(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    found += [(m.start(), m.end(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c.isdigit()]
        if 12 <= len(d) <= 19 and sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(d[::-1])) % 10 == 0:
            found.append((m.start(), m.end(), "card"))
    found += [(m.start(), m.end(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(found, key=lambda s: (s[0], ("email", "ip", "card", "phone").index(s[2])))


CASES = ["a@b.c_d@e.f", "x@y", "a@b.com-x@y.com", "1.2.3.4.5.6.7.8", "256.1.1.1 1.256.1.1 0.0.0.0 01.002.003.04", "4111 1111-1111 1111", "41111111111111111",
         "+1 (736) 555-2678 4524132264652876 z", "++1 22 333 444", "+12345678", "mail: é.b+c@d-e.fr.", "1.2.3.999.1.2.3", "a%b@c.d@e.f", "@@ a@ .@b.c"]


@pytest.mark.parametrize("text", CASES)
def test_base_spans_on_cases(text):
    assert personal_data.base_spans(text) == naive_base(text)


def test_base_spans_on_random_strings():
    rng = np.random.default_rng(6)
    alphabet = list("ab@@..--+ 0123456789()_é")
    for _ in range(3000):
        text = "".join(rng.choice(alphabet, rng.integers(1, 40)))
        assert personal_data.base_spans(text) == naive_base(text), text


def test_base_spans_take_linear_time():
    import time

    begun = time.time()
    for text in ("a" * 300_000, "1" * 300_000, "+1" * 150_000, "a@" * 150_000, "1." * 150_000):
        personal_data.base_spans(text)
    assert time.time() - begun < 20


@pytest.fixture(scope="module")
def field():
    return personal_data.train()


def test_field_on_new_sentences(field):
    rng = np.random.default_rng(99)
    right = wanted = extra = 0
    for _ in range(200):
        text, gold = personal_data.sentence(rng)
        base, found = personal_data.all_spans(field, text)
        assert set(base) <= set(found) and found == sorted(found, key=lambda s: (s[0], personal_data.RANK[s[2]]))
        right += len(set(gold) & set(found))
        extra += len(set(found) - set(gold))
        wanted += len(gold)
    assert right / wanted > 0.95 and extra / wanted < 0.08


def test_field_gradient(field):
    rng = np.random.default_rng(3)
    text, gold = "call (555) 123-4567 now token=abcdef0123456789 end", [(5, 19, "phone")]
    chunks, hot = personal_data.chunked(text)
    segments = field.segments(text, chunks, hot)
    marks = {(2, 2): personal_data.RANK["phone"] + 1}
    gw, gt, _ = field.gradient(segments, marks)

    def likelihood():
        gold_score = field.weights[personal_data.RANK["phone"]] @ next(s[1] for s in segments[2] if s[0] == 2)
        path = [0, 0, 4, 0, 0, 0]
        gold_score += sum(field.transitions[a, b] for a, b in zip(path, path[1:], strict=False))
        return gold_score - field.gradient(segments, marks)[2]

    for m, g in ((field.weights, gw), (field.transitions, gt)):
        for _ in range(6):
            at = tuple(rng.integers(0, n) for n in m.shape)
            keep = m[at]
            m[at] = keep + 1e-5
            up = likelihood()
            m[at] = keep - 1e-5
            down = likelihood()
            m[at] = keep
            assert g[at] == pytest.approx((up - down) / 2e-5, abs=1e-4)
    assert gold


def test_decoding_equals_enumeration(field):
    """The best of all segmentations, scored one by one."""
    rng = np.random.default_rng(12)

    def every(segments, end):
        if not end:
            yield []
            return
        for before in every(segments, end - 1):
            yield [*before, (0, None)]
        for length, f, a, b in segments[end - 1]:
            for before in every(segments, end - length):
                for k in range(1, len(personal_data.KINDS) + 1):
                    yield [*before, (k, (f, a, b))]

    for text in ["call (555) 123-4567 now", "password = abcdef0123456789", "ab at cd dot com 10.0.0.1", "4111 1111 1111 1111", "x 2024-05-06 y +49 301 234 5678"]:
        chunks, hot = personal_data.chunked(text)
        for noise in (0.0, 1.0):
            other = personal_data.SpanField()
            other.weights = field.weights + noise * rng.normal(size=field.weights.shape)
            other.transitions = field.transitions + noise * rng.normal(size=field.transitions.shape)
            segments = other.segments(text, chunks, hot)

            def score(path, other=other):
                total, last = 0.0, 0
                for k, segment in path:
                    total += other.transitions[last, k] + (other.weights[k - 1] @ segment[0] if segment else 0.0)
                    last = k
                return total

            best = max(every(segments, len(segments)), key=score)
            assert other.decode(segments) == [(s[1], s[2], personal_data.KINDS[k - 1]) for k, s in best if s]


def test_adjacent_numbers_are_told_apart(field):
    text = "see +1 (269) 555-3296 4524132264652876 ok"
    base, found = personal_data.all_spans(field, text)
    assert base == [] and [(text[a:b], k) for a, b, k in found] == [("+1 (269) 555-3296", "phone"), ("4524132264652876", "card")]


def test_masking_and_awkward_rows(spark, docs, empty, null_ids, field):
    df = spark.createDataFrame([(1, "write to a.b@c.org, now", 5), (2, None, 6), (3, "", 7)], "doc_id long, text string, n_email long")
    got = {r["doc_id"]: r["text"] for r in personal_data.mask(df, field).collect()}
    assert got == {1: "write to <email>, now", 2: None, 3: ""}
    for frame, n in ((docs, docs.count()), (empty, 0), (null_ids, 5)):
        assert personal_data.find_spans(frame, ["doc_id"], field).count() == n
        assert personal_data.mask(frame, field).columns == frame.columns
    r = personal_data.find_spans(df.select("doc_id", "text"), ["doc_id"], field).where("doc_id = 1").first()
    assert r["n_email"] == 1 and r["base"] == "email:9:18" == r["spans"]
