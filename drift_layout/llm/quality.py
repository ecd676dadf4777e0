"""Quality classifier by positive-unlabelled learning.

A small network over text statistics is trained on trusted positives and
unlabelled web text by minimising the non-negative unbiased risk

    prior * R(positives, +) + max(0, R(unlabelled, -) - prior * R(positives, -))

with the logistic loss.  The class prior is estimated beforehand from a
logistic discriminator between the two samples: where it is surest, the density
ratio of positives to unlabelled text is one over the prior.  Negative labels
are never read.

Features come from the whole text: shares over all words, and the largest share
in any window of ``WINDOW`` words, so a bad stretch in a long text is seen.
Training uses at most ``SAMPLE`` positives and ``SAMPLE`` unlabelled rows; every
document is scored in one pass over the rows, without an exchange.

Cases: null and empty texts have all-zero features and still get a score;
repeated rows are scored alike, one by one; no labels or no documents: the
score is the prior (0.5); extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import remainder, table, text_blocks, word_hashes, words_of
from .samples import labelled_sample, unlabelled_sample

SAMPLE, WINDOW, MODULUS, HELD, THRESHOLD = 8_000, 32, 5, 0, 0.3

_CLASS = np.zeros((256, 6), bool)
_CLASS[65:91, 0] = True  # upper
_CLASS[97:123, 1] = True  # lower
_CLASS[128:, 1] = True
_CLASS[48:58, 2] = True  # digit
_CLASS[[ord(c) for c in "&%$#*@^~<>{}[]=\\/_"], 3] = True  # symbols
_CLASS[[ord("!"), ord("?")], 4] = True
_CLASS[ord("|"), 5] = True
N_FLAGS = 8
N_FEATURES = 2 * N_FLAGS + 4


def features(data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One row of ``N_FEATURES`` numbers for each document of a block."""
    n_rows = len(bounds) - 1
    out = np.zeros((n_rows, N_FEATURES))
    starts, ends, first = words_of(data, bounds)
    n_words = np.diff(first)
    if not len(starts):
        return out
    counts = np.empty((len(starts), 6), np.int64)
    for k in range(6):
        total = np.zeros(len(data) + 1, np.int32)
        np.cumsum(_CLASS[:, k][data], out=total[1:])
        counts[:, k] = total[ends] - total[starts]
    words = word_hashes(data, starts, ends, lower=True)
    size = ends - starts
    row = np.repeat(np.arange(n_rows), n_words)
    flags = np.zeros((len(starts), N_FLAGS), np.float32)
    flags[:, 0] = counts[:, 0] > counts[:, 1]
    flags[:, 1] = counts[:, 2] > 0
    flags[:, 2] = counts[:, 3] > 1
    flags[:, 3] = counts[:, 4] > 1
    flags[:, 4] = (counts[:, 5] > 0) & (size == counts[:, 5])
    flags[1:, 5] = (words[1:] == words[:-1]) & (row[1:] == row[:-1])
    flags[2:, 6] = (words[2:] == words[:-2]) & (row[2:] == row[:-2])
    flags[:, 7] = size > 24
    some = np.flatnonzero(n_words)
    shares = np.add.reduceat(flags, first[some], axis=0) / n_words[some, None]
    out[some, :N_FLAGS] = shares
    # windows: every WINDOW-th word of a document starts one; the last may be short, and counts as if full
    inside = np.arange(len(starts)) - first[row]
    w_start = np.flatnonzero(inside % WINDOW == 0)
    w_sum = np.add.reduceat(flags, w_start, axis=0) / WINDOW
    w_row = row[w_start]
    at = np.searchsorted(w_row, some)
    out[some, N_FLAGS:2 * N_FLAGS] = np.maximum.reduceat(w_sum, at, axis=0)
    key = words ^ (row.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    _, seen = np.unique(key, return_index=True)
    out[:, 2 * N_FLAGS] = np.bincount(row[seen], minlength=n_rows) / np.maximum(n_words, 1)
    out[:, 2 * N_FLAGS + 1] = np.log1p(n_words)
    out[some, 2 * N_FLAGS + 2] = np.add.reduceat(size, first[some]) / n_words[some]
    out[:, 2 * N_FLAGS + 3] = np.minimum(1.0, 4.0 / np.maximum(n_words, 1))
    return out


def _features_of(batches, keep):
    for batch in batches:
        parts = [features(data, bounds) for _, data, bounds in text_blocks(batch.column("text"))]
        if parts:
            x = np.concatenate(parts).astype(np.float32)
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], pa.array([r.tobytes() for r in x], pa.binary())], names=[*keep, "x"])


def _collect(df: DataFrame) -> tuple[np.ndarray, np.ndarray | None]:
    """Feature matrix (and labels) of a bounded sample."""
    keep = [c for c in df.columns if c == "label"]
    got = df.mapInArrow(lambda b: _features_of(b, keep), ", ".join([*[f"{c} int" for c in keep], "x binary"])).toArrow()
    x = np.frombuffer(b"".join(got.column("x").to_pylist()), np.float32).reshape(-1, N_FEATURES).astype(float)
    return x, (got.column("label").to_numpy() if keep else None)


class Network:
    """One hidden layer; standardised inputs."""

    def __init__(self, mean, scale, hidden: int, seed: int = 5):
        rng = np.random.default_rng(seed)
        n = len(mean)
        self.mean, self.scale = mean, scale
        self.w = [rng.normal(0, n**-0.5, (n, hidden)), np.zeros(hidden), rng.normal(0, hidden**-0.5, hidden), np.zeros(1)]

    def inputs(self, x):
        return np.clip((x - self.mean) / self.scale, -6, 6)

    def forward(self, z):
        h = np.tanh(z @ self.w[0] + self.w[1])
        return h, h @ self.w[2] + self.w[3]

    def gradient(self, z, h, d):
        dh = d[:, None] * self.w[2] * (1 - h**2)
        return [z.T @ dh, dh.sum(0), h.T @ d, d.sum(keepdims=True)]

    def probability(self, x):
        return _sigmoid(self.forward(self.inputs(x))[1])


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


class Adam:
    def __init__(self, w, rate):
        self.w, self.rate, self.t = w, rate, 0
        self.m, self.v = [np.zeros_like(x) for x in w], [np.zeros_like(x) for x in w]

    def step(self, grads):
        self.t += 1
        for x, g, m, v in zip(self.w, grads, self.m, self.v, strict=True):
            m += 0.1 * (g - m)
            v += 0.001 * (g * g - v)
            x -= self.rate * (m / (1 - 0.9**self.t)) / (np.sqrt(v / (1 - 0.999**self.t)) + 1e-8)


def estimate_prior(p: np.ndarray, u: np.ndarray, net: Network, rounds: int = 300) -> float:
    """Share of positives in ``u``: one over the density ratio where the discriminator is surest."""
    zp, zu = net.inputs(p), net.inputs(u)
    half_p, half_u = np.arange(len(zp)) % 2 == 0, np.arange(len(zu)) % 2 == 0
    adam, best = Adam(net.w, 0.01), None
    for _ in range(rounds):
        hp, fp = net.forward(zp[half_p])
        hu, fu = net.forward(zu[half_u])
        gp = net.gradient(zp[half_p], hp, (_sigmoid(fp) - 1) / len(fp))
        gu = net.gradient(zu[half_u], hu, _sigmoid(fu) / len(fu))
        adam.step([a + b + 1e-3 * w for a, b, w in zip(gp, gu, net.w, strict=True)])
        # the other halves say when to stop
        gp, gu = net.forward(zp[~half_p])[1], net.forward(zu[~half_u])[1]
        if not len(gp) or not len(gu):
            return 0.5
        loss = np.logaddexp(0, -gp).mean() + np.logaddexp(0, gu).mean()
        if best is None or loss < best[0]:
            best = loss, np.median(gp)
    return float(np.clip(np.exp(-best[1]), 0.05, 0.95))


def train(p: np.ndarray, u: np.ndarray, prior: float | None = None, rounds: int = 600, hidden: int = 16) -> tuple[Network, float]:
    """Minimise the non-negative unbiased risk."""
    both = np.concatenate([p, u])
    mean, scale = both.mean(0), both.std(0) + 1e-3
    if prior is None:
        prior = estimate_prior(p, u, Network(mean, scale, hidden))
    net = Network(mean, scale, hidden)
    zp, zu = net.inputs(p), net.inputs(u)
    adam = Adam(net.w, 0.02)
    for _ in range(rounds):
        hp, fp = net.forward(zp)
        hu, fu = net.forward(zu)
        loss_u, loss_p = np.logaddexp(0, fu).mean(), np.logaddexp(0, fp).mean()
        negative = net.gradient(zu, hu, _sigmoid(fu) / len(fu))
        minus = net.gradient(zp, hp, prior * _sigmoid(fp) / len(fp))
        plus = net.gradient(zp, hp, prior * (_sigmoid(fp) - 1) / len(fp))
        if loss_u - prior * loss_p >= 0:
            grads = [a + b - c for a, b, c in zip(plus, negative, minus, strict=True)]
        else:  # the negative part fell below zero: climb back on it alone
            grads = [c - b for b, c in zip(negative, minus, strict=True)]
        adam.step([g + 1e-4 * w for g, w in zip(grads, net.w, strict=True)])
    return net, prior


def score_quality(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, modulus: int = MODULUS, held: int = HELD) -> DataFrame:
    """(doc_id, score, prior) for every document."""
    spark = docs.sparkSession
    p, y = _collect(labelled_sample(docs, labels, "quality", modulus, held, sample).where("label = 1"))
    u, _ = _collect(unlabelled_sample(docs, sample))
    net, prior = train(p, u) if len(p) and len(u) else (None, 0.5)
    shared = spark.sparkContext.broadcast(net)

    def score(batches):
        net = shared.value
        for batch in batches:
            parts = [features(data, bounds) for _, data, bounds in text_blocks(batch.column("text"))]
            if parts:
                x = np.concatenate(parts)
                s = net.probability(x) if net is not None else np.full(len(x), 0.5)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(s)], names=["doc_id", "score"])

    return docs.select("doc_id", "text").mapInArrow(score, "doc_id long, score double").withColumn("prior", F.lit(prior))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    scored = score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return scored.select(
        "doc_id",
        F.coalesce(remainder(F.col("doc_id"), MODULUS) == HELD, F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= THRESHOLD).cast("int").alias("predicted"),
    )
