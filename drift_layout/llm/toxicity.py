"""Toxicity: a bidirectional gated recurrent network with attention pooling, in numpy.

A word enters as the sum of a word vector (hashed) and the mean of the vectors
of its character pieces (hashed three-byte grams, and its first four and five
bytes), lower-cased and stripped of edge punctuation.  Two gated recurrent
passes read a window of ``WINDOW`` words; attention pools the states into one
logit.  All overlapping windows (every ``STRIDE`` words) of the whole text are
scored; a document's score comes from its largest logit.

Training sees at most ``SAMPLE`` labelled rows of each class, whole.  Labels are
for whole documents, so after a first round a toxic document is represented by
its currently highest window, and the others by those of their windows that now
score highest and a random draw.  ``EPOCH_WINDOWS`` is the length of an epoch in
windows, drawn anew each time from all windows of the sampled rows; all of them
are scored before each epoch after the first.

Scoring is one pass over the rows: no exchange, memory bounded by a block of
text.  Cases: null and empty texts score 0; repeated rows score alike; without
labels of both classes every score is 0; very long texts are windows like any
other; extra columns are ignored by ``score_toxicity``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER_VALUES, prefix_hashes, range_hashes, remainder, strip_edges, table, text_blocks, words_of
from .quality import Adam
from .samples import labelled_sample

SAMPLE, WINDOW, STRIDE, MODULUS, HELD, THRESHOLD = 1_500, 32, 24, 4, 2, 0.3
WORD_ROWS, PIECE_ROWS, INPUT, HIDDEN, EPOCHS = 1 << 13, 1 << 13, 10, 6, 6
EPOCH_WINDOWS = 12_000

# --- words to table rows ----------------------------------------------------

class Words:
    """The distinct words of a block: rows of the word table and of the piece table."""

    def __init__(self, data, bounds):
        starts, ends, self.first = words_of(data, bounds)
        starts, ends = strip_edges(data, starts, ends)
        prefix = prefix_hashes(data, LOWER_VALUES)
        distinct, at, self.number = np.unique(range_hashes(prefix, starts, ends), return_index=True, return_inverse=True)
        self.distinct = distinct
        self.word = (distinct % np.uint64(WORD_ROWS)).astype(np.int64)
        s, e = starts[at], ends[at]
        n = np.maximum(e - s - 2, 1)
        self.offset = np.concatenate([[0], np.cumsum(n + 2)]).astype(np.int64)
        self.n_pieces = n + 2
        which = np.repeat(np.arange(len(s)), n)
        inner = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)
        a = s[which] + inner
        grams = range_hashes(prefix, a, np.minimum(a + 3, e[which]))
        pieces = np.empty(self.offset[-1], np.uint64)
        slot = self.offset[:-1][which] + inner
        pieces[slot] = grams
        for extra, length in ((2, 4), (1, 5)):
            pieces[self.offset[1:] - extra] = range_hashes(prefix, s, np.minimum(s + length, e)) + np.uint64(length)
        self.piece = (pieces % np.uint64(PIECE_ROWS)).astype(np.int64)

    def windows(self):
        """(matrix of word numbers, -1 beyond the end; row of each window)."""
        counts = np.diff(self.first)
        n_windows = np.where(counts > WINDOW, -(-(counts - WINDOW) // STRIDE) + 1, (counts > 0).astype(np.int64))
        row = np.repeat(np.arange(len(counts)), n_windows)
        inner = np.arange(len(row)) - np.repeat(np.cumsum(n_windows) - n_windows, n_windows)
        start = self.first[row] + inner * STRIDE
        at = start[:, None] + np.arange(WINDOW)
        inside = at < self.first[row + 1][:, None]
        out = np.full(at.shape, -1)
        out[inside] = self.number[at[inside]]
        return out, row


# --- the network ------------------------------------------------------------

def _sigmoid(x):
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """w: word table, piece table, then for each direction input, state and bias weights, then attention and output."""

    def __init__(self, seed: int = 3):
        rng = np.random.default_rng(seed)
        f = lambda *s, k=1.0: (rng.normal(0, k, s)).astype(np.float32)
        self.w = [f(WORD_ROWS, INPUT, k=0.1), f(PIECE_ROWS, INPUT, k=0.3)]
        for _ in range(2):
            self.w += [f(INPUT, 3 * HIDDEN, k=INPUT**-0.5), f(HIDDEN, 3 * HIDDEN, k=HIDDEN**-0.5), np.zeros(3 * HIDDEN, np.float32)]
        self.w += [f(2 * HIDDEN, 2 * HIDDEN, k=0.3), f(2 * HIDDEN, k=0.3), f(2 * HIDDEN, k=0.3), np.full(1, -1.0, np.float32)]

    def vectors(self, words: Words) -> np.ndarray:
        return self.w[0][words.word] + np.add.reduceat(self.w[1][words.piece], words.offset[:-1], axis=0) / words.n_pieces[:, None].astype(np.float32)

    def logits(self, vectors: np.ndarray, index: np.ndarray, keep: bool = False):
        """Logit of each window; with ``keep`` also what the backward pass needs."""
        n, steps, h = len(index), index.shape[1], HIDDEN
        pad = np.zeros((1, 3 * h), np.float32)
        pad[0, h:2 * h] = 30.0  # an open update gate carries the state on
        index_t = np.ascontiguousarray(index.T)
        states, tapes = np.empty((steps, n, 2 * h), np.float32), []
        for d in range(2):
            wx, wh, b = self.w[2 + 3 * d:5 + 3 * d]
            gates = np.concatenate([vectors @ wx + b, pad])  # row -1: the pad
            s = np.zeros((n, h), np.float32)
            tape = []
            for t in range(steps) if d == 0 else range(steps - 1, -1, -1):
                x = gates[index_t[t]]
                y = s @ wh
                rz = _sigmoid(x[:, :2 * h] + y[:, :2 * h])
                r, z = rz[:, :h], rz[:, h:]
                c = np.tanh(x[:, 2 * h:] + r * y[:, 2 * h:])
                if keep:
                    tape.append((t, s, r, z, c, y[:, 2 * h:]))
                s = c + z * (s - c)
                states[t, :, d * h:(d + 1) * h] = s
            tapes.append(tape)
        wa, va, wo, bo = self.w[8:]
        u = np.tanh(states.reshape(-1, 2 * h) @ wa)
        e = (u @ va).reshape(steps, n)
        e[index_t < 0] = -1e9
        e = np.exp(e - e.max(0))
        a = e / e.sum(0)
        pooled = (a[:, :, None] * states).sum(0)
        out = pooled @ wo + bo
        return (out, (index_t, states, tapes, u, a, pooled)) if keep else out

    def gradient(self, words: Words, vectors, index, target):
        """Mean logistic loss and its gradient."""
        out, (index_t, states, tapes, u, a, pooled) = self.logits(vectors, index, True)
        n, steps, h = len(index), index.shape[1], HIDDEN
        wa, va, wo, _ = self.w[8:]
        p = _sigmoid(out)
        d = ((p - target) / n).astype(np.float32)
        g = [None] * len(self.w)
        g[11], g[10] = d.sum(keepdims=True), pooled.T @ d
        d_pool = d[:, None] * wo
        d_states = a[:, :, None] * d_pool
        d_a = (states * d_pool).sum(2)
        d_e = a * (d_a - (a * d_a).sum(0))
        d_u = d_e.reshape(-1, 1) * va * (1 - u**2)
        g[9] = u.T @ d_e.reshape(-1)
        g[8] = states.reshape(-1, 2 * h).T @ d_u
        d_states += (d_u @ wa.T).reshape(d_states.shape)
        d_vectors = np.zeros_like(vectors)
        for k in range(2):
            wx, wh, _b = self.w[2 + 3 * k:5 + 3 * k]
            d_gates = np.zeros((len(vectors) + 1, 3 * h), np.float32)
            d_wh = np.zeros_like(wh)
            ds = np.zeros((n, h), np.float32)
            for t, s, r, z, c, yc in reversed(tapes[k]):
                ds = ds + d_states[t, :, k * h:(k + 1) * h]
                dc = ds * (1 - z) * (1 - c**2)
                dz = ds * (s - c) * z * (1 - z)
                dr = dc * yc * r * (1 - r)
                dx = np.concatenate([dr, dz, dc], axis=1)
                dy = np.concatenate([dr, dz, dc * r], axis=1)
                np.add.at(d_gates, index_t[t], dx)
                d_wh += s.T @ dy
                ds = ds * z + dy @ wh.T
            d_gates = d_gates[:-1]
            g[2 + 3 * k], g[3 + 3 * k], g[4 + 3 * k] = vectors.T @ d_gates, d_wh, d_gates.sum(0)
            d_vectors += d_gates @ wx.T
        g[0], g[1] = np.zeros_like(self.w[0]), np.zeros_like(self.w[1])
        np.add.at(g[0], words.word, d_vectors)
        np.add.at(g[1], words.piece, np.repeat(d_vectors / words.n_pieces[:, None], words.n_pieces, axis=0))
        return g


class _Merged(Words):
    """The words of several blocks, numbered as one; ``index`` and ``row`` are the windows of all."""

    def __init__(self, blocks: list[Words]):
        base = np.concatenate([[0], np.cumsum([len(b.distinct) for b in blocks])])
        _, pick, number = np.unique(np.concatenate([b.distinct for b in blocks]), return_index=True, return_inverse=True)
        self.word = np.concatenate([b.word for b in blocks])[pick]
        self.n_pieces = np.concatenate([b.n_pieces for b in blocks])[pick]
        self.offset = np.concatenate([[0], np.cumsum(self.n_pieces)])
        start = np.concatenate([b.offset[:-1] + at for b, at in zip(blocks, np.concatenate([[0], np.cumsum([len(b.piece) for b in blocks])]), strict=False)])[pick]
        inner = np.arange(self.offset[-1]) - np.repeat(self.offset[:-1], self.n_pieces)
        self.piece = np.concatenate([b.piece for b in blocks])[np.repeat(start, self.n_pieces) + inner]
        indexes, rows, first_row = [], [], 0
        for b, at in zip(blocks, base, strict=False):
            index, row = b.windows()
            indexes.append(np.where(index < 0, -1, number[np.maximum(index, 0) + at]) if len(index) else index)
            rows.append(row + first_row)
            first_row += len(b.first) - 1
        self.index, self.row = np.concatenate(indexes), np.concatenate(rows)


class _Subset(Words):
    """The words of some windows only, renumbered."""

    def __init__(self, whole: Words, index: np.ndarray):
        used, number = np.unique(index, return_inverse=True)
        number = number.reshape(index.shape)
        if used[0] < 0:
            used, number = used[1:], number - 1
        self.word, self.n_pieces = whole.word[used], whole.n_pieces[used]
        self.offset = np.concatenate([[0], np.cumsum(self.n_pieces)])
        inner = np.arange(self.offset[-1]) - np.repeat(self.offset[:-1], self.n_pieces)
        self.piece = whole.piece[np.repeat(whole.offset[:-1][used], self.n_pieces) + inner]
        self.index = number


def train(texts: pa.Array, labels: np.ndarray, epochs: int = EPOCHS, batch: int = 192, seed: int = 9) -> Network:
    """Fit on whole labelled texts."""
    words = _Merged([Words(data, bounds) for _, data, bounds in text_blocks(texts)])
    index, row = words.index, words.row
    y = labels[row]
    rng = np.random.default_rng(seed)
    net = Network()
    adam = Adam(net.w, 0.01)
    for epoch in range(epochs):
        positive, negative = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
        if epoch:
            vectors = net.vectors(words)
            score = np.concatenate([net.logits(vectors, index[positive[i:i + 4096]]) for i in range(0, len(positive), 4096)])
            order = np.lexsort((-score, row[positive]))
            best = np.ones(len(order), bool)
            best[1:] = row[positive][order][1:] != row[positive][order][:-1]
            positive = positive[order][best]
            score = np.concatenate([net.logits(vectors, index[negative[i:i + 4096]]) for i in range(0, len(negative), 4096)])
            hard = negative[np.argsort(-score)[: EPOCH_WINDOWS // 6]]
            negative = np.unique(np.concatenate([hard, rng.permutation(negative)[: 3 * len(positive)]]))
        else:
            positive, negative = rng.permutation(positive)[: EPOCH_WINDOWS // 2], rng.permutation(negative)[: EPOCH_WINDOWS // 2]
        todo = rng.permutation(np.concatenate([positive, negative]))
        adam.rate = 0.01 * (1 if epoch < epochs - 2 else 0.3)
        for i in range(0, len(todo), batch):
            some = _Subset(words, index[todo[i:i + batch]])
            adam.step(net.gradient(some, net.vectors(some), some.index, y[todo[i:i + batch]].astype(np.float32)))
    return net


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, modulus: int = MODULUS, held: int = HELD) -> Network | None:
    got = labelled_sample(docs, labels, "toxic", modulus, held, sample).toArrow()
    y = got.column("label").to_numpy()
    if not len(y) or y.min() == y.max():
        return None
    order = np.argsort(got.column("doc_id").to_numpy(), kind="stable")
    return train(got.column("text").combine_chunks().take(pa.array(order)), y[order])


def block_scores(net: Network | None, data, bounds) -> np.ndarray:
    """One score a document of a block."""
    out = np.zeros(len(bounds) - 1)
    if net is None or not len(data):
        return out
    words = Words(data, bounds)
    if not len(words.number):
        return out
    index, row = words.windows()
    vectors = net.vectors(words)
    logit = np.concatenate([net.logits(vectors, index[i:i + 2048]) for i in range(0, len(index), 2048)])
    top = np.full(len(out), -np.inf)
    np.maximum.at(top, row, logit)
    return np.where(np.isfinite(top), _sigmoid(np.where(np.isfinite(top), top, 0.0)), 0.0)


def score_toxicity(docs: DataFrame, net: Network | None, keep: list[str]) -> DataFrame:
    """``keep`` columns and ``score`` for every row of ``docs``."""
    shared = docs.sparkSession.sparkContext.broadcast(net)
    schema = ", ".join([*[f"`{c}` {t}" for c, t in docs.select(*keep).dtypes], "score double"])

    def score(batches):
        net = shared.value
        for batch in batches:
            parts = [block_scores(net, data, bounds) for _, data, bounds in text_blocks(batch.column("text"))]
            if parts:
                yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], pa.array(np.concatenate(parts))], names=[*keep, "score"])

    return docs.select(*dict.fromkeys([*keep, "text"])).mapInArrow(score, schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = score_toxicity(docs, fit(docs, table(spark, sf_dir, "labels")), ["doc_id"])
    return scored.select(
        "doc_id",
        F.coalesce(remainder(F.col("doc_id"), MODULUS) == HELD, F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= THRESHOLD).cast("int").alias("predicted"),
    )
