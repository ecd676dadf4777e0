"""Lexical retrieval packing: each window is filled with documents like its seed.

Documents are tokenised once into a stage table (tokens as 16-bit numbers).
They are dealt by content into shards of about ``SHARD_TOKENS`` tokens: sampled
leaders, ``LEADERS`` a shard and ``MOST_LEADERS`` at most (their index is
broadcast), are compared with every document of the corpus, and a document goes
to the shard of the leader it scores highest with; leaders that are alike share a
shard, and one with more documents than a shard holds is split by row number.  A seed asks its own shard, so neighbours that prefer another shard's
leader are missed (the README has the share that is kept).  Each shard
holds a BM25 inverted index of its documents over token ids, with document
frequencies counted over the whole corpus.  Starting from a seed document, the
index returns the unused neighbours in order of score and they fill the
window greedily; the last one is cut to fit and its rest seeds the next window.
Only the last window of a shard can be short.

Tokens: the vocabulary never joins bytes across a space, or an ASCII letter
with punctuation after it, so each distinct piece is encoded once per worker
and texts are put together from the pieces; the result equals encoding the
whole text.

A seed asks with all its distinct tokens.  Tokens that more than a tenth of a
shard's documents hold are rows of a dense matrix there (of bounded size, as the
tokens of a shard are), the others posting lists.  A shard never grows with the
data, only their number does.

Cases: null and empty texts are the end token alone; very long texts fill
windows of their own first; repeated rows are packed one by one; null ids are
allowed; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import os
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import binary, stage, table, text_blocks, unstage, word_hashes, words_of

WINDOW, END_ID, SHARD_TOKENS, DENSE, K1, B = 4096, 2, 2_000_000, 0.1, 1.2, 0.75
VOCABULARY, LEADERS, MOST_LEADERS, LEADER_TERMS = 1 << 16, 8, 4096, 64
MARK = "<|startoftext|>"
CACHE_BITS, POOL_IDS = 20, 1 << 24
_LETTER, _MARKS = np.zeros(256, bool), np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True
_MARKS[33:48] = _MARKS[58:65] = _MARKS[91:97] = _MARKS[123:127] = True
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def default_tokenizer() -> str:
    from drift_layout import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class Encoder:
    """Token ids of the documents of a block, from a cache of distinct chunks."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.clear()

    def clear(self):
        """A direct-mapped table: hash, place of the ids in the pool, and how many; a newer piece takes an older one's slot."""
        n = 1 << CACHE_BITS
        self.key, self.begin, self.size = np.zeros(n, np.uint64), np.zeros(n, np.int64), np.zeros(n, np.int32)
        self.ids, self.used = np.zeros(1 << 16, np.uint16), 0

    @staticmethod
    def chunks(data: np.ndarray, bounds: np.ndarray):
        """Pieces that the vocabulary's splitting keeps apart, and their hashes: spaces, and an ASCII letter before ASCII punctuation.

        The vocabulary is lower case, so pieces that differ in A-Z only are one.
        A chunk with ``<`` could hold a special token: it stays whole and exact.
        """
        starts, ends, first = words_of(data, bounds)
        special = np.concatenate([[0], np.cumsum(data == 0x3C, dtype=np.int32)])
        special = special[ends] > special[starts]
        cut = np.flatnonzero(_LETTER[data[:-1]] & _MARKS[data[1:]]) + 1 if len(data) else np.zeros(0, np.int64)
        if len(starts) and len(cut):
            at = np.searchsorted(starts, cut, side="right") - 1
            # a row's last byte and the next row's first are not one chunk
            cut = cut[(at >= 0) & (cut > starts[at]) & (cut < ends[at]) & ~special[at]]
        merged = np.sort(np.concatenate([starts, cut]))
        last = np.sort(np.concatenate([ends, cut]))
        hashes = word_hashes(data, merged, last, lower=True)
        if special.any():
            whole = np.repeat(special, np.diff(np.append(np.searchsorted(merged, starts), len(merged))))
            hashes[whole] = word_hashes(data, merged[whole], last[whole]) ^ np.uint64(0xD6E8FEB86659FD93)
        return merged, last, np.searchsorted(merged, bounds), hashes

    def learn(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Place and number of the ids of new pieces: joined by a special token, which splits them exactly, and cut apart at its id."""
        mark = self.tokenizer.token_to_id(MARK)
        apart = [i for i, w in enumerate(words) if mark is None or "<" in w]
        together = [i for i, w in enumerate(words) if not (mark is None or "<" in w)] if apart else range(len(words))
        begin, size = np.zeros(len(words), np.int64), np.zeros(len(words), np.int32)
        if len(together):
            parts = [MARK.join([words[j] for j in together[i:i + 200]]) for i in range(0, len(together), 200)]
            got = [e.ids for e in self.tokenizer.encode_batch_fast(parts, add_special_tokens=False)]
            ids = np.array([x for e in got for x in (*e, mark)], np.int64)[:-1]
            cuts = np.flatnonzero(ids == mark)
            n = np.diff(np.concatenate([[-1], cuts, [len(ids)]])) - 1
            begin[together], size[together] = self.keep(ids[ids != mark], n), n
        for i in range(0, len(apart), 8192):
            got = [e.ids for e in self.tokenizer.encode_batch_fast([words[j] for j in apart[i:i + 8192]], add_special_tokens=False)]
            n = np.array([len(e) for e in got])
            begin[apart[i:i + 8192]], size[apart[i:i + 8192]] = self.keep(np.array([x for e in got for x in e], np.int64), n), n
        return begin, size

    def keep(self, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Append to the pool; where each piece begins."""
        n, self.used = self.used, self.used + len(ids)
        if self.used > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(len(self.ids), len(ids)), np.uint16)])
        self.ids[n:self.used] = ids
        return n + np.cumsum(sizes) - sizes

    def encode(self, data: np.ndarray, bounds: np.ndarray, end_id: int = END_ID):
        """(ids, bounds of each document), the end token included."""
        if self.used > POOL_IDS:
            self.clear()
        rows = len(bounds) - 1
        starts, ends, first, hashes = self.chunks(data, bounds)
        slot = (hashes & np.uint64((1 << CACHE_BITS) - 1)).astype(np.int64)
        begin, size = self.begin[slot], self.size[slot]
        miss = np.flatnonzero(self.key[slot] != hashes)
        if len(miss):
            new, pick, number = np.unique(hashes[miss], return_index=True, return_inverse=True)
            raw, pick = data.tobytes(), miss[pick]
            b, n = self.learn([raw[x:y].decode("utf-8", "replace") for x, y in zip(starts[pick].tolist(), ends[pick].tolist(), strict=True)])
            begin[miss], size[miss] = b[number], n[number]
            slot = slot[pick]
            self.key[slot], self.begin[slot], self.size[slot] = new, b, n
        total = np.concatenate([[0], np.cumsum(size)])
        # the end token of row r comes after its words: shift what follows by one a row
        cut = total[first[1:]] + np.arange(1, rows + 1)
        out = np.full(int(total[-1]) + rows, end_id, np.uint16)
        row = np.repeat(np.arange(rows), np.diff(first))
        target = total[:-1] + row
        index = np.arange(total[-1]) - np.repeat(total[:-1], size)
        out[index + np.repeat(target, size)] = self.ids[index + np.repeat(begin, size)]
        return out, np.concatenate([[0], cut])


_ENCODERS: dict[str, Encoder] = {}


def encoder_of(path: str) -> Encoder:
    """The encoder of this process: a worker keeps it, and the pieces it knows, from task to task."""
    if path not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def tokenise(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    """(doc_id, n, ids: 16-bit numbers), and rows (doc_id null, n -1 - part) with the document frequencies of a part of the vocabulary."""
    path = tokenizer or default_tokenizer()

    def run(batches):
        encoder, df = encoder_of(path), np.zeros(VOCABULARY, np.int64)
        for batch in batches:
            for first_row, data, bounds in text_blocks(batch.column("text")):
                ids, cut = encoder.encode(data, bounds)
                rows = len(bounds) - 1
                key = np.repeat(np.arange(rows, dtype=np.uint32) << 16, np.diff(cut)) | ids if rows < 65536 else None
                if key is None:
                    key = np.repeat(np.arange(rows, dtype=np.uint64) << np.uint64(16), np.diff(cut)) | ids.astype(np.uint64)
                key = np.sort(key)
                df += np.bincount((key[np.append(True, key[1:] != key[:-1])] & 65535).astype(np.int64), minlength=VOCABULARY)
                raw = ids.tobytes()
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(first_row, rows), pa.array(np.diff(cut).astype(np.int64)), binary([raw[2 * a:2 * b] for a, b in zip(cut[:-1], cut[1:], strict=True)])],
                    names=["doc_id", "n", "ids"])
        parts = [p for p in range(64) if df[p << 10:(p + 1) << 10].any()]
        yield pa.RecordBatch.from_arrays(
            [pa.nulls(len(parts), pa.int64()), pa.array([-1 - p for p in parts], pa.int64()), binary([df[p << 10:(p + 1) << 10].tobytes() for p in parts])], names=["doc_id", "n", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, n long, ids binary")


def _sum_parts(whole: pa.Table) -> pa.Table:
    total = np.sum([np.frombuffer(x, np.int64) for x in whole.column("ids").to_pylist()], axis=0)
    return pa.table({"n": whole.column("n")[:1], "ids": pa.array([total.tobytes()], pa.binary())})


def document_frequencies(tokens: DataFrame) -> np.ndarray:
    """Summed over the cluster in parts of 1024 ids; at most 64 rows reach the driver."""
    got = tokens.where("n < 0").select("n", "ids").groupBy("n").applyInArrow(_sum_parts, "n long, ids binary").toArrow()
    df = np.zeros(VOCABULARY, np.int64)
    for n, x in zip(got.column("n").to_pylist(), got.column("ids").to_pylist(), strict=True):
        df[(-1 - n) << 10:(-n) << 10] = np.frombuffer(x, np.int64)
    return df


def weights(docs: list[np.ndarray], idf: np.ndarray, mean_length: float):
    """(document, term, BM25 weight) of the distinct terms, by document and term."""
    size = np.array([len(d) for d in docs], np.int64)
    key = np.sort((np.repeat(np.arange(len(docs), dtype=np.uint64), size) << np.uint64(16)) | np.concatenate(docs).astype(np.uint64))
    new = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    tf = np.diff(np.append(new, len(key)))
    doc, term = (key[new] >> np.uint64(16)).astype(np.int64), (key[new] & np.uint64(65535)).astype(np.int64)
    return doc, term, (idf[term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * size[doc] / max(mean_length, 1e-9)))).astype(np.float32)


class Leaders:
    """Sampled documents as unit vectors of their heaviest terms, those that are alike side by side."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean_length: float):
        self.idf, self.mean_length = idf, mean_length
        doc, term, weight = weights(docs, idf, mean_length)
        order = np.lexsort((term, -weight, doc))
        place = np.arange(len(doc)) - np.searchsorted(doc, doc)
        order = order[place < LEADER_TERMS]
        doc, term, weight = doc[order], term[order], weight[order]
        weight = weight / np.maximum(np.sqrt(np.bincount(doc, weight**2, minlength=len(docs))), 1e-9)[doc]
        self._keep(doc, term, weight, len(docs))
        rank = np.argsort(_chain(np.concatenate([x for _, x in self.scores(docs)])))
        self._keep(rank[doc], term, weight, len(docs))

    def _keep(self, leader, term, weight, n):
        order = np.lexsort((leader, term))
        self.leader, self.weight, self.n = leader[order], weight[order], n
        self.at = np.searchsorted(term[order], np.arange(VOCABULARY + 1))

    def scores(self, docs: list[np.ndarray]):
        """(documents, their scores with every leader), some documents at a time."""
        step = max(1, (1 << 21) // self.n)
        for i in range(0, len(docs), step):
            some = docs[i:i + step]
            doc, term, weight = weights(some, self.idf, self.mean_length)
            n = self.at[term + 1] - self.at[term]
            index = np.arange(n.sum()) + np.repeat(self.at[term] - np.cumsum(n) + n, n)
            score = np.bincount(np.repeat(doc * self.n, n) + self.leader[index], np.repeat(weight, n) * self.weight[index], len(some) * self.n)
            yield some, score.reshape(len(some), self.n).astype(np.float32)

    def route(self, docs: list[np.ndarray]) -> np.ndarray:
        """The leader of each document; one that has no term of any leader goes by its length."""
        out = []
        for some, score in self.scores(docs):
            best = score.argmax(axis=1)
            out.append(np.where(score[np.arange(len(some)), best] > 0, best, np.array([len(d) for d in some]) % self.n))
        return np.concatenate(out)


def _chain(similar: np.ndarray) -> np.ndarray:
    """An order in which each is followed by the one most like it of those left."""
    left = np.ones(len(similar), bool)
    order = [0]
    for _ in range(len(similar) - 1):
        left[order[-1]] = False
        order.append(int(np.where(left, similar[order[-1]], -1.0).argmax()))
    return np.array(order)


def deal(rows: DataFrame, idf: np.ndarray, mean_length: float, n_tokens: int, shards: int) -> tuple[DataFrame, DataFrame | None]:
    """``rows`` with ``shard``, and the stage table they are read from."""
    if shards == 1:
        return rows.withColumn("shard", F.lit(0).cast("long")), None
    spark = rows.sparkSession
    picked = rows.select("ids", F.xxhash64(F.monotonically_increasing_id()).alias("o")).orderBy("o").limit(min(shards * LEADERS, MOST_LEADERS)).toArrow().column("ids").to_pylist()
    shared = spark.sparkContext.broadcast(Leaders([np.frombuffer(x, np.uint16) for x in picked], idf, mean_length))

    def run(batches):
        for batch in batches:
            ids = batch.column("ids").to_pylist()
            for at in range(0, len(ids), 256):
                texts = [np.frombuffer(x, np.uint16) for x in ids[at:at + 256]]
                part = batch.slice(at, len(texts))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(shared.value.route(texts), pa.int64())], names=["doc_id", "n", "ids", "leader"])

    routed = stage(rows.select("doc_id", "n", "ids").mapInArrow(run, "doc_id long, n long, ids binary, leader long"), "routed")
    held = np.zeros(len(picked))
    for r in routed.groupBy("leader").agg(F.sum("n").alias("n")).collect():  # one row a leader
        held[r["leader"]] = r["n"]
    each = n_tokens / shards
    end = np.cumsum(held)
    first = np.minimum((end - held + each / 2) // each, shards - 1).astype(int)
    # a leader with more than a shard's tokens has the shards up to its end
    last = np.where(held > each, np.maximum(first, np.minimum((end - each / 2) // each, shards - 1).astype(int)), first)
    places = spark.createDataFrame([(i, int(a), int(b - a + 1)) for i, (a, b) in enumerate(zip(first, last, strict=True))], "leader long, first long, span long")
    # by the number of the row, so that rows equal in everything are spread as well
    dealt = routed.withColumn("o", F.xxhash64(F.monotonically_increasing_id())).join(F.broadcast(places), "leader").withColumn("shard", F.col("first") + F.pmod("o", "span"))
    return dealt.select("doc_id", "n", "ids", "shard"), routed


class Index:
    """BM25 inverted index of one shard: postings by token id, weights ready to add."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean_length: float):
        doc, term, weight = weights(docs, idf, mean_length)
        self.n = len(docs)
        self.terms, self.term_at = term, np.searchsorted(doc, np.arange(len(docs) + 1))
        df = np.bincount(term, minlength=VOCABULARY)
        often = np.flatnonzero(df > max(DENSE * self.n, 16))
        self.row = np.full(VOCABULARY, -1)
        self.row[often] = np.arange(len(often))
        self.dense = np.zeros((len(often), self.n), np.float32)
        common = self.row[term] >= 0
        self.dense[self.row[term[common]], doc[common]] = weight[common]
        doc, term, weight = doc[~common], term[~common], weight[~common]
        order = np.argsort(term, kind="stable")
        self.doc, self.weight = doc[order], weight[order]
        self.at = np.searchsorted(term[order], np.arange(VOCABULARY + 1))

    def scores(self, seed: int) -> np.ndarray:
        terms = self.terms[self.term_at[seed]:self.term_at[seed + 1]]
        row = self.row[terms]
        asked = np.zeros(len(self.dense), np.float32)
        asked[row[row >= 0]] = 1
        out = asked @ self.dense
        rare = terms[row < 0]
        begin, n = self.at[rare], self.at[rare + 1] - self.at[rare]
        index = np.arange(n.sum()) + np.repeat(begin - np.cumsum(n) + n, n)
        return out + np.bincount(self.doc[index], self.weight[index], minlength=self.n).astype(np.float32)


def pack_shard(docs: list[np.ndarray], idf: np.ndarray, mean_length: float, window: int = WINDOW):
    """Pieces of one shard: (document, start, length, sequence, offset), in order of the sequences."""
    n = len(docs)
    size = np.array([len(d) for d in docs], np.int64)
    done = np.zeros(n, np.int64)
    out, sequence = [], 0
    for i in np.flatnonzero(size >= window):  # whole windows of one document
        while size[i] - done[i] >= window:
            out.append((i, done[i], window, sequence, 0))
            done[i] += window
            sequence += 1
    open_ = size > done
    index = Index(docs, idf, mean_length)
    todo = iter(np.flatnonzero(open_))
    seed = next(todo, None)
    while seed is not None:
        filled = int(size[seed] - done[seed])
        out.append((seed, done[seed], filled, sequence, 0))
        done[seed], open_[seed] = size[seed], False
        rest = None
        if filled < window and open_.any():
            for i in _neighbours(index.scores(seed), open_):
                take = min(window - filled, int(size[i] - done[i]))
                out.append((i, done[i], take, sequence, filled))
                done[i] += take
                filled += take
                if done[i] == size[i]:
                    open_[i] = False
                else:
                    rest = i
                if filled == window:
                    break
        sequence += 1
        seed = rest
        if seed is None:
            seed = next((i for i in todo if open_[i]), None)
    return out


def _neighbours(score: np.ndarray, open_: np.ndarray):
    """Unused documents by score, the earlier one first among equals; sorted a batch at a time."""
    score = np.where(open_, score, -1.0)
    left, batch = int(open_.sum()), 64
    while left > 0:
        k = min(batch, left)
        least = -np.partition(-score, k - 1)[k - 1]
        some = np.flatnonzero(score >= least)
        for i in some[np.lexsort((some, -score[some]))]:
            yield i
        score[some] = -1.0
        left -= len(some)
        batch *= 4


def pack(docs: DataFrame, tokenizer: str | None = None, window: int = WINDOW, shard_tokens: int = SHARD_TOKENS) -> DataFrame:
    """Every document cut into pieces, and the sequence and offset of each piece."""
    spark = docs.sparkSession
    tokens = stage(tokenise(docs, tokenizer), "tokens")
    df = document_frequencies(tokens)
    rows = tokens.where("n > 0")
    total = rows.agg(F.count("*").alias("docs"), F.sum("n").alias("tokens")).first()
    n_docs, n_tokens = total["docs"], total["tokens"] or 0
    idf = np.log1p((n_docs - df + 0.5) / (df + 0.5)).astype(np.float32)
    shards = max(1, -(-n_tokens // shard_tokens))
    parts = min(max(int(spark.conf.get("spark.sql.shuffle.partitions")), shards // 8), shards)
    shared = spark.sparkContext.broadcast((idf, n_tokens / max(n_docs, 1)))
    dealt, routed = deal(rows, idf, n_tokens / max(n_docs, 1), n_tokens, shards)
    if routed is not None:
        unstage(tokens)
    dealt = dealt.repartition(parts, "shard")

    def run(batches):
        idf, mean_length = shared.value
        held = {}
        for batch in batches:
            for shard, doc, ids in zip(batch.column("shard").to_pylist(), batch.column("doc_id").to_pylist(), batch.column("ids").to_pylist(), strict=True):
                held.setdefault(shard, []).append((doc is None, doc or 0, ids))
        for shard in sorted(held):
            rows = sorted(held.pop(shard))
            texts = [np.frombuffer(r[2], np.uint16) for r in rows]
            pieces = pack_shard(texts, idf, mean_length, window)
            doc, start, length, sequence, offset = (np.array(c, np.int64) for c in zip(*pieces, strict=True))
            crc = [zlib.crc32(texts[i][a:a + n].astype("<u4").tobytes()) for i, a, n in zip(doc, start, length, strict=True)]
            ids = pa.array([None if rows[i][0] else rows[i][1] for i in doc], pa.int64())
            columns = [ids, pa.array(start), pa.array(length), pa.array(crc, pa.int64()), pa.array(np.array([len(t) for t in texts], np.int64)[doc]), pa.array(sequence + (shard << 31)), pa.array(offset)]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

    return dealt.mapInArrow(run, PIECES)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
