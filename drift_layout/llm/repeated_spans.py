"""Repeated-span removal on the de Bruijn graph of the corpus.

The k-mers (``K`` = 13 consecutive words of one document) are the edges of a
graph whose nodes are runs of K-1 words.  A word goes when an edge over it also
starts in a document with a smaller id; everything is judged on the input.

1. Each k-mer occurrence goes once, packed by hash range, to the task that owns
   the range.  Edges of one document end there.  For the others the task knows
   the source: the smallest document and the first position in it.
2. Grouped by document, runs of edges with consecutive positions and
   consecutive source positions compact into one path, (start, n, source,
   source_start), also across nodes where a third document branches off; a path
   ends where the source branches off or the repeat ends.
3. A Spark join brings the paths to their documents and, once each, to their
   sources.  Both hash the words of the path at their own coordinates with
   another seed, which is independent of the first; a Spark aggregation compares
   the two.  If a pair differs (two k-mers with the same 64-bit hash),
   everything runs again with other seeds.

Only documents that have or source a path send their text over the network (a
bitmap of fixed size screens the others; it can only let too many pass).  A
k-mer of very many documents is settled where its blocks are read, against a
smaller document met there (``HotKeys``); its range task gets an entry a reading
task.  Where ids repeat, sources must be the smallest holders, and such a k-mer
still costs its range task a few bytes a holder.

Cases: null and empty texts have no words (the hash of the empty string);
fewer than K words: nothing is removed; rows that share an id remove nothing
from each other, whether their texts are equal or not, and each is judged by its
own text; rows with a null id lose nothing and remove nothing; repeats inside
one document stay; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BLOCK_BYTES, DEALT, HotKeys, binary, by_key, deal_by_doc, gather_by_doc, lists_of, mix, packed_buckets, powers, range_hashes, repeated, screened, stage, table, text_blocks, unstage, window_hashes, word_hashes, words_of

K, RANGES = 13, 256


# --- step 1: edges by hash range ---------------------------------------------

_DEALT = ["bucket", "docs", "counts", "steps", "kmers"]


def _deal(batches, k, ranges, seed, split):
    """Packed k-mers of each block by hash range: documents, how many of their k-mers fall in, the k-mers' places as steps, and hashes.

    With ``split``, k-mers with many occurrences in the block (or an earlier one of the task) are settled here where a smaller
    document is at hand: these go as finished edges, packed in one row a block (bucket below zero, edges as kmers).
    The smallest occurrence goes on to its range, as an even smaller one may lie elsewhere.
    """
    hot = HotKeys()
    for batch in batches:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64)
        for first_row, data, bounds in text_blocks(batch.column("text"), min(max(BLOCK_BYTES, ranges << 12), 1 << 25)):
            starts, ends, first = words_of(data, bounds)
            at, row, h = window_hashes(word_hashes(data, starts, ends, seed=2 * seed), first, k)
            at = at - first[row]
            out = [], [], [], [], []
            if split:
                left, doc, edges = _settle(hot, h, ids[first_row + row], at)
                if len(edges):
                    for column, value in zip(out, (-1 - int(mix(ids[first_row:first_row + 1].view(np.uint64))[0] % np.uint64(RANGES)), doc.tobytes(), b"", b"", edges.tobytes()), strict=True):
                        column.append(value)
                at, row, h = at[left], row[left], h[left]
            order, cut = packed_buckets(h, ranges)
            row, at = row[order], at[order]
            raw = h[order].view(np.uint8).reshape(-1, 8)[:, 1:]  # the range has the low byte
            for b in range(ranges):
                lo, hi = cut[b], cut[b + 1]
                if lo < hi:
                    new = np.flatnonzero(np.diff(row[lo:hi], prepend=-1))
                    step = np.diff(at[lo:hi], prepend=0)
                    step[new] = at[lo:hi][new]
                    counts = np.diff(np.append(new, hi - lo))
                    for column, value in zip(out, (b, ids[first_row + row[lo:hi][new]].tobytes(), counts.astype(np.int32).tobytes(), pack_steps(step), raw[lo:hi].tobytes()), strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), *map(binary, out[1:])], names=_DEALT)


def _settle(hot: HotKeys, h, doc, at):
    """(entries left, documents and edges of the others): occurrences of hot k-mers behind a smaller document that this task has met."""
    left = np.ones(len(h), bool)
    entries, which, found, place = hot.of_block(h)
    if not len(entries):
        return left, doc[:0], np.zeros(0, _EDGE)
    order = np.lexsort((at[entries], doc[entries], which))
    head = entries[order[np.flatnonzero(np.diff(which[order], prepend=-1))]]
    least = np.empty(len(found), _HEAD)
    least["source"], least["source_place"] = doc[head], at[head]
    known = np.flatnonzero(place >= 0)
    if len(known):
        old = hot.values[place[known]]
        least[known] = np.where(old["source"] <= least["source"][known], old, least[known])
    hot.remember(found, least)
    go = doc[entries] > least["source"][which]
    entries, which = entries[go], which[go]
    left[entries] = False
    edges = np.empty(len(entries), _EDGE)
    edges["place"], edges["source"], edges["source_place"] = at[entries], least["source"][which], least["source_place"][which]
    return left, doc[entries], edges


def pack_steps(step: np.ndarray) -> bytes:
    """Two bytes a step where all fit, else four (told apart by a first byte)."""
    return b"\x02" + step.astype(np.uint16).tobytes() if step.max(initial=0) < 65536 else b"\x04" + step.astype(np.uint32).tobytes()


def unpack_steps(packed: bytes) -> np.ndarray:
    return np.frombuffer(packed, np.uint16 if packed[0] == 2 else np.uint32, offset=1).astype(np.int64)


_EDGE = np.dtype([("place", np.int32), ("source", np.int64), ("source_place", np.int32)])
_HEAD = np.dtype([("source", np.int64), ("source_place", np.int32)])
_PATH = np.dtype([("start", np.int32), ("n", np.int32), ("source", np.int64), ("source_start", np.int32)])


def _repeats(batches):
    """Occurrences of edges whose source is a smaller document, packed by document."""
    docs, places, keys = [], [], []
    ready = [(np.zeros(0, np.int64), np.zeros(0, _EDGE))]  # edges settled where their block was read
    for batch in batches:
        for b, d, c, s, g in zip(*[batch.column(x).to_pylist() for x in _DEALT], strict=True):
            if b < 0:
                ready.append((np.frombuffer(d, np.int64), np.frombuffer(g, _EDGE)))
                continue
            c = np.frombuffer(c, np.int32)
            step = unpack_steps(s)
            total = np.cumsum(step)
            begin = np.cumsum(c) - c
            places.append((total - np.repeat(total[begin] - step[begin], c)).astype(np.int32))
            docs.append(np.repeat(np.frombuffer(d, np.int64), c))
            full = np.empty((len(g) // 7, 8), np.uint8)
            full[:, 0] = b & 255
            full[:, 1:] = np.frombuffer(g, np.uint8).reshape(-1, 7)
            keys.append(full.view(np.uint64).ravel())
    if keys:
        ready.append(_edges(*map(np.concatenate, (docs, places, keys))))
    yield from deal_by_doc(*map(np.concatenate, zip(*ready, strict=True)))


def _edges(docs, places, keys):
    """(documents, edges) of the occurrences that have a smaller document among those given."""
    order = np.flatnonzero(repeated(keys))
    order = order[np.lexsort((places[order], docs[order], keys[order]))]
    keys, docs, places = keys[order], docs[order], places[order]
    new = np.ones(len(keys), bool)
    new[1:] = keys[1:] != keys[:-1]
    head = np.flatnonzero(new)[np.cumsum(new) - 1]
    go = docs > docs[head]
    edges = np.empty(int(go.sum()), _EDGE)
    edges["place"], edges["source"], edges["source_place"] = places[go], docs[head][go], places[head][go]
    return docs[go], edges


# --- step 2: paths -------------------------------------------------------------

def _compact(batches):
    """Paths of each document from its edges: maximal runs with consecutive places in document and source."""
    got = gather_by_doc(batches, _EDGE)
    if got is None:
        return
    docs, bounds, edges = got
    row = np.repeat(np.arange(len(docs)), np.diff(bounds))
    order = np.lexsort((edges["place"], row))
    edges = edges[order]
    place, source, source_place = edges["place"], edges["source"], edges["source_place"]
    new = np.ones(len(edges), bool)
    new[1:] = (row[1:] != row[:-1]) | (place[1:] != place[:-1] + 1) | (source_place[1:] != source_place[:-1] + 1) | (source[1:] != source[:-1])
    head = np.flatnonzero(new)
    paths = np.empty(len(head), _PATH)
    paths["start"], paths["n"], paths["source"], paths["source_start"] = place[head], np.diff(np.append(head, len(edges))), source[head], source_place[head]
    yield from lists_of(docs, np.searchsorted(head, bounds), paths, "own")


def repeated_paths(docs: DataFrame, k: int = K, seed: int = 0, split: bool = True) -> DataFrame:
    """(doc_id, own): lists of (start, n, source, source_start): n edges from word ``start`` repeat those from ``source_start`` of a smaller document.

    The source is the smallest holder; with ``split``, an edge of very many documents may take a smaller holder of its own task.
    """
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2 * docs._jdf.rdd().getNumPartitions())
    ranges = max(RANGES, 1 << (parts - 1).bit_length())
    rows = docs.select(F.col("doc_id").cast("long"), "text").where("doc_id is not null")
    dealt = rows.mapInArrow(lambda b: _deal(b, k, ranges, seed, split), "bucket int, docs binary, counts binary, steps binary, kmers binary")
    edges = dealt.repartition(parts, "bucket").mapInArrow(_repeats, DEALT)
    return edges.repartition(parts, "bucket").mapInArrow(_compact, "doc_id long, own array<struct<start: int, n: int, source: long, source_start: int>>")


# --- step 3: removal and verification ------------------------------------------

def _kept(data, bounds, starts, ends, first, keep):
    """Hex digests of the kept words of each row, joined by one space."""
    s, e = starts[keep], ends[keep]
    size = e - s + 1
    offset = np.concatenate([[0], np.cumsum(size)])
    index = np.arange(offset[-1]) - np.repeat(offset[:-1] - s, size)
    joined = data[np.minimum(index, max(len(data) - 1, 0))] if len(data) else np.zeros(0, np.uint8)
    joined = joined.copy()
    joined[offset[1:] - 1] = 0x20
    row_of = np.concatenate([[0], np.cumsum(keep)])[first]
    cut = offset[row_of]
    raw = joined.tobytes()
    return [hashlib.sha256(raw[a:b - 1] if b > a else b"").hexdigest() for a, b in zip(cut[:-1], cut[1:], strict=True)]


def _whole(batches):
    """Every row as if nothing were removed."""
    for batch in batches:
        n, sha = [], []
        for _, data, bounds in text_blocks(batch.column("text")):
            starts, ends, first = words_of(data, bounds)
            n.append(np.diff(first))
            sha += _kept(data, bounds, starts, ends, first, np.ones(len(starts), bool))
        if n:
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("key"), pa.array(np.concatenate(n).astype(np.int64)), pa.array(sha)], names=["doc_id", "key", "n_words", "kept_sha256"])


def _ranges(column: pa.Array, rows: int, first_row: int, fields: tuple):
    """Flattened list column of some rows: (row, field arrays)."""
    part = column.slice(first_row, rows)
    if part.null_count:
        part = pa.array([x or [] for x in part.to_pylist()], part.type)
    flat = part.flatten()
    return np.repeat(np.arange(rows), part.value_lengths().to_numpy()), [flat.field(f).to_numpy(zero_copy_only=False) for f in fields]


def _remove(batches, k, seed, with_text):
    """For each document with paths: its result, and the second hash of its paths' words on both sides."""
    for batch in batches:
        for first_row, data, bounds in text_blocks(batch.column("text")):
            rows = len(bounds) - 1
            starts, ends, first = words_of(data, bounds)
            words = word_hashes(data, starts, ends, seed=2 * seed + 1)
            # prefix sums of word hashes weighted by place, for hashes of word ranges
            total = prefix_of_words(words)
            own_row, (start, n, source, source_start) = _ranges(batch.column("own"), rows, first_row, ("start", "n", "source", "source_start"))
            ask_row, (a_start, a_n) = _ranges(batch.column("asked"), rows, first_row, ("start", "n"))
            gone = np.zeros(len(words) + 1, np.int32)
            begin = first[own_row] + start
            np.add.at(gone, begin, 1)
            np.add.at(gone, begin + n + k - 1, -1)
            keep = np.cumsum(gone)[:-1] == 0
            removed = np.concatenate([[0], np.cumsum(~keep)])
            removed = removed[first[1:]] - removed[first[:-1]]
            sha = _kept(data, bounds, starts, ends, first, keep)
            ids = batch.column("doc_id").slice(first_row, rows).to_numpy()
            checks = [(source, source_start, n, _words_hash(total, begin, begin + n + k - 1)), (ids[ask_row], a_start, a_n, _words_hash(total, first[ask_row] + a_start, first[ask_row] + a_start + a_n + k - 1))]
            s, p, m, c = (np.concatenate([x[i] for x in checks]) for i in range(4))
            size = len(s)
            none = lambda t: pa.nulls(size, t)
            columns = [
                pa.concat_arrays([pa.array(ids), none(pa.int64())]), pa.concat_arrays([pa.array(removed.astype(np.int64)), none(pa.int64())]), pa.concat_arrays([pa.array(sha, pa.string()), none(pa.string())]),
                *[pa.concat_arrays([pa.nulls(rows, t), pa.array(x).cast(t)]) for x, t in ((s, pa.int64()), (p, pa.int32()), (m, pa.int32()), (c.view(np.int64), pa.int64()))]]
            names = ["doc_id", "n_removed", "kept_sha256", "source", "source_start", "n", "check"]
            if with_text:
                kept = _kept_texts(data, starts, ends, first, keep)
                columns.append(pa.concat_arrays([pa.array(kept, pa.string()), none(pa.string())]))
                names.append("kept")
            yield pa.RecordBatch.from_arrays(columns, names=names)


def _kept_texts(data, starts, ends, first, keep):
    raw = data.tobytes()
    return [b" ".join(raw[starts[i]:ends[i]] for i in range(a, b) if keep[i]).decode() for a, b in zip(first[:-1], first[1:], strict=True)]


def prefix_of_words(words: np.ndarray) -> np.ndarray:
    out = np.zeros(len(words) + 1, np.uint64)
    np.cumsum(words * powers(len(words))[0], out=out[1:])
    return out


def _words_hash(total, start, end):
    return range_hashes(total, start.astype(np.int64), end.astype(np.int64)) if len(start) else np.zeros(0, np.uint64)


def _of_others(paths: DataFrame, names: DataFrame) -> DataFrame:
    """The paths whose source has another id: the first holder of an edge by key has the smallest id that holds it."""
    each = paths.select("doc_id", F.explode("own").alias("p"))
    source = names.select(F.col("key").alias("s"), F.col("doc_id").alias("of_source"))
    own = names.select(F.col("key").alias("o"), F.col("doc_id").alias("of_own"))
    kept = each.join(source, F.col("p.source") == F.col("s")).join(own, F.col("doc_id") == F.col("o")).where("of_source <> of_own")
    return kept.groupBy("doc_id").agg(F.collect_list("p").alias("own"))


def remove_repeats(docs: DataFrame, k: int = K, with_text: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256) of every row; with ``with_text`` also the kept words of the changed rows."""
    core, every, names = by_key(docs, "spans_input")
    for seed in range(8):
        paths = repeated_paths(core, k, seed, names is None)
        paths = stage(paths if names is None else _of_others(paths, names), "paths")
        each = paths.select(F.explode("own").alias("p")).select(F.col("p.source").alias("doc_id"), F.struct(F.col("p.source_start").alias("start"), "p.n").alias("path"))
        asked = each.groupBy("doc_id").agg(F.collect_set("path").alias("asked"))
        both = stage(paths.join(asked, "doc_id", "full"), "both")
        some = screened(core, both).join(both, "doc_id")
        schema = "doc_id long, n_removed long, kept_sha256 string, source long, source_start int, n int, check long" + (", kept string" if with_text else "")
        done = stage(some.mapInArrow(lambda b, seed=seed: _remove(b, k, seed, with_text), schema), "removed")
        wrong = done.where("source is not null").groupBy("source", "source_start", "n").agg(F.min("check").alias("a"), F.max("check").alias("b")).where("a <> b")
        clash = not wrong.isEmpty()
        unstage(paths, both)
        if not clash:
            break
        unstage(done)
    else:
        raise RuntimeError("verification failed with every hash")
    whole = every.mapInArrow(_whole, "doc_id long, key long, n_words long, kept_sha256 string")
    changed = done.where("source is null and n_removed > 0").select(F.col("doc_id").alias("key"), "n_removed", F.col("kept_sha256").alias("sha"), *(["kept"] if with_text else []))
    out = whole.join(changed, "key", "left")
    return out.select("doc_id", "n_words", F.coalesce("n_removed", F.lit(0).cast("long")).alias("n_removed"), F.coalesce("sha", "kept_sha256").alias("kept_sha256"), *(["kept"] if with_text else []))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"))


SQL = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
g AS (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS i FROM w),
h AS (SELECT doc_id, i, array_to_string(ws[i:i + 12], ' ') AS t FROM g),
m AS (SELECT t, min(doc_id) AS least_id FROM h GROUP BY t HAVING min(doc_id) < max(doc_id)),
x AS (SELECT h.doc_id, list(h.i) AS hits FROM h JOIN m ON h.t = m.t WHERE h.doc_id > m.least_id GROUP BY h.doc_id),
q AS (SELECT doc_id, list_distinct(flatten(list_transform(hits, lambda i: range(i, i + 13)))) AS gone FROM x),
z AS (SELECT w.doc_id, w.ws, q.gone FROM w LEFT JOIN q USING (doc_id))
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(len(gone), 0) AS BIGINT) AS n_removed,
       sha256(CASE WHEN gone IS NULL THEN array_to_string(ws, ' ')
                   ELSE array_to_string(list_transform(list_filter(range(1, len(ws) + 1), lambda j: NOT list_contains(gone, j)), lambda j: ws[j]), ' ') END) AS kept_sha256
FROM z"""
