"""N-gram Jaccard join by vertical partitioning of the global n-gram order.

A document's set holds its distinct runs of five words (A-Z lower-cased).  Two
documents link when 100 * |A & B| >= 75 * |A | B|; ``join_documents`` returns
each document's set size, its class (documents with equal sets) and the
smallest id reachable by links.

How the work is done, with nothing approximate in it:

1. Every n-gram goes once, packed by hash range, to the task that owns the
   range; n-grams of one document only are dropped there.  A document can only
   link if at least 75 % of its set is left, so most documents end here.
2. Equal sets become one class.  Within classes the global order is rare first
   (document frequency, then hash); it is cut into ``FRAGMENTS`` ranges.
3. The prefix of a document in that order must meet the prefix of any partner.
   Candidate pairs are first drawn sparsely (each document with the smallest
   member of its prefix lists), checked, and joined into components; then only
   pairs that share a prefix n-gram, pass the size and position bounds and lie
   in different components are left, and all of them are checked.  A pair
   inside one component cannot change the result, so no link is lost and no
   group of copies is expanded into all its pairs.
4. A check counts the overlap of each fragment separately and sums per pair.

Hot n-grams: those that many documents of a block hold are settled where the
block is read (``HotKeys``), so a range task gets one entry a reading task for
them, not one a holder, and their holders travel by block; all later joins are on n-gram or document ids with map-side aggregation and are
split by the adaptive skew join.

Cases: null and empty texts have no set and link with nothing (n_shingles 0);
fewer than five words: the whole sequence is one n-gram; repeated rows and ties
fall into one class; rows of one id with different texts are judged each by its
own text; a row with a null id gets its set size, no class and no component; an
empty table gives an empty result; other columns are ignored.  N-grams are
compared by a 64-bit hash of their words, eight bytes at a time (``word_hashes``).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import BLOCK_BYTES, DEALT, HotKeys, binary, by_key, components, deal_by_doc, gather_by_doc, mix, packed_buckets, repeated, settled, stage, table, text_blocks, unstage, window_hashes, word_hashes, words_of

WORDS, PERCENT, FRAGMENTS, ROUNDS = 5, 75, 4, 2
RANGES = 256  # hash ranges at least; a power of two


def shingle_sets(data: np.ndarray, bounds: np.ndarray, k: int = WORDS):
    """(row, hash) of the distinct n-grams of a block, by row."""
    starts, ends, first = words_of(data, bounds)
    words = word_hashes(data, starts, ends, lower=True)
    _, row, h = window_hashes(words, first, k)
    counts = np.diff(first)
    short = np.flatnonzero((counts > 0) & (counts < k))
    if len(short):
        whole = np.zeros(len(short), np.uint64)
        for j in range(k - 1):
            has = counts[short] > j
            whole[has] = mix(whole[has] * np.uint64(0x9E3779B97F4A7C15) + words[first[short[has]] + j] + np.uint64(j + 1))
        row, h = np.concatenate([row, short]), np.concatenate([h, whole])
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return row[new], h[new]


def set_sizes(every: DataFrame, k: int = WORDS) -> DataFrame:
    """(doc_id, key, n_shingles) of every row."""

    def run(batches):
        for batch in batches:
            n = [np.bincount(shingle_sets(d, b, k)[0], minlength=len(b) - 1) for _, d, b in text_blocks(batch.column("text"))]
            if n:
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("key"), pa.array(np.concatenate(n).astype(np.int64))], names=["doc_id", "key", "n_shingles"])

    return every.select("doc_id", "key", "text").mapInArrow(run, "doc_id long, key long, n_shingles long")


_DEALT = ["bucket", "docs", "sizes", "counts", "grams", "told"]


def _deal(batches, k, ranges):
    """Packed n-grams of each block by hash range: for each range the documents, their set sizes, how many of their n-grams fall in, and those.

    N-grams that many documents of the block hold are shared for certain: their holders go in one row a block (bucket below zero),
    and their ranges are only told the n-gram, once a task.
    """
    hot = HotKeys()
    for batch in batches:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64)
        for first, data, bounds in text_blocks(batch.column("text"), min(max(BLOCK_BYTES, ranges << 12), 1 << 25)):
            row, h = shingle_sets(data, bounds, k)
            size = np.bincount(row, minlength=len(bounds) - 1).astype(np.int32)
            sure, new = settled(hot, h)
            out = [], [], [], [], [], []

            def put(bucket, rows, grams, told=b"", out=out, first=first, ids=ids, size=size):
                r, n = np.unique(rows, return_counts=True)
                for column, value in zip(out, (bucket, ids[first + r].tobytes(), size[r].tobytes(), n.astype(np.int32).tobytes(), grams, told), strict=True):
                    column.append(value)

            if sure.any():
                put(-1 - int(mix(ids[first:first + 1].view(np.uint64))[0] % np.uint64(RANGES)), row[sure], h[sure].tobytes())
                row, h = row[~sure], h[~sure]
            order, at = packed_buckets(h, ranges)
            told, told_at = packed_buckets(new, ranges)
            new = new[told]
            row, h = row[order], h[order]
            raw = h.view(np.uint8).reshape(-1, 8)[:, 1:]  # the range has the low byte
            for b in range(ranges):
                lo, hi = at[b], at[b + 1]
                if lo < hi or told_at[b] < told_at[b + 1]:
                    put(b, row[lo:hi], raw[lo:hi].tobytes(), new[told_at[b]:told_at[b + 1]].tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), *map(binary, out[1:])], names=_DEALT)


def _shared(batches):
    """N-grams that several documents hold, packed by document, with the documents' set sizes."""
    # entries to be compared, and those known to be shared
    parts = [([], [], [], []), ([], [], [], [])]
    told = [np.zeros(0, np.uint64)]
    for batch in batches:
        for b, d, s, c, g, t in zip(*[batch.column(x).to_pylist() for x in _DEALT], strict=True):
            docs, sizes, counts, keys = parts[b < 0]
            docs.append(np.frombuffer(d, np.int64))
            sizes.append(np.frombuffer(s, np.int32))
            counts.append(np.frombuffer(c, np.int32))
            if b < 0:
                keys.append(np.frombuffer(g, np.uint64))
                continue
            full = np.empty((len(g) // 7, 8), np.uint8)
            full[:, 0] = b & 255
            full[:, 1:] = np.frombuffer(g, np.uint8).reshape(-1, 7)
            keys.append(full.view(np.uint64).ravel())
            told.append(np.frombuffer(t, np.uint64))
    found = []
    for known, held in enumerate(parts):
        if not held[0]:
            continue
        docs, sizes, counts, keys = map(np.concatenate, held)
        several = np.ones(len(keys), bool) if known else repeated(np.concatenate([keys, *told]))[:len(keys)]
        holder = np.repeat(np.arange(len(docs)), counts)[several]
        found.append((docs[holder], keys[several], sizes[holder]))
    if found:
        docs, keys, sizes = map(np.concatenate, zip(*found, strict=True))
        yield from deal_by_doc(docs, keys, tags=sizes)


def _able(batches, percent):
    """(doc, n, grams) of the documents that share ``percent`` of their n-grams."""
    got = gather_by_doc(batches, np.uint64, tagged=True)
    if got is None:
        return
    docs, bounds, grams, sizes = got
    able = np.flatnonzero(np.diff(bounds) * 100 >= sizes.astype(np.int64) * percent)
    for i in range(0, len(able), 2000):
        some = able[i:i + 2000]
        lists = [grams[bounds[d]:bounds[d + 1]].view(np.int64) for d in some]
        cut = np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(docs[some]), pa.array(sizes[some]), pa.ListArray.from_arrays(pa.array(cut), pa.array(np.concatenate(lists)))], names=["doc", "n", "grams"])


def shared_grams(docs: DataFrame, k: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(doc, n, grams) of the documents that share enough of their n-grams to link at all."""
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2 * docs._jdf.rdd().getNumPartitions())
    ranges = max(RANGES, 1 << (parts - 1).bit_length())
    rows = docs.select(F.col("doc_id").cast("long"), "text").where("doc_id is not null")
    dealt = rows.mapInArrow(lambda b: _deal(b, k, ranges), "bucket int, docs binary, sizes binary, counts binary, grams binary, told binary")
    held = dealt.repartition(parts, "bucket").mapInArrow(_shared, f"{DEALT}, tags binary")
    return held.repartition(parts, "bucket").mapInArrow(lambda b: _able(b, percent), "doc long, n int, grams array<long>")


def _least(n):
    """Least overlap of a document of n n-grams with any partner: ceil(PERCENT * n / 100)."""
    return F.ceil(n * PERCENT / 100).cast("int")


def _needed(n1, n2):
    """Overlap at which two sets link: 100 * x >= PERCENT * (n1 + n2 - x)."""
    return F.ceil((n1 + n2) * PERCENT / (100 + PERCENT)).cast("int")


def _checked(pairs: DataFrame, pieces: DataFrame) -> DataFrame:
    """The pairs (a, b) that link: overlaps counted fragment by fragment and summed."""
    left = pieces.select(F.col("doc").alias("a"), F.col("n").alias("na"), "fragment", F.col("grams").alias("ga"))
    right = pieces.select(F.col("doc").alias("b"), F.col("n").alias("nb"), "fragment", F.col("grams").alias("gb"))
    met = pairs.select("a", "b").join(left, "a").join(right, ["b", "fragment"])
    part = met.select("a", "b", "na", "nb", F.size(F.array_intersect("ga", "gb")).alias("x"))
    total = part.groupBy("a", "b").agg(F.max("na").alias("na"), F.max("nb").alias("nb"), F.sum("x").alias("x"))
    return total.where(F.col("x") * 100 >= PERCENT * (F.col("na") + F.col("nb") - F.col("x"))).select("a", "b", F.col("x").alias("overlap"))


def near_duplicates(docs: DataFrame, k: int = WORDS) -> tuple[DataFrame, DataFrame]:
    """(doc, class_id) of documents with equals, and (class_id, component) of classes with links."""
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), docs._jdf.rdd().getNumPartitions())
    held = stage(shared_grams(docs, k), "grams")
    # classes: equal sets (all of whose n-grams are shared)
    print_of = F.struct("n", F.xxhash64(F.array_sort("grams")), F.xxhash64(F.lit(1), F.array_sort("grams")))
    keyed = held.select("doc", "n", "grams", F.when(F.size("grams") == F.col("n"), print_of).alias("print"))
    # aggregates are written before they are joined back: only a join of two plain exchanges is split where a key is hot
    firsts = stage(keyed.where("print is not null").groupBy("print").agg(F.min("doc").alias("class_id")), "prints")
    classes = stage(keyed.where("print is not null").select("doc", "print").join(firsts, "print").select("doc", "class_id").distinct(), "classes")
    copies = classes.where("doc <> class_id").select("doc")
    alone = held.join(copies, "doc", "left_anti")
    # the global order among class representatives: rare first; n-grams of one representative drop out again
    grams = alone.select("doc", "n", F.explode("grams").alias("gram"))
    counts = stage(grams.groupBy("gram").agg(F.count("*").alias("df")).where("df > 1"), "counts")
    entries = grams.join(counts, "gram")
    ordered = entries.groupBy("doc").agg(F.max("n").alias("n"), F.array_sort(F.collect_list(F.struct("df", "gram"))).alias("order"))
    ordered = stage(ordered.where(F.size("order") >= _least(F.col("n"))), "order")
    cut = ordered.select(F.explode("order").alias("o")).select(_rank(F.col("o")).alias("r"))
    cuts = cut.agg(F.percentile_approx("r", [i / FRAGMENTS for i in range(1, FRAGMENTS)], 1000).alias("c")).first()["c"] or []
    pieces = stage(_pieces(ordered, cuts), "pieces")
    # prefix lists: positions count the n-grams that nobody shares, which come first
    shared = F.size("order")
    end = shared - _least(F.col("n")) + 1
    prefix = ordered.select("doc", "n", shared.alias("m"), F.element_at("order", end).alias("last"), F.posexplode(F.slice("order", 1, end)).alias("i", "o"))
    place = (F.col("n") - F.col("m") + F.col("i")).alias("pos")
    lists = stage(prefix.select("doc", "n", place, F.col("o.gram").alias("gram"), F.col("last.df").alias("last_df"), F.col("last.gram").alias("last_gram")), "lists")
    links, labels, made = None, None, []
    for turn in range(ROUNDS + 1):
        spread = lists if labels is None else lists.join(labels, "doc", "left").withColumn("component", F.coalesce("component", "doc"))
        if labels is None:
            spread = spread.withColumn("component", F.col("doc"))
        pairs = _sparse_pairs(spread, turn) if turn < ROUNDS else _remaining_pairs(spread, parts)
        found = stage(_checked(pairs, pieces), "links")
        made.append(found)
        links = found if links is None else links.union(found)
        if labels is None or not found.isEmpty():
            old, labels = labels, components(links, "labels")
            unstage(*[x for x in [old] if x is not None])
            path = labels.stage_path
            labels = labels.withColumnRenamed("node", "doc")
            labels.stage_path = path
    unstage(held, firsts, counts, ordered, pieces, lists, *made)
    return classes, labels.select(F.col("doc").alias("class_id"), "component")


def _rank(o):
    """A number that follows the global order (document frequency, then hash)."""
    return F.log2(o["df"].cast("double")) * 4 + (o["gram"].cast("double") / 2.0**63 + 1) / 4


def _pieces(ordered: DataFrame, cuts: list[float]) -> DataFrame:
    """(doc, n, fragment, grams): the order cut at the given ranks."""
    at = F.lit(0)
    for c in cuts:
        at = at + (_rank(F.col("o")) > c).cast("int")
    rows = ordered.select("doc", "n", F.explode("order").alias("o")).withColumn("fragment", at)
    return rows.groupBy("doc", "fragment").agg(F.max("n").alias("n"), F.collect_list("o.gram").alias("grams"))


def _fits(n1, p1, n2, p2):
    """Size and position bounds of a pair that meets at these positions."""
    most = F.least(n1 - p1, n2 - p2)
    return (F.least(n1, n2) * 100 >= F.greatest(n1, n2) * PERCENT) & (most + F.least(p1, p2) >= _needed(n1, n2))


def _sparse_pairs(lists: DataFrame, turn: int) -> DataFrame:
    """Each document with the head of its lists in other components that it meets in most of them."""
    head = F.min(F.struct(*([F.col("doc")] if turn == 0 else [F.xxhash64("component", F.lit(turn)), F.xxhash64("doc", F.lit(turn)), F.col("doc")]), "n", "pos", "component"))
    heads = lists.groupBy("gram").agg(head.alias("h"), F.min("component").alias("c1"), F.max("component").alias("c2")).where("c1 <> c2")
    heads = stage(heads.select("gram", F.col("h.doc").alias("head"), F.col("h.n").alias("hn"), F.col("h.pos").alias("hp"), F.col("h.component").alias("hc")), "heads")
    met = lists.join(heads, "gram").where((F.col("doc") != F.col("head")) & (F.col("component") != F.col("hc")) & _fits(F.col("n"), F.col("pos"), F.col("hn"), F.col("hp")))
    votes = met.groupBy("doc", "head").agg(F.count("*").alias("votes"))
    best = W.partitionBy("doc").orderBy(F.desc("votes"), "head")
    picked = votes.withColumn("k", F.row_number().over(best)).where("k <= 2")
    return picked.select(F.least("doc", "head").alias("a"), F.greatest("doc", "head").alias("b")).distinct()


GRID = 512  # documents of one list on each side of a block


def _remaining_pairs(lists: DataFrame, parts: int) -> DataFrame:
    """All pairs that share a prefix n-gram, fit the bounds, lie in different components and share enough of their prefixes.

    A list is compared in blocks of ``GRID`` by ``GRID`` documents: those outside
    its most frequent component against all.  What the lists count for a pair
    is summed by pair and held against the least overlap of two prefixes: if a's
    prefix ends first, b must hold all but n_a - needed of it.
    """
    sizes = lists.groupBy("gram", "component").agg(F.count("*").alias("c"))
    mode = sizes.groupBy("gram").agg(F.max(F.struct("c", "component")).alias("m"), F.count("*").alias("k"), F.sum("c").alias("held"))
    mode = stage(mode.where("k > 1").select("gram", F.col("m.component").alias("mode"), F.ceil(F.col("held") / GRID).cast("int").alias("blocks")), "modes")
    live = lists.join(mode, "gram").withColumn("mine", F.pmod(F.xxhash64("doc"), "blocks").cast("int"))
    others = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    row = ["gram", "doc", "n", "pos", "component", "last_df", "last_gram", F.col("mode")]
    few = live.where("component <> mode").select(*row, F.lit(True).alias("few"), F.col("mine").alias("i"), others.alias("j"))
    every = live.select(*row, F.lit(False).alias("few"), others.alias("i"), F.col("mine").alias("j"))
    dealt = few.unionByName(every).repartition(parts, "gram", "i", "j")
    met = dealt.mapInArrow(_meet, "bucket int, pairs binary")
    return met.repartition(parts, "bucket").mapInArrow(_sum_pairs, "a long, b long")


_PAIR = np.dtype([("a", np.int64), ("b", np.int64), ("need", np.int32)])


def _meet(batches):
    """Pairs of each block of a list, packed by hash of the pair."""
    names = ("gram", "i", "j", "few", "doc", "n", "pos", "component", "last_df", "last_gram", "mode")
    held = [b for b in batches if b.num_rows]
    if not held:
        return
    whole = pa.Table.from_batches(held)
    c = {x: whole.column(x).combine_chunks().to_numpy(zero_copy_only=False) for x in names}
    order = np.lexsort((c["few"], c["j"], c["i"], c["gram"]))
    c = {k: v[order] for k, v in c.items()}
    new = np.ones(len(order), bool)
    new[1:] = (c["gram"][1:] != c["gram"][:-1]) | (c["i"][1:] != c["i"][:-1]) | (c["j"][1:] != c["j"][:-1])
    head = np.flatnonzero(new)
    ends = np.append(head[1:], len(order))
    split = head + np.add.reduceat((~c["few"]).astype(np.int64), head)
    out, size = [], 0
    for lo, mid, hi in zip(head, split, ends, strict=True):
        for at in range(mid, hi, 256):
            f, e = np.arange(at, min(at + 256, hi))[:, None], np.arange(lo, mid)[None, :]
            na, nb, pos_a, pos_b = c["n"][f], c["n"][e], c["pos"][f], c["pos"][e]
            needed = -(-(na + nb).astype(np.int64) * PERCENT // (100 + PERCENT))
            fits = (c["component"][f] != c["component"][e]) & ((c["component"][e] == c["mode"][e]) | (c["doc"][f] < c["doc"][e]))
            fits &= np.minimum(na, nb) * 100 >= np.maximum(na, nb) * PERCENT
            fits &= np.minimum(na - pos_a, nb - pos_b) + np.minimum(pos_a, pos_b) >= needed
            x, y = np.nonzero(fits)
            if not len(x):
                continue
            f, e = f[x, 0], e[0, y]
            first = (c["last_df"][f] < c["last_df"][e]) | ((c["last_df"][f] == c["last_df"][e]) & (c["last_gram"][f] <= c["last_gram"][e]))
            n = np.where(first, c["n"][f], c["n"][e])
            pair = np.empty(len(x), _PAIR)
            pair["a"], pair["b"] = np.minimum(c["doc"][f], c["doc"][e]), np.maximum(c["doc"][f], c["doc"][e])
            pair["need"] = needed[x, y] - -(-n * PERCENT // 100) + 1
            out.append(pair)
            size += len(pair)
            if size > 500_000:
                yield _by_pair(out)
                out, size = [], 0
    if out:
        yield _by_pair(out)


def _by_pair(parts):
    pairs = np.concatenate(parts)
    bucket = (mix(pairs["a"].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + pairs["b"].astype(np.uint64)) & np.uint64(1023)).astype(np.uint16)
    order = np.argsort(bucket, kind="stable")
    cut = np.searchsorted(bucket[order], np.arange(1025))
    pairs = pairs[order]
    some = [b for b in range(1024) if cut[b] < cut[b + 1]]
    return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), binary([pairs[cut[b]:cut[b + 1]].tobytes() for b in some])], names=["bucket", "pairs"])


def _sum_pairs(batches):
    """Pairs whose lists are as many as their prefixes must share."""
    held = [x for batch in batches for x in batch.column("pairs").to_pylist()]
    if not held:
        return
    pairs = np.frombuffer(b"".join(held), _PAIR)
    order = np.lexsort((pairs["b"], pairs["a"]))
    pairs = pairs[order]
    new = np.ones(len(pairs), bool)
    new[1:] = (pairs["a"][1:] != pairs["a"][:-1]) | (pairs["b"][1:] != pairs["b"][:-1])
    head = np.flatnonzero(new)
    enough = np.diff(np.append(head, len(pairs))) >= pairs["need"][head]
    head = head[enough]
    yield pa.RecordBatch.from_arrays([pa.array(pairs["a"][head]), pa.array(pairs["b"][head])], names=["a", "b"])


def _labelled(docs: DataFrame, k: int):
    """(core, every, names) of the documents, and (key, class_key, component) of those with equals or links."""
    core, every, names = by_key(docs, "join_input")
    classes, labels = near_duplicates(core, k)
    of_class = labels.withColumnRenamed("class_id", "class_key")
    known = classes.select(F.col("doc").alias("key"), F.col("class_id").alias("class_key"))
    found = known.join(of_class, "class_key", "left").select("key", "class_key", F.coalesce("component", "class_key").alias("component"))
    alone = of_class.join(known.select(F.col("key").alias("class_key")), "class_key", "left_anti").select(F.col("class_key").alias("key"), "class_key", "component")
    return every, names, found.unionByName(alone)


def join_documents(docs: DataFrame, k: int = WORDS) -> DataFrame:
    """(doc_id, n_shingles, component_id, class_id) of every row."""
    every, names, found = _labelled(docs, k)
    out = set_sizes(every, k).join(found, "key", "left").select("doc_id", "n_shingles", F.coalesce("component", "key").alias("component_id"), F.coalesce("class_key", "key").alias("class_id"))
    if names is not None:  # keys back to the ids they stand for
        for c in ("component_id", "class_id"):
            out = out.join(names.select(F.col("key").alias(c), F.col("doc_id").alias("_id")), c, "left").drop(c).withColumnRenamed("_id", c)
    return out.select("doc_id", "n_shingles", "component_id", "class_id")


def one_of_each(docs: DataFrame, k: int = WORDS) -> DataFrame:
    """The rows of ``docs``, all columns, without near duplicates: of each group the text with the smallest id stays, once; rows with a null id stay."""
    _, names, found = _labelled(docs, k)
    gone = found.where("key <> component")
    if names is None:
        return docs.join(gone.select(F.col("key").alias("doc_id")), "doc_id", "left_anti")
    print_ = F.xxhash64("text")
    kept = docs.where("doc_id is not null").withColumn("_print", print_).join(
        names.join(gone.select("key"), "key", "left_anti").select("doc_id", F.col("print").alias("_print")), ["doc_id", "_print"], "left_semi").dropDuplicates(["doc_id", "_print"])
    return kept.select(*docs.columns).unionByName(docs.where("doc_id is null"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_documents(table(spark, sf_dir, "documents"))


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT doc_id, list_distinct(CASE WHEN len(ws) >= 5 THEN list_transform(range(1, len(ws) - 3), lambda i: array_to_string(ws[i:i + 4], ' '))
                                    WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS sh FROM w),
c AS (SELECT doc_id, CAST(len(sh) AS BIGINT) AS n, list_sort(sh) AS sh FROM s),
k AS (SELECT sh, min(doc_id) AS class_id, any_value(n) AS n FROM c WHERE n > 0 GROUP BY sh),
g AS (SELECT class_id, n, unnest(sh) AS h FROM k),
p AS (SELECT a.class_id AS a, b.class_id AS b, count(*) AS x, any_value(a.n) AS na, any_value(b.n) AS nb
      FROM g a JOIN g b ON a.h = b.h AND a.class_id < b.class_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p WHERE 100 * x >= 75 * (na + nb - x)),
u AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r AS (SELECT a AS node, b AS seen FROM u UNION SELECT r.node, u.b FROM r JOIN u ON r.seen = u.a),
m AS (SELECT node, least(node, min(seen)) AS component FROM r GROUP BY node)
SELECT c.doc_id, c.n AS n_shingles, coalesce(m.component, k.class_id, c.doc_id) AS component_id, coalesce(k.class_id, c.doc_id) AS class_id
FROM c LEFT JOIN k ON c.sh = k.sh AND c.n > 0 LEFT JOIN m ON m.node = k.class_id"""
