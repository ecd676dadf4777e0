"""Shared pieces: stage tables in the shared folder, and text as numpy arrays.

Texts are handled a block of about one megabyte at a time: the UTF-8 bytes of
the block lie in one array, documents are ranges of it, and every step is a
vectorised pass over the block, so a worker's memory does not depend on the
number of rows in an Arrow batch.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

BLOCK_BYTES = 1 << 20
SCREEN_BITS = 22
_U = np.uint64


# --- stage tables -----------------------------------------------------------

def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share; where none is set, a temporary one on a single machine, and an error on a cluster."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    made = getattr(shared_dir, "made", None)
    if made is None:
        made = shared_dir.made = tempfile.mkdtemp(prefix="stage_")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
    return made


def stage(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    modest_batches(spark)
    path = f"{shared_dir(spark)}/{name}_{uuid.uuid4().hex}"
    df.write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back.stage_path = path
    return back


def unstage(*frames: DataFrame) -> None:
    """Delete stage tables that no later step reads."""
    for df in frames:
        path = getattr(df, "stage_path", None)
        if path:
            sc = df.sparkSession.sparkContext
            p = sc._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)


BATCH_ROWS = 1024


def modest_batches(spark: SparkSession) -> None:
    """Arrow batches of at most ``BATCH_ROWS`` rows in this session: texts are long, and a batch lies in memory twice."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, BATCH_ROWS)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    modest_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def remainder(key: Column, modulus: int) -> Column:
    """crc32 of the id as text, modulo: the fold rule (a null id gives null)."""
    return F.pmod(F.crc32(key.cast("string")), F.lit(modulus))


def partitions(spark: SparkSession, total_bytes: float, each: float = 24e6) -> int:
    """Partitions so that each holds about ``each`` bytes, and no fewer than the session asks for."""
    return int(max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-float(total_bytes or 0) // each), 1))


def by_key(docs: DataFrame, name: str) -> tuple[DataFrame, DataFrame, DataFrame | None]:
    """Documents under a key of their own: ``(core, every, names)``.

    ``core`` (doc_id: the key, text) has one row a key, ``every`` (doc_id, key, text) all rows, null ids without a key.
    Where no id occurs twice, the key is the id and ``names`` is None.  Else each (id, text) has its own key, in order of the ids,
    and ``names`` (key, doc_id, copies) is a stage table: rows of one id with different texts are different documents,
    rows equal in both one document that ``copies`` counts.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    known = docs.where("doc_id is not null")
    if known.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").isEmpty():
        return known, docs.select("doc_id", F.col("doc_id").alias("key"), "text"), None
    print_ = F.xxhash64("text").alias("print")
    each = known.groupBy("doc_id", print_).agg(F.count("*").alias("copies"))
    # in order over the whole cluster, so that a key is smaller where its id is
    ordered = each.repartitionByRange("doc_id", "print").sortWithinPartitions("doc_id", "print")
    names = stage(ordered.select(F.monotonically_increasing_id().alias("key"), "doc_id", "print", "copies"), name)
    keyed = stage(docs.withColumn("print", print_).join(names.drop("copies"), ["doc_id", "print"], "left").select("doc_id", "key", "text"), name)
    core = keyed.where("key is not null").dropDuplicates(["key"]).select(F.col("key").alias("doc_id"), "text")
    return stage(core, name), keyed, names


# --- text blocks ------------------------------------------------------------

def text_blocks(column: pa.Array, limit: int = BLOCK_BYTES):
    """Yield ``(first_row, data, bounds)``: the bytes of rows first_row.., row r is data[bounds[r]:bounds[r+1]]."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    n = len(column)
    if not n:
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    buffers = column.buffers()
    kind = np.int64 if wide else np.int32
    offsets = np.frombuffer(buffers[1], kind)[column.offset:column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)
    row = 0
    while row < n:
        end = int(np.searchsorted(offsets, offsets[row] + limit, side="right")) - 1
        end = min(max(end, row + 1), n)
        yield row, data[offsets[row]:offsets[end]], offsets[row:end + 1] - offsets[row]
        row = end


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def words_of(data: np.ndarray, bounds: np.ndarray):
    """Starts and ends of the words ``[^\\x20\\x09-\\x0D]+``, and ``first[r]``: the first word of row r (one more entry than rows)."""
    solid = ~_SPACE[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[bounds] = True
    before = np.empty_like(solid)
    before[:1] = False
    before[1:] = solid[:-1]
    starts = np.flatnonzero(solid & (~before | edge[:-1]))
    after = np.empty_like(solid)
    after[-1:] = False
    after[:-1] = solid[1:]
    ends = np.flatnonzero(solid & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, bounds)


_PUNCTUATION = np.zeros(256, bool)
_PUNCTUATION[33:48] = _PUNCTUATION[58:65] = _PUNCTUATION[91:97] = _PUNCTUATION[123:127] = True


def strip_edges(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, rounds: int = 3):
    """Word limits without ASCII punctuation at the edges (``rounds`` bytes a side; one byte always stays)."""
    for _ in range(rounds if len(starts) else 0):
        starts = starts + (_PUNCTUATION[data[starts]] & (ends - starts > 1))
        ends = ends - (_PUNCTUATION[data[ends - 1]] & (ends - starts > 1))
    return starts, ends


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_ODD = _U(0x9E3779B97F4A7C15)
_ODD_INVERSE = _U(pow(int(_ODD), -1, 1 << 64))
BYTE_VALUES = mix(np.arange(1, 257, dtype=_U) * _U(0xD1342543DE82EF95))
LOWER_VALUES = BYTE_VALUES.copy()
LOWER_VALUES[65:91] = BYTE_VALUES[97:123]
_powers = [np.ones(1, _U), np.ones(1, _U)]


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse, modulo 2^64."""
    if len(_powers[0]) < n:
        size = max(n, BLOCK_BYTES + 2)
        for k, base in enumerate((_ODD, _ODD_INVERSE)):
            full = np.full(size, base, _U)
            full[0] = 1
            _powers[k] = np.cumprod(full, dtype=_U)
    return _powers[0][:n], _powers[1][:n]


def prefix_hashes(data: np.ndarray, values: np.ndarray = BYTE_VALUES) -> np.ndarray:
    """Prefix polynomial hashes: entry i covers data[:i]."""
    n = len(data)
    out = np.zeros(n + 1, _U)
    np.cumsum(values[data] * powers(n)[0], out=out[1:])
    return out


def range_hashes(prefix: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hashes of data[start:end], equal for equal contents wherever they lie."""
    return mix((prefix[ends] - prefix[starts]) * powers(len(prefix))[1][starts] + (ends - starts).astype(_U))


_LOWERED = np.arange(256, dtype=np.uint8)
_LOWERED[65:91] += 32
_LANE_MASKS = np.array([(1 << (8 * n)) - 1 for n in range(9)], _U)
LANES = 4  # words of up to eight times as many bytes are hashed in whole arrays


def word_hashes(data, starts, ends, lower=False, seed: int = 0) -> np.ndarray:
    """64-bit hashes of data[start:end]; different seeds give independent hashes.

    Eight bytes at a time go through the finaliser, chained.  Words of one length of up to eight bytes never collide;
    there is no family of texts that collides whatever the seed, as polynomials modulo 2^64 have.
    Longer words than ``LANES`` such steps take go through xxh3.
    """
    if lower:
        data = _LOWERED[data]
    starts, size = np.asarray(starts, np.int64), (np.asarray(ends) - starts).astype(np.int64)
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    lanes = np.ndarray(len(data) + 1, "<u8", padded, strides=(1,))
    h = mix(size.astype(_U) + _U((seed * 0x9E3779B97F4A7C15 + 0xD1B54A32D192ED03) & (2**64 - 1)))
    live = None
    for k in range(LANES):
        if k:
            live = np.flatnonzero(size > 8 * k)
            if not len(live):
                break
        at, left = (starts, size) if live is None else (starts[live] + 8 * k, size[live] - 8 * k)
        mixed = mix((h if live is None else h[live]) ^ (lanes[at] & _LANE_MASKS[np.minimum(left, 8)]))
        if live is None:
            h = mixed
        else:
            h[live] = mixed
    far = np.flatnonzero(size > 8 * LANES)
    if len(far):
        raw = memoryview(padded)
        h[far] = [xxhash.xxh3_64_intdigest(raw[a:a + n], seed) for a, n in zip(starts[far].tolist(), size[far].tolist(), strict=True)]
    return h


def window_hashes(words: np.ndarray, first: np.ndarray, k: int):
    """Hashes of all runs of k words inside one row: (index of the first word, row, hash)."""
    n = len(words) - k + 1
    if n <= 0:
        e = np.zeros(0, np.int64)
        return e, e, np.zeros(0, _U)
    acc = words[:n].copy()
    base = _U(0xC2B2AE3D27D4EB4F)
    factor = 1
    for j in range(1, k):
        factor = factor * int(base) % (1 << 64)
        acc += words[j:n + j] * _U(factor)
    counts = np.diff(first)
    row = np.repeat(np.arange(len(counts)), counts)
    at = np.flatnonzero(row[:n] == row[k - 1:])
    return at, row[at], mix(acc[at])


def packed_buckets(keys: np.ndarray, n_buckets: int):
    """Stable order by bucket, and the bounds of each bucket; the bucket is taken from the low bits' remainder."""
    bucket = (keys % _U(n_buckets)).astype(np.uint16 if n_buckets <= 65536 else np.uint32)
    order = np.argsort(bucket, kind="stable")
    return order, np.searchsorted(bucket[order], np.arange(n_buckets + 1))


HOLDERS = 8  # entries of one key in a block from which on the key is hot
TOLD = 1 << 16  # hot keys that a task remembers; one it forgets is found anew


class HotKeys:
    """Keys with many entries in a block of text, or in an earlier block of the same task.

    Several entries hold such a key, so most of them can be settled where they are read, and a
    range task gets an entry a reading task instead of one for every holder.
    """

    def __init__(self):
        self.told, self.values, self.seen = np.zeros(0, _U), None, np.zeros(1 << 18, bool)

    def of_block(self, keys: np.ndarray):
        """(entries, which, found, place): the entries of hot keys, the number of each one's key in ``found``, and where that key is remembered (-1: nowhere)."""
        width = max(18, len(keys).bit_length() + 1)
        slot = (keys & _U((1 << width) - 1)).astype(np.int64)
        some = np.flatnonzero((np.bincount(slot, minlength=1 << width)[slot] >= HOLDERS) | self.seen[slot & (len(self.seen) - 1)])
        found, number, count = np.unique(keys[some], return_inverse=True, return_counts=True)
        at = np.searchsorted(self.told, found)
        old = np.zeros(len(found), bool)
        inside = at < len(self.told)
        old[inside] = self.told[at[inside]] == found[inside]
        hot = old | (count >= HOLDERS)
        keep = hot[number]
        return some[keep], (np.cumsum(hot) - 1)[number[keep]], found[hot], np.where(old, at, -1)[hot]

    def remember(self, keys: np.ndarray, values: np.ndarray):
        """Keep a value for each key, instead of an older one."""
        if len(self.told) + len(keys) > TOLD:
            self.told, self.values, self.seen[:] = self.told[:0], None, False
            keys, values = keys[:TOLD], values[:TOLD]
        if self.values is not None:
            keys, values = np.concatenate([keys, self.told]), np.concatenate([values, self.values])
        self.told, first = np.unique(keys, return_index=True)
        self.values = values[first]
        self.seen[(self.told & _U(len(self.seen) - 1)).astype(np.int64)] = True


def settled(hot: HotKeys, keys: np.ndarray):
    """(mask of the entries whose key is hot, hot keys that this task has not told their ranges yet)."""
    entries, _, found, place = hot.of_block(keys)
    new = found[place < 0]
    hot.remember(new, new)
    mask = np.zeros(len(keys), bool)
    mask[entries] = True
    return mask, new


def repeated(keys: np.ndarray) -> np.ndarray:
    """Mask of the keys that occur more than once."""
    order = np.argsort(keys)
    ordered = keys[order]
    same = ordered[1:] == ordered[:-1]
    several = np.zeros(len(keys), bool)
    several[order[1:]] = same
    several[order[:-1]] |= same
    return several


def deal_by_doc(docs: np.ndarray, records: np.ndarray, ranges: int = 256, tags: np.ndarray | None = None):
    """Records packed by hash range of their document: rows (bucket, docs, counts, records), one a range at most.

    ``tags``: a number that is the same for all records of a document, kept once a document (column tags).
    """
    if not len(docs):
        return
    bucket = (mix(docs.astype(np.int64).view(np.uint64)) & np.uint64(ranges - 1)).astype(np.uint32)
    order = np.lexsort((docs, bucket))
    docs, bucket, records = docs[order].astype(np.int64), bucket[order], records[order]
    tags = None if tags is None else tags[order].astype(np.int32)
    new = np.flatnonzero(np.append(True, docs[1:] != docs[:-1]))
    counts = np.diff(np.append(new, len(docs))).astype(np.int32)
    some = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
    cut, run = np.append(some, len(docs)), np.searchsorted(new, np.append(some, len(docs)))
    n = range(len(some))
    columns = [pa.array(bucket[some].astype(np.int32)), binary([docs[new[run[i]:run[i + 1]]].tobytes() for i in n]), binary([counts[run[i]:run[i + 1]].tobytes() for i in n]),
               binary([records[cut[i]:cut[i + 1]].tobytes() for i in n])]
    names = ["bucket", "docs", "counts", "records"]
    if tags is not None:
        columns.append(binary([tags[new[run[i]:run[i + 1]]].tobytes() for i in n]))
        names.append("tags")
    yield pa.RecordBatch.from_arrays(columns, names=names)


DEALT = "bucket int, docs binary, counts binary, records binary"


def gather_by_doc(batches, kind: np.dtype, tagged: bool = False):
    """What ``deal_by_doc`` packed, of all batches: (documents, bounds, records), ordered by document, and tags if ``tagged``; None if there is nothing."""
    held = [[], [], [], []]
    for batch in batches:
        for column, name, dtype in zip(held, ("docs", "counts", "records", "tags")[:3 + tagged], (np.int64, np.int32, kind, np.int32), strict=False):
            column += [np.frombuffer(x, dtype) for x in batch.column(name).to_pylist()]
    if not held[0]:
        return None
    docs, counts, records = map(np.concatenate, held[:3])
    docs = np.repeat(docs, counts)
    order = np.argsort(docs, kind="stable")
    docs, records = docs[order], records[order]
    first = np.flatnonzero(np.append(True, docs[1:] != docs[:-1]))
    found = docs[first], np.append(first, len(docs)), records
    return (*found, np.repeat(np.concatenate(held[3]), counts)[order][first]) if tagged else found


def lists_of(docs, bounds, records, name: str, rows: int = 20_000):
    """Record batches (doc_id, name): the records of each document as a list of structs (of numbers, for a plain type)."""
    for i in range(0, len(docs), rows):
        cut = bounds[i:i + rows + 1]
        part = records[cut[0]:cut[-1]]
        values = pa.StructArray.from_arrays([pa.array(np.ascontiguousarray(part[f])) for f in part.dtype.names], names=part.dtype.names) if part.dtype.names else pa.array(part)
        lists = pa.ListArray.from_arrays(pa.array((cut - cut[0]).astype(np.int32)), values)
        yield pa.RecordBatch.from_arrays([pa.array(docs[i:i + rows]), lists], names=["doc_id", name])


def binary(values) -> pa.Array:
    return pa.array(values, pa.binary())


def screened(docs: DataFrame, keys: DataFrame, bits: int = SCREEN_BITS) -> DataFrame:
    """The (doc_id, text) rows whose id is among ``keys``, and few others.

    The test is a bitmap of fixed size built by aggregation, so what is
    broadcast does not grow with the data.  With more keys than bits it lets
    all rows pass, which costs time in the join that follows, never rows.
    """
    spark = docs.sparkSession
    slot = F.pmod(F.xxhash64("doc_id"), F.lit(1 << bits))
    rows = keys.select(slot.alias("s")).groupBy((F.col("s") / 64).cast("int").alias("w"))
    got = rows.agg(F.bit_or(F.expr("shiftleft(1L, CAST(pmod(s, 64) AS INT))")).alias("m")).toArrow()  # 2^(bits - 6) rows at most
    words = np.zeros(1 << (bits - 6), np.int64)
    words[got.column("w").to_numpy()] = got.column("m").to_numpy()
    shared = spark.sparkContext.broadcast(words)

    def test(batches):
        words = shared.value
        for batch in batches:
            s = batch.column("slot").to_numpy()
            yield batch.select(["doc_id", "text"]).filter(pa.array((words[s >> 6] >> (s & 63)) & 1 == 1))

    return docs.select("doc_id", "text").where("doc_id is not null").withColumn("slot", slot).mapInArrow(test, "doc_id long, text string")


def _jumped(labels: DataFrame, up: DataFrame) -> DataFrame:
    """Labels one pointer further along ``up``."""
    step = up.select(F.col("node").alias("root"), F.col("root").alias("next"))
    return labels.join(step, "root", "left").select("node", F.coalesce("next", "root").alias("root"))


def components(edges: DataFrame, name: str) -> DataFrame:
    """Smallest node reachable from each node of ``edges(a, b)``: (node, component).

    Every round points each node to its smallest neighbour, jumps the pointers
    twice, and keeps only the edges between different roots.  All joins are on
    node ids, so a node with very many edges is split by the adaptive skew join.
    """
    spark = edges.sparkSession
    live = stage(edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b").distinct(), name)
    labels = stage(spark.createDataFrame([], "node long, root long"), name)
    first = True
    while not live.isEmpty():
        both = live.select(F.col("a").alias("node"), F.col("b").alias("to")).union(live.select("b", "a"))
        least = both.groupBy("node").agg(F.min("to").alias("to")).select("node", F.least("node", "to").alias("root"))
        least = stage(least, name)
        up = stage(_jumped(_jumped(least, least), least), name)
        a = up.select(F.col("node").alias("a"), F.col("root").alias("ra"))
        b = up.select(F.col("node").alias("b"), F.col("root").alias("rb"))
        rest = live.join(a, "a").join(b, "b").where("ra <> rb")
        rest = stage(rest.select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct(), name)
        new = up if first else stage(_jumped(labels, up), name)
        unstage(live, least, labels, *([] if first else [up]))
        labels, live, first = new, rest, False
    unstage(live)
    out = labels.select("node", F.col("root").alias("component"))
    out.stage_path = labels.stage_path
    return out
