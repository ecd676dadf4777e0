"""Exact substring removal by a hash-compared suffix sort.

Every byte covered by a string of ``LENGTH`` (200) bytes that also starts
anywhere else in the corpus is removed, from all its occurrences.  Texts are
UTF-8 bytes; matches never cross documents.

1. Anchors.  In each 200-byte string the first of its ``GRAM``-byte grams with
   the smallest hash is its anchor: equal strings have equal anchors at the same
   offset.  Anchors (about one in 85 bytes) go, packed by hash range, to the
   task that owns the range; anchors that occur once end there.  An anchor that
   occurs often in a block of text is settled where the block is read
   (``HotKeys``): its range gets one entry a reading task, not one a place.
2. Around each repeated anchor the 168 bytes before it and the 200 from it on
   are the context; contexts meet by anchor.  Equal contexts collapse into one
   (already inside a block of text before they travel): all strings in them
   repeat.
3. The distinct contexts of an anchor are suffix-sorted in both directions by a
   mergesort whose comparisons find the common extension by binary search on
   prefix polynomial hashes.  Neighbouring suffixes are then compared byte by
   byte, which gives exact common lengths and proves the order; a group whose
   order a hash collision spoiled is sorted again by its bytes.
4. A string at offset o before its anchor repeats when another context shares
   200 - o bytes to the right and o to the left, which are ranges of the two
   suffix orders: no pair of contexts is looked at twice, and no group expands
   into pairs.

Only documents with a repeated anchor send their text over the network.

Cases: null and empty texts have no bytes; texts under 200 bytes lose nothing;
rows that share an id are documents like any others, so rows equal in id and
text repeat each other and lose everything from 200 bytes on; a row with a null
id takes no part; periodic texts repeat themselves and go; an empty table gives
an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BLOCK_BYTES, BYTE_VALUES, DEALT, HotKeys, binary, by_key, deal_by_doc, gather_by_doc, lists_of, mix, packed_buckets, powers, prefix_hashes, range_hashes, repeated, screened, settled, stage, table, text_blocks, unstage
from .repeated_spans import pack_steps, unpack_steps

LENGTH, GRAM, RANGES, SEGMENT, CHUNK = 200, 32, 256, 1 << 22, 16_384
LEFT = LENGTH - GRAM  # bytes before an anchor that can matter
SPAN = LEFT + LENGTH
_LOW = np.uint64((1 << 24) - 1)


# --- anchors -----------------------------------------------------------------

def anchors(data: np.ndarray, bounds: np.ndarray):
    """(place in the block, row, gram hash) of the anchors of all strings of LENGTH bytes inside one row."""
    found = []
    width = LEFT + 1  # grams in a string
    n_starts = len(data) - LENGTH + 1
    for base in range(0, max(n_starts, 0), SEGMENT):
        part = data[base:base + SEGMENT + LENGTH - 1]
        prefix = prefix_hashes(part)
        at = np.arange(len(part) - GRAM + 1)
        key = (range_hashes(prefix, at, at + GRAM) & ~_LOW) | at.astype(np.uint64)
        pad = -len(key) % width
        full = np.append(key, np.full(pad, np.iinfo(np.uint64).max, np.uint64)).reshape(-1, width)
        ahead = np.minimum.accumulate(full, axis=1).ravel()
        behind = np.minimum.accumulate(full[:, ::-1], axis=1)[:, ::-1].ravel()
        starts = np.arange(len(part) - LENGTH + 1)
        least = np.minimum(behind[starts], ahead[starts + width - 1])
        row = np.searchsorted(bounds, base + starts, side="right") - 1
        inside = base + starts + LENGTH <= bounds[row + 1]
        found.append(np.unique(least[inside] & _LOW).astype(np.int64) + base)
    at = np.unique(np.concatenate(found)) if found else np.zeros(0, np.int64)
    row = np.searchsorted(bounds, at, side="right") - 1
    return at, row, gram_hashes(data, at)


def gram_hashes(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Hash of the gram at each place, whatever lies around it."""
    if not len(at):
        return np.zeros(0, np.uint64)
    grams = data[at[:, None] + np.arange(GRAM)]
    return mix((BYTE_VALUES[grams] * powers(GRAM)[0]).sum(axis=1, dtype=np.uint64))


_DEALT = ["bucket", "docs", "counts", "steps", "keys", "told"]


def _deal_anchors(batches, ranges):
    """Packed anchors of each block by hash range: documents, how many of their anchors fall in, the places as steps, and hashes.

    Anchors that occur often in the block repeat for certain: their places go in one row a block (bucket below zero, no hashes),
    and their ranges are only told the hash, once a task.
    """
    hot = HotKeys()
    for batch in batches:
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False).astype(np.int64)
        for first_row, data, bounds in text_blocks(batch.column("text"), min(max(BLOCK_BYTES, ranges << 12), 1 << 22)):
            at, row, h = anchors(data, bounds)
            at = at - bounds[row]
            sure, new = settled(hot, h)
            out = [], [], [], [], [], []

            def put(bucket, rows, places, keys, told=b"", out=out, first_row=first_row, ids=ids):
                head = np.flatnonzero(np.diff(rows, prepend=-1))
                step = np.diff(places, prepend=0)
                step[head] = places[head]
                counts = np.diff(np.append(head, len(rows)))
                for column, value in zip(out, (bucket, ids[first_row + rows[head]].tobytes(), counts.astype(np.int32).tobytes(), pack_steps(step), keys, told), strict=True):
                    column.append(value)

            if sure.any():
                put(-1 - int(mix(ids[first_row:first_row + 1].view(np.uint64))[0] % np.uint64(RANGES)), row[sure], at[sure], b"")
                row, h, at = row[~sure], h[~sure], at[~sure]
            order, cut = packed_buckets(h, ranges)
            told, told_cut = packed_buckets(new, ranges)
            new = new[told]
            row, h, at = row[order], h[order], at[order]
            for b in range(ranges):
                lo, hi = cut[b], cut[b + 1]
                if lo < hi or told_cut[b] < told_cut[b + 1]:
                    put(b, row[lo:hi], at[lo:hi], h[lo:hi].tobytes(), new[told_cut[b]:told_cut[b + 1]].tobytes())
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int32()), *map(binary, out[1:])], names=_DEALT)


def _repeated_anchors(batches):
    """Places of the anchors that occur more than once, packed by document."""
    # anchors to be compared, and those known to repeat
    parts = [([], []), ([], [])]
    keys = []
    told = []
    for batch in batches:
        for b, d, c, s, g, t in zip(*[batch.column(x).to_pylist() for x in _DEALT], strict=True):
            docs, places = parts[b < 0]
            c, step = np.frombuffer(c, np.int32), unpack_steps(s)
            total, begin = np.cumsum(step), np.cumsum(c) - c
            places.append((total - np.repeat(total[begin] - step[begin], c)).astype(np.int32))
            docs.append(np.repeat(np.frombuffer(d, np.int64), c))
            if b >= 0:
                keys.append(np.frombuffer(g, np.uint64))
                told.append(np.frombuffer(t, np.uint64))
    found = []
    for known, held in enumerate(parts):
        if not held[0]:
            continue
        docs, places = map(np.concatenate, held)
        several = np.ones(len(docs), bool) if known else repeated(np.concatenate([*keys, *told]))[:len(docs)]
        found.append((docs[several], places[several]))
    if found:
        yield from deal_by_doc(*map(np.concatenate, zip(*found, strict=True)))


def _places(batches):
    got = gather_by_doc(batches, np.int32)
    if got is not None:
        yield from lists_of(*got, "places")


_SPANS = np.dtype([("start", np.int32), ("end", np.int32)])


def _spans(batches):
    got = gather_by_doc(batches, _SPANS)
    if got is not None:
        yield from lists_of(*got, "spans")


# --- contexts ------------------------------------------------------------------

def _contexts(batches, ranges):
    """Distinct contexts of each block by hash range; and intervals (bucket -1) of those that repeat inside the block."""
    for batch in batches:
        for first_row, data, bounds in text_blocks(batch.column("text")):
            rows = len(bounds) - 1
            places = batch.column("places").slice(first_row, rows)
            ids = batch.column("doc_id").slice(first_row, rows).to_numpy()
            row = np.repeat(np.arange(rows), places.value_lengths().to_numpy())
            at = places.flatten().to_numpy().astype(np.int64) + bounds[row]
            left = np.minimum(at - bounds[row], LEFT)
            right = np.minimum(bounds[row + 1] - at, LENGTH)
            prefix = prefix_hashes(data)
            whole = mix(range_hashes(prefix, at - left, at) + np.uint64(1)) ^ range_hashes(prefix, at, at + right)
            _, pick, number, count = np.unique(whole, return_index=True, return_inverse=True, return_counts=True)
            # contexts with one hash are held against their first by their bytes; one that differs stays on its own
            several = np.flatnonzero(count[number] > 1)
            first = pick[number[several]]
            alike = (left[several] == left[first]) & (right[several] == right[first])
            alike[alike] = (_context(data, at, left, right, several[alike]) == _context(data, at, left, right, first[alike])).all(axis=1)
            pick = np.union1d(pick, several[~alike])
            twice = several[alike & (np.bincount(first[alike], minlength=len(at))[first] > 1)]
            twice = twice[(left + right)[twice] >= LENGTH]
            yield from _intervals(ids[row[twice]], (at - left - bounds[row])[twice], (at + right - bounds[row])[twice])
            row, at, left, right = row[pick], at[pick], left[pick], right[pick]
            text = _context(data, at, left, right, np.arange(len(at)))
            h = gram_hashes(data, at)
            bucket = (h & np.uint64(ranges - 1)).astype(np.uint32)
            order = np.argsort(bucket, kind="stable")
            cut = np.searchsorted(bucket[order], np.arange(ranges + 1))
            columns = (h, ids[row] if len(row) else np.zeros(0, np.int64), (at - bounds[row]).astype(np.int32), left.astype(np.uint8), right.astype(np.uint8), text)
            columns = [c[order] for c in columns]
            some = [b for b in range(ranges) if cut[b] < cut[b + 1]]
            if some:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(some, pa.int32()), *[binary([np.ascontiguousarray(c[cut[b]:cut[b + 1]]).tobytes() for b in some]) for c in columns]],
                    names=_CONTEXTS)


def _context(data, at, left, right, which):
    """Bytes around some anchors, zero beyond their documents."""
    if not len(which):
        return np.zeros((0, SPAN), np.uint8)
    step = np.arange(-LEFT, LENGTH)
    text = data[np.clip(at[which, None] + step, 0, len(data) - 1)]
    text[(step < -left[which, None]) | (step >= right[which, None])] = 0
    return text


_CONTEXTS = ["bucket", "keys", "docs", "places", "lefts", "rights", "texts"]


def _intervals(ids, start, end, wide: bool = True):
    """Spans packed by document; ``wide``: as rows of the contexts' shape, with buckets below zero."""
    spans = np.empty(len(ids), _SPANS)
    spans["start"], spans["end"] = start, end
    for batch in deal_by_doc(ids, spans):
        if wide:
            none = binary([b""] * batch.num_rows)
            bucket = pa.array(-1 - batch.column("bucket").to_numpy())
            batch = pa.RecordBatch.from_arrays([bucket, none, batch.column("docs"), batch.column("counts"), none, none, batch.column("records")], names=_CONTEXTS)
        yield batch


class Suffixes:
    """Suffixes of equal direction: byte matrix, lengths, prefix hashes by row."""

    def __init__(self, text: np.ndarray, length: np.ndarray):
        self.text, self.length = text, length.astype(np.int64)
        self.prefix = np.zeros((len(text), text.shape[1] + 1), np.uint64)
        np.cumsum(BYTE_VALUES[text] * powers(text.shape[1])[0], axis=1, out=self.prefix[:, 1:])

    def common(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the common extension, by binary search on the prefix hashes."""
        lo, hi = np.zeros(len(a), np.int64), np.minimum(self.length[a], self.length[b])
        while True:
            open_ = lo < hi
            if not open_.any():
                return lo
            mid = (lo + hi + 1) // 2
            equal = self.prefix[a, mid] == self.prefix[b, mid]
            lo, hi = np.where(open_ & equal, mid, lo), np.where(open_ & ~equal, mid - 1, hi)

    def less(self, a, b) -> np.ndarray:
        n = self.common(a, b)
        la, lb = self.length[a], self.length[b]
        last = self.text.shape[1] - 1
        va = np.where(n < la, self.text[a, np.minimum(n, last)].astype(np.int16), -1)
        vb = np.where(n < lb, self.text[b, np.minimum(n, last)].astype(np.int16), -1)
        return va < vb

    def order(self, group_start: np.ndarray, group_end: np.ndarray) -> np.ndarray:
        """Mergesort of all groups at once, bottom up: the runs of a level find their ranks in each other by binary search."""
        n = len(group_start)
        order = np.arange(n)
        local = order - group_start
        size = group_end - group_start
        run = 1
        while n and run < size.max():
            live = np.flatnonzero(size > run)
            place = order[live]  # element that lies at each live slot
            start = group_start[live] + local[live] // run * run
            is_left = local[live] // run % 2 == 0
            other = np.where(is_left, start + run, start - run)
            other_end = np.minimum(np.where(is_left, other + run, start), group_end[live])
            lo, hi = np.minimum(other, other_end), other_end.copy()
            begin = lo.copy()
            while (lo < hi).any():
                k = np.flatnonzero(lo < hi)
                mid = (lo[k] + hi[k]) // 2
                # a left element goes before its equals in the right run, a right element after
                first = np.where(is_left[k], order[mid], place[k])
                second = np.where(is_left[k], place[k], order[mid])
                before = self.less(first, second)
                up = np.where(is_left[k], before, ~before)
                lo[k], hi[k] = np.where(up, mid + 1, lo[k]), np.where(up, hi[k], mid)
            pair = group_start[live] + local[live] // (2 * run) * (2 * run)
            target = pair + (live - start) + (lo - begin)
            order[target] = place
            run *= 2
        return order

    def exact(self, order: np.ndarray, group_start: np.ndarray, group_end: np.ndarray):
        """Common lengths of neighbours by their bytes (0 at a group's start); groups in wrong order are sorted by bytes."""
        for attempt in range(2):
            common = np.zeros(len(order), np.int64)
            a, b = order[:-1], order[1:]
            together = group_start[1:] == group_start[:-1]
            differ = self.text[a] != self.text[b]
            n = np.where(differ.any(axis=1), differ.argmax(axis=1), self.text.shape[1])
            n = np.minimum(n, np.minimum(self.length[a], self.length[b]))
            common[1:] = np.where(together, n, 0)
            last = self.text.shape[1] - 1
            va = np.where(n < self.length[a], self.text[a, np.minimum(n, last)].astype(np.int16), -1)
            vb = np.where(n < self.length[b], self.text[b, np.minimum(n, last)].astype(np.int16), -1)
            wrong = together & (va > vb)
            if attempt or not wrong.any():
                return order, common
            order = order.copy()
            for s in np.unique(group_start[1:][wrong]):
                e = group_end[s]
                order[s:e] = sorted(order[s:e], key=lambda i: self.text[i, :self.length[i]].tobytes())
        return order, common


def matched_ranges(group: np.ndarray, text: np.ndarray, left: np.ndarray, right: np.ndarray, copies: np.ndarray):
    """For contexts sorted by group: least and largest offset o at which the string repeats (-1: none).

    ``text`` has LEFT bytes before and LENGTH from the anchor on; ``copies`` says
    which contexts occur more than once as they are.
    """
    n = len(group)
    head = np.flatnonzero(np.diff(group.astype(np.int64), prepend=-1) != 0) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(head, n))
    start, end = np.repeat(head, size), np.repeat(head + size, size)
    ahead, behind = Suffixes(text[:, LEFT:], right), Suffixes(np.ascontiguousarray(text[:, LEFT - 1::-1] if LEFT else text[:, :0]), left)
    orders = [s.exact(s.order(start, end), start, end) for s in (ahead, behind)]
    low, high = np.full(n, -1), np.full(n, -1)
    lone = size[np.searchsorted(head, start)] == 1 if n else np.zeros(0, bool)
    live = np.flatnonzero(~lone)
    if len(live):
        new_group = np.zeros(n, bool)
        new_group[head] = True
        for o in range(LEFT + 1):
            classes = []
            for (order, common), need in zip(orders, (LENGTH - o, o), strict=True):
                number = np.empty(n, np.int64)
                number[order] = np.cumsum(new_group | (common < need))
                classes.append(number)
            valid = live[(right[live] >= LENGTH - o) & (left[live] >= o)]
            key = classes[0][valid] * (n + 1) + classes[1][valid]
            order = np.argsort(key)
            same = key[order][1:] == key[order][:-1]
            hit = np.zeros(len(valid), bool)
            hit[order[1:]] = same
            hit[order[:-1]] |= same
            hit = valid[hit]
            high[hit] = o
            low[hit] = np.where(low[hit] < 0, o, low[hit])
    full = copies & (left + right >= LENGTH)
    low = np.where(full, LENGTH - right, low)
    high = np.where(full, left, high)
    return low, high


def _match(batches):
    """Byte intervals that repeat, packed by document."""
    held = [[] for _ in range(6)]
    for batch in batches:
        gone = batch.column("bucket").to_numpy() < 0
        if gone.any():
            part = batch.filter(pa.array(gone))
            yield pa.RecordBatch.from_arrays([pa.array(-1 - part.column("bucket").to_numpy()), part.column("docs"), part.column("places"), part.column("texts")], names=["bucket", "docs", "counts", "records"])
        part = batch.filter(pa.array(~gone))
        for column, name, kind in zip(held, ("keys", "docs", "places", "lefts", "rights", "texts"), (np.uint64, np.int64, np.int32, np.uint8, np.uint8, np.uint8), strict=True):
            column.append(np.frombuffer(b"".join(part.column(name).to_pylist()), kind))
    if not held[0]:
        return
    keys, docs, places, left, right, text = [np.concatenate(c) for c in held]
    del held
    text = text.reshape(-1, SPAN)
    order = np.argsort(keys, kind="stable")
    cut = np.flatnonzero(np.append(True, keys[order][1:] != keys[order][:-1])) if len(keys) else np.zeros(0, np.int64)
    at, n = 0, len(cut)
    cut = np.append(cut, len(keys))
    while at < n:
        stop = max(at + 1, int(np.searchsorted(cut, cut[at] + CHUNK, side="right")) - 1)
        some = order[cut[at]:cut[stop]]
        at = stop
        yield from _match_chunk(keys[some], docs[some], places[some].astype(np.int64), left[some].astype(np.int64), right[some].astype(np.int64), text[some])


def _match_chunk(keys, docs, places, left, right, text):
    # equal contexts collapse
    view = np.concatenate([keys.astype(">u8").view(np.uint8).reshape(-1, 8), left.astype(np.uint8)[:, None], right.astype(np.uint8)[:, None], text], axis=1)
    _, pick, number, count = np.unique(np.ascontiguousarray(view).view(f"V{view.shape[1]}").ravel(), return_index=True, return_inverse=True, return_counts=True)
    by = np.argsort(keys[pick], kind="stable")
    pick = pick[by]
    rank = np.empty(len(by), np.int64)
    rank[by] = np.arange(len(by))
    _, group = np.unique(keys[pick], return_inverse=True)
    low, high = matched_ranges(group, text[pick], left[pick], right[pick], count[by] > 1)
    low, high = low[rank[number]], high[rank[number]]
    hit = np.flatnonzero(high >= 0)
    yield from _intervals(docs[hit], places[hit] - high[hit], places[hit] + LENGTH - low[hit], wide=False)


# --- removal ---------------------------------------------------------------------

def _cut(batches, with_text):
    """Result of each document with repeated strings."""
    for batch in batches:
        ids, texts, spans = batch.column("doc_id"), batch.column("text"), batch.column("spans")
        cut = np.concatenate([[0], np.cumsum(spans.value_lengths().to_numpy())])
        start, end = (spans.flatten().field(f).to_numpy() for f in ("start", "end"))
        removed, runs, sha, kept = [], [], [], []
        for i in range(batch.num_rows):
            raw = np.frombuffer((texts[i].as_py() or "").encode(), np.uint8)
            mark = np.bincount(start[cut[i]:cut[i + 1]], minlength=len(raw) + 1) - np.bincount(end[cut[i]:cut[i + 1]], minlength=len(raw) + 1)
            gone = np.cumsum(mark)[:-1] > 0
            removed.append(int(gone.sum()))
            runs.append(int((np.diff(gone.astype(np.int8), prepend=0) == 1).sum()))
            rest = raw[~gone].tobytes()
            sha.append(hashlib.sha256(rest).hexdigest())
            kept.append(rest)
        columns = [ids, pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(sha, pa.string())]
        names = ["doc_id", "n_removed", "n_spans", "kept_sha256"]
        if with_text:
            columns.append(pa.array(kept, pa.binary()))
            names.append("kept")
        yield pa.RecordBatch.from_arrays(columns, names=names)


def remove_substrings(docs: DataFrame, with_text: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row; with ``with_text`` also the kept bytes of changed rows."""
    conf = docs.sparkSession.conf
    parts = max(int(conf.get("spark.sql.shuffle.partitions")), 2 * docs._jdf.rdd().getNumPartitions())
    ranges = max(RANGES, 1 << (parts - 1).bit_length())
    core, every, names = by_key(docs, "bytes_input")
    dealt = core.mapInArrow(lambda b: _deal_anchors(b, ranges), "bucket int, docs binary, counts binary, steps binary, keys binary, told binary")
    held = dealt.repartition(parts, "bucket").mapInArrow(_repeated_anchors, DEALT)
    held = stage(held.repartition(parts, "bucket").mapInArrow(_places, "doc_id long, places array<int>"), "anchors")
    some = screened(core, held).join(held, "doc_id")
    schema = "bucket int, keys binary, docs binary, places binary, lefts binary, rights binary, texts binary"
    contexts = some.mapInArrow(lambda b: _contexts(b, ranges), schema)
    spread = F.when(F.col("bucket") >= 0, F.col("bucket")).otherwise(F.pmod(F.crc32("docs"), F.lit(1 << 30)).cast("int"))
    found = contexts.repartition(parts, spread).mapInArrow(_match, DEALT)
    spans = stage(found.repartition(parts, "bucket").mapInArrow(_spans, "doc_id long, spans array<struct<start: int, end: int>>"), "spans")
    unstage(held)
    changed = screened(core, spans).join(spans, "doc_id").mapInArrow(
        lambda b: _cut(b, with_text), "doc_id long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_text else ""))
    changed = changed.withColumnRenamed("kept_sha256", "sha").withColumnRenamed("doc_id", "key")
    raw = F.coalesce(F.col("text"), F.lit(""))
    whole = every.select("doc_id", "key", F.octet_length(raw).cast("long").alias("n_bytes"), F.sha2(raw.cast("binary"), 256).alias("whole"))
    out = whole.join(changed, "key", "left")
    zero = F.lit(0).cast("long")
    out = out.select(
        "key", "doc_id", "n_bytes", F.coalesce("n_removed", zero).alias("n_removed"), F.coalesce("n_spans", zero).alias("n_spans"),
        F.coalesce("sha", "whole").alias("kept_sha256"), *(["kept"] if with_text else []))
    if names is not None:  # rows equal in id and text repeat each other
        again = names.where("copies > 1").select("key", F.lit(True).alias("again"))
        gone = F.coalesce("again", F.lit(False)) & (F.col("n_bytes") >= LENGTH)
        nothing = F.lit(b"")
        out = out.join(again, "key", "left").withColumns({
            "n_removed": F.when(gone, F.col("n_bytes")).otherwise(F.col("n_removed")), "n_spans": F.when(gone, F.lit(1).cast("long")).otherwise(F.col("n_spans")),
            "kept_sha256": F.when(gone, F.sha2(nothing, 256)).otherwise(F.col("kept_sha256")), **({"kept": F.when(gone, nothing).otherwise(F.col("kept"))} if with_text else {})}).drop("again")
    return out.drop("key")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_substrings(table(spark, sf_dir, "documents"))
