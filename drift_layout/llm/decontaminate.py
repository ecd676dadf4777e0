"""Benchmark decontamination: every training passage queries a BM25 index of the test items.

A passage is ``PASSAGE`` words; one starts every ``STRIDE`` words, so an item of
up to ``PART = PASSAGE - STRIDE`` words lies whole in some passage.  A longer one
is indexed whole and as parts of ``PART`` words that overlap by half; each part
lies whole in some passage and is mapped back to its item.  Weights are divided
by the score of the item or part against itself: a score is the share of it that
the passage holds (the best of them for a long item), and all at ``THRESHOLD`` or
more are retrieved, however many.

The index keeps, for each term and block of ``BLOCK`` items, the largest weight.
A whole text block is screened at once: essential terms (rare in the index)
add their block maxima by passage; with the most that common terms can add to
any item of the block, a sum under the threshold rules the (passage, block) out; a
second bound takes every distinct term of the passage once.  What is left goes through document-at-a-time WAND with the block maxima.
A retrieved item leaks only if enough word trigrams of its question and of its
answer (all of it, if shorter) lie in the passage or the item's length around it (for items that are one text, the last sentence is
the answer).

The index is the only thing broadcast; its size follows the benchmark's postings.
A benchmark of more than ``ITEM_BYTES`` of text is cut into groups of about that
size by hash of the item, each with its own index, weighed by the statistics of
all items, so the result does not depend on the cut.  Documents pass by once a
group, without an exchange.

Cases: null and empty texts and items match nothing; items of one or two words
(fewer than ``MIN_WORDS``) are left out, as almost any text holds them; repeated
items are matched one by one, repeated documents give equal rows; an empty table
on either side gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stage, strip_edges, table, text_blocks, unstage, word_hashes, words_of

PASSAGE, STRIDE, THRESHOLD, OVERLAP, BLOCK, MIN_WORDS = 128, 64, 0.6, 0.7, 8, 3
PART = PASSAGE - STRIDE
K1, B, ESSENTIAL, ITEM_BYTES, CELLS = 1.2, 0.75, 0.05, 64 << 20, 8_000_000
RESULT = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double, first_word long"


def _words(texts: list[str]):
    """(hashes, bounds) of the normalised words of some texts."""
    column = pa.array(texts, pa.string())
    parts = [_block_words(data, bounds) for _, data, bounds in text_blocks(column, 1 << 40)]
    return parts[0] if parts else (np.zeros(0, np.uint64), np.zeros(1, np.int64))


def _block_words(data, bounds):
    starts, ends, first = words_of(data, bounds)
    starts, ends = strip_edges(data, starts, ends, rounds=8)
    return word_hashes(data, starts, ends, lower=True), first


def split_item(text: str) -> tuple[str, str]:
    """Question and answer: the last sentences of five words or more are the answer; else both are the text."""
    cuts = [m.end() for m in re.finditer(r"[.!?\n]\s+", text)]
    for cut in reversed(cuts):
        if len(text[cut:].split()) >= 5 and len(text[:cut].split()) >= 5:
            return text[:cut], text[cut:]
    return text, text


def grams_of(words: np.ndarray, n: int) -> np.ndarray:
    """Distinct runs of n words."""
    if not 0 < n <= len(words):
        return np.zeros(0, np.uint64)
    out = words[:len(words) - n + 1].copy()
    for j in range(1, n):
        out = out * np.uint64(0x9E3779B97F4A7C15) + words[j:len(words) - n + 1 + j]
    return np.unique(out)


class Statistics:
    """Number and mean length of the items, and in how many of them each term occurs."""

    def __init__(self, n_items: int, mean_length: float, terms: np.ndarray, df: np.ndarray):
        order = np.argsort(terms)
        self.n_items, self.mean_length, self.terms, self.df = n_items, mean_length, terms[order], df[order]

    def of(self, terms: np.ndarray) -> np.ndarray:
        return self.df[np.searchsorted(self.terms, terms)]


class Index:
    """Inverted index of the items with block maxima; ``statistics`` are those of all items where these are a part of them."""

    def __init__(self, ids: list[int], texts: list[str], questions: list[str] | None = None, answers: list[str] | None = None, statistics: Statistics | None = None):
        words, bounds = _words(texts)
        keep = [i for i in range(len(ids)) if bounds[i + 1] - bounds[i] >= MIN_WORDS]
        self.ids = np.array([ids[i] for i in keep], np.int64)
        rows = [words[bounds[i]:bounds[i + 1]] for i in keep]
        n_items, whole = len(keep), np.array([len(r) for r in rows], np.int64)
        # the items, then the parts of long ones
        cuts = [(i, a) for i, r in enumerate(rows) if len(r) > PART for a in [*range(0, len(r) - PART, PART // 2), len(r) - PART]]
        self.owner = np.array([*range(n_items), *[i for i, _ in cuts]], np.int64)
        rows += [rows[i][a:a + PART] for i, a in cuts]
        self.n = len(rows)
        self.n_blocks = max(1, -(-self.n // BLOCK))
        halves = [split_item(texts[i]) if questions is None else (questions[i], answers[i]) for i in keep]
        parts = [[_words([x])[0] for x in half] for half in halves]
        # trigrams, or the whole of a shorter part
        self.parts = [[(n := min(3, len(x)), grams_of(x, n)) for x in half] for half in parts]
        size = np.array([len(r) for r in rows], np.int64)
        self.terms, number = np.unique(np.concatenate(rows) if rows else np.zeros(0, np.uint64), return_inverse=True)
        item = np.repeat(np.arange(self.n), size)
        key, tf = np.unique(number * max(self.n, 1) + item, return_counts=True)
        self.term, self.item = (key // max(self.n, 1)), key % max(self.n, 1)
        # parts do not count as items
        df, of_all, mean_length = np.bincount(self.term[self.item < n_items], minlength=len(self.terms)), n_items, whole.mean() if n_items else 1
        if statistics is not None:
            df, of_all, mean_length = statistics.of(self.terms), statistics.n_items, statistics.mean_length
        idf = np.log1p((of_all - df + 0.5) / (df + 0.5))
        weight = idf[self.term] * tf * (K1 + 1) / (tf + K1 * (1 - B + B * size[self.item] / max(mean_length, 1)))
        own = np.bincount(self.item, weight, minlength=self.n)
        self.weight = weight / own[self.item]
        self.at = np.searchsorted(self.term, np.arange(len(self.terms) + 1))
        # block maxima of each term
        block = self.item // BLOCK
        key = self.term * self.n_blocks + block
        head = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
        self.max_block, self.max_weight = block[head], np.maximum.reduceat(self.weight, head) if len(head) else np.zeros(0)
        self.max_at = np.searchsorted(self.term[head], np.arange(len(self.terms) + 1))
        essential = df <= max(2, ESSENTIAL * of_all)
        self.essential_size = np.where(essential, np.diff(self.max_at), 0)
        common = np.bincount(self.item, np.where(essential[self.term], 0, self.weight), minlength=self.n_blocks * BLOCK)
        self.common = common.reshape(self.n_blocks, BLOCK).max(axis=1) if self.n else np.zeros(1)
        # (term, block) of the maxima in order, for the second bound
        self.max_key = self.term[head] * self.n_blocks + self.max_block
        self.size = whole
        # direct-address table of the terms
        bits = max(12, int(len(self.terms) * 8).bit_length())
        self.mask = np.uint64((1 << bits) - 1)
        self.table = np.full(1 << bits, -1, np.int64)
        self.table[(self.terms & self.mask)[::-1]] = np.arange(len(self.terms))[::-1]
        self.spilled = len(np.unique(self.terms & self.mask)) < len(self.terms)

    def lookup(self, words: np.ndarray) -> np.ndarray:
        """Term number of each word, or -1."""
        if not len(self.terms):
            return np.full(len(words), -1)
        if self.spilled:
            at = np.full(len(words), -1)
            maybe = np.flatnonzero(self.table[words & self.mask] >= 0)
            found = np.minimum(np.searchsorted(self.terms, words[maybe]), len(self.terms) - 1)
            at[maybe] = np.where(self.terms[found] == words[maybe], found, -1)
            return at
        at = self.table[words & self.mask]
        return np.where((at >= 0) & (self.terms[at] == words), at, -1)

    def screen(self, term: np.ndarray, first: np.ndarray, threshold: float):
        """(passage start, passage end, block) that can hold an item at the threshold."""
        n_words = np.diff(first)
        n_passages = np.where(n_words > PASSAGE, -(-(n_words - PASSAGE) // STRIDE) + 1, (n_words > 0).astype(np.int64))
        base = np.concatenate([[0], np.cumsum(n_passages)])
        row = np.repeat(np.arange(len(n_words)), n_passages)
        inner = np.arange(base[-1]) - base[row]
        start = first[row] + inner * STRIDE
        end = np.minimum(start + PASSAGE, first[row + 1])
        at = np.flatnonzero((term >= 0) & (self.essential_size[term] > 0))
        of = np.searchsorted(first, at, side="right") - 1
        local = (at - first[of]) // STRIDE
        # a word lies in the passages that start at its own stride and at the PASSAGE / STRIDE - 1 before it
        passage, word = [], []
        for back in range(PASSAGE // STRIDE):
            p = base[of] + local - back
            ok = (local - back >= 0) & (p < base[of + 1])
            passage.append(p[ok])
            word.append(at[ok])
        passage, word = np.concatenate(passage), np.concatenate(word)
        step, pairs = max(1, CELLS // self.n_blocks), []
        if base[-1] > step:
            order = np.argsort(passage, kind="stable")
            passage, word = passage[order], word[order]
        # every (passage, block), a slice of the passages at a time: common terms alone may reach the threshold
        for low in range(0, int(base[-1]), step):
            high = min(low + step, int(base[-1]))
            i, j = np.searchsorted(passage, (low, high)) if base[-1] > step else (0, len(passage))
            t = term[word[i:j]]
            size = self.essential_size[t]
            index = np.repeat(self.max_at[t] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum()) if len(t) else np.zeros(0, np.int64)
            key = np.repeat(passage[i:j] - low, size) * self.n_blocks + self.max_block[index]
            # a word that occurs again counts again, so a bound may only be too large
            bound = np.bincount(key, self.max_weight[index], minlength=(high - low) * self.n_blocks).reshape(-1, self.n_blocks) + self.common
            p, b = np.nonzero(bound >= threshold - 1e-9)
            pairs.append((p + low, b))
        p, b = (np.concatenate(x) for x in zip(*pairs, strict=True)) if pairs else (np.zeros(0, np.int64), np.zeros(0, np.int64))
        return self.refine(term, start[p], end[p], row[p], b, threshold)

    def refine(self, term, start, end, row, block, threshold, step: int = 4096):
        """The same bound with each distinct term once, by its maximum in the block."""
        keep = []
        for i in range(0, len(start), step):
            # passages come in order, each with its blocks: their distinct terms are found once
            passage, which = np.unique(start[i:i + step], return_inverse=True)
            last = np.zeros(len(passage), np.int64)
            last[which] = end[i:i + step]
            at = passage[:, None] + np.arange(PASSAGE)
            words = np.where(at < last[:, None], term[np.minimum(at, len(term) - 1)], -1)
            words.sort(axis=1)
            words[:, 1:][words[:, 1:] == words[:, :-1]] = -1
            of, place = np.nonzero(words >= 0)
            held, cut = words[of, place], np.searchsorted(of, np.arange(len(passage) + 1))
            n = np.diff(cut)[which]
            index = np.arange(n.sum()) + np.repeat(cut[which] - np.cumsum(n) + n, n)
            key = held[index] * self.n_blocks + np.repeat(block[i:i + step], n)
            near = np.minimum(np.searchsorted(self.max_key, key), len(self.max_key) - 1)
            add = np.where(self.max_key[near] == key, self.max_weight[near], 0.0)
            bound = np.bincount(np.repeat(np.arange(len(which)), n), add, minlength=len(which))
            keep.append(bound >= threshold - 1e-9)
        keep = np.concatenate(keep) if keep else np.zeros(0, bool)
        return start[keep], end[keep], row[keep], block[keep]

    def wand(self, terms: np.ndarray, block: int, threshold: float) -> list[tuple[int, float]]:
        """Items of one block whose score is at the threshold: cursors by item, pivot by term maxima."""
        low, high = block * BLOCK, (block + 1) * BLOCK
        lists = []
        for t in terms:
            a, b = self.at[t], self.at[t + 1]
            items = self.item[a:b]
            i, j = np.searchsorted(items, (low, high))
            if i < j:
                w = self.weight[a + i:a + j]
                lists.append([0, items[i:j], w, w.max()])
        found = []
        while lists:
            lists.sort(key=lambda c: c[1][c[0]])
            total, pivot = 0.0, None
            for k, c in enumerate(lists):
                total += c[3]
                if total >= threshold - 1e-9:
                    pivot = k
                    break
            if pivot is None:
                break
            item = lists[pivot][1][lists[pivot][0]]
            if lists[0][1][lists[0][0]] == item:
                score = sum(c[2][c[0]] for c in lists if c[1][c[0]] == item)
                if score >= threshold - 1e-9:
                    found.append((int(item), float(score)))
                for c in lists:
                    if c[1][c[0]] == item:
                        c[0] += 1
            else:
                for c in lists[:pivot]:
                    c[0] += int(np.searchsorted(c[1][c[0]:], item))
            lists = [c for c in lists if c[0] < len(c[1])]
        return found

    def search(self, words: np.ndarray, first: np.ndarray, threshold: float, overlap: float):
        """(row, item, score, question overlap, answer overlap, first word) of the verified leaks of a block of documents."""
        term = self.lookup(words)
        for start, end, row, block in zip(*self.screen(term, first, threshold), strict=True):
            inside = term[start:end]
            hits = self.wand(np.unique(inside[inside >= 0]), int(block), threshold)
            for unit, score in hits:
                item = int(self.owner[unit])
                # an item longer than the passage goes on around it
                region = words[max(first[row], start - self.size[item]):min(first[row + 1], end + self.size[item])]
                shares = [float(np.isin(part, grams_of(region, n)).mean()) if n else 1.0 for n, part in self.parts[item]]
                if min(shares) >= overlap:
                    yield int(row), item, score, shares[0], shares[1], int(start - first[row])


def _statistics(rows: DataFrame) -> Statistics:
    """Counted on the executors; a row a distinct term of the benchmark comes back."""

    def run(batches):
        for batch in batches:
            for _, data, bounds in text_blocks(batch.column("text")):
                words, first = _block_words(data, bounds)
                some = np.flatnonzero(np.diff(first) >= MIN_WORDS)
                sets = [np.unique(words[first[i]:first[i + 1]]) for i in some]
                if sets:
                    terms = np.concatenate([*sets, np.zeros(len(sets), np.uint64)])  # and a row an item, with its length
                    size = np.concatenate([np.zeros(len(terms) - len(some), np.int64), np.diff(first)[some]])
                    yield pa.RecordBatch.from_arrays([pa.array(terms.view(np.int64)), pa.array(size)], names=["term", "size"])

    counted = rows.select("text").mapInArrow(run, "term long, size long").groupBy("term", (F.col("size") > 0).alias("item")).agg(F.count("*").alias("n"), F.sum("size").alias("words")).toPandas()
    items, terms = counted[counted["item"]], counted[~counted["item"]]
    n = int(items["n"].sum())
    return Statistics(n, float(items["words"].sum()) / max(n, 1), terms["term"].to_numpy(np.int64).view(np.uint64), terms["n"].to_numpy(np.int64))


def indexes(items: DataFrame, limit: int = ITEM_BYTES):
    """Indexes that together hold all ``items`` (item_id, text), one after another, each of about ``limit`` bytes of text at most."""
    columns = ["item_id", "text", *[c for c in ("question", "answer") if {"question", "answer"} <= set(items.columns)]]
    rows = items.select(*columns).where("item_id is not null and text is not null")
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = -(-size // max(limit * 4 // 5, 1)) if size > limit else 1
    statistics = _statistics(rows) if groups > 1 else None
    for g in range(groups):
        part = rows if groups == 1 else rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(groups)) == g)
        got = part.orderBy("item_id", "text").collect()
        extra = [[r[c] or "" for r in got] for c in columns[2:]]
        yield Index([r["item_id"] for r in got], [r["text"] for r in got], *(extra or (None, None)), statistics)


def find_leaks(docs: DataFrame, items: DataFrame, threshold: float = THRESHOLD, overlap: float = OVERLAP, limit: int = ITEM_BYTES) -> DataFrame:
    """One row for each (document, item) that leaks, with its best passage."""
    out = None
    for index in indexes(items, limit):
        shared = docs.sparkSession.sparkContext.broadcast(index)
        del index
        found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lambda b, shared=shared: _leaks(b, shared.value, threshold, overlap), RESULT)
        out = found if out is None else out.unionByName(found)
    return out


def _leaks(batches, index: Index, threshold: float, overlap: float):
    for batch in batches if index.n else ():
        best = {}
        for first_row, data, bounds in text_blocks(batch.column("text")):
            for row, item, *values in index.search(*_block_words(data, bounds), threshold, overlap):
                key = first_row + row, item
                if key not in best or values[0] > best[key][0]:
                    best[key] = values
        if best:
            keys = sorted(best)
            ids = batch.column("doc_id").take(pa.array([k[0] for k in keys]))
            columns = [ids, pa.array([int(index.ids[k[1]]) for k in keys], pa.int64())]
            columns += [pa.array([best[k][i] for k in keys], t) for i, t in enumerate((pa.float64(), pa.float64(), pa.float64(), pa.int64()))]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap", "first_word"])


def without_leaks(docs: DataFrame, items: DataFrame, threshold: float = THRESHOLD, overlap: float = OVERLAP, limit: int = ITEM_BYTES) -> DataFrame:
    """The rows of ``docs``, all columns, that leak no item; what one group of items leaves is written before the next."""
    left, before = docs, None
    for index in indexes(items, limit):
        if left is not docs:
            written = stage(left, "clean")
            unstage(*[x for x in [before] if x is not None])
            left = before = written
        shared = docs.sparkSession.sparkContext.broadcast(index)
        del index
        left = left.mapInArrow(lambda b, shared=shared: _clean(b, shared.value, threshold, overlap), docs.schema)
    return left


def _clean(batches, index: Index, threshold: float, overlap: float):
    for batch in batches:
        keep = np.ones(batch.num_rows, bool)
        for first_row, data, bounds in text_blocks(batch.column("text")) if index.n else ():
            for row, *_ in index.search(*_block_words(data, bounds), threshold, overlap):
                keep[first_row + row] = False
        yield batch.filter(pa.array(keep))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
