"""Statistics of a level of the tree, all open nodes in one request.

``LocalStats`` holds the sample as a matrix; ``SparkStats`` leaves it on the
executors and answers each request with one aggregation whose result is bounded
by nodes x candidates, never by rows.  Both give the same numbers, so they grow
the same tree.
"""

from __future__ import annotations

import os
from concurrent.futures import ThreadPoolExecutor
from copy import copy

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .tree import Tree


def scaled_distance(x: np.ndarray, centre: np.ndarray, radius: np.ndarray, floor: np.ndarray) -> np.ndarray:
    """Factor by which a box must grow to reach each row; a flat side counts with a tiny radius."""
    side = np.where(radius > 0, radius, floor)
    far = np.abs(x[..., 0] - centre[..., 0]) / side[..., 0]
    for d in range(1, x.shape[-1]):  # dimension by dimension: a reduction over so few columns is slow
        far = np.maximum(far, np.abs(x[..., d] - centre[..., d]) / side[..., d])
    return far


def in_order(columns: list[np.ndarray]) -> np.ndarray:
    """The columns as the rows of one matrix, in order of the first."""
    order = places(columns[0])
    out = np.empty((len(columns), len(order)))
    each(lambda d: gathered(columns[d], order, out[d]), range(len(columns)), [len(order)] * len(columns))
    return out


def gathered(x: np.ndarray, at: np.ndarray, out: np.ndarray) -> None:
    """The values at some places, into ``out``."""
    np.take(np.asarray(x, float), at, out=out, mode="clip")  # all places exist; other modes go through a copy


def places(x: np.ndarray) -> np.ndarray:
    """The order of the values, equal ones as they lie; of long columns by ranges of values, which are sorted side by side."""
    ranges = 2 * THREADS
    if len(x) < ranges * THREADED // 4:
        return np.argsort(x, kind="stable")
    part = np.sort(x[::PROBE])
    edges = [-np.inf, *np.unique(part[[i * len(part) // ranges for i in range(1, ranges)]]), np.nan]

    def one(i):
        hit = x >= edges[i]
        if i + 2 < len(edges):
            hit &= x < edges[i + 1]
        at = np.flatnonzero(hit)
        return at[np.argsort(x[at], kind="stable")]

    return np.concatenate(each(one, range(len(edges) - 1), [len(x)] * (len(edges) - 1)))


def inside(columns: np.ndarray, lo: np.ndarray, hi: np.ndarray, ends: tuple | None = None, count: bool = False) -> np.ndarray | int:
    """Places of the rows in a half-open box, or how many (``count``), of rows in order of the first column; each further one looks only at the rows left.

    Where all rows are known to lie in a half-open box (``ends``), sides that reach beyond it are not looked at.
    """
    first, last = np.searchsorted(columns[0], [lo[0], hi[0]])
    sides = [(d, ends is None or lo[d] > ends[0][d], ends is None or hi[d] < ends[1][d]) for d in range(1, len(columns))]
    sides = [side for side in sides if side[1] or side[2]]
    at = None
    for i, (d, low, high) in enumerate(sides):
        x = columns[d][first:last] if at is None else columns[d][at]
        hit = (x >= lo[d]) & (x < hi[d]) if low and high else x >= lo[d] if low else x < hi[d]
        if count and i + 1 == len(sides):
            return int(np.count_nonzero(hit))
        keep = np.flatnonzero(hit)
        at = keep + first if at is None else at[keep]
    if at is None:
        return max(int(last - first), 0) if count else np.arange(first, last)
    return at


PROBE = 64  # every so many rows tell about how far the reach of a box goes


def nearest_rows(columns: np.ndarray, part: np.ndarray, centre: np.ndarray, side: np.ndarray, k: int) -> tuple[float, np.ndarray]:
    """k-th smallest scaled distance, and the places of the rows within it, of rows in order of the first column.

    ``part``, some of the rows, gives a guess that should hold half as many again; where it does not hold k rows, all count.
    """
    if columns.shape[1] < k:
        return np.inf, np.zeros(0, np.int64)
    bounds = [np.inf]
    rank = k * part.shape[1] * 3 // (2 * columns.shape[1]) + 8
    if k and part.shape[1] >= 4 * rank:
        bounds.insert(0, np.partition((np.abs(part - centre[:, None]) / side[:, None]).max(axis=0), rank - 1)[rank - 1])
    for bound in bounds:
        at = np.arange(columns.shape[1])
        if np.isfinite(bound):
            # a little wider than the bound, as it is rounded
            out = bound * side + 1e-9 * (np.abs(centre) + bound * side)
            at = inside(columns, centre - out, centre + out)
        far = np.abs(columns[0][at] - centre[0]) / side[0]
        for d in range(1, len(columns)):
            far = np.maximum(far, np.abs(columns[d][at] - centre[d]) / side[d])
        keep = np.flatnonzero(far <= bound)
        at, far = at[keep], far[keep]
        if len(at) >= k:
            break
    least = np.partition(far, k - 1)[k - 1]
    return float(least), at[far <= least]


def each(f, items, rows: list[int]) -> list:
    """``f`` of each item; on some threads, where the items stand for so many ``rows`` that most of the time is spent in numpy, outside the lock."""
    items = list(items)
    if len(items) < 2 or sum(rows) < THREADED * len(items):
        return [f(i) for i in items]
    with ThreadPoolExecutor(THREADS) as pool:
        return list(pool.map(f, items))


THREADED = 200_000  # rows an item from which threads are worth it
THREADS = min(8, os.cpu_count() or 1)
GUESSED = 1 << 22  # distances, at most, that tell about how far the boxes of a node grow
FEW = 8  # cuts that are counted one by one; more are looked up among sorted values


class LocalStats:
    """Rows in memory, one dimension after the other: a matrix for each node, whose rows are in order of the first dimension."""

    at_once = 2 * THREADS  # boxes of a node that grow before the next ones are looked at

    def __init__(self, x: np.ndarray, tree: Tree, columns: np.ndarray | None = None, ranks: dict | None = None, known: dict | None = None):
        self.tree = tree
        self.known = {} if known is None else known  # splits that another tree of the sample has looked for
        self.ranks = {} if ranks is None else ranks  # dimension -> its values over all rows in order: every tree of a sample asks for them
        self.columns = in_order(list(np.asarray(x, float).T)) if columns is None else columns
        self.held = {0: self.columns}
        self.counted, self.above = {}, {}  # node -> its cuts and the rows below them; child of a cut -> those of its parent, the split, its sibling, rows before it
        self.floor = 1e-9 * tree.domain.length

    def _each(self, f, items: list[tuple]) -> list:
        """``f`` of each item, which begins with its node."""
        return each(lambda item: f(*item), items, [self.held[item[0]].shape[1] for item in items])

    def over(self, tree: Tree, split: list[int]) -> LocalStats:
        """The statistics of a copy of the tree in which some nodes are split."""
        other = copy(self)
        other.tree, other.held, other.counted, other.above = tree, dict(self.held), dict(self.counted), dict(self.above)
        other.settle(split)
        return other

    def place(self, tree: Tree) -> None:
        """Start from a tree that has grown already: each of its leaves gets its rows."""
        self.tree, self.held, self.counted, self.above = tree, {0: self.columns}, {}, {}
        self.settle_all()
        for i, node in enumerate(tree.nodes):
            if not node.children:
                self.held.setdefault(i, self.columns[:, :0])

    def settle_all(self) -> None:
        """Hand rows down until they lie in leaves."""
        while todo := [n for n in self.held if self.tree.nodes[n].children]:
            self.settle(todo)

    def ranked(self, ranks: dict[int, list[int]], dim: int) -> dict[int, np.ndarray]:
        """Values at the given places (from 0) of each node's rows in order of one dimension."""
        return dict(zip(ranks, self._each(lambda n, k: self._sorted(n, dim)[k], list(ranks.items())), strict=True))

    @staticmethod
    def rounds(d: int) -> list[list[int]]:
        """Which of the next dimensions to look at together: one after the other, as most nodes are cut at the first."""
        return [[i] for i in range(d)]

    def _sorted(self, n: int, d: int) -> np.ndarray:
        """A node's values in order."""
        if d == 0:
            return self.held[n][0]
        if n:
            return np.sort(self.held[n][d])
        if d not in self.ranks:
            self.ranks[d] = np.sort(self.held[n][d])
        return self.ranks[d]

    def medians(self, nodes: list[int], dims: dict[int, list[int]] | None = None) -> dict[int, np.ndarray]:
        """Lower median of each dimension, or of some (a value that occurs)."""
        def one(n, d):
            x = self.held[n][d]
            k = max(-(-len(x) // 2) - 1, 0)
            return (np.partition(x, k) if n and d else self._sorted(n, d))[k] if len(x) else np.nan

        out = {n: np.full(len(self.columns), np.nan) for n in nodes}
        asked = [(n, d) for n in nodes for d in (range(len(self.columns)) if dims is None else dims[n])]
        for (n, d), value in zip(asked, self._each(one, asked), strict=True):
            out[n][d] = value
        return out

    def cut_counts(self, cuts: dict[int, list[np.ndarray]]) -> dict[int, list[np.ndarray]]:
        """Rows below each cut, for sorted cuts of each dimension.

        Cuts that were counted in the parent need no rows along its own cut; along other dimensions only the smaller of two children is counted, and the larger has the rest.
        """
        own = {(n, d): c for n, by_dim in cuts.items() for d, c in enumerate(by_dim)}
        told = {}  # (node, dimension) -> which of its cuts the parent tells about, and the rows below them there
        for (n, d), c in own.items():
            if d and len(c) and n in self.above:
                asked, below, split, sibling, _ = self.above[n]
                if d == split or sibling in cuts and (self.tree.nodes[n].size, n) > (self.tree.nodes[sibling].size, sibling):
                    at = np.searchsorted(asked[d], c)
                    known = np.append(asked[d], np.nan)[at] == c
                    told[n, d] = known, below[d][at[known]]
        todo = own | {key: own[key][~known] for key, (known, _) in told.items()}
        lent = {(self.above[n][3], d): own[n, d][known] for (n, d), (known, _) in told.items() if d != self.above[n][2]}
        todo |= {key: np.union1d(own[key], more) for key, more in lent.items()}
        found = dict(zip(todo, self._each(self._below, [(n, d, c) for (n, d), c in todo.items()]), strict=True))
        out = {}
        for n, by_dim in cuts.items():
            out[n] = []
            for d, c in enumerate(by_dim):
                rows = found[n, d] if (n, d) not in lent else found[n, d][np.searchsorted(todo[n, d], c)]
                if (n, d) in told:
                    (known, below), (_, _, split, sibling, before) = told[n, d], self.above[n]
                    counted, rows = rows, np.empty(len(c), np.int64)
                    rows[~known] = counted
                    rows[known] = below - (before if d == split else found[sibling, d][np.searchsorted(todo[sibling, d], c[known])])
                out[n].append(rows)
        self.counted.update({n: (by_dim, out[n]) for n, by_dim in cuts.items()})
        return out

    def _below(self, n: int, d: int, cuts: np.ndarray) -> np.ndarray:
        if n and d and len(cuts) <= FEW:
            x = self.held[n][d]
            return np.array([np.count_nonzero(x < c) for c in cuts], np.int64)
        return np.searchsorted(self._sorted(n, d), cuts, side="left")

    def box_counts(self, boxes: dict[int, tuple[np.ndarray, np.ndarray]]) -> dict[int, np.ndarray]:
        ends = {n: self._ends(n) for n in boxes}
        found = iter(self._each(lambda n, a, b: inside(self.held[n], a, b, ends[n], count=True), [(n, a, b) for n, (lo, hi) in boxes.items() for a, b in zip(lo, hi, strict=True)]))
        return {n: np.array([next(found) for _ in lo], np.int64) for n, (lo, _) in boxes.items()}

    def _ends(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """A half-open box that holds all rows of a node."""
        for d in range(len(self.columns)):
            if ("ends", d) not in self.ranks:
                x = self.columns[d]
                self.ranks["ends", d] = (x.min(), np.nextafter(x.max(), np.inf)) if len(x) else (np.inf, -np.inf)
        low, high = np.array([self.ranks["ends", d] for d in range(len(self.columns))]).T
        box = self.tree.nodes[n].region.box
        return np.maximum(low, box.lo), np.minimum(high, box.hi)

    def likely(self, n: int, centres: np.ndarray, radii: np.ndarray, k: int) -> np.ndarray:
        """About how far each box must grow to take in k rows, as some rows of the node tell."""
        rows = self.held[n].shape[1]
        part = np.ascontiguousarray(self.held[n][:, ::max(1, k // 8, rows * len(centres) // GUESSED)])
        rank = k * part.shape[1] // max(rows, 1)
        if rank >= part.shape[1]:
            return np.ones(len(centres))
        side = np.where(radii > 0, radii, self.floor)
        far = np.zeros((len(centres), part.shape[1]))
        for d, x in enumerate(part):
            np.maximum(far, np.abs(x - centres[:, d, None]) / side[:, d, None], out=far)
        return np.partition(far, rank, axis=1)[:, rank]

    def reach(self, wanted: dict[int, tuple[np.ndarray, np.ndarray]], k: int) -> dict[int, list[tuple[float, np.ndarray, np.ndarray]]]:
        """For each box (centre, radius): factor that takes in k rows, and the extremes of the rows within it."""
        part = {n: np.ascontiguousarray(self.held[n][:, ::PROBE]) for n in wanted}

        def one(n, c, r):
            columns = self.held[n]
            least, at = nearest_rows(columns, part[n], c, np.where(r > 0, r, self.floor), k)
            near = columns[:, at]
            return (least, near.min(axis=1), near.max(axis=1)) if np.isfinite(least) else (np.inf, c - r, c + r)

        found = iter(self._each(one, [(n, c, r) for n, (centres, radii) in wanted.items() for c, r in zip(centres, radii, strict=True)]))
        return {n: [next(found) for _ in centres] for n, (centres, _) in wanted.items()}

    def settle(self, nodes: list[int], asked=None) -> None:
        """Hand the rows of split nodes to their children, in the same order; only to those that are asked about again, if these are named."""
        nodes = [n for n in nodes if self._kept(n, asked)]

        def one(n):
            x, node = self.held[n], self.tree.nodes[n]
            if node.split.kind == "axis":
                if node.split.dim == 0:
                    k = np.searchsorted(x[0], node.split.cut, side="left")
                    return [slice(0, k), slice(k, None)]
                left = x[node.split.dim] < node.split.cut
                return [np.flatnonzero(m) for m in (left, ~left)]
            free, parts = np.ones(x.shape[1], bool), []
            for lo, hi in zip(node.split.lo, node.split.hi, strict=True):
                hit = inside(x, lo, hi, self._ends(n))
                parts.append(hit[free[hit]])
                free[hit] = False
            return [*parts, np.flatnonzero(free)]

        moves = []  # column by column: near the root there are fewer nodes than threads
        for n, parts in zip(nodes, self._each(one, [(n,) for n in nodes]), strict=True):
            x, split = self.held.pop(n), self.tree.nodes[n].split
            if n in self.counted and split.kind == "axis":
                left, right = self.tree.nodes[n].children
                self.above |= {left: (*self.counted[n], split.dim, right, 0), right: (*self.counted[n], split.dim, left, split.sizes[0])}
            for child, at in zip(self.tree.nodes[n].children, parts, strict=True):
                if asked is not None and child not in asked:
                    continue
                if isinstance(at, slice):
                    self.held[child] = x[:, at]
                else:
                    self.held[child] = np.empty((len(x), len(at)))
                    moves += [(x[d], at, self.held[child][d]) for d in range(len(x))]
        each(lambda move: gathered(*move), moves, [len(at) for _, at, _ in moves])

    def _kept(self, n: int, asked) -> bool:
        """Is any child asked about again?  If not, the node's rows go."""
        kept = asked is None or any(child in asked for child in self.tree.nodes[n].children)
        if not kept:
            del self.held[n]
        return kept


BLOCK = 1 << 17  # rows that are counted at once


def blocks(batches, names: list[str]):
    """The batches as matrices of some ``BLOCK`` rows, so that fewer partial counts go on."""
    held, n = [], 0
    for batch in batches:
        held.append(np.column_stack([batch.column(d).to_numpy(zero_copy_only=False) for d in names]).astype(float))
        n += len(held[-1])
        if n >= BLOCK:
            yield np.concatenate(held)
            held, n = [], 0
    if n:
        yield np.concatenate(held)


class SparkStats:
    """Rows on the executors.  Each request routes them through the tree so far
    (broadcast), aggregates inside every block of batches, and adds up by key."""

    at_once = None  # all boxes in one job

    @staticmethod
    def rounds(d: int) -> list[list[int]]:
        """All dimensions in one job."""
        return [list(range(d))]

    def __init__(self, coded: DataFrame, tree: Tree, known: dict | None = None):
        self.tree, self.dims = tree, coded.columns
        self.known = {} if known is None else known
        self.coded = coded
        self.spark = coded.sparkSession
        self.floor = 1e-9 * tree.domain.length

    def settle(self, nodes: list[int], asked=None) -> None:
        """Nothing to move: nodes are derived from the tree."""

    def settle_all(self) -> None:
        """Nothing to move here either."""

    def over(self, tree: Tree, split: list[int]) -> SparkStats:
        """The statistics of a copy of the tree in which some nodes are split."""
        return SparkStats(self.coded, tree, self.known)

    def _run(self, per_batch, schema: str, state) -> DataFrame:
        shared = self.spark.sparkContext.broadcast((self.tree, state))
        names = self.dims

        def run(batches):
            tree, state = shared.value
            for x in blocks(batches, names):
                node = tree.assign(x, at_nodes=True)
                for n in np.unique(node):
                    if n in state:
                        rows = per_batch(int(n), x[node == n], state[n])
                        if rows:
                            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows, strict=True)], schema=arrow)

        arrow = pa.schema([(f.split()[0], {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}[f.split()[1]]) for f in schema.split(", ")])
        return self.coded.mapInArrow(run, schema)

    def medians(self, nodes: list[int], dims: dict[int, list[int]] | None = None) -> dict[int, np.ndarray]:
        d = len(self.dims)
        sizes = {n: self.tree.nodes[n].size for n in nodes}
        got = self._at({(n, k, 0): max(-(-sizes[n] // 2) - 1, 0) for n in nodes for k in (range(d) if dims is None else dims[n]) if sizes[n]})
        return {n: np.array([got.get((n, k, 0), np.nan) for k in range(d)]) for n in nodes}

    def ranked(self, ranks, dim):
        got = self._at({(n, dim, i): k for n, places in ranks.items() for i, k in enumerate(places)})
        return {n: np.array([got[n, dim, i] for i in range(len(places))]) for n, places in ranks.items()}

    def _at(self, places: dict[tuple[int, int, int], int], slots: int = 1024) -> dict[tuple[int, int, int], float]:
        """The value at a place of (node, dimension), for many at once, by narrowing histograms: what comes back is bounded by places x slots."""
        low, high, below = {}, {}, {}
        wanted = {}
        for n, d, _ in places:
            wanted.setdefault(n, set()).add(d)

        def spans(n, x, dims):
            return [(n, d, float(x[:, d].min()), float(x[:, d].max())) for d in sorted(dims)]

        got = self._run(spans, "node int, dim int, a double, b double", wanted).groupBy("node", "dim").agg(F.min("a").alias("a"), F.max("b").alias("b")).collect()
        ends = {(r["node"], r["dim"]): (r["a"], r["b"]) for r in got}
        for key in places:
            low[key], high[key] = ends[key[:2]]
            below[key] = 0
        while open_ := {key for key in places if low[key] < high[key]}:
            state = {n: sorted({(d, low[n, d, i], high[n, d, i]) for m, d, i in open_ if m == n}) for n in {key[0] for key in open_}}

            def histogram(n, x, windows):
                rows = []
                for d, a, b in windows:
                    v = x[:, d]
                    v = np.sort(v[(v >= a) & (v <= b)])
                    if len(v):
                        s = np.minimum(((v - a) / (b - a) * slots).astype(np.int64), slots - 1)
                        at = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
                        end = np.append(at[1:], len(v))
                        rows += [(n, d, a, b, int(s[i]), int(j - i), float(v[i]), float(v[j - 1])) for i, j in zip(at, end, strict=True)]
                return rows

            got = self._run(histogram, "node int, dim int, lo double, hi double, slot int, k long, a double, b double", state).groupBy("node", "dim", "lo", "hi", "slot").agg(
                F.sum("k").alias("k"), F.min("a").alias("a"), F.max("b").alias("b")).collect()
            by: dict = {}
            for r in got:
                by.setdefault((r["node"], r["dim"], r["lo"], r["hi"]), []).append((r["slot"], r["k"], r["a"], r["b"]))
            for key in open_:
                for _, count, a, b in sorted(by[key[0], key[1], low[key], high[key]]):
                    if below[key] + count > places[key]:
                        low[key], high[key] = a, b
                        break
                    below[key] += count
        return low

    def cut_counts(self, cuts):
        def per_batch(n, x, by_dim):
            rows = []
            for d, c in enumerate(by_dim):
                if len(c):
                    slots, count = np.unique(np.searchsorted(c, x[:, d], side="right"), return_counts=True)
                    rows += [(n, d, int(s), int(k)) for s, k in zip(slots, count, strict=True)]
            return rows

        got = self._run(per_batch, "node int, dim int, slot int, k long", cuts).groupBy("node", "dim", "slot").agg(F.sum("k").alias("k")).collect()
        out = {n: [np.zeros(len(c) + 1, np.int64) for c in by_dim] for n, by_dim in cuts.items()}
        for r in got:
            out[r["node"]][r["dim"]][r["slot"]] = r["k"]
        return {n: [np.cumsum(k)[:-1] for k in by_dim] for n, by_dim in out.items()}

    def box_counts(self, boxes):
        def per_batch(n, x, sides):
            return [(n, i, int(((x >= a) & (x < b)).all(axis=1).sum())) for i, (a, b) in enumerate(zip(*sides, strict=True))]

        got = self._run(per_batch, "node int, box int, k long", boxes).groupBy("node", "box").agg(F.sum("k").alias("k")).collect()
        out = {n: np.zeros(len(lo), np.int64) for n, (lo, _) in boxes.items()}
        for r in got:
            out[r["node"]][r["box"]] = r["k"]
        return out

    def reach(self, wanted, k):
        """The k-th smallest factor by narrowing histograms (two passes in most cases), then the extremes of the rows within it."""
        floor, slots = self.floor, 2048
        keys = [(n, i) for n, (c, _) in wanted.items() for i in range(len(c))]
        low = dict.fromkeys(keys, 0.0)
        high = dict.fromkeys(keys, np.inf)
        below = dict.fromkeys(keys, 0)
        live = set(keys)

        def factors(n, x, i):
            c, r = wanted[n]
            return scaled_distance(x, c[i], r[i], floor)

        def spans(n, x, _):
            return [(n, i, float(f.min()), float(f.max()), len(f)) for i in range(len(wanted[n][0])) for f in [factors(n, x, i)] if len(f)]

        got = self._run(spans, "node int, box int, a double, b double, k long", wanted).groupBy("node", "box").agg(F.min("a").alias("a"), F.max("b").alias("b"), F.sum("k").alias("k")).collect()
        seen = {(r["node"], r["box"]): r for r in got}
        for key in keys:
            if key not in seen or seen[key]["k"] < k:
                live.discard(key)
                low[key] = np.inf
            else:
                low[key], high[key] = seen[key]["a"], seen[key]["b"]
        while open_ := {key for key in live if low[key] < high[key]}:
            state = {n: [(i, low[n, i], high[n, i]) for m, i in open_ if m == n] for n in {m for m, _ in open_}}

            def histogram(n, x, boxes):
                rows = []
                for i, a, b in boxes:
                    f = factors(n, x, i)
                    f = np.sort(f[(f >= a) & (f <= b)])
                    if len(f):
                        s = np.minimum(((f - a) / (b - a) * slots).astype(np.int64), slots - 1)
                        at = np.flatnonzero(np.append(True, s[1:] != s[:-1]))
                        end = np.append(at[1:], len(f))
                        rows += zip(*[[n] * len(at), [i] * len(at), s[at].tolist(), (end - at).tolist(), f[at].tolist(), f[end - 1].tolist()], strict=True)
                return rows

            got = self._run(histogram, "node int, box int, slot int, k long, a double, b double", state).groupBy("node", "box", "slot").agg(F.sum("k").alias("k"), F.min("a").alias("a"), F.max("b").alias("b")).collect()
            by: dict = {}
            for r in got:
                by.setdefault((r["node"], r["box"]), []).append((r["slot"], r["k"], r["a"], r["b"]))
            for key in open_:
                for _, count, a, b in sorted(by[key]):
                    if below[key] + count >= k:
                        low[key], high[key] = a, b
                        break
                    below[key] += count
        final = {n: [(i, low[n, i]) for m, i in live if m == n] for n in {m for m, _ in live}}
        d = len(self.dims)

        def extremes(n, x, boxes):
            rows = []
            for i, f in boxes:
                near = x[factors(n, x, i) <= f]
                if len(near):
                    rows += [(n, i, j, float(near[:, j].min()), float(near[:, j].max())) for j in range(d)]
            return rows

        faces = {}
        if final:
            for r in self._run(extremes, "node int, box int, dim int, a double, b double", final).groupBy("node", "box", "dim").agg(F.min("a").alias("a"), F.max("b").alias("b")).collect():
                faces[r["node"], r["box"], r["dim"]] = r["a"], r["b"]
        out = {}
        for n, (c, r) in wanted.items():
            out[n] = []
            for i in range(len(c)):
                if (n, i) in live:
                    ab = np.array([faces[n, i, j] for j in range(d)])
                    out[n].append((float(low[n, i]), ab[:, 0], ab[:, 1]))
                else:
                    out[n].append((np.inf, c[i] - r[i], c[i] + r[i]))
        return out
