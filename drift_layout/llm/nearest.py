"""Approximate nearest neighbours: a hierarchical k-means tree searched best bin first.

The tree is fitted on a bounded sample (``SAMPLE`` rows, a parameter); every
row is then indexed by walking down the tree.  A query keeps a priority queue
of tree nodes ordered by the inner product with their centres and visits leaves
best first.  How many leaves is calibrated: on sampled queries, whose true
neighbours inside the sample are known, the number of visits widens until the
mean recall reaches ``TARGET``; all queries then visit that number at least,
and go on until the leaves visited hold ``k`` rows besides the query's own.
``share_scored`` tells which share of all rows that is: it depends on how far
the vectors cluster, and vectors without any structure need about half.

Nearness is the largest inner product in double precision; scores are computed
from the original vectors, so repeated vectors tie exactly and the smaller id
comes first.

Indexed rows are written once.  Neighbouring leaves form groups of about
``BLOCK`` rows; a group is packed into chunks of about that many rows (a leaf
that holds a third of all rows is many chunks), and so every vector moves once.
Queries are packed by batch and group, with the leaves each of them visits
there, so a query moves once a group and not once a leaf.  Both meet in a join
by group, and only the ``k`` best of a query and chunk go on.

Cases: vectors that are null, all zero, or hold null or non-finite components,
rows with a null id, and vectors of another length than most take no part; an
id that several rows share is reported once, by the nearest of its vectors, and
as a query it gets the nearest of any of them.  Fewer candidates than ``k``:
all are returned.  An empty table gives an empty result.  Extra columns are
ignored.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import binary, stage, table

K, SAMPLE, LEAF_ROWS, BRANCH, TARGET, CALIBRATION, BLOCK = 20, 20_000, 32, 8, 0.925, 400, 4096
RESULT = "query_id long, rank int, vec_id long, score double"
_VISIT = np.dtype([("query", np.int32), ("leaf", np.int32)])


class MeansTree:
    """Flat arrays: centre of each node, its children's range, and the leaf number (or -1)."""

    def __init__(self, sample: np.ndarray, leaf_rows: int = LEAF_ROWS, branch: int = BRANCH, seed: int = 7):
        rng = np.random.default_rng(seed)
        centres, children, leaf = [sample.mean(axis=0)], [None], [-1]
        todo = [(0, sample)]
        n_leaves = 0
        while todo:
            node, rows = todo.pop()
            parts = _split(rows, branch, rng) if len(rows) > leaf_rows else []
            if len(parts) < 2:
                leaf[node], n_leaves = n_leaves, n_leaves + 1
                continue
            children[node] = (len(centres), len(centres) + len(parts))
            for part in parts:
                todo.append((len(centres), part))
                centres.append(part.mean(axis=0))
                children.append(None)
                leaf.append(-1)
        self.centres, self.children, self.leaf, self.n_leaves = np.array(centres), children, np.array(leaf), n_leaves
        self.half = 0.5 * (self.centres**2).sum(axis=1)

    def assign(self, rows: np.ndarray) -> np.ndarray:
        """The leaf of each row: nearest child centre at every level."""
        out = np.empty(len(rows), np.int64)
        todo = [(0, np.arange(len(rows)))]
        while todo:
            node, ids = todo.pop()
            if self.leaf[node] >= 0:
                out[ids] = self.leaf[node]
                continue
            a, b = self.children[node]
            pick = np.argmax(rows[ids] @ self.centres[a:b].T - self.half[a:b], axis=1)
            todo += [(a + k, ids[pick == k]) for k in range(b - a) if (pick == k).any()]
        return out

    def best_first(self, query: np.ndarray, visits: int, held: np.ndarray | None = None, need: int = 0) -> list[int]:
        """The first ``visits`` leaves, by the priority queue, and more until ``need`` of the rows ``held`` by leaf are reached."""
        near = (-(self.centres @ query)).tolist()
        leaf, children = self.leaf, self.children
        queue, found, rows = [(near[0], 0)], [], 0
        while queue and (len(found) < visits or held is not None and rows < need):
            node = heapq.heappop(queue)[1]
            span = children[node]
            if span is None:
                found.append(int(leaf[node]))
                rows += 0 if held is None else held[found[-1]]
            else:
                for child in range(*span):
                    heapq.heappush(queue, (near[child], child))
        return found


def _split(rows: np.ndarray, branch: int, rng, rounds: int = 8) -> list[np.ndarray]:
    distinct = np.unique(rows, axis=0) if len(rows) < 4 * branch else rows
    centres = distinct[rng.choice(len(distinct), min(branch, len(distinct)), replace=False)]
    for _ in range(rounds):
        pick = np.argmax(rows @ centres.T - 0.5 * (centres**2).sum(axis=1), axis=1)
        centres = np.array([rows[pick == k].mean(axis=0) for k in range(len(centres)) if (pick == k).any()])
    pick = np.argmax(rows @ centres.T - 0.5 * (centres**2).sum(axis=1), axis=1)
    return [rows[pick == k] for k in range(len(centres)) if (pick == k).any()]


def calibrated_visits(tree: MeansTree, sample: np.ndarray, k: int, target: float, n_queries: int, seed: int = 11) -> int:
    """Widen the number of leaves until the mean recall on sampled queries reaches the target."""
    rng = np.random.default_rng(seed)
    chosen = rng.choice(len(sample), min(n_queries, len(sample)), replace=False)
    leaf = tree.assign(sample)
    where = []
    for q in chosen:
        near = sample @ sample[q]
        near[q] = -np.inf
        top = np.argsort(-near, kind="stable")[: min(k, len(sample) - 1)]
        place = np.empty(tree.n_leaves, np.int64)
        place[tree.best_first(sample[q], tree.n_leaves)] = np.arange(tree.n_leaves)
        where.append(place[leaf[top]])
    where = np.concatenate(where) if where else np.zeros(0)
    visits = 1
    while visits < tree.n_leaves and len(where) and (where < visits).mean() < target:
        visits = max(visits + 1, visits * 21 // 20)
    return min(visits, tree.n_leaves)


def share_scored(tree: MeansTree, held: np.ndarray, queries: np.ndarray, visits: int, k: int = K) -> float:
    """Mean share of the indexed rows that a query is scored with."""
    return float(np.mean([held[tree.best_first(q, visits, held, k + 1)].sum() for q in queries]) / max(held.sum(), 1))


def usable(vectors: DataFrame, key: str, vector: str) -> tuple[DataFrame, int]:
    """(id, v: array<double>) of the rows that take part, and their length."""
    v = F.col(vector).cast("array<double>")
    good = vectors.select(F.col(key).cast("long").alias("id"), v.alias("v")).where(
        F.col("id").isNotNull()
        & F.col("v").isNotNull()
        & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
        & F.exists("v", lambda x: x != 0)
    )
    sizes = good.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return (good.where(F.size("v") == sizes["n"]), sizes["n"]) if sizes else (good, 0)


def _matrix(column, dims: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dims)


def _unpacked(values, dims: int) -> np.ndarray:
    return np.frombuffer(b"".join(values), float).reshape(-1, dims)


def fit(good: DataFrame, dims: int, k: int = K, sample_rows: int = SAMPLE, target: float = TARGET, leaf_rows: int = LEAF_ROWS) -> tuple[MeansTree, int]:
    """The tree of a sample of the usable rows, and the calibrated number of visits."""
    picked = good.orderBy(F.xxhash64("id"), "id").limit(sample_rows).toPandas()
    sample = np.array(picked["v"].tolist(), float).reshape(-1, dims)
    tree = MeansTree(sample, leaf_rows)
    return tree, calibrated_visits(tree, sample, k, target, CALIBRATION)


def groups_of(held: np.ndarray, block: int) -> tuple[np.ndarray, np.ndarray]:
    """The group of each leaf (consecutive leaves with about ``block`` rows), and how many chunks each group has."""
    group = ((np.cumsum(held) - held) // block).astype(np.int64)
    group = np.unique(group, return_inverse=True)[1]
    rows = np.bincount(group, held, minlength=int(group.max(initial=-1)) + 1)
    return group, np.maximum(-(-rows // block), 1).astype(np.int64)


def _pack(whole: pa.Table) -> pa.Table:
    """One row a chunk, its rows by leaf."""
    whole = whole.sort_by("leaf")
    return pa.table({
        "grp": whole.column("grp")[:1], "leaves": binary([whole.column("leaf").to_numpy().tobytes()]),
        "ids": binary([whole.column("id").to_numpy().tobytes()]), "rows": binary([b"".join(whole.column("v").to_pylist())])})


def _best(a: np.ndarray, ids: np.ndarray, query: np.ndarray, own: int, near: np.ndarray, k: int):
    """The k best distinct ids of the rows with a finite rough score: (ids, exact scores)."""
    live = np.flatnonzero(np.isfinite(near) & (ids != own))
    want = k
    while True:
        if want < len(live):
            least = np.partition(near[live], len(live) - want)[len(live) - want]
            pick = live[near[live] >= least - 1e-9 * (1 + abs(least))]
        else:
            pick = live
        exact = (a[pick] * query).sum(axis=1)
        order = np.lexsort((ids[pick], -exact))
        _, first = np.unique(ids[pick][order], return_index=True)
        if len(first) >= k or len(pick) == len(live):
            order = order[np.sort(first)[:k]]
            return ids[pick][order], exact[order]
        want *= 4


def search(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding", is_query=None, k: int = K, sample_rows: int = SAMPLE,
           target: float = TARGET, leaf_rows: int = LEAF_ROWS, block: int = BLOCK) -> DataFrame:
    """The ``k`` nearest found for every query row (``is_query``: a condition on ``id``; all rows if None)."""
    spark = vectors.sparkSession
    good, dims = usable(vectors, key, vector)
    if not dims:
        return spark.createDataFrame([], RESULT)
    tree, visits = fit(good, dims, k, sample_rows, target, leaf_rows)
    shared = spark.sparkContext.broadcast(tree)

    def index(batches):
        tree = shared.value
        for b in batches:
            if b.num_rows:
                rows = _matrix(b.column("v"), dims)
                yield pa.RecordBatch.from_arrays([pa.array(tree.assign(rows)), b.column("id"), binary([r.tobytes() for r in rows])], names=["leaf", "id", "v"])

    indexed = stage(good.mapInArrow(index, "leaf long, id long, v binary"), "indexed")
    held = np.zeros(tree.n_leaves, np.int64)
    for r in indexed.groupBy("leaf").count().collect():  # one row a leaf: bounded by the sample
        held[r["leaf"]] = r["count"]
    group, chunks = groups_of(held, block)
    sized = spark.sparkContext.broadcast((held, group))
    places = spark.createDataFrame([(i, int(g), int(chunks[g])) for i, g in enumerate(group)], "leaf long, grp long, chunks long")
    dealt = indexed.join(F.broadcast(places), "leaf").withColumn("chunk", F.pmod(F.monotonically_increasing_id(), "chunks"))
    packed = dealt.groupBy("grp", "chunk").applyInArrow(_pack, "grp long, leaves binary, ids binary, rows binary")
    asked = (indexed if is_query is None else indexed.where(is_query)).select("id", "v").dropDuplicates(["id", "v"])

    def probe(batches):
        tree, (held, group) = shared.value, sized.value
        for b in batches:
            if not b.num_rows:
                continue
            ids, raw = b.column("id").to_numpy(), b.column("v").to_pylist()
            found = [np.array(tree.best_first(r, visits, held, k + 1), np.int32) for r in _unpacked(raw, dims)]
            visit = np.empty(sum(map(len, found)), _VISIT)
            visit["query"], visit["leaf"] = np.repeat(np.arange(len(found)), [len(x) for x in found]), np.concatenate(found)
            visit = visit[np.argsort(visit["leaf"], kind="stable")]
            at = group[visit["leaf"]]
            head = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
            out = [], [], [], []
            for lo, hi in zip(head, np.append(head[1:], len(at)), strict=True):
                used, number = np.unique(visit["query"][lo:hi], return_inverse=True)
                some = visit[lo:hi].copy()
                some["query"] = number
                for column, value in zip(out, (int(at[lo]), ids[used].tobytes(), b"".join(raw[i] for i in used), some.tobytes()), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(out[0], pa.int64()), *map(binary, out[1:])], names=["grp", "query_ids", "queries", "visits"])

    def score(batches):
        for batch in batches:
            for leaves, ids, rows, qids, queries, visit in zip(*[batch.column(c).to_pylist() for c in ("leaves", "ids", "rows", "query_ids", "queries", "visits")], strict=True):
                leaves, ids, a = np.frombuffer(leaves, np.int64), np.frombuffer(ids, np.int64), np.frombuffer(rows, float).reshape(-1, dims)
                qids, q, visit = np.frombuffer(qids, np.int64), np.frombuffer(queries, float).reshape(-1, dims), np.frombuffer(visit, _VISIT)
                out = [], [], []
                for at in range(0, len(q), 256):
                    here = visit[(visit["query"] >= at) & (visit["query"] < at + 256)]
                    near = np.full((min(256, len(q) - at), len(a)), -np.inf)
                    head = np.flatnonzero(np.append(True, here["leaf"][1:] != here["leaf"][:-1])) if len(here) else []
                    for lo, hi in zip(head, np.append(head[1:], len(here)), strict=True):
                        i, j = np.searchsorted(leaves, here["leaf"][lo]), np.searchsorted(leaves, here["leaf"][lo], side="right")
                        if i < j:
                            some = here["query"][lo:hi]
                            near[some - at, i:j] = q[some] @ a[i:j].T
                    for n, row in enumerate(near, at):
                        best, exact = _best(a, ids, q[n], qids[n], row, k)
                        out[0].append(np.full(len(best), qids[n]))
                        out[1].append(best)
                        out[2].append(exact)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], names=["query_id", "vec_id", "score"])

    asks = asked.mapInArrow(probe, "grp long, query_ids binary, queries binary, visits binary")
    found = asks.join(packed, "grp").mapInArrow(score, "query_id long, vec_id long, score double")
    found = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    best = found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return best.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(table(spark, sf_dir, "embeddings"), is_query=F.pmod(F.col("id"), F.lit(20)) == 0)
