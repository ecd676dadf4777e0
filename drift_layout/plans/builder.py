"""Growing layouts: the drift layout, the baselines, and leaf refinement.

Construction goes level by level.  All open nodes of a level share the same few
statistics requests, so the number of cluster jobs follows the depth of the
tree, not its size.
"""

from __future__ import annotations

from copy import copy, deepcopy
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..distance import estimate_delta
from ..domain import Domain, encoded
from ..geometry import Box
from ..operators.rows import assign
from ..shared import folder
from ..workload import Workload, stretch, within
from .splits import SplitPolicy, axis_splits, grouped_splits
from .stats import LocalStats, SparkStats, in_order
from .tree import Layout, Tree

SAMPLE_ROWS = 6_000_000
LOCAL_ROWS = SAMPLE_ROWS  # a sample lies in memory, whole


class Sample:
    """The rows a layout is built from, and what share of the table they are."""

    def __init__(self, df: DataFrame, dims: list[str], rows: int | None = SAMPLE_ROWS, seed: int = 42, back_end: str = "auto", domain: Domain | None = None):
        if domain is None and back_end != "spark" and df.agg(F.count("*")).first()[0] <= min(LOCAL_ROWS, LOCAL_ROWS if rows is None else rows):
            self._read_once(df, dims)
            return
        if domain is None:
            self.domain, every, self.total = Domain.counted(df, dims)
            self.dense = every == self.total
        else:
            self.domain, self.total = domain, domain.encode(df).na.drop().count()
        coded = self.domain.encode(df).na.drop()
        self.rows = self.total
        if rows is not None and self.total > rows:
            # by row, whatever its values: each with the same chance, and equal rows apart
            self.share = rows / self.total
            coded = coded.sample(self.share, seed=seed)
        # only sampled rows are ever read again: every request of the construction reads this table, not the whole one
        if back_end != "local" and self.total > 0 and (back_end == "spark" or min(self.total, rows or self.total) > LOCAL_ROWS):
            path = folder(df.sparkSession, "sample")
            coded.write.parquet(path)
            coded = df.sparkSession.read.schema(coded.schema).parquet(path)
            self.rows, self.path = coded.count(), path
            self.local = False
        else:
            self.local = True
        self.coded = coded
        self.x = self.ordered = None
        if self.local:
            self.ordered = in_order([c.to_numpy() for c in coded.toArrow().columns] if self.rows else [np.zeros(0)] * len(self.domain.dims))
            self.x = self.ordered.T
            self.rows = len(self.x)
        self.ranks, self.known = {}, {}
        self.fraction = self.rows / max(self.total, 1)

    def _read_once(self, df: DataFrame, dims: list[str]) -> None:
        """All rows of a table that is known to be no larger than a sample: read in one pass, the domain taken from what was read."""
        read = df.select(*[encoded(df, d).alias(f"d{i}") for i, d in enumerate(dims)]).toArrow().columns
        self.dense = not any(c.null_count for c in read)
        columns = [c.to_numpy() for c in read]  # null becomes NaN, which no encoded value is
        known = [x[~np.isnan(x)] if c.null_count else x for x, c in zip(columns, read, strict=True)]
        self.domain = Domain.of_ends(df, dims, [(x.min(), x.max()) if len(x) else (np.nan, np.nan) for x in known])
        if not self.dense:
            full = ~np.logical_or.reduce([np.isnan(x) for x in columns])
            columns = [x[full] for x in columns]
        self.ordered = in_order(columns)
        self.x, self.coded, self.local = self.ordered.T, self.domain.encode(df).na.drop(), True
        self.total = self.rows = len(self.x)
        self.ranks, self.known = {}, {}
        self.fraction = self.rows / max(self.total, 1)

    @classmethod
    def of(cls, x: np.ndarray, domain: Domain) -> Sample:
        """Rows that are already a matrix."""
        self = cls.__new__(cls)
        self.domain, self.total, self.rows, self.fraction, self.local, self.coded = domain, len(x), len(x), 1.0, True, None
        self.ordered = in_order(list(np.asarray(x, float).reshape(len(x), len(domain.dims)).T))
        self.x = self.ordered.T
        self.ranks, self.known = {}, {}
        return self

    def first(self, d: int) -> Sample:
        """The same rows over the first dimensions only (``dense``: none was left out for a null in another one)."""
        out, own = copy(self), self.domain
        out.known = {}
        out.domain = Domain(own.dims[:d], own.lo[:d], own.hi[:d], own.kinds and own.kinds[:d])
        out.coded = self.coded.select(*out.domain.dims)
        if self.local:
            out.ordered = self.ordered[:d]
            out.x = out.ordered.T
        return out

    def block(self, b_min: int) -> int:
        """Least partition size in sample rows."""
        return max(1, round(b_min * self.fraction))

    region = None  # where the rows lie, if not everywhere
    share = 1.0  # chance of a row to be in it
    dense = False  # no row of the table is known to have a null
    path = None  # where the sampled rows are staged, if they are

    def measured(self, layout: Layout) -> Layout:
        """The layout with the sampled rows counted in its leaves: in memory, or by one aggregation."""
        n = len(layout.regions)
        if self.local:
            counts = dict(enumerate(np.bincount(layout.tree.assign(self.x), minlength=n).tolist()))
        else:
            counts = {r["part_id"]: r["n"] for r in assign(self.coded, layout).groupBy("part_id").agg(F.count("*").alias("n")).collect()}  # one row a leaf
        return layout.resized(counts)

    def start(self) -> tuple[Tree, LocalStats | SparkStats]:
        tree = Tree(self.domain, self.rows)
        if self.region is not None:
            tree.nodes[0].region = self.region
        return tree, LocalStats(self.x, tree, self.ordered, self.ranks, self.known) if self.local else SparkStats(self.coded, tree, self.known)


def grow(sample: Sample, workload: Workload, policy: SplitPolicy, name: str) -> Layout:
    """Greedy growth for the given queries: a node is split only if that is strictly cheaper for them."""
    tree, stats = sample.start()
    q_lo, q_hi = workload.over(sample.domain.dims).half_open
    every = workload.over(sample.domain.dims)
    level = {0: within(every, tree.nodes[0].region)}
    depth = 0
    while level and (policy.levels is None or depth < policy.levels):
        depth += 1
        open_ = {n: (q_lo[q], q_hi[q]) for n, q in level.items() if len(q) and policy.applicable(tree.nodes[n].size)}
        may = {kind: {n: s for n, s in open_.items() if kind in policy.applicable(tree.nodes[n].size)} for kind in ("axis", "grouped")}
        cut = axis_splits(tree, stats, may["axis"], policy, policy.beam) if may["axis"] else {}
        group = grouped_splits(tree, stats, may["grouped"], policy) if may["grouped"] else {}
        chosen = {}
        for n in open_:
            options = [*cut.get(n, []), *[s for s in [group.get(n)] if s]]
            if not options:
                continue
            options.sort(key=lambda s: (s.cost, s.kind == "group", s.dim, s.cut if s.kind == "axis" else 0.0))
            options = [s for s in options if s.cost < tree.nodes[n].size * len(level[n])]
            if options:
                chosen[n] = options
        if policy.beam > 1:
            chosen = _looked_ahead(tree, sample, stats, chosen, open_, policy)
        chosen = {n: options[0] for n, options in chosen.items()}
        following = {}
        for n, split in chosen.items():
            for child in tree.split(n, split):
                some = within(every.take(level[n]), tree.nodes[child].region)
                following[child] = level[n][some]
        stats.settle(list(chosen), {n for n, q in following.items() if len(q) and policy.applicable(tree.nodes[n].size)})
        level = following
    return Layout.of(tree, name)


def _looked_ahead(tree, sample, stats, chosen, open_, policy):
    """The kept options of each node (``policy.beam`` cuts and the grouped split) in order of what they cost once each of their children is cut at best as well.

    Each option is tried in a copy of the tree: the options of one rank are tried for all nodes of the level together,
    so a level takes ``beam + 1`` times the requests of a greedy one, with either statistics.
    """
    most = max((len(o) for o in chosen.values()), default=0)
    worth: dict[int, list] = {n: [] for n in chosen}
    for rank in range(most):
        trial = deepcopy(tree)
        children = {n: trial.split(n, o[rank]) for n, o in chosen.items() if len(o) > rank}
        inner = stats.over(trial, list(children))
        sides, flat = {}, {}
        for n, below in children.items():
            lo, hi = open_[n]
            for child in below:
                region = trial.nodes[child].region
                some = [i for i in range(len(lo)) if region.meets(Box(lo[i], hi[i]))]
                flat[child] = float(trial.nodes[child].size * len(some))
                if some and policy.applicable(trial.nodes[child].size):
                    sides[child] = (lo[some], hi[some])
        found = axis_splits(trial, inner, sides, policy) if sides else {}
        for n, below in children.items():
            total = sum(min([flat[c], *[s.cost for s in found.get(c, [])]]) for c in below)
            worth[n].append((total, rank))
    return {n: [chosen[n][rank] for _, rank in sorted(worth[n])] for n in chosen}


def two_tier(df: DataFrame, dims: list[str], past: Workload, delta, b_min: int, coarse_blocks: int = 64, policy: SplitPolicy | None = None, coarse_rows: int = SAMPLE_ROWS, share: float = 1.0) -> Layout:
    """The drift layout of very large tables: a coarse tree from a small sample, its leaves grown in parallel.

    Leaves of the coarse tree hold about ``coarse_blocks`` blocks.  A larger
    sample (``share`` of all rows) is dealt by coarse leaf and each leaf is grown
    where its rows are; only the splits come back (bounded by the number of
    partitions) and are grafted onto the coarse tree.
    """
    sample = Sample(df, dims, coarse_rows)
    if isinstance(delta, str):
        delta = estimate_delta(past, sample.domain)
    coarse = refine(drift(sample, past, delta, b_min * coarse_blocks, policy), sample, b_min * coarse_blocks)
    tree, domain = coarse.tree, sample.domain
    wide = stretch(past.over(dims), delta, domain)
    fine = replace(policy or SplitPolicy(1), b_min=max(1, round(b_min * share)))
    shared = df.sparkSession.sparkContext.broadcast((tree, wide, fine))

    def label(batches):
        import pyarrow as pa

        for batch in batches:
            x = np.column_stack([c.to_numpy(zero_copy_only=False) for c in batch.columns])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(shared.value[0].assign(x, at_nodes=True).astype(np.int32))], names=[*dims, "node"])

    def grow_leaf(pdf):
        import base64
        import pickle

        import pandas as pd

        tree, wide, policy = shared.value
        at = int(pdf["node"].iloc[0])
        part = Sample.of(pdf[dims].to_numpy(float), domain)
        part.region = tree.nodes[at].region
        grown = grow(part, wide.take(within(wide, part.region)), policy, "leaf").tree
        splits = [(n.split, n.children, n.size) for n in grown.nodes]
        return pd.DataFrame({"node": [at], "tree": [base64.b64encode(pickle.dumps(splits)).decode()]})

    coded = domain.encode(df).na.drop()
    if share < 1:
        coded = coded.sample(share, seed=42)
    labelled = coded.mapInArrow(label, ", ".join([*[f"`{d}` double" for d in dims], "node int"]))
    for row in labelled.groupBy("node").applyInPandas(grow_leaf, "node int, tree string").collect():
        _graft(tree, row["node"], row["tree"])
    return Layout.of(tree, "drift_two_tier")


def _graft(tree: Tree, at: int, text: str) -> None:
    import base64
    import pickle

    splits = pickle.loads(base64.b64decode(text))  # written by grow_leaf of this very job
    place = {0: at}
    tree.nodes[at].size = splits[0][2]
    for i, (split, children, _) in enumerate(splits):
        if split is not None:
            for old, new in zip(children, tree.split(place[i], split), strict=True):
                place[old] = new


# --- methods ------------------------------------------------------------------

def drift(sample: Sample, past: Workload, delta, b_min: int, policy: SplitPolicy | None = None, name: str = "drift") -> Layout:
    """The drift layout: grown for the past stretched by ``delta`` ('estimate': taken from the log)."""
    if isinstance(delta, str):
        delta = estimate_delta(past, sample.domain)
    policy = replace(policy or SplitPolicy(1), b_min=sample.block(b_min))
    wide = stretch(past.over(sample.domain.dims), delta, sample.domain)
    return grow(sample, wide, policy, name)


def query_edge(sample: Sample, past: Workload, b_min: int, levels: int | None = None) -> Layout:
    """Greedy cuts at the edges of past queries only."""
    return grow(sample, past, SplitPolicy(sample.block(b_min), candidates=("edges",), grouped_when="never", levels=levels), "query_edge")


def refine(layout: Layout, sample: Sample, b_min: int, levels: int | None = None, name: str | None = None) -> Layout:
    """Median cuts, round robin over the dimensions, until leaves are under twice the least size.

    A cut that would starve a child (ties) gives way to the next dimension.
    Regions with holes hand the holes to both children.
    """
    tree, least = layout.tree, sample.block(b_min)
    stats = sample.start()[1]
    stats.tree = tree
    if isinstance(stats, LocalStats):
        stats.place(tree)
    d = len(sample.domain.dims)
    turn = {i: n.depth % d if layout.name != "kd_median" else 0 for i, n in enumerate(tree.nodes) if not n.children and n.size >= 2 * least}
    if layout.name != "kd_median":
        turn = dict.fromkeys(turn, 0)
    depth = 0
    while turn and (levels is None or depth < levels):
        depth += 1
        chosen, open_ = {}, dict(turn)
        for some in stats.rounds(d):
            asked = {n: [(first + i) % d for i in some] for n, first in open_.items()}
            medians = stats.medians(list(asked), asked) if asked else {}
            # rows below the lower median go left, or those up to it
            cuts = {n: [np.array([medians[n][k], np.nextafter(medians[n][k], np.inf)] if k in ks else []) for k in range(d)] for n, ks in asked.items()}
            left = stats.cut_counts(cuts) if asked else {}
            for n, ks in asked.items():
                size = tree.nodes[n].size
                for k in ks:
                    options = [(abs(size - 2 * int(rows)), float(cut), int(rows)) for rows, cut in zip(left[n][k], cuts[n][k], strict=True) if least <= rows <= size - least]
                    if options:
                        chosen[n] = k, *min(options)[1:]
                        del open_[n]
                        break
        following, done = {}, [n for n in turn if n in chosen]
        for n in done:
            k, cut, rows = chosen[n]
            for child in tree.split(n, _axis(k, cut, rows, tree.nodes[n].size)):
                if tree.nodes[child].size >= 2 * least:
                    following[child] = (k + 1) % d
        stats.settle(done, following)
        turn = following
    return Layout.of(tree, name or f"{layout.name}_refined")


def _axis(dim, cut, rows, size):
    from .tree import Split

    return Split("axis", 0.0, dim=dim, cut=cut, sizes=[rows, size - rows])


def unsplit(sample: Sample, name: str = "none") -> Layout:
    """One partition: the full scan."""
    return Layout.of(Tree(sample.domain, sample.rows), name)


def kd_median(sample: Sample, b_min: int, levels: int | None = None) -> Layout:
    """Median tree: round-robin dimension, median cut, whatever the queries."""
    return refine(unsplit(sample, "kd_median"), sample, b_min, levels, "kd_median")


def str_pack(sample: Sample, b_min: int) -> Layout:
    """Sort-tile packing as a tree: each dimension in turn cut into slabs of equally many rows, all nodes of a dimension in one request."""
    tree, stats = sample.start()
    least, d = sample.block(b_min), len(sample.domain.dims)
    todo = {0: max(1, int(sample.rows / (1.25 * least)))}  # node -> tiles; room for ties
    for dim in range(d):
        slabs = {n: max(1, round(tiles ** (1 / (d - dim)))) for n, tiles in todo.items() if tiles > 1}
        ranks = {n: [tree.nodes[n].size * i // k for i in range(1, k)] for n, k in slabs.items() if k > 1}
        values = stats.ranked(ranks, dim) if ranks else {}
        cuts = {n: [np.unique(v) if k == dim else np.zeros(0) for k in range(d)] for n, v in values.items()}
        below = stats.cut_counts(cuts) if cuts else {}
        following = {n: tiles for n, tiles in todo.items() if n not in cuts}
        for n in cuts:
            # a slab that ties make too small joins the next one
            size, kept, last = tree.nodes[n].size, [], 0
            for cut, rows in zip(cuts[n][dim], below[n][dim], strict=True):
                if rows - last >= least and size - rows >= least:
                    kept.append((float(cut), int(rows)))
                    last = rows
            for node, rows in _slabs(tree, n, dim, kept, size):
                following[node] = max(1, round(todo[n] * rows / max(size, 1)))
        stats.settle_all()
        todo = following
    return Layout.of(tree, "str_pack")


def _slabs(tree: Tree, n: int, dim: int, cuts: list[tuple[float, int]], size: int, base: int = 0):
    """Cut a node at several places, halving the list of cuts, so that the tree stays flat: the new leaves and their rows."""
    if not cuts:
        return [(n, size)]
    mid = len(cuts) // 2
    cut, rows = cuts[mid][0], cuts[mid][1] - base
    left, right = tree.split(n, _axis(dim, cut, rows, size))
    return _slabs(tree, left, dim, cuts[:mid], rows, base) + _slabs(tree, right, dim, cuts[mid + 1:], size - rows, base + rows)


METHODS = ("kd_median", "query_edge", "drift")


def build(method: str, sample: Sample, past: Workload, b_min: int, delta=0.01, policy: SplitPolicy | None = None) -> Layout:
    """Any method by name."""
    if method == "drift":
        return drift(sample, past, delta, b_min, policy)
    if method == "drift_est":
        return drift(sample, past, "estimate", b_min, policy, "drift_est")
    if method == "drift_refined":
        return refine(drift(sample, past, delta, b_min, policy), sample, b_min)
    if method == "query_edge":
        return query_edge(sample, past, b_min)
    if method == "kd_median":
        return kd_median(sample, b_min)
    if method == "str_pack":
        return str_pack(sample, b_min)
    if method == "none":
        return unsplit(sample)
    raise ValueError(f"unknown method {method}")


def should_rebuild(log: Workload, domain: Domain, built_delta: float) -> bool:
    """Has the log drifted beyond what the layout was built for?"""
    return estimate_delta(log, domain) > built_delta
