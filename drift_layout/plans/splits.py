"""Candidate splits of the open nodes of a level: single cuts, and group boxes with a remainder."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

import numpy as np

from ..geometry import Box, meets
from .tree import Split, Tree


@dataclass
class SplitPolicy:
    """Which splits a node of a given size may try.

    ``grouped_when``: 'at_least' and 'at_most' compare the size with
    ``alpha * b_min``; 'always' and 'never' switch the grouped split on or off.
    """

    b_min: int
    alpha: float = 2.0
    grouped_when: str = "at_least"
    candidates: tuple = ("median", "edges")
    axis: bool = True
    merge: str = "fail"
    beam: int = 1
    levels: int | None = None  # depth at which growth ends, if not by size

    def applicable(self, size: int) -> list[str]:
        if size < 2 * self.b_min:
            return []
        bound = self.alpha * self.b_min
        grouped = {"at_least": size >= bound, "at_most": size <= bound, "always": True, "never": False}[self.grouped_when]
        return ["axis"] * self.axis + ["grouped"] * grouped


def components(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Smallest index of each box's group; boxes that overlap, directly or through others, share a group."""
    m = len(lo)
    label = np.arange(m)
    touch = meets(lo[:, None], hi[:, None], lo[None], hi[None])
    while m:
        least = np.where(touch, label[None], m).min(axis=1)
        least = np.minimum(least, label)
        least = least[least]
        if (least == label).all():
            break
        label = least
    return label


def overlapping(lo: np.ndarray, hi: np.ndarray) -> bool:
    pair = meets(lo[:, None], hi[:, None], lo[None], hi[None])
    return bool(pair[~np.eye(len(lo), dtype=bool)].any())


def cut_candidates(box: Box, lo: np.ndarray, hi: np.ndarray, median: np.ndarray | None) -> list[np.ndarray]:
    """Sorted distinct cuts strictly inside the node, by dimension."""
    out = []
    for d in range(len(box.lo)):
        values = np.concatenate([lo[:, d], hi[:, d], [] if median is None else median[d:d + 1]])
        values = values[np.isfinite(values) & (values > box.lo[d]) & (values < box.hi[d])]
        out.append(np.unique(values))
    return out


def told(tree: Tree, n: int, sides: tuple, *more) -> bytes:
    """All that the best splits of a node hang on, besides the sample: its region, its queries, and what is told in ``more``."""
    region = tree.nodes[n].region
    held = hashlib.sha256(repr((len(region.holes), len(sides[0]), more)).encode())
    for x in (region.box.lo, region.box.hi, *[side for h in region.holes for side in (h.lo, h.hi)], *sides):
        held.update(np.ascontiguousarray(x).tobytes())
    return held.digest()


def axis_splits(tree: Tree, stats, nodes: dict[int, tuple[np.ndarray, np.ndarray]], policy: SplitPolicy, top: int = 1) -> dict[int, list[Split]]:
    """The ``top`` cheapest feasible cuts of each node, by (cost, dimension, cut); nodes maps to its queries' half-open sides."""
    key = {n: told(tree, n, sides, "axis", policy.b_min, policy.candidates, top) for n, sides in nodes.items()}
    out = {n: stats.known[k] for n, k in key.items() if k in stats.known}
    nodes = {n: sides for n, sides in nodes.items() if n not in out}
    if not nodes:
        return out
    medians = stats.medians(list(nodes)) if "median" in policy.candidates else {}
    edges = "edges" in policy.candidates
    none = np.zeros((0, len(tree.domain.dims)))
    cuts = {n: cut_candidates(tree.nodes[n].region.box, lo if edges else none, hi if edges else none, medians.get(n)) for n, (lo, hi) in nodes.items()}
    left = stats.cut_counts(cuts)
    for n, (lo, hi) in nodes.items():
        size, found = tree.nodes[n].size, []
        for d, c in enumerate(cuts[n]):
            rows = left[n][d]
            ok = (rows >= policy.b_min) & (size - rows >= policy.b_min)
            q_left = np.searchsorted(np.sort(lo[:, d]), c, side="left")
            q_right = len(hi) - np.searchsorted(np.sort(hi[:, d]), c, side="right")
            cost = rows * q_left + (size - rows) * q_right
            found += [(float(cost[i]), d, float(c[i]), int(rows[i])) for i in np.flatnonzero(ok)]
        found.sort()
        out[n] = stats.known[key[n]] = [Split("axis", cost, dim=d, cut=c, sizes=[k, size - k]) for cost, d, c, k in found[:top]]
    return out


def grouped_splits(tree: Tree, stats, nodes: dict[int, tuple[np.ndarray, np.ndarray]], policy: SplitPolicy) -> dict[int, Split | None]:
    """One box for each group of touching queries, and what remains; None where boxes collide or too little remains."""
    todo, out = {}, dict.fromkeys(nodes)
    key = {n: told(tree, n, sides, "grouped", policy.b_min, policy.merge) for n, sides in nodes.items()}
    known = {n: stats.known[k] for n, k in key.items() if k in stats.known}
    nodes = {n: sides for n, sides in nodes.items() if n not in known}
    for n, (lo, hi) in nodes.items():
        box = tree.nodes[n].region.box
        lo, hi = np.maximum(lo, box.lo), np.minimum(hi, box.hi)
        label = components(lo, hi)
        groups = [np.flatnonzero(label == g) for g in np.unique(label)]
        todo[n] = (np.array([lo[g].min(axis=0) for g in groups]), np.array([hi[g].max(axis=0) for g in groups]))
    if policy.merge != "fixpoint":
        # boxes only grow, and those of a split are disjoint: what collides, or would leave too little, stays so
        todo = {n: (lo, hi) for n, (lo, hi) in todo.items() if (len(lo) + 1) * policy.b_min <= tree.nodes[n].size and not overlapping(lo, hi)}
    while todo:
        sides = _large_enough(tree, stats, todo, policy)
        again = {}
        for n, (lo, hi, count) in sides.items():
            if overlapping(lo, hi):
                if policy.merge == "fixpoint":
                    label = components(lo, hi)
                    groups = [np.flatnonzero(label == g) for g in np.unique(label)]
                    again[n] = (np.array([lo[g].min(axis=0) for g in groups]), np.array([hi[g].max(axis=0) for g in groups]))
                continue
            size = tree.nodes[n].size
            rest = size - int(count.sum())
            if (count < policy.b_min).any() or rest < policy.b_min:
                continue
            q_lo, q_hi = nodes[n]
            per = meets(q_lo[:, None], q_hi[:, None], lo[None], hi[None]).sum(axis=0)
            out[n] = Split("group", float((count * per).sum()), lo=lo, hi=hi, sizes=[*count.tolist(), rest])
        todo = again
    stats.known.update({key[n]: out[n] for n in nodes})
    return out | known


def _collisions_first(boxes, small: np.ndarray, factor: np.ndarray, parent: Box) -> np.ndarray:
    """Places in ``small``, beginning with the two boxes that should overlap most once grown by ``factor``: where any two do, there is no split."""
    lo, hi = boxes[0].copy(), boxes[1].copy()
    mid, out = (lo[small] + hi[small]) / 2, (hi[small] - lo[small]) / 2 * np.maximum(factor, 1.0)[:, None]
    lo[small], hi[small] = np.maximum(mid - out, parent.lo), np.minimum(mid + out, parent.hi)
    side = np.maximum(hi - lo, 1e-300)
    depth = ((np.minimum(hi[:, None], hi[None]) - np.maximum(lo[:, None], lo[None])) / np.minimum(side[:, None], side[None])).min(axis=-1)
    np.fill_diagonal(depth, -np.inf)
    depth = depth[small]
    most = depth.max(axis=1)
    order = np.argsort(-most, kind="stable")
    partner = np.flatnonzero(small == depth[order[0]].argmax())  # none, if that box does not grow
    return np.array([order[0], *[i for i in partner if i != order[0]], *[i for i in order[1:] if i not in partner]], int)


def _large_enough(tree: Tree, stats, boxes, policy):
    """(lo, hi, rows) with the boxes that hold too few rows grown to ``b_min`` rows inside their node."""
    counts = stats.box_counts(boxes)
    if policy.merge != "fixpoint":
        boxes = {n: b for n, b in boxes.items() if np.maximum(counts[n], policy.b_min).sum() + policy.b_min <= tree.nodes[n].size}
    wanted, which = {}, {}
    for n, (lo, hi) in boxes.items():
        small = np.flatnonzero(counts[n] < policy.b_min)
        if len(small):
            which[n] = small
            wanted[n] = ((lo[small] + hi[small]) / 2, (hi[small] - lo[small]) / 2)
    if wanted:
        boxes = {n: (lo.copy(), hi.copy()) for n, (lo, hi) in boxes.items()}
        left = {n: np.arange(len(small)) for n, small in which.items()}
        first = stats.at_once
        if policy.merge != "fixpoint" and stats.at_once:
            left = {n: _collisions_first(boxes[n], small, stats.likely(n, *wanted[n], policy.b_min), tree.nodes[n].region.box) for n, small in which.items()}
            first = 2
        while left:
            some = {n: at[:first] for n, at in left.items()}
            first = stats.at_once
            left = {n: at[len(some[n]):] for n, at in left.items() if len(at) > len(some[n])}
            reach = stats.reach({n: (wanted[n][0][at], wanted[n][1][at]) for n, at in some.items()}, policy.b_min)
            for n, at in some.items():
                parent, (lo, hi) = tree.nodes[n].region.box, boxes[n]
                for i, c, r, (f, low, high) in zip(which[n][at], wanted[n][0][at], wanted[n][1][at], reach[n], strict=True):
                    if np.isfinite(f):
                        # rows at the very rim belong: faces go out to them, whatever rounding says
                        a, b = np.minimum(c - f * r, low), np.maximum(c + f * r, np.nextafter(high, np.inf))
                        lo[i] = np.maximum(np.minimum(a, lo[i]), parent.lo)
                        hi[i] = np.minimum(np.maximum(b, hi[i]), parent.hi)
                if policy.merge != "fixpoint" and overlapping(lo, hi):
                    left.pop(n, None)
                    del boxes[n], which[n]
        if which:
            counts = counts | stats.box_counts({n: boxes[n] for n in which})
    return {n: (*boxes[n], counts[n]) for n in boxes}
