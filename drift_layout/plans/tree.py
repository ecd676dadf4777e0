"""Partition trees and layouts.

A tree is data: its nodes carry regions and the splits that made them, so a
level of the construction, the row router and the query planner all read the
same structure.  Leaves are numbered depth first; neighbours in space have
neighbouring numbers.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..domain import Domain
from ..geometry import Box, Region, inside, meets


@dataclass
class Split:
    """``axis``: x[dim] < cut goes to the first child.  ``group``: one child a box, the rest to the last."""

    kind: str
    cost: float
    dim: int = -1
    cut: float = np.nan
    lo: np.ndarray | None = None
    hi: np.ndarray | None = None
    sizes: list[int] = field(default_factory=list)


@dataclass
class Node:
    region: Region
    size: int
    split: Split | None = None
    children: list[int] = field(default_factory=list)
    depth: int = 0
    leaf: int = -1


class Tree:
    def __init__(self, domain: Domain, size: int):
        self.domain = domain
        # outer faces are infinite: rows that come later are never without a place
        self.nodes = [Node(Region(Box.everything(len(domain.dims))), int(size))]

    def split(self, at: int, split: Split) -> list[int]:
        """Give node ``at`` children; their numbers."""
        node = self.nodes[at]
        box, holes = node.region.box, node.region.holes
        if split.kind == "axis":
            left, right = Box(box.lo, box.hi.copy()), Box(box.lo.copy(), box.hi)
            left.hi[split.dim] = right.lo[split.dim] = split.cut
            parts = [Region(box, holes).clipped(left), Region(box, holes).clipped(right)]
        else:
            groups = [Box(lo, hi) for lo, hi in zip(split.lo, split.hi, strict=True)]
            parts = [*[Region(g) for g in groups], Region(box, [*holes, *groups])]
        node.split = split
        for part, size in zip(parts, split.sizes, strict=True):
            node.children.append(len(self.nodes))
            self.nodes.append(Node(part, int(size), depth=node.depth + 1))
        return node.children

    def number(self) -> Tree:
        """Number the leaves depth first."""
        count, todo = 0, [0]
        while todo:
            node = self.nodes[todo.pop()]
            if node.children:
                todo += reversed(node.children)
            else:
                node.leaf, count = count, count + 1
        return self

    @property
    def leaves(self) -> list[Node]:
        return sorted((n for n in self.nodes if not n.children), key=lambda n: n.leaf)

    def assign(self, x: np.ndarray, at_nodes: bool = False) -> np.ndarray:
        """Leaf number (or node number) of each row of x; rows with a null are the caller's business."""
        out = np.full(len(x), -1)
        todo = [(0, np.arange(len(x)))]
        while todo:
            at, rows = todo.pop()
            node = self.nodes[at]
            if not len(rows):
                continue
            if not node.children:
                out[rows] = at if at_nodes else node.leaf
            elif node.split.kind == "axis":
                left = x[rows, node.split.dim] < node.split.cut
                todo += [(node.children[0], rows[left]), (node.children[1], rows[~left])]
            else:
                for child, lo, hi in zip(node.children, node.split.lo, node.split.hi, strict=False):
                    hit = inside(x[rows], lo, hi)
                    todo.append((child, rows[hit]))
                    rows = rows[~hit]
                todo.append((node.children[-1], rows))
        return out

    def plan(self, q: Box) -> list[int]:
        """Leaves whose region meets the query."""
        out, todo = [], [0]
        while todo:
            node = self.nodes[todo.pop()]
            if not bool(meets(q.lo, q.hi, node.region.box.lo, node.region.box.hi)):
                continue
            if node.children:
                todo += node.children
            elif node.region.meets(q):
                out.append(node.leaf)
        return sorted(out)


@dataclass
class Copy:
    """A redundant extra partition."""

    box: Box
    rows: int
    query: int


@dataclass
class Layout:
    """What cost, router and plugins take: regions with sizes, with or without a tree."""

    domain: Domain
    regions: list[Region]
    rows: np.ndarray
    tree: Tree | None = None
    name: str = "layout"
    fine: list[tuple[np.ndarray, np.ndarray]] | None = None  # boxes of each partition
    copies: list[Copy] = field(default_factory=list)
    row_bytes: float = 1.0
    batches: list[str] = field(default_factory=list)  # named batches that were appended
    schema: str | None = None  # of the stored rows, as JSON

    @property
    def dims(self) -> list[str]:
        return self.domain.dims

    @property
    def total(self) -> int:
        return int(self.rows.sum())

    @classmethod
    def of(cls, tree: Tree, name: str = "layout") -> Layout:
        leaves = tree.number().leaves
        return cls(tree.domain, [n.region for n in leaves], np.array([n.size for n in leaves], np.int64), tree, name)

    def resized(self, counts: dict[int, int]) -> Layout:
        """With measured sizes in place of the sample's estimates."""
        self.rows = np.array([counts.get(i, 0) for i in range(len(self.regions))], np.int64)
        return self

    def touched(self, q: Box) -> list[int]:
        """Partitions a query must read, before copies: region test, then fine boxes."""
        ids = self.tree.plan(q) if self.tree is not None else [i for i, r in enumerate(self.regions) if r.meets(q)]
        if self.fine is not None:
            ids = [i for i in ids if bool(meets(q.lo, q.hi, *self.fine[i]).any())]
        return ids

    def copy_number(self, q: Box) -> int | None:
        """Number of the smallest copy that contains the query."""
        held = [i for i, c in enumerate(self.copies) if (c.box.lo <= q.lo).all() and (q.hi <= c.box.hi).all()]
        return min(held, key=lambda i: (self.copies[i].rows, self.copies[i].query), default=None)

    def copy_for(self, q: Box) -> Copy | None:
        """Smallest copy that contains the query."""
        i = self.copy_number(q)
        return None if i is None else self.copies[i]
