"""Fixed workloads and layouts, the same in the engine and in SQL."""

from __future__ import annotations

import numpy as np

from .domain import Domain
from .workload import Workload

# Boxes as (first dimension from, to, second dimension from, to), all closed.
FW1 = ((50, 250, 5000, 15000), (400, 560, 20000, 32000), (700, 900, 60000, 72000), (1000, 1150, 10000, 22000), (1300, 1500, 40000, 50000), (1600, 1800, 80000, 92000), (150, 330, 85000, 95000), (1700, 1950, 8000, 18000))
FW2 = ((100, 300, 10000, 20000), (250, 420, 15000, 26000), (400, 520, 24000, 34000), (1200, 1350, 60000, 70000), (1320, 1500, 68000, 80000), (1480, 1600, 75000, 86000), (800, 900, 40000, 50000), (1700, 1900, 5000, 12000))
FW3 = ((0, 1200, 901.82, 62000), (900, 1999, 45000, 104997.88))
FW4 = ((10, 20, 0.02, 0.05), (20, 30, 0.05, 0.07), (25, 25, 0.03, 0.03))
FW5 = (("2024-01-02", "2024-01-06", 0, 20), ("2024-01-05", "2024-01-09", 10, 40), ("2024-01-10", "2024-01-14", 0, 15), ("2024-01-12", "2024-01-13", 5, 30), ("2024-01-16", "2024-01-22", 100, 200), ("2024-01-18", "2024-01-25", 150, 300), ("2024-01-24", "2024-01-28", 50, 90), ("2024-01-01", "2024-01-30", 350, 500))
FW6 = (((0, 2), (10, 12), (30, 34), (50, 55)), ((11, 13), (1, 4), (52, 58), (29, 36)))
FW7 = (((100, 200, 10000, 20000), (900, 1000, 50000, 60000)), ((110, 190, 10500, 21000), (905, 1010, 52000, 60500), (90, 215, 9000, 19500), (880, 1005, 48000, 61000)))
FW9 = ((200, 600, 20000, 50000), (250, 400, 25000, 35000), (900, 1300, 30000, 60000), (1000, 1100, 40000, 50000), (1500, 1900, 60000, 90000), (1600, 1700, 70000, 80000), (100, 500, 70000, 100000), (150, 300, 75000, 85000), (700, 800, 5000, 15000), (1400, 1450, 5000, 15000))
GRID = ((500.0, 1000.0, 1500.0), (27000.0, 53000.0, 79000.0))
FIXED_DOMAIN = ((0.0, 2000.0), (0.0, 110000.0))

PARTS = ["l_partkey", "l_extendedprice"]


def workload(boxes, dims=PARTS) -> Workload:
    """A fixed workload; timestamps become microseconds."""
    lo, hi = [], []
    for b in boxes:
        pairs = [b[i:i + 2] for i in range(0, len(b), 2)]
        lo.append([_number(p[0]) for p in pairs])
        hi.append([_number(p[1]) for p in pairs])
    return Workload(list(dims), np.array(lo), np.array(hi))


def _number(v) -> float:
    return float(np.datetime64(v, "us").astype("int64")) if isinstance(v, str) else float(v)


def fixed_domain() -> Domain:
    return Domain(PARTS, np.array([FIXED_DOMAIN[0][0], FIXED_DOMAIN[1][0]]), np.array([FIXED_DOMAIN[0][1], FIXED_DOMAIN[1][1]]))


def values(boxes, name: str = "q") -> str:
    """The boxes as a SQL relation q(query_id, lo1, hi1, lo2, hi2)."""
    rows = ", ".join("(" + ", ".join([f"CAST({i} AS BIGINT)", *[f"CAST({_number(v)!r} AS DOUBLE)" for v in b]]) + ")" for i, b in enumerate(boxes))
    d = len(boxes[0]) // 2
    return f"{name}(query_id, {', '.join(f'lo{k + 1}, hi{k + 1}' for k in range(d))}) AS (VALUES {rows})"


def grid_tree(df, domain: Domain):
    """The 4 x 4 layout of ``GRID`` over its two dimensions, with true sizes."""
    from .plans.builder import Sample
    from .plans.tree import Layout, Split

    sample = Sample(df, domain.dims, None, domain=domain)
    tree, stats = sample.start()

    def cut(node, dim, at):
        ask = [np.array([at]) if d == dim else np.zeros(0) for d in range(2)]
        k = int(stats.cut_counts({node: ask})[node][dim][0])
        out = tree.split(node, Split("axis", 0.0, dim=dim, cut=at, sizes=[k, tree.nodes[node].size - k]))
        stats.settle([node])
        return out

    def quarters(node, dim):
        a, b, c = GRID[dim]
        left, right = cut(node, dim, b)
        return [*cut(left, dim, a), *cut(right, dim, c)]

    for column in quarters(0, 0):
        quarters(column, 1)
    return Layout.of(tree, "grid")


def boxes_tree(df, domain: Domain, boxes):
    """The layout of disjoint boxes and a remainder, with true sizes."""
    from .plans.builder import Sample
    from .plans.tree import Layout, Split

    sample = Sample(df, domain.dims, None, domain=domain)
    tree, stats = sample.start()
    lo, hi = workload(boxes, domain.dims).half_open
    counts = stats.box_counts({0: (lo, hi)})[0]
    tree.split(0, Split("group", 0.0, lo=lo, hi=hi, sizes=[*counts.tolist(), sample.rows - int(counts.sum())]))
    return Layout.of(tree, "boxes")
