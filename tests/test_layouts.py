"""Worked examples and invariants of construction, cost and plugins."""

import numpy as np
import pytest

from drift_layout import distance
from drift_layout import workload as wl
from drift_layout.domain import Domain
from drift_layout.geometry import Box
from drift_layout.operators import copies, cost, descriptor
from drift_layout.plans import builder
from drift_layout.plans.splits import SplitPolicy, axis_splits, grouped_splits
from drift_layout.plans.tree import Layout, Split


def line(n=100):
    return builder.Sample.of(np.arange(n, dtype=float)[:, None], Domain(["x"], np.array([0.0]), np.array([n - 1.0])))


def queries(*pairs):
    return wl.Workload(["x"], np.array([[p[0]] for p in pairs], float), np.array([[p[1]] for p in pairs], float))


def raw(n):
    return Domain(["x"], np.array([0.0]), np.array([float(n)]))


def test_gap():
    assert distance.query_gap([10, 0], [20, 5], [12, 1], [19, 9]) == 4


def test_bottleneck_examples():
    wide = Domain(["x"], np.array([0.0]), np.array([100.0]))
    assert distance.bottleneck(queries((0, 2), (10, 12)), queries((11, 13), (1, 4)), wide) * 100 == pytest.approx(2)
    # nearest first would end at nine
    assert distance.bottleneck(queries((0, 1), (3, 4)), queries((2, 3), (9, 10)), wide) * 100 == pytest.approx(6)


def test_similar_needs_a_multiple():
    with pytest.raises(ValueError):
        distance.similar(queries((0, 1), (2, 3)), queries((0, 1)), 1.0, raw(10))


def test_matching_against_permutations():
    from itertools import permutations

    rng = np.random.default_rng(1)
    for _ in range(40):
        allowed = rng.random((5, 5)) < 0.4
        want = any(all(allowed[i, p[i]] for i in range(5)) for p in permutations(range(5)))
        assert (distance.matching(allowed, 1) is not None) == want


def test_odd_log_drops_the_oldest():
    log = wl.as_log(queries((90, 95), (0, 2), (10, 12), (11, 13), (1, 4)))
    assert distance.estimate_delta(log, Domain(["x"], np.array([0.0]), np.array([100.0]))) == pytest.approx(0.02)


def test_expansion_takes_in_ties():
    sample = line(10)
    tree, stats = sample.start()
    (f, lo, hi), = stats.reach({0: (np.array([[5.0]]), np.array([[1.0]]))}, 4)[0]
    assert f == 2 and (lo[0], hi[0]) == (3, 7)


def test_grouped_beats_axis_at_the_root():
    sample = line()
    tree, stats = sample.start()
    lo, hi = queries((20, 39), (60, 79)).half_open
    policy = SplitPolicy(10)
    axis = axis_splits(tree, stats, {0: (lo, hi)}, policy)[0][0]
    group = grouped_splits(tree, stats, {0: (lo, hi)}, policy)[0]
    assert (axis.cost, axis.cut) == (100, np.nextafter(39, 40)) or (axis.cost, axis.cut) == (100, 40)
    assert group.cost == 40 and group.sizes == [20, 20, 60]


def test_drifted_query_costs_less_than_with_cuts_at_past_edges():
    sample, past, future = line(), queries((20, 39)), queries((19, 40))
    edge = builder.query_edge(sample, past, 10)
    assert sorted(edge.rows.tolist()) == [20, 20, 60] and cost.mean_cost(edge, future) == 100
    ours = builder.drift(sample, past, 1 / 99, 10)
    assert cost.mean_cost(ours, future) == 22
    assert cost.floor_of_matrix(sample.x, future, ["x"]).tolist() == [22]


def test_axis_beats_grouped_where_boxes_overlap():
    x = np.array([[i, j] for i in range(20) for j in range(20)], float)
    sample = builder.Sample.of(x, Domain(["x", "y"], np.zeros(2), np.full(2, 19.0)))
    tree, stats = sample.start()
    w = wl.Workload(["x", "y"], np.array([[0, 0], [8, 8]]), np.array([[11, 11], [19, 19]]))
    assert grouped_splits(tree, stats, {0: w.half_open}, SplitPolicy(100))[0] is None
    best = axis_splits(tree, stats, {0: w.half_open}, SplitPolicy(100))[0][0]
    assert best.cost == 640 and sorted(best.sizes) == [160, 240]


def halves_of_a_line():
    sample = line()
    tree, stats = sample.start()
    tree.split(0, Split("axis", 0, 0, 50.0, sizes=[50, 50]))
    return sample, Layout.of(tree)


def test_copies_example():
    _, layout = halves_of_a_line()
    w = queries((40, 59), (45, 54))
    current, sizes, contains = cost.query_costs(layout, w), np.array([20, 10]), copies.containment(w)
    assert current.tolist() == [100, 100]
    assert copies.gains(current, sizes, contains).tolist() == [8, 9]
    assert copies.gains(np.array([100, 10.0]), sizes, contains)[0] == 3.5
    assert copies.gains(np.array([100, 10.0]), sizes, contains, clamp=True)[0] == 4
    assert copies.choose(current, sizes, contains, 30)[1].tolist() == [20, 10]
    picks, final = copies.choose(current, sizes, contains, 20)
    assert picks == [1] and final.tolist() == [100, 10]


def test_descriptor_memory():
    assert cost.descriptor_bytes(2, 3) == 96 and cost.descriptor_bytes(8, 3) == 384


@pytest.fixture(scope="module")
def plane():
    rng = np.random.default_rng(3)
    x = np.column_stack([rng.integers(0, 60, 4000), np.round(rng.exponential(10, 4000), 1)]).astype(float)
    return builder.Sample.of(x, Domain(["a", "b"], x.min(0), x.max(0)))


METHODS = ("none", "kd_median", "query_edge", "drift", "drift_est", "drift_refined", "str_pack")


@pytest.mark.parametrize("method", METHODS)
def test_invariants(plane, method):
    b_min = 40
    past = wl.as_log(wl.uniform(plane.domain, 30, 0.2, 5))
    layout = builder.build(method, plane, past, b_min, 0.02)
    assert layout.rows.sum() == 4000
    part = layout.tree.assign(plane.x)
    held = np.zeros(4000, int)
    for i, region in enumerate(layout.regions):
        hit = region.contains(plane.x)
        held += hit
        assert (part[hit] == i).all() and hit.sum() == layout.rows[i]
    assert (held == 1).all()
    assert layout.rows.min() >= b_min
    future = wl.drifted(past, 0.02, plane.domain, 2, 6)
    costs, floor = cost.query_costs(layout, future), cost.floor_of_matrix(plane.x, future, ["a", "b"])
    assert (floor <= costs).all() and (costs <= 4000).all()
    # a wider query never reads less
    wide = wl.stretch(future, 0.05, plane.domain)
    assert (costs <= cost.query_costs(layout, wide)).all()
    # the stretched workload is the worst case
    worst = cost.worst_case(layout, past, 0.02)
    for k in (1, 2, 3):
        for seed in range(5):
            assert cost.mean_cost(layout, wl.drifted(past, 0.02, plane.domain, k, seed)) <= worst + 1e-9
    # fine boxes never add cost
    before = cost.query_costs(layout, future)
    descriptor.attach_local(layout, plane.x, 3)
    after = cost.query_costs(layout, future)
    assert (after <= before).all() and (floor <= after).all()
    # nor do copies, within their budget
    layout.fine = None
    wide = wl.stretch(past, 0.02, plane.domain)
    copies.select(layout, wide, cost.floor_of_matrix(plane.x, wide, ["a", "b"]), 0.2)
    assert copies.space_used(layout) <= 0.2
    assert (cost.query_costs(layout, future) <= before).all()


def test_growth_only_helps_its_own_workload(plane):
    past = wl.uniform(plane.domain, 20, 0.2, 8)
    layout = builder.drift(plane, past, 0.01, 40)
    wide = wl.stretch(past, 0.01, plane.domain)
    assert cost.workload_cost(layout, wide) < 4000 * 20
    for n in layout.tree.nodes:
        if n.split is not None:
            met = len(wl.within(wide, n.region))
            assert n.split.cost < n.size * met
            if n.split.kind == "group":
                assert not len(wl.within(wide, layout.tree.nodes[n.children[-1]].region))


def test_median_tree_ignores_the_workload(plane):
    assert builder.kd_median(plane, 40).rows.tolist() == builder.build("kd_median", plane, wl.uniform(plane.domain, 5, 0.5, 1), 40).rows.tolist()


def test_median_tree_leaves_without_ties():
    rng = np.random.default_rng(0)
    x = rng.random((1000, 3))
    layout = builder.kd_median(builder.Sample.of(x, Domain(list("abc"), x.min(0), x.max(0))), 30)
    assert layout.rows.min() >= 30 and layout.rows.max() < 60


def test_ties_and_constants():
    x = np.ones((500, 2))
    sample = builder.Sample.of(x, Domain(["a", "b"], x.min(0), x.max(0)))
    for method in METHODS:
        layout = builder.build(method, sample, wl.as_log(wl.Workload(["a", "b"], [[0, 0]] * 4, [[1, 1]] * 4)), 10)
        assert layout.rows.tolist() == [500]


def test_generated_futures_are_similar_and_no_closer(plane):
    past = wl.uniform(plane.domain, 25, 0.1, 2)
    future = wl.drifted(past, 0.03, plane.domain, 2, 3)
    assert distance.similar(past, future, 0.03, plane.domain)
    least = distance.bottleneck(past, future, plane.domain)
    assert least <= 0.03 and not distance.similar(past, future, least * 0.999, plane.domain)
    assert distance.similar(past, wl.stretch(past, 0.03, plane.domain), 0.03 + 1e-12, plane.domain)


def test_no_drift_stretches_nothing(plane):
    past = wl.uniform(plane.domain, 10, 0.1, 2)
    wide = wl.stretch(past, 0.0, plane.domain)
    assert (wide.lo == past.lo).all() and (wide.hi == past.hi).all()


def test_generators(plane):
    d = plane.domain
    for w in (wl.uniform(d, 40, 0.1, 1), wl.skewed(d, 40, 0.1, 5, 0.1, "centre", 1), wl.skewed(d, 40, 0.1, 5, 0.1, "width", 1)):
        assert (w.lo <= w.hi).all() and (w.lo >= d.lo).all() and (w.hi <= d.hi).all() and ((w.hi - w.lo) <= 0.1 * d.length + 1e-9).all()
    future = wl.uniform(d, 40, 0.1, 1)
    mixed = wl.contaminate(future, 0.25, d, 0.1, 4)
    assert (mixed.lo != future.lo).any(axis=1).sum() == 10
    assert (wl.uniform(d, 40, 0.1, 1).lo == future.lo).all()


def test_policy_readings():
    p = SplitPolicy(100, alpha=4)
    assert p.applicable(199) == [] and p.applicable(399) == ["axis"] and p.applicable(400) == ["axis", "grouped"]
    assert SplitPolicy(100, alpha=4, grouped_when="at_most").applicable(401) == ["axis"]


def test_merged_groups_need_no_failure():
    x = np.array([[i, j] for i in range(40) for j in range(40)], float)
    sample = builder.Sample.of(x, Domain(["x", "y"], np.zeros(2), np.full(2, 39.0)))
    tree, stats = sample.start()
    # two L-shaped groups whose boxes overlap although no queries of different groups do
    w = wl.Workload(["x", "y"], np.array([[0, 0], [0, 0], [5, 5]]), np.array([[2, 12], [12, 2], [12, 12]]))
    assert grouped_splits(tree, stats, {0: w.half_open}, SplitPolicy(10))[0] is None
    merged = grouped_splits(tree, stats, {0: w.half_open}, SplitPolicy(10, merge="fixpoint"))[0]
    assert merged.sizes == [169, 1600 - 169]


def test_box_of_workload_is_closed():
    assert Box.closed([0], [1]).hi[0] > 1


def test_statistics_in_memory_equal_plain_ones():
    """Counts and reach by ordered columns and bounds against whole passes, with ties, flat boxes and nodes smaller than the reach."""
    from drift_layout.plans.stats import LocalStats, scaled_distance
    from drift_layout.plans.tree import Tree

    rng = np.random.default_rng(6)
    for n, dims, k in ((20_000, 3, 40), (20_000, 1, 300), (500, 2, 40), (30, 2, 40), (40, 2, 40)):
        x = np.round(rng.normal(0, 50, (n, dims)), 0)
        stats = LocalStats(x, Tree(Domain([f"d{i}" for i in range(dims)], x.min(axis=0), x.max(axis=0)), n))
        centres, radii = rng.normal(0, 60, (25, dims)), np.abs(rng.normal(0, 8, (25, dims)))
        radii[::5, 0] = 0
        lo, hi = np.round(centres - radii), np.round(centres + radii)
        assert stats.box_counts({0: (lo, hi)})[0].tolist() == [int(((x >= a) & (x < b)).all(axis=1).sum()) for a, b in zip(lo, hi, strict=True)]
        for (least, low, high), c, r in zip(stats.reach({0: (centres, radii)}, k)[0], centres, radii, strict=True):
            far = scaled_distance(x, c, r, stats.floor)
            if n < k:
                assert least == np.inf
                continue
            assert least == np.sort(far)[k - 1]
            assert (low == x[far <= least].min(axis=0)).all() and (high == x[far <= least].max(axis=0)).all()


def test_hopeless_groups_ask_for_little(monkeypatch):
    """A grouped split that cannot hold is given up before all of its boxes have grown."""
    from drift_layout.plans.stats import LocalStats

    asked = []
    reach = LocalStats.reach
    monkeypatch.setattr(LocalStats, "reach", lambda self, wanted, k: asked.append(sum(len(c) for c, _ in wanted.values())) or reach(self, wanted, k))

    def split(apart, n, merge="fail"):
        tree, stats = line(1000).start()
        w = queries(*[(apart * i, apart * i) for i in range(n)])
        asked.clear()
        return grouped_splits(tree, stats, {0: w.half_open}, SplitPolicy(20, merge=merge))[0], sum(asked)

    assert split(10, 100) == (None, 0)  # more boxes of the least size than rows
    found, n = split(2, 40)  # neighbours that collide as soon as they grow
    assert found is None and 0 < n < 40
    found, n = split(50, 10)
    assert len(found.lo) == 10 and n == 10
    assert split(2, 40, "fixpoint")[0] is not None  # colliding boxes are merged there
