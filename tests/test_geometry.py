import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from drift_layout.geometry import Box, Region, centre, covers, enlarge, mbr, meets, radius, region_meets, subtract


def test_touching_faces_do_not_meet():
    assert not meets([0, 0], [1, 1], [1, 0], [2, 1])
    assert meets([0, 0], [1, 1], [0.5, 0.5], [2, 2])


def test_closed_boxes_that_share_a_value_meet():
    a, b = Box.closed([10, 0.02], [20, 0.05]), Box.closed([20, 0.05], [30, 0.07])
    assert meets(a.lo, a.hi, b.lo, b.hi)


def test_covers_and_mbr():
    assert covers([0], [10], [2], [3]) and not covers([2], [3], [0], [10])
    box = mbr(np.array([[0, 5], [2, 1]]), np.array([[1, 6], [9, 4]]))
    assert box.lo.tolist() == [0, 1] and box.hi.tolist() == [9, 6]


def test_enlarge_keeps_the_centre():
    box = enlarge(Box([4], [6]), 2)
    assert (box.lo[0], box.hi[0]) == (3, 7) and centre(box)[0] == 5 and radius(box)[0] == 2


def test_region_with_two_holes_that_cover_only_together():
    box = Box([0, 0], [10, 10])
    holes = [Box([2, 0], [4, 10]), Box([4, 0], [6, 10])]
    assert not region_meets(Box([3, 1], [5, 2]), box, holes)
    assert region_meets(Box([3, 1], [6.5, 2]), box, holes)
    assert not region_meets(Box([20, 1], [25, 2]), box, holes)


_box = st.tuples(st.integers(0, 8), st.integers(1, 4), st.integers(0, 8), st.integers(1, 4)).map(lambda t: Box([t[0], t[2]], [t[0] + t[1], t[2] + t[3]]))


@settings(max_examples=150, deadline=None)
@given(_box, _box)
def test_subtract_is_exact_and_disjoint(a, b):
    pieces = subtract(a, b)
    for x in range(13):
        for y in range(13):
            p = np.array([x + 0.5, y + 0.5])
            held = [bool(Region(q).contains(p)) for q in pieces]
            assert sum(held) == int(bool(Region(a).contains(p)) and not bool(Region(b).contains(p)))


@settings(max_examples=100, deadline=None)
@given(_box, st.lists(_box, max_size=4))
def test_region_meets_equals_brute_force(q, holes):
    box = Box([0, 0], [10, 10])
    points = np.array([[x + 0.5, y + 0.5] for x in range(10) for y in range(10)])
    hit = Region(q).contains(points) & Region(box, holes).contains(points)
    assert region_meets(q, box, holes) == bool(hit.any())
