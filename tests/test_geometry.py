"""Boxes, cells, thresholds and masks."""

import math

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from hotcell.functions.geometry import Box, Scheme, Universe, levels_to_converge, needs_refine
from hotcell.functions.masks import all_combinations, mask_of, members

U3 = Universe((0.0, -5.0, 10.0), (100.0, 5.0, 20.0))


def test_convergence_closed_form():
    want = {(64, 1e-2): 1, (64, 1e-3): 2, (64, 1e-4): 2, (64, 1e-6): 3, (8, 1e-2): 2, (8, 1e-3): 3, (8, 1e-4): 4, (8, 1e-6): 6}
    for (ppl, v), levels in want.items():
        assert levels_to_converge(1.0, v, 4.0, ppl) == levels


def test_threshold_is_strict():
    assert not needs_refine(1, 1 / 16, 4.0, 4)  # the ratio is exactly 4
    assert needs_refine(1, 1 / 16 * (1 - 1e-12), 4.0, 4)
    assert needs_refine(8, 0.0, 4.0, 64)


@pytest.mark.parametrize("splits,depth", [(2, 8), (3, 6), (4, 8)])
def test_children_tile_their_parent(splits, depth):
    s = Scheme(U3, splits, depth)
    kids = list(s.children(1, s.ppl - 1))
    assert len(set(kids)) == s.ppl
    assert math.isclose(sum(U3.share(s.bounds(2, c)) for c in kids), s.volume(1))


@settings(max_examples=200, deadline=None)
@given(st.lists(st.floats(0, 1), min_size=6, max_size=6), st.integers(1, 3))
def test_no_cell_between_the_corners_is_missed(u, level):
    s = Scheme(U3, 4)
    at = [lo + x * (hi - lo) for x, lo, hi in zip(u[:3], U3.lo, U3.hi)]
    other = [lo + x * (hi - lo) for x, lo, hi in zip(u[3:], U3.lo, U3.hi)]
    box = Box(tuple(map(min, at, other)), tuple(map(max, at, other)))
    step = s.splits ** (s.depth - level)
    inside = s.pack(level, tuple(s.place(x, a) // step for a, x in enumerate(at)))
    assert inside in set(s.cells(box, level))
    assert s.unpack(level, inside) == tuple(s.place(x, a) // step for a, x in enumerate(at))


def test_box_rejects_nonsense():
    for lo, hi in (((1.0,), (0.0,)), ((math.nan,), (1.0,)), ((0.0, 0.0), (1.0,))):
        with pytest.raises(ValueError):
            Box(lo, hi)
    with pytest.raises(ValueError):
        Scheme(U3, 4, 11)


def test_combination_space():
    assert [len(all_combinations(10, m)) for m in range(1, 10)] == [10, 45, 120, 210, 252, 210, 120, 45, 10]
    assert members(mask_of([7, 2])) == [2, 7]
    assert mask_of([64, 3]).bit_count() == 2
