"""Routing tables, triggers and budgets by hand-made examples."""

import pytest

from hotcell.functions.masks import mask_of
from hotcell.operators.merger import mergeable, should_merge, victims
from hotcell.operators.router import choose, route

A, B, C = mask_of([0, 1, 2]), mask_of([0, 1, 2, 3, 4]), mask_of([5, 6, 7])
FILES = {A: 1, B: 2, C: 3}


@pytest.mark.parametrize("query,want", [
    ([0, 1, 2], [("exact", A, A)]),
    ([0, 1, 2, 3, 4], [("exact", B, B)]),
    ([0, 2], [("superset", A, mask_of([0, 2]))]),
    ([0, 3, 4], [("superset", B, mask_of([0, 3, 4]))]),
    ([0, 1, 2, 8], [("subset", A, A), ("individual", 0, 1 << 8)]),
    (list(range(8)), [("subset", B, B), ("subset", C, C)]),
    ([8, 9], [("individual", 0, 1 << 8), ("individual", 0, 1 << 9)]),
    ([4, 5], [("individual", 0, 1 << 4), ("individual", 0, 1 << 5)]),
])
def test_precedence(query, want):
    assert choose(mask_of(query), FILES) == want


def test_route_is_a_partition_and_goes_cell_by_cell():
    directory = {A: {(1, 0): "a"}, B: {(1, 0): "b", (1, 1): "b"}}
    need = {(1, 0): A, (1, 1): A, (1, 2): A}
    got = route(need, directory, {A: 1, B: 2})
    assert [(r.cell, r.kind, r.source) for r in got if r.source] == [((1, 0), "exact", A), ((1, 1), "superset", B)]
    for cell, mask in need.items():
        own = [r.mask for r in got if r.cell == cell]
        assert sum(own) == mask and all(x & y == 0 for i, x in enumerate(own) for y in own[:i])
    assert {r.kind for r in route(need, directory, {A: 1, B: 2}, coverage="all")} == {"individual"}


def test_overlap_option():
    assert choose(mask_of([2, 5, 6]), FILES, allow_overlap=True)[0][0] == "overlap"


def test_trigger_is_strict_and_needs_three():
    assert [should_merge(n, 3) for n in (1, 2, 3, 4)] == [False, False, True, True]
    assert not should_merge(100, 2)


def test_same_level_rule():
    leaves = {0: {(1, 0): 1, (1, 1): 1}, 1: {(2, 0): 1, (1, 1): 1}, 2: {(1, 0): 1, (1, 1): 1}}
    assert mergeable(leaves, A, [(1, 0), (1, 1), (9, 9)]) == [(1, 1)]


def test_budget_evicts_least_recently_used():
    assert victims({1: (40, 5), 2: (30, 9), 4: (50, 7)}, 100) == [1]
    assert victims({2: (30, 9), 4: (50, 7), 8: (30, 10)}, 100) == [4]
    assert victims({1: (500, 1)}, 100) == [1]
