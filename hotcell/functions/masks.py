"""Combinations of datasets as bit masks."""

from __future__ import annotations

from collections.abc import Iterable
from itertools import combinations


def mask_of(datasets: Iterable[int]) -> int:
    out = 0
    for d in datasets:
        if d < 0:
            raise ValueError(f"dataset id {d}")
        out |= 1 << d
    return out


def members(mask: int) -> list[int]:
    return [k for k in range(mask.bit_length()) if mask >> k & 1]


def all_combinations(n: int, m: int) -> list[int]:
    """Masks of all subsets of size m, in lexicographic order of their members."""
    return [mask_of(c) for c in combinations(range(n), m)]
