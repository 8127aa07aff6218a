"""Boxes, the universe and the multiway space tree: arithmetic on the driver and the same arithmetic as columns.

A coordinate is placed once, at the depth cap; the cell of any level is an integer division of that place, so parents and
children agree for every number of splits, and placing is monotone, so that no cell between two corners is missed.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column
from pyspark.sql import functions as F

Cell = tuple[int, int]  # (level, packed coordinates)


@dataclass(frozen=True)
class Box:
    """A closed box: touching counts as intersecting."""

    lo: tuple[float, ...]
    hi: tuple[float, ...]

    def __post_init__(self):
        if len(self.lo) != len(self.hi):
            raise ValueError("corners of different dimensions")
        if any(math.isnan(a) or math.isnan(b) or a > b for a, b in zip(self.lo, self.hi, strict=True)):
            raise ValueError(f"not a box: {self.lo} to {self.hi}")

    def meets(self, other: Box) -> bool:
        return all(a <= d and c <= b for a, b, c, d in zip(self.lo, self.hi, other.lo, other.hi, strict=True))

    def widened(self, by: tuple[float, ...]) -> Box:
        """Grown by a half-extent on each side, a few steps of rounding more, so that no boundary object is lost."""
        down = lambda x: math.nextafter(math.nextafter(x, -math.inf), -math.inf)
        up = lambda x: math.nextafter(math.nextafter(x, math.inf), math.inf)
        return Box(tuple(down(a - e) for a, e in zip(self.lo, by, strict=True)), tuple(up(b + e) for b, e in zip(self.hi, by, strict=True)))


@dataclass(frozen=True)
class Universe:
    lo: tuple[float, ...]
    hi: tuple[float, ...]

    @property
    def dims(self) -> int:
        return len(self.lo)

    def share(self, box: Box) -> float:
        """Volume of a box relative to the universe."""
        return math.prod((b - a) / (d - c) for a, b, c, d in zip(box.lo, box.hi, self.lo, self.hi, strict=True))

    def box(self, centre: tuple[float, ...], volume: float) -> Box:
        """A box of a relative volume, cubic in relative coordinates, moved inside the universe; ``centre`` is relative."""
        side = volume ** (1 / self.dims)
        at = [min(max(c, side / 2), 1 - side / 2) for c in centre]
        corner = lambda sign: tuple(lo + (c + sign * side / 2) * (hi - lo) for c, lo, hi in zip(at, self.lo, self.hi, strict=True))
        return Box(corner(-1), corner(1))


@dataclass(frozen=True)
class Scheme:
    """A tree over a universe: ``splits`` parts of each axis a level, ``depth`` levels at most."""

    universe: Universe
    splits: int = 4
    depth: int = 8

    def __post_init__(self):
        if self.splits < 2 or self.universe.dims * math.log2(self.splits) * self.depth > 62:
            raise ValueError("cells of the deepest level must pack into 62 bits")

    @property
    def dims(self) -> int:
        return self.universe.dims

    @property
    def ppl(self) -> int:
        """Parts of a cell: splits to the power of the dimensions."""
        return self.splits**self.dims

    def volume(self, level: int) -> float:
        return float(self.ppl) ** -level

    def place(self, x: float, axis: int) -> int:
        side = self.splits**self.depth
        lo, hi = self.universe.lo[axis], self.universe.hi[axis]
        return int(max(0, min(side - 1, math.floor((x - lo) / (hi - lo) * side))))

    def place_column(self, x: Column, axis: int) -> Column:
        side = self.splits**self.depth
        lo, hi = float(self.universe.lo[axis]), float(self.universe.hi[axis])
        at = F.floor((x - F.lit(lo)) / F.lit(hi - lo) * F.lit(float(side)))
        return F.greatest(F.lit(0), F.least(F.lit(side - 1), at)).cast("long")

    def pack(self, level: int, at: tuple[int, ...]) -> int:
        side, out = self.splits**level, 0
        for x in at:
            out = out * side + x
        return out

    def unpack(self, level: int, cell: int) -> tuple[int, ...]:
        side, out = self.splits**level, []
        for _ in range(self.dims):
            cell, x = divmod(cell, side)
            out.append(x)
        return tuple(reversed(out))

    def cell_column(self, level: int, places: list[Column]) -> Column:
        """Packed cell of a level from the places at the depth cap."""
        side, step = self.splits**level, self.splits ** (self.depth - level)
        out = F.lit(0).cast("long")
        for p in places:
            out = out * side + F.floor(p / step).cast("long")
        return out

    def place_columns(self, prefix: str = "c") -> list[Column]:
        return [self.place_column(F.col(f"{prefix}{a}"), a) for a in range(self.dims)]

    def children(self, level: int, cell: int) -> Iterator[int]:
        base = [x * self.splits for x in self.unpack(level, cell)]
        for step in product(range(self.splits), repeat=self.dims):
            yield self.pack(level + 1, tuple(b + s for b, s in zip(base, step, strict=True)))

    def bounds(self, level: int, cell: int) -> Box:
        side = self.splits**level
        at = self.unpack(level, cell)
        edge = lambda x, a: self.universe.lo[a] + x / side * (self.universe.hi[a] - self.universe.lo[a])
        return Box(tuple(edge(x, a) for a, x in enumerate(at)), tuple(edge(x + 1, a) for a, x in enumerate(at)))

    def spans(self, window: Box, level: int) -> list[tuple[int, int]] | None:
        """First and last cell coordinate of a level on each axis; None if the window lies outside the universe.

        Centres on the universe's faces are clamped into it, so a window that touches a face still looks there.
        """
        if any(b < lo or a > hi for a, b, lo, hi in zip(window.lo, window.hi, self.universe.lo, self.universe.hi, strict=True)):
            return None
        step = self.splits ** (self.depth - level)
        return [(self.place(a, k) // step, self.place(b, k) // step) for k, (a, b) in enumerate(zip(window.lo, window.hi, strict=True))]

    def cells(self, window: Box, level: int) -> Iterator[int]:
        found = self.spans(window, level)
        if found:
            for at in product(*(range(a, b + 1) for a, b in found)):
                yield self.pack(level, at)


def needs_refine(level: int, query_volume: float, rt: float, ppl: int) -> bool:
    """A cell splits if its volume over the query's strictly exceeds ``rt``; a query without volume always splits."""
    return query_volume <= 0 or float(ppl) ** -level > rt * query_volume


def levels_to_converge(cell_volume: float, query_volume: float, rt: float, ppl: int) -> int:
    """Further hits until a cell is fine enough, by whole steps (no rounding trouble at exact powers)."""
    n = 0
    while cell_volume > rt * query_volume:
        cell_volume /= ppl
        n += 1
    return n


def intersects(box: Box) -> Column:
    """The object's box (c +- h) meets the query's; plain comparisons, so that codegen and statistics can use them."""
    out = F.lit(True)
    for a, (lo, hi) in enumerate(zip(box.lo, box.hi, strict=True)):
        out = out & (F.col(f"c{a}") - F.col(f"h{a}") <= F.lit(hi)) & (F.col(f"c{a}") + F.col(f"h{a}") >= F.lit(lo))
    return out


def inside(box: Box) -> Column:
    out = F.lit(True)
    for a, (lo, hi) in enumerate(zip(box.lo, box.hi, strict=True)):
        out = out & (F.col(f"c{a}") - F.col(f"h{a}") >= F.lit(lo)) & (F.col(f"c{a}") + F.col(f"h{a}") <= F.lit(hi))
    return out


def centre_within(window: Box) -> Column:
    """Pushable bounds on the stored centres; implied by ``intersects`` once the window is widened by the extents."""
    out = F.lit(True)
    for a, (lo, hi) in enumerate(zip(window.lo, window.hi, strict=True)):
        out = out & (F.col(f"c{a}") >= F.lit(lo)) & (F.col(f"c{a}") <= F.lit(hi))
    return out
