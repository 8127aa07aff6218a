"""Which sources serve a query: exact, superset, subset or none, cell by cell."""

from __future__ import annotations

from dataclasses import dataclass

from ..functions.geometry import Cell
from ..functions.masks import members


@dataclass(frozen=True)
class Route:
    """Datasets of ``mask`` are read for one cell from one source: a merge file, or with source 0 the dataset itself."""

    cell: Cell
    kind: str
    source: int
    mask: int


def choose(need: int, files: dict[int, int], allow_overlap: bool = False) -> list[tuple[str, int, int]]:
    """(kind, source, datasets read from it) for the datasets in ``need``; ``files`` maps a mask to its last use.

    Precedence: exact, superset (fewest extra datasets), subset (most datasets, repeated on the rest), individual. Ties
    go to the file used last, then to the smaller mask. With ``allow_overlap`` the common part of other files counts too.
    """
    if need in files:
        return [("exact", need, need)]
    over = [f for f in files if f & need == need]
    if over:
        best = min(over, key=lambda f: (f.bit_count(), -files[f], f))
        return [("superset", best, need)]
    out, left = [], need
    while left:
        part = {f: f & left for f in files if (f & need == f or allow_overlap) and (f & left).bit_count() >= (2 if f & left != f else 1)}
        part = {f: p for f, p in part.items() if p == f or allow_overlap}
        if not part:
            break
        best = min(part, key=lambda f: (-part[f].bit_count(), -files[f], f))
        out.append(("subset" if best & need == best else "overlap", best, part[best]))
        left &= ~part[best]
    return out + [("individual", 0, 1 << d) for d in members(left)]


def route(needed: dict[Cell, int], directory: dict[int, dict[Cell, object]], last_used: dict[int, int], coverage: str = "cell", allow_overlap: bool = False) -> list[Route]:
    """A partition of the needed (dataset, cell) pairs over sources: each pair is read from exactly one.

    ``directory`` gives for each file and cell the mask of the datasets it holds there; other values stand for them all.
    """
    out = []
    for cell, need in sorted(needed.items()):
        files: dict[int, int] = {}  # what a file holds of the cell -> the file, the one used last
        for f, held in sorted(directory.items(), key=lambda x: (-last_used[x[0]], x[0])):
            if cell in held and (coverage == "cell" or all(c in held for c in needed)):
                here = held[cell]
                files.setdefault(here if isinstance(here, int) else f, f)
        picked = choose(need, {held: last_used[f] for held, f in files.items()}, allow_overlap)
        out += [Route(cell, kind, files[source] if source else 0, mask) for kind, source, mask in picked]
    return out
