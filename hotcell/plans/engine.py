"""The adaptive engine: routes a query, splits what it touches, answers, and merges what is queried together.

Order of a step: touch, route, split, answer, record, merge, budget. The catalog is on the driver (cells, not objects);
a backend moves the objects. ``SparkBackend`` keeps them in segments; ``HistogramBackend`` has only counts of cells and
replays a workload's work without data.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import partial
from typing import Protocol

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import Box, Cell, Scheme, inside, intersects, needs_refine
from ..functions.masks import mask_of, members
from ..operators.baselines import kept
from ..operators.merger import mergeable, should_merge, victims, worthwhile
from ..operators.router import Route, route
from ..sources.store import Rows, SegmentStore
from .ledger import Ledger
from .workload import RangeQuery

Triple = tuple[int, int, int]  # (ds, level, cell)
#: The cost of an object written and of a random access, where an object read costs 1; the same for every approach.
WRITE, OPEN = 2.0, 400.0


@dataclass(frozen=True)
class Params:
    rt: float = 4.0
    mt: int = 2
    min_size: int = 3
    merge: bool = True
    budget_bytes: int | None = None
    #: Cells that may split are those the widened box hits, or only those the box itself hits.
    refine_on: str = "window"
    #: A merge file serves the cells it has, or only queries all of whose cells it has.
    coverage: str = "cell"
    allow_overlap: bool = False
    freeze_merged: bool = True
    reset_on_evict: bool = False
    #: The widening by the largest extent of the dataset, or of all datasets.
    extent_scope: str = "dataset"
    #: Only cells of one level are merged; or coarser members are first split down to the finest; or copies are made at
    #: the coarsest member's level; or each member's leaves are copied as they are (the last three are extensions).
    merge_policy: str = "same_level"
    #: Merges when a cost model says that it pays, instead of after mt retrievals of min_size datasets.
    adaptive_threshold: bool = False
    #: Copies that another file holds already are named, not made again.
    share_runs: bool = False
    #: Answers come from the split leaves, or from their parents and the raw data, in the state before the query.
    answer_from: str = "children"

    def __post_init__(self):
        for name, known in (("merge_policy", ("same_level", "to_finest", "to_coarsest", "mixed")), ("answer_from", ("children", "parent")), ("refine_on", ("window", "query")), ("coverage", ("cell", "all")), ("extent_scope", ("dataset", "global"))):
            if getattr(self, name) not in known:
                raise ValueError(f"unknown {name}: {getattr(self, name)}")


class Backend(Protocol):
    def touch(self, datasets: list[int]) -> tuple[dict[Triple, Rows], dict[int, tuple[float, ...]]]: ...
    def split(self, leaves: dict[Triple, Rows]) -> dict[Triple, Rows]: ...
    def merge(self, mask: int, rows: dict[Triple, Rows], level: int | None = None) -> tuple[str, int]: ...
    def drop(self, segment: str) -> None: ...
    def answer(self, sources: dict[str, list[Triple]], box: Box, mode: str, raw: list[int]) -> DataFrame | None: ...


class SparkBackend:
    def __init__(self, objects: DataFrame, store: SegmentStore):
        self.objects, self.store = objects, store

    def touch(self, datasets: list[int]):
        """One scan and one write for all datasets that a query names for the first time; others stay raw."""
        rows = self.store.placed(self.objects.where(F.col("ds").isin(datasets)))
        segment = self.store.write(rows.withColumn("level", F.lit(1)).withColumn("cell", self.store.cell(1)), ("ds", "cell"))
        counts, extents = self.store.summary(segment)
        return {t: Rows(segment, n) for t, n in counts.items()}, extents

    def split(self, leaves: dict[Triple, Rows]):
        """One read and one write for all leaves of a step, whatever their levels."""
        levels = sorted({t[1] for t in leaves})
        finer = F.coalesce(*(F.when(F.col("level") == k, self.store.cell(k + 1)) for k in levels))
        rows = self.store.read(_grouped(leaves)).withColumn("cell", finer).withColumn("level", F.col("level") + 1)
        segment = self.store.write(rows, ("ds", "level", "cell"))
        return {t: Rows(segment, n) for t, n in self.store.counts(segment).items()}

    def merge(self, mask: int, rows: dict[Triple, Rows], level: int | None = None):
        """Copies the leaves, cell by cell and in it dataset by dataset; with a level they are copied as its cells."""
        copies = self.store.read(_grouped(rows))
        if level is not None:
            copies = copies.withColumn("level", F.lit(level)).withColumn("cell", self.store.cell(level))
        segment = self.store.write(copies, ("level", "cell", "ds"))
        return segment, self.store.size(segment)

    def append(self, objects: DataFrame, leaves: dict[int, set[Cell]], rows: dict[Triple, Rows]):
        """Adds objects to the raw data and rewrites the leaves they fall into."""
        self.objects = self.objects.unionByName(objects)
        fresh = self.store.placed(objects.where(F.col("ds").isin(list(leaves))))
        out, made, dims = None, {}, self.store.scheme.dims
        for level in sorted({c[0] for own in leaves.values() for c in own}):
            cells = [(d, c) for d, own in leaves.items() for lv, c in own if lv == level]
            known = self.store.spark.createDataFrame(cells, "ds int, cell long")  # leaves, not objects
            part = fresh.withColumn("level", F.lit(level)).withColumn("cell", self.store.cell(level)).join(known, ["ds", "cell"], "left_semi")
            out = part if out is None else out.unionByName(part)
        if out is not None:
            hit = {(r["ds"], r["level"], r["cell"]) for r in out.select("ds", "level", "cell").distinct().collect()}
            old = self.store.read(_grouped({t: rows[t] for t in hit if t in rows}))
            if hit:
                segment = self.store.write(out if old is None else out.unionByName(old), ("ds", "cell"))
                made = {t: Rows(segment, n) for t, n in self.store.counts(segment).items()}
        halves = objects.groupBy("ds").agg(*(F.max(f"h{a}") for a in range(dims))).collect()
        return made, {r[0]: tuple(r[1:]) for r in halves}

    def drop(self, segment: str) -> None:
        self.store.remove(segment)

    def answer(self, sources: dict[str, list[Triple]], box: Box, mode: str, raw: list[int]):
        test = {"intersects": intersects, "inside": inside}[mode](box)
        rows = self.store.read(sources)
        rows = self.empty() if rows is None else rows.drop("level", "cell", *(f"i{a}" for a in range(self.store.scheme.dims)))
        if raw:
            rows = rows.unionByName(self.objects.where(F.col("ds").isin(raw)))
        return rows.where(test)

    def empty(self) -> DataFrame:
        return self.objects.where(F.lit(False))


def _grouped(rows: dict[Triple, Rows]) -> dict[str, list[Triple]]:
    out: dict[str, list[Triple]] = {}
    for t, r in rows.items():
        out.setdefault(r.segment, []).append(t)
    return out


def _portions(sizes: dict[int, int], most: int) -> list[list[int]]:
    """Datasets in groups of at most so many cells together; a larger one stands alone."""
    out, held = [], most
    for d, n in sorted(sizes.items()):
        if held + n > most:
            out.append([])
            held = 0
        out[-1].append(d)
        held += n
    return out


class HistogramBackend:
    """Counts of occupied cells at a fixed level stand for the objects; bytes of a merge are a constant an object.

    Named cells of that level may be counted one level deeper, where only they can split further.
    """

    BYTES = 64
    #: Cells that come to the driver at once, or those of one dataset.
    PORTION = 1 << 18

    def __init__(self, scheme: Scheme, cells: dict[int, tuple[np.ndarray, np.ndarray]], extents: dict[int, tuple[float, ...]], level: int, finer: frozenset[int] = frozenset(), children: dict[int, tuple[np.ndarray, np.ndarray]] | None = None):
        """``cells`` and ``children``: packed cells of the level, and of the next one below ``finer``, with their objects."""
        self.scheme, self.cells, self.extents, self.level = scheme, cells, extents, level
        self.finer, self.children = finer, children or {}
        self.made = 0
        self._tables: dict[tuple[int, int], tuple[np.ndarray, ...]] = {}

    @classmethod
    def of(cls, objects: DataFrame, scheme: Scheme, level: int, most: int = 5_000_000, finer: frozenset[int] = frozenset()) -> HistogramBackend:
        def counted(level: int, only: Column) -> dict[int, tuple[np.ndarray, np.ndarray]]:
            places = scheme.place_columns()
            rows = objects.where(only).select("ds", scheme.cell_column(level, places).alias("cell")).groupBy("ds", "cell").agg(F.count("*").alias("n"))
            rows = kept(rows)
            sizes = dict(rows.groupBy("ds").count().collect())  # a row a dataset
            if sum(sizes.values()) > most:
                raise ValueError("too many occupied cells for the driver; use a coarser level")
            # columns, some datasets at a time, as narrow as they fit: a row object a cell would fill the driver
            whole, out = (np.int32 if scheme.ppl**level < 1 << 31 else np.int64), {}
            for part in _portions(sizes, cls.PORTION):
                found = rows.where(F.col("ds").isin(part)).toArrow()
                ds, cell, n = (found.column(c).to_numpy() for c in ("ds", "cell", "n"))
                n = n.astype(np.int32 if n.max() < 1 << 31 else np.int64)
                out |= {d: (cell[ds == d].astype(whole), n[ds == d]) for d in part}
            return out

        halves = objects.groupBy("ds").agg(*(F.max(f"h{a}") for a in range(scheme.dims))).collect()
        extents = {r[0]: tuple(r[1:]) for r in halves}
        below = counted(level + 1, F.array_contains(F.lit(np.array(sorted(finer), np.int64)), scheme.cell_column(level, scheme.place_columns()))) if finer else None
        return cls(scheme, counted(level, F.lit(True)), extents, level, finer, below)

    def _up(self, packed: np.ndarray, level: int, to: int) -> np.ndarray:
        """The cells of a coarser level that hold packed cells."""
        side, step, out = self.scheme.splits**level, self.scheme.splits ** (level - to), np.zeros(len(packed), np.int64)
        for a in range(self.scheme.dims):
            out = out * (side // step) + packed // side ** (self.scheme.dims - 1 - a) % side // step
        return out

    def _table(self, ds: int, level: int) -> tuple[np.ndarray, ...]:
        """Parents that hold objects and where each one's cells begin, and the cells of a level and their counts in that order."""
        if (ds, level) not in self._tables:
            none = np.zeros(0, np.int64)
            own, (packed, n) = (self.level, self.cells[ds]) if level <= self.level else (self.level + 1, self.children.get(ds, (none, none)))
            values, where = np.unique(self._up(packed, own, level), return_inverse=True)
            parents = self._up(values, level, level - 1)
            order = np.argsort(parents, kind="stable")
            held, begin = np.unique(parents[order], return_index=True)
            n = np.bincount(where, n, len(values)).astype(np.int64)
            narrow = lambda x: x.astype(np.int32) if not len(x) or x.max() < 1 << 31 else x
            self._tables[ds, level] = held, np.append(begin, len(values)), narrow(values[order]), narrow(n[order])
        return self._tables[ds, level]

    def _counts(self, ds: int, level: int, parent: int = 0) -> dict[Triple, Rows]:
        parents, begin, values, n = self._table(ds, level)
        at, segment = slice(*np.searchsorted(parents, (parent, parent + 1))), f"leaves-{self.made}"
        own = slice(begin[at.start], begin[at.stop])
        return {(ds, level, c): Rows(segment, k) for c, k in zip(values[own].tolist(), n[own].tolist(), strict=True)}

    def touch(self, datasets: list[int]):
        out: dict[Triple, Rows] = {}
        self.made += 1
        for d in datasets:
            if d in self.cells:
                out |= self._counts(d, 1)
        return out, {d: self.extents[d] for d in datasets if d in self.extents}

    def split(self, leaves: dict[Triple, Rows]):
        out: dict[Triple, Rows] = {}
        self.made += 1
        for ds, level, cell in leaves:
            if level >= self.level and not (level == self.level and cell in self.finer):
                raise ValueError("the histogram is too coarse for this split")
            out |= self._counts(ds, level + 1, cell)
        return out

    def merge(self, mask: int, rows: dict[Triple, Rows], level: int | None = None):
        self.made += 1
        return f"merge-{self.made}", self.BYTES * sum(r.n for r in rows.values())

    def drop(self, segment: str) -> None:
        pass

    def answer(self, sources: dict[str, list[Triple]], box: Box, mode: str, raw: list[int]) -> None:
        return None


@dataclass
class MergeFile:
    """A combination's copies: which segment holds each dataset's run of a cell, and the segments that are its own."""

    runs: dict[Triple, str] = field(default_factory=dict)
    cells: dict[Cell, int] = field(default_factory=dict)  # the datasets held of each cell
    segments: dict[str, int] = field(default_factory=dict)  # bytes
    last_used: int = 0
    uses: int = 0

    @property
    def bytes(self) -> int:
        return sum(self.segments.values())


@dataclass
class Step:
    """What one query did: its answers (lazy), its routes and its work.

    Until ``close`` the segments that the answers read stay, whatever is split or evicted meanwhile; an engine's ``close``
    closes all its steps. A step is a context manager.
    """

    answers: DataFrame | None
    routes: list[Route]
    work: dict[str, int]
    close: Callable[[], None] = lambda: None

    def __enter__(self) -> Step:
        return self

    def __exit__(self, *_) -> None:
        self.close()


class Engine:
    def __init__(self, backend: Backend, scheme: Scheme, datasets: list[int], params: Params = Params(), ledger: Ledger | None = None):
        self.backend, self.scheme, self.datasets, self.params = backend, scheme, sorted(datasets), params
        self.leaves: dict[int, dict[Cell, Rows]] = {}
        #: What all empty leaves are, and the cells below the cells that were split.
        self._empty, self._below = Rows("", 0), {}
        self.extents: dict[int, tuple[float, ...]] = {}
        self.files: dict[int, MergeFile] = {}
        self.counts: dict[int, int] = {}
        self.retrieved: dict[int, set[Cell]] = {}
        self.frozen: dict[Triple, int] = {}
        self.seq = self.version = self.steps = 0
        #: The last stream batch whose queries are counted, and the segments that the committed catalog names.
        self.batch = -1
        self.committed: frozenset[str] = frozenset()
        self.ledger = ledger or Ledger("adaptive")
        self.evicted: list[int] = []
        self.open: dict[int, frozenset[str]] = {}
        self.dead: set[str] = set()
        #: How often the catalog names a segment; the number of a dataset's leaves and their levels.
        self.named: Counter[str] = Counter()
        self._levels: dict[int, tuple[int, list[int]]] = {}

    # --- segments ----------------------------------------------------------------------------------------------------

    def _children(self, level: int, cell: int) -> tuple[Cell, ...]:
        """The cells below a cell, the same objects for all datasets."""
        if (level, cell) not in self._below:
            self._below[level, cell] = tuple((level + 1, c) for c in self.scheme.children(level, cell))
        return self._below[level, cell]

    def live(self) -> set[str]:
        """Segments that a leaf or a merge file names."""
        return {r.segment for own in self.leaves.values() for r in own.values() if r.segment} | {s for f in self.files.values() for s in f.runs.values()}

    def _sweep(self, maybe: set[str]) -> None:
        """Deletes what neither the catalog nor an open step names any more; what an open step names is tried again later."""
        self.dead |= maybe
        if self.dead:
            self.dead = {s for s in self.dead if self.named[s] <= 0}
            held = self.committed.union(*self.open.values())
            for s in sorted(self.dead - held):
                self.backend.drop(s)
                del self.named[s]
            self.dead &= held

    def _close(self, step: int) -> None:
        if self.open.pop(step, None) is not None:
            self._sweep(set())

    def commit(self) -> None:
        """Writes the catalog as the one to come back to; its segments stay until the next commit."""
        self.backend.store.commit(self.version, self.state())
        self.committed = frozenset(self.live())
        self._sweep(set())

    def reload(self) -> bool:
        """Goes back to the committed catalog, if there is one."""
        state = self.backend.store.load()
        if state is not None:
            self.restore(state)
            self.committed = frozenset(self.live())
        return state is not None

    def close(self) -> None:
        """Closes every step; their answers can no longer be relied on."""
        self.open.clear()
        self._sweep(set())

    # --- catalog -----------------------------------------------------------------------------------------------------

    def extent(self, ds: int) -> tuple[float, ...]:
        own = self.extents.get(ds, (0.0,) * self.scheme.dims)
        if self.params.extent_scope == "dataset":
            return own
        return tuple(max(x) for x in zip(*self.extents.values(), strict=True))

    def hit(self, ds: int, window: Box) -> list[Cell]:
        """Leaves of a dataset that the window meets."""
        own = self.leaves[ds]
        out = []
        if self._levels.get(ds, (0,))[0] != len(own):  # a split changes the number of leaves
            self._levels[ds] = len(own), sorted({c[0] for c in own})
        for level in self._levels[ds][1]:
            spans = self.scheme.spans(window, level)
            if spans is None:
                return []
            size = 1
            for a, b in spans:
                size *= b - a + 1
            if size <= len(own):
                out += [(level, c) for c in self.scheme.cells(window, level) if (level, c) in own]
            else:
                out += [c for c in own if c[0] == level and all(a <= x <= b for x, (a, b) in zip(self.scheme.unpack(*c), spans, strict=True))]
        return out

    def state(self) -> dict:
        """The catalog as plain data, for commits and inspection."""
        return {
            "version": self.version, "seq": self.seq, "batch": self.batch,
            "leaves": [[d, *c, r.segment, r.n] for d, own in sorted(self.leaves.items()) for c, r in sorted(own.items())],
            "extents": {str(d): list(e) for d, e in self.extents.items()},
            "files": [[m, f.last_used, f.uses, [[*t, s] for t, s in sorted(f.runs.items())], [[*c, held] for c, held in sorted(f.cells.items())], f.segments] for m, f in sorted(self.files.items())],
            "counts": {str(m): n for m, n in self.counts.items()},
            "retrieved": {str(m): sorted(c) for m, c in self.retrieved.items()},
        }

    def restore(self, state: dict) -> None:
        self.version, self.seq, self.batch = state["version"], state["seq"], state["batch"]
        self.extents = {int(d): tuple(e) for d, e in state["extents"].items()}
        self.leaves = {d: {} for d in self.extents}
        for d, level, cell, segment, n in state["leaves"]:
            self.leaves.setdefault(d, {})[level, cell] = Rows(segment, n)
        self.files = {m: MergeFile({(d, lv, c): s for d, lv, c, s in runs}, {(lv, c): held for lv, c, held in cells}, segments, last, uses) for m, last, uses, runs, cells, segments in state["files"]}
        self.counts = {int(m): n for m, n in state["counts"].items()}
        self.retrieved = {int(m): {tuple(c) for c in cells} for m, cells in state["retrieved"].items()}
        self.frozen, self._levels = {}, {}
        self.named = Counter(r.segment for own in self.leaves.values() for r in own.values() if r.segment)
        for f in self.files.values():
            self._freeze(f.cells, 1)
            self.named.update(f.runs.values())

    def _freeze(self, cells: dict[Cell, int], by: int) -> None:
        """Merged leaves are not split while a file holds them."""
        if not self.params.freeze_merged:
            return
        for c, held in cells.items():
            for d in members(held):
                n = self.frozen.get((d, *c), 0) + by
                if n > 0:
                    self.frozen[d, *c] = n
                else:
                    self.frozen.pop((d, *c), None)

    def frames(self, spark) -> dict[str, DataFrame]:
        """The state as tables: leaf catalog, merge directory, combination statistics, extents."""
        leaves = [(d, *c, r.n, r.segment, (d, *c) in self.frozen) for d, own in sorted(self.leaves.items()) for c, r in sorted(own.items())]
        directory = [(m, *t, s, f.last_used, f.uses) for m, f in sorted(self.files.items()) for t, s in sorted(f.runs.items())]
        statistics = [(m, n, len(members(m)), len(self.retrieved.get(m, ()))) for m, n in sorted(self.counts.items())]
        axes = ", ".join(f"max_h{a} double" for a in range(self.scheme.dims))
        return {
            "leaves": spark.createDataFrame(leaves, "ds int, level int, cell long, n_obj long, segment string, frozen boolean"),
            "directory": spark.createDataFrame(directory, "mask long, ds int, level int, cell long, segment string, last_used_seq long, uses long"),
            "statistics": spark.createDataFrame(statistics, "mask long, n_retrievals long, size int, n_cells long"),
            "extents": spark.createDataFrame([(d, *e) for d, e in sorted(self.extents.items())], f"ds int, {axes}"),
        }

    def verify(self) -> list[tuple[int, int, int, int, int]]:
        """(mask, ds, level, cell, objects) of the copies whose originals are gone or differ in number: none, that is."""
        out = []
        for m, f in self.files.items():
            copied = {s: self.backend.store.counts(s) for s in set(f.runs.values())}
            for (d, level, cell), s in f.runs.items():
                own = self.leaves[d]
                below = [r.n for c, r in own.items() if self._within(c, (level, cell))]
                if not below or sum(below) != copied[s].get((d, level, cell), 0):
                    out.append((m, d, level, cell, copied[s].get((d, level, cell), 0)))
        return out

    def _within(self, cell: Cell, over: Cell) -> bool:
        """``cell`` is ``over`` or lies in it."""
        (level, c), (up, o) = cell, over
        return level >= up and tuple(x // self.scheme.splits ** (level - up) for x in self.scheme.unpack(level, c)) == self.scheme.unpack(up, o)

    # --- one query ---------------------------------------------------------------------------------------------------

    def range_query(self, box: Box, datasets: list[int] | tuple[int, ...], mode: str = "intersects", seq: int | None = None) -> Step:
        own = sorted(set(datasets))
        if not own or any(d not in self.datasets for d in own):
            raise ValueError(f"datasets {list(datasets)} are not among {self.datasets}")
        if len(box.lo) != self.scheme.dims or mode not in ("intersects", "inside"):
            raise ValueError("the box has other dimensions, or the mode is unknown")
        self.seq = self.seq + 1 if seq is None else seq
        work = dict.fromkeys(("cells_hit", "objects_scanned", "segments_opened", "objects_rewritten", "objects_merged", "merged_cells", "splits"), 0)
        mask, volume = mask_of(own), self.scheme.universe.share(box)
        changed, fresh = False, [d for d in own if d not in self.leaves]
        before = self._located(box, [d for d in own if d not in fresh])[0] if self.params.answer_from == "parent" else None
        gone: set[str] = set()
        if fresh:
            self._touch(fresh, work)
            changed = True
        windows = {d: box.widened(self.extent(d)) for d in own}
        splitting = self._splitting(own, fresh, windows, box, volume)
        # what is read in the state before the split stays for this step
        routes, sources = ([], {}) if before is None else self._planned(before, work)
        if splitting:
            gone |= {r.segment for r in splitting.values()}
            self._split(splitting, work)
            changed = True
        needed, below = self._located(box, own)
        if before is None:
            routes, sources = self._planned(needed, work, below)
        answers = self.backend.answer(sources, box, mode, [] if before is None else fresh)
        self.steps += 1
        step = Step(answers, routes, work, partial(self._close, self.steps))
        self.open[self.steps] = frozenset(sources)
        # what was retrieved for the combination, whatever served it
        self.counts[mask] = self.counts.get(mask, 0) + 1
        self.retrieved.setdefault(mask, set()).update(needed)
        if self.params.merge and self._due(mask, needed):
            changed |= self._merge(mask, work, gone)
        if self.params.budget_bytes is not None:
            changed |= self._enforce(self.params.budget_bytes, gone)
        if changed:
            self.version += 1
        self._sweep(gone)
        for name, value in work.items():
            self.ledger.add(self.seq, "query", name, value)
        return step

    def _due(self, mask: int, needed: dict[Cell, int]) -> bool:
        size = len(members(mask))
        if not self.params.adaptive_threshold:
            return should_merge(self.counts[mask], size, self.params.mt, self.params.min_size)
        objects = sum(r.n for c in self.retrieved[mask] for d in members(mask) if (r := self.leaves[d].get(c)))
        return worthwhile(self.counts[mask], size, len(needed), objects, OPEN, WRITE)

    def _located(self, box: Box, own: list[int]) -> tuple[dict[Cell, int], dict[Triple, list[Cell]]]:
        """The cells to read with the datasets that need them, as the leaves are now.

        Where a file holds a coarser cell of a dataset, that cell stands for its leaves; they are given as well.
        """
        needed: dict[Cell, int] = {}
        below: dict[Triple, list[Cell]] = {}
        coarse = sorted({c for f in self.files.values() for c in f.cells}) if self.params.merge_policy == "to_coarsest" else []
        for d in own:
            for c in self.hit(d, box.widened(self.extent(d))):
                over = next((o for o in coarse if o != c and self._within(c, o) and any(f.cells.get(o, 0) >> d & 1 for f in self.files.values())), None)
                if over:
                    below.setdefault((d, *over), []).append(c)
                at = over or c
                needed[at] = needed.get(at, 0) | 1 << d
        return needed, below

    def _planned(self, needed: dict[Cell, int], work: dict[str, int], below: dict[Triple, list[Cell]] | None = None) -> tuple[list[Route], dict[str, list[Triple]]]:
        routes = route(needed, {m: f.cells for m, f in self.files.items()}, {m: f.last_used for m, f in self.files.items()}, self.params.coverage, self.params.allow_overlap)
        return routes, self._sources(routes, work, below or {})

    def peek(self, box: Box, datasets: list[int] | tuple[int, ...], mode: str = "intersects") -> Step:
        """The answers from the state as it is; nothing is counted, split or merged. Untouched datasets are read raw."""
        own = sorted(set(datasets))
        fresh = [d for d in own if d not in self.leaves]
        needed, below = self._located(box, [d for d in own if d not in fresh])
        uses = {m: (f.last_used, f.uses) for m, f in self.files.items()}
        work = dict.fromkeys(("cells_hit", "objects_scanned", "segments_opened", "merged_cells"), 0)
        routes, sources = self._planned(needed, work, below)
        for m, (last, n) in uses.items():
            self.files[m].last_used, self.files[m].uses = last, n
        self.steps += 1
        self.open[self.steps] = frozenset(sources)
        return Step(self.backend.answer(sources, box, mode, fresh), routes, work, partial(self._close, self.steps))

    def run(self, queries: list[RangeQuery]) -> list[Step]:
        return [self.range_query(q.box, q.datasets, seq=q.seq) for q in queries]

    def _touch(self, fresh: list[int], work: dict[str, int]) -> None:
        counts, extents = self.backend.touch(fresh)
        for d in fresh:
            self.leaves[d] = dict.fromkeys(self._children(0, 0), self._empty)
            self.extents[d] = extents.get(d, (0.0,) * self.scheme.dims)
        for (d, level, cell), rows in counts.items():
            self.leaves[d][level, cell] = rows
            self.named[rows.segment] += 1
        moved = sum(r.n for r in counts.values())
        work["objects_rewritten"] += moved
        work["objects_scanned"] += moved
        work["segments_opened"] += len(fresh)

    def _splitting(self, own: list[int], fresh: list[int], windows: dict[int, Box], box: Box, volume: float) -> dict[Triple, Rows]:
        """Leaves that this query splits by one level: hit, not frozen, not empty, and too large for the query."""
        out = {}
        for d in own:
            if d in fresh:  # a first touch makes the top level only
                continue
            for level, cell in self.hit(d, windows[d] if self.params.refine_on == "window" else box):
                rows = self.leaves[d][level, cell]
                if rows.n and level < self.scheme.depth and (d, level, cell) not in self.frozen and needs_refine(level, volume, self.params.rt, self.scheme.ppl):
                    out[d, level, cell] = rows
        return out

    def _split(self, splitting: dict[Triple, Rows], work: dict[str, int]) -> None:
        made = self.backend.split(splitting)
        self.named.update(r.segment for r in made.values())
        for d, level, cell in splitting:
            self.named[self.leaves[d].pop((level, cell)).segment] -= 1
            for child in self._children(level, cell):
                self.leaves[d][child] = made.get((d, *child), self._empty)
        moved = sum(r.n for r in splitting.values())
        work["splits"] += len(splitting)
        work["objects_rewritten"] += moved
        work["objects_scanned"] += moved

    def _sources(self, routes: list[Route], work: dict[str, int], below: dict[Triple, list[Cell]]) -> dict[str, list[Triple]]:
        sources: dict[str, list[Triple]] = {}
        for r in routes:
            if r.source:
                f = self.files[r.source]
                f.last_used, f.uses = self.seq, f.uses + 1
                work["merged_cells"] += 1
                read = [((d, *r.cell), f.runs.get((d, *r.cell), ""), self._objects((d, *r.cell))) for d in members(r.mask)]
            else:
                read = [((d, *c), self.leaves[d][c].segment, self.leaves[d][c].n) for d in members(r.mask) for c in (below.get((d, *r.cell)) if r.cell not in self.leaves[d] else [r.cell])]
            work["cells_hit"] += len(read)
            held = [x for x in read if x[2]]
            work["objects_scanned"] += sum(n for _, _, n in held)
            for t, segment, _ in held:
                sources.setdefault(segment, []).append(t)
        work["segments_opened"] += sum(self._accesses(s, t) for s, t in sources.items())
        return sources

    def _accesses(self, segment: str, triples: list[Triple]) -> int:
        """Random accesses that read these runs of a segment. Leaves lie by dataset and cell, so neighbouring cells of a
        dataset are one; merged copies lie by cell and dataset, so neighbouring cells are one, whatever datasets are read.
        """
        merged = any(segment in f.segments for f in self.files.values())
        at = sorted({(0 if merged else d, level, cell) for d, level, cell in triples})
        return sum(1 for k, (d, level, cell) in enumerate(at) if k == 0 or at[k - 1] != (d, level, cell - 1))

    def _objects(self, t: Triple) -> int:
        """Objects of a dataset in a cell that is a leaf or above leaves."""
        own = self.leaves[t[0]]
        found = own.get(t[1:])
        return found.n if found else sum(r.n for c, r in own.items() if self._within(c, t[1:]))

    def _merge(self, mask: int, work: dict[str, int], gone: set[str]) -> bool:
        """Copies the combination's cells, by the policy; later cells are appended the same way."""
        policy, own = self.params.merge_policy, members(mask)
        f = self.files.get(mask, MergeFile(last_used=self.seq))
        wanted = self.retrieved[mask]
        if policy == "to_finest":
            self._split_towards(mask, work, gone)
        if policy == "mixed":
            fresh = {c: held for c in wanted if c not in f.cells and (held := mask_of(d for d in own if c in self.leaves[d]))}
        elif policy == "to_coarsest":
            # the coarsest leaf over each retrieved cell, if all members have leaves there or below
            tops = {max((o for d in own for o in self.leaves[d] if self._within(c, o) or self._within(o, c)), key=lambda o: (-o[0], o[1]), default=c) for c in wanted}
            tops = {c for c in tops if not any(o != c and self._within(c, o) for o in tops)}
            fresh = {c: mask for c in tops if c not in f.cells and all(any(self._within(o, c) for o in self.leaves[d]) for d in own)}
        else:
            fresh = dict.fromkeys(mergeable(self.leaves, mask, wanted - f.cells.keys()), mask)
        shared = {(d, *c): s for c, held in fresh.items() for d in members(held) for s in [self._copy_of((d, *c))] if s} if self.params.share_runs else {}
        made: dict[Triple, str] = {}
        by_level: dict[int | None, dict[Triple, Rows]] = {}
        for c, held in fresh.items():
            for d in members(held):
                if (d, *c) in shared:
                    continue
                for o, r in [(o, r) for o, r in self.leaves[d].items() if self._within(o, c)] if policy == "to_coarsest" else [(c, self.leaves[d][c])]:
                    if r.n:
                        by_level.setdefault(c[0] if policy == "to_coarsest" else None, {})[d, *o] = r
                        made[d, *c] = ""
        if not made and not shared:
            return False
        for level, rows in by_level.items():
            segment, size = self.backend.merge(mask, rows, level)
            f.segments[segment] = size
            made |= {t: segment for t in made if level is None or t[1] == level}
            work["objects_merged"] += sum(r.n for r in rows.values())
        f.runs |= made | shared
        self.named.update((made | shared).values())
        f.cells |= fresh
        self.files[mask] = f
        self._freeze(fresh, 1)
        return True

    def _copy_of(self, t: Triple) -> str:
        """A segment in which another merge file holds this run, or nothing."""
        return next((s for m in sorted(self.files) if (s := self.files[m].runs.get(t))), "")

    def _split_towards(self, mask: int, work: dict[str, int], gone: set[str]) -> None:
        """Splits members whose leaves lie above a retrieved cell of another member, a level at a time."""
        wanted = {c for c in self.retrieved[mask] if any(c in self.leaves[d] for d in members(mask))}
        while True:
            above: dict[Triple, Rows] = {}
            for level, cell in wanted:
                for d in members(mask):
                    at = self.scheme.unpack(level, cell)
                    for up in range(1, level):
                        over = (level - up, self.scheme.pack(level - up, tuple(x // self.scheme.splits**up for x in at)))
                        if over in self.leaves[d] and (d, *over) not in self.frozen:
                            above[d, *over] = self.leaves[d][over]
            if not above:
                return
            full = {t: r for t, r in above.items() if r.n}
            for d, level, cell in set(above) - set(full):  # an empty leaf has empty children
                del self.leaves[d][level, cell]
                self.leaves[d] |= dict.fromkeys(self._children(level, cell), self._empty)
            if full:
                gone |= {r.segment for r in full.values()}
                self._split(full, work)

    def explain(self, box: Box, datasets: list[int] | tuple[int, ...]) -> list[Route]:
        """The sources that would serve a query now; datasets never touched are left out. Nothing changes."""
        needed, _ = self._located(box, sorted(set(datasets) & set(self.leaves)))
        return route(needed, {m: f.cells for m, f in self.files.items()}, {m: f.last_used for m, f in self.files.items()}, self.params.coverage, self.params.allow_overlap)

    def append(self, objects: DataFrame) -> None:
        """New objects of known datasets: leaves that they fall into are written anew with them, the others stay.

        Untouched datasets only get them as part of their raw data. Extents can only grow, so no window becomes too
        small. Merged cells that get objects leave their files, since copies would miss them.
        """
        made, extents = self.backend.append(objects, {d: set(own) for d, own in self.leaves.items()}, {(d, *c): r for d, own in self.leaves.items() for c, r in own.items() if r.n})
        for d, e in extents.items():
            if d in self.extents:
                self.extents[d] = tuple(max(x) for x in zip(self.extents[d], e, strict=True))
        gone: set[str] = set()
        for (d, level, cell), rows in made.items():
            old = self.leaves[d].get((level, cell))
            if old and old.segment:
                gone.add(old.segment)
                self.named[old.segment] -= 1
            self.leaves[d][level, cell] = rows
            self.named[rows.segment] += 1
        for f in self.files.values():
            stale = {c: held for c, held in f.cells.items() if any(held >> d & 1 and self._within((level, cell), c) for d, level, cell in made)}
            gone |= self._forget(f, stale)
        self.version += 1
        self._sweep(gone)

    def _forget(self, f: MergeFile, cells: dict[Cell, int]) -> set[str]:
        """Takes cells out of a merge file; gives the segments that it named for them."""
        out = set()
        for c, held in cells.items():
            gone = [s for d in members(held) if (s := f.runs.pop((d, *c), ""))]
            self.named.subtract(gone)
            out.update(gone)
            del f.cells[c]
        self._freeze(cells, -1)
        return out

    def _enforce(self, budget: int, gone: set[str]) -> bool:
        """Evicts the files used least recently; runs that others name pass to one of those with their bytes."""
        victim = victims({m: (f.bytes, f.last_used) for m, f in self.files.items()}, budget)
        for m in victim:
            f = self.files.pop(m)
            self.evicted.append(m)
            if self.params.reset_on_evict:
                self.counts[m] = 0
            gone |= self._forget(f, dict(f.cells))
            for s, size in f.segments.items():
                heir = next((o for k in sorted(self.files) if s in (o := self.files[k]).runs.values()), None)
                if heir:
                    heir.segments[s] = size
                else:
                    gone.add(s)
        return bool(victim)

    def frozen_above_target(self, volume: float) -> int:
        """Merged cells that a query of this volume would still split if they were not frozen."""
        return sum(needs_refine(level, volume, self.params.rt, self.scheme.ppl) for _, level, _ in self.frozen)
