"""SQL access: a Python data source over stored segments with box push-down, and table functions for cells and routes.

``spark.read.format("hotcell")`` takes ``folder`` (of a committed store), and optionally ``lo``, ``hi`` (comma-separated)
and ``datasets``; pushed comparisons on c0.. narrow the window as well. Only leaves that the window meets are read.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual
from pyspark.sql.functions import udtf

from ..functions.geometry import Box, Scheme, Universe
from ..operators.router import choose


class Leaf(InputPartition):
    def __init__(self, segment: str, triples: list[list[int]]):
        self.segment, self.triples = segment, triples


class HotcellReader(DataSourceReader):
    def __init__(self, schema, options):
        self.columns = [f.name for f in schema.fields]
        self.catalog = json.loads(options["catalog"])
        u = json.loads(options["universe"])
        self.scheme = Scheme(Universe(tuple(u["lo"]), tuple(u["hi"])), u["splits"], u["depth"])
        num = lambda name, default: [float(x) for x in options[name].split(",")] if options.get(name) else list(default)
        # without a box, or for centres beyond the universe, which lie clamped in its outer cells, all leaves count
        self.lo, self.hi = num("lo", self.scheme.universe.lo), num("hi", self.scheme.universe.hi)
        self.datasets = [int(x) for x in options["datasets"].split(",")] if options.get("datasets") else None

    def pushFilters(self, filters):
        """Comparisons on centres narrow the window; all filters stay for Spark to apply."""
        for f in filters:
            if isinstance(f, (GreaterThan, GreaterThanOrEqual, LessThan, LessThanOrEqual)) and len(f.attribute) == 1 and f.attribute[0][:1] == "c" and f.attribute[0][1:].isdigit():
                a = int(f.attribute[0][1:])
                if a < self.scheme.dims and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                    self.lo[a] = max(self.lo[a], float(f.value))
                elif a < self.scheme.dims:
                    self.hi[a] = min(self.hi[a], float(f.value))
            yield f

    def partitions(self):
        if any(a > b for a, b in zip(self.lo, self.hi, strict=True)):
            return [Leaf("", [])]
        window, by = Box(tuple(self.lo), tuple(self.hi)), {}
        for ds, level, cell, segment, n in self.catalog["leaves"]:
            if not n or (self.datasets is not None and ds not in self.datasets):
                continue
            spans = self.scheme.spans(window, level)
            if spans and all(a <= x <= b for x, (a, b) in zip(self.scheme.unpack(level, cell), spans, strict=True)):
                by.setdefault(segment, []).append([ds, level, cell])
        return [Leaf(s, t) for s, t in sorted(by.items())] or [Leaf("", [])]

    def read(self, partition: Leaf) -> Iterator:
        if not partition.triples:
            return
        import pyarrow.dataset as pads

        data = pads.dataset(partition.segment.removeprefix("file:"), format="parquet", exclude_invalid_files=False)
        test = None
        for ds, level, cell in partition.triples:
            one = (pads.field("ds") == ds) & (pads.field("level") == level) & (pads.field("cell") == cell)
            test = one if test is None else test | one
        yield from data.to_batches(columns=self.columns, filter=test)


class HotcellSource(DataSource):
    """Needs ``catalog`` and ``universe`` as JSON options, which ``options_of`` makes, and a schema."""

    @classmethod
    def name(cls) -> str:
        return "hotcell"

    def reader(self, schema):
        return HotcellReader(schema, self.options)


def options_of(engine) -> dict[str, str]:
    s = engine.scheme
    return {"catalog": json.dumps(engine.state()), "universe": json.dumps({"lo": s.universe.lo, "hi": s.universe.hi, "splits": s.splits, "depth": s.depth})}


def cells_udtf(scheme: Scheme):
    """Table function (lo array, hi array, level) -> the cells that the box meets; for SQL users only."""

    @udtf(returnType="level int, cell long")
    class Cells:
        def eval(self, lo: list, hi: list, level: int):
            for c in scheme.cells(Box(tuple(lo), tuple(hi)), level):
                yield level, c

    return Cells


def route_udtf(directory: dict[int, int]):
    """Table function (mask) -> (kind, source, mask) of the sources that serve a combination."""

    @udtf(returnType="kind string, source long, mask long")
    class Routes:
        def eval(self, mask: int):
            yield from choose(mask, directory)

    return Routes


def register(spark: SparkSession, scheme: Scheme, directory: dict[int, int]) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")  # off by default; a reader with pushFilters needs it
    spark.dataSource.register(HotcellSource)
    spark.udtf.register("cells_hit", cells_udtf(scheme))
    spark.udtf.register("route_of", route_udtf(directory))
