"""Segments: immutable sorted Parquet folders that hold the objects of leaves or merged cells, and the versioned catalog.

A segment is sorted by (ds, cell) - a merge segment by (cell, ds) - so that a leaf's objects are contiguous and row-group
statistics skip the rest. Children of a split go to a new segment and the catalog is swapped afterwards: a failed split
leaves the old version readable. The engine removes a segment once no leaf, directory entry or open step names it.
"""

from __future__ import annotations

import json
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import Scheme


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors see, from spark.checkpoint.dir; one of our own only where it is unset."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir")
    if found:
        return found.rstrip("/")
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors see")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="hotcell-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


@dataclass(frozen=True, slots=True)
class Rows:
    """Objects of one (dataset, level, cell) in one segment."""

    segment: str
    n: int


class SegmentStore:
    """Writes, reads and removes segments below one folder."""

    #: Rows of a Parquet row group; small groups let the reader skip unread datasets of a merged cell.
    ROW_GROUP = 20_000

    def __init__(self, spark: SparkSession, scheme: Scheme, folder: str | None = None, tasks: int | None = None):
        self.spark, self.scheme = spark, scheme
        self.folder = folder or f"{shared_folder(spark)}/hotcell-{uuid.uuid4().hex}"
        self.tasks = tasks

    def placed(self, objects: DataFrame) -> DataFrame:
        """Objects with their places at the depth cap, computed once when they enter the store."""
        return objects.withColumns({f"i{a}": c for a, c in enumerate(self.scheme.place_columns())})

    def cell(self, level: int) -> Column:
        return self.scheme.cell_column(level, [F.col(f"i{a}") for a in range(self.scheme.dims)])

    def write(self, rows: DataFrame, order: tuple[str, ...]) -> str:
        """Writes rows that have ds, level and cell; the first centre spreads a dense cell over several tasks.

        Without a number of tasks the exchange has Spark's, of which adaptive execution joins small ones by their bytes.
        """
        path = f"{self.folder}/{uuid.uuid4().hex}"
        spread = rows.repartitionByRange(self.tasks, *order, "c0") if self.tasks else rows.repartitionByRange(*order, "c0")
        spread.sortWithinPartitions(*order).write.option("parquet.block.row.count.limit", self.ROW_GROUP).parquet(path)
        return path

    def counts(self, segment: str) -> dict[tuple[int, int, int], int]:
        """Objects by (ds, level, cell): a metadata-sized result, bounded by the cells of one step."""
        found = self.spark.read.parquet(segment).groupBy("ds", "level", "cell").agg(F.count("*").alias("n")).collect()
        return {(r["ds"], r["level"], r["cell"]): r["n"] for r in found}

    def summary(self, segment: str) -> tuple[dict[tuple[int, int, int], int], dict[int, tuple[float, ...]]]:
        """The counts, and the largest half-extents of each dataset, in one job."""
        halves = [F.max(f"h{a}").alias(f"h{a}") for a in range(self.scheme.dims)]
        found = self.spark.read.parquet(segment).groupBy("ds", "level", "cell").agg(F.count("*").alias("n"), *halves).collect()
        extents: dict[int, tuple[float, ...]] = {}
        for r in found:
            own = tuple(r)[4:]
            extents[r["ds"]] = tuple(max(x) for x in zip(extents.get(r["ds"], own), own, strict=True))
        return {(r["ds"], r["level"], r["cell"]): r["n"] for r in found}, extents

    def segments(self) -> list[str]:
        """Names of the stored segments, whatever the catalog says."""
        hadoop = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        folder = hadoop.Path(self.folder)
        fs = folder.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        return sorted(f"{self.folder}/{x.getPath().getName()}" for x in fs.listStatus(folder) if x.isDirectory()) if fs.exists(folder) else []

    def read(self, wanted: dict[str, list[tuple[int, int, int]]]) -> DataFrame | None:
        """Union over segments of the named (ds, level, cell) triples; filters are simple enough to be pushed down."""
        out = None
        for segment, triples in wanted.items():
            by: dict[tuple[int, int], list[int]] = {}
            for ds, level, cell in triples:
                by.setdefault((ds, level), []).append(cell)
            hit = F.lit(False)
            for (ds, level), cells in sorted(by.items()):
                within = F.col("cell").isin(cells) if len(cells) <= 64 else F.array_contains(F.lit(cells), F.col("cell"))
                hit = hit | ((F.col("ds") == ds) & (F.col("level") == level) & F.col("cell").between(min(cells), max(cells)) & within)
            part = self.spark.read.parquet(segment).where(hit)
            out = part if out is None else out.unionByName(part)
        return out

    def write_bucketed(self, rows: DataFrame, table: str, buckets: int) -> None:
        """A table bucketed by cell, for joins on cells that need no exchange."""
        rows.write.bucketBy(buckets, "cell").sortBy("cell").mode("overwrite").saveAsTable(table)

    def size(self, segment: str) -> int:
        """Bytes of a segment."""
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(segment)
        return p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()

    def remove(self, segment: str) -> None:
        jvm = self.spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(segment)
        p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)

    def commit(self, version: int, state: dict) -> None:
        """Writes a catalog version, then swaps the pointer by renaming over it."""
        hadoop = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        fs = hadoop.Path(self.folder).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        for name, body in ((f"catalog-{version}.json", json.dumps(state)), ("pointer.tmp", str(version))):
            out = fs.create(hadoop.Path(f"{self.folder}/{name}"), True)
            out.write(bytearray(body.encode()))
            out.close()
        target = hadoop.Path(f"{self.folder}/pointer")
        fs.delete(target, False)
        fs.rename(hadoop.Path(f"{self.folder}/pointer.tmp"), target)

    def load(self) -> dict | None:
        """The latest committed catalog; None if there is none."""
        hadoop = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        fs = hadoop.Path(self.folder).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        text = lambda name: self.spark.read.text(f"{self.folder}/{name}", wholetext=True).first()[0]
        if not fs.exists(hadoop.Path(f"{self.folder}/pointer")):
            if not fs.exists(hadoop.Path(f"{self.folder}/pointer.tmp")):
                return None
            return json.loads(text(f"catalog-{text('pointer.tmp').strip()}.json"))
        return json.loads(text(f"catalog-{text('pointer').strip()}.json"))
