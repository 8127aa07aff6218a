"""When combinations are merged, which cells qualify, and which files go when the budget is exceeded."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import Cell
from ..functions.masks import members


def should_merge(count: int, size: int, mt: int = 2, min_size: int = 3) -> bool:
    """The retrievals must exceed ``mt``; smaller combinations are never merged."""
    return count > mt and size >= min_size


def worthwhile(count: int, size: int, cells: float, objects: int, open_cost: float, write_cost: float) -> bool:
    """The cost model's trigger: what the retrievals so far would have saved pays for writing the copies.

    A merged cell is one run instead of one for each member, so a retrieval saves (size - 1) random accesses a cell.
    """
    return count * (size - 1) * cells * open_cost >= write_cost * objects > 0


def mergeable(leaves: dict[int, dict[Cell, object]], mask: int, cells: Iterable[Cell]) -> list[Cell]:
    """Cells that are leaves of the same level in every member."""
    found = set(cells)
    for d in members(mask):
        own = leaves.get(d, {})
        found = {c for c in found if c in own}
    return sorted(found)


def victims(files: dict[int, tuple[int, int]], budget: int) -> list[int]:
    """Masks to evict, least recently used first, until the bytes fit; ``files`` maps a mask to (bytes, last use)."""
    total, out = sum(b for b, _ in files.values()), []
    for f in sorted(files, key=lambda f: (files[f][1], f)):
        if total <= budget:
            break
        out.append(f)
        total -= files[f][0]
    return out


def victims_frame(files: DataFrame, budget: int) -> DataFrame:
    """The same over a frame (mask, bytes, last_used): what does not fit when files are kept from the latest use on."""
    w = Window.orderBy(F.desc("last_used"), F.desc("mask")).rowsBetween(Window.unboundedPreceding, 0)
    return files.withColumn("kept_bytes", F.sum("bytes").over(w)).withColumn("evicted", F.col("kept_bytes") > budget)


def combination_statistics(queries: DataFrame) -> DataFrame:
    """Retrievals and last use of each combination."""
    return queries.groupBy("mask").agg(F.count("*").alias("n_retrievals"), F.max("seq").alias("last_used_seq"))


def heavy_hitters(queries: DataFrame, column: str, k: int, slots: int = 1000) -> DataFrame:
    """The k most frequent values by a sketch of bounded size, with their estimated counts; ties go to the lesser value."""
    found = queries.agg(F.call_function("approx_top_k", F.col(column), F.lit(k + 8), F.lit(slots)).alias("top")).select(F.inline("top"))
    return found.select(F.col("item").alias(column), "count").orderBy(F.desc("count"), column).limit(k)


def merge_triggers(queries: DataFrame, mt: int = 2, min_size: int = 3) -> DataFrame:
    """The query at which each combination is first merged (batch form of the trigger)."""
    nth = F.row_number().over(Window.partitionBy("mask").orderBy("seq"))
    return queries.where(F.bit_count("mask") >= min_size).withColumn("nth", nth).where(F.col("nth") == mt + 1).select("mask", F.col("seq").alias("trigger_seq"))


def mergeable_frame(leaves: DataFrame, mask: int, cells: DataFrame) -> DataFrame:
    """The same-level rule over a leaf catalog (ds, level, cell) that is too large for the driver."""
    own = members(mask)
    found = leaves.where(F.col("ds").isin(own)).join(cells.select("level", "cell").distinct(), ["level", "cell"], "left_semi")
    return found.groupBy("level", "cell").agg(F.count_distinct("ds").alias("n")).where(F.col("n") == len(own)).select("level", "cell")
