"""Range queries without adaptive state: the scan, the window-extended cell filter, overlap assignment, and batches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import Box, Scheme, centre_within, inside, intersects

#: Query cells up to which a batch join broadcasts them; their number is counted, boxes times the cells they meet.
BROADCAST_CELLS = 100_000


def scan_range(objects: DataFrame, box: Box, datasets: list[int], mode: str = "intersects") -> DataFrame:
    """Full scan: the box test on every object of the datasets. The truth that all others are held against."""
    test = {"intersects": intersects, "inside": inside}[mode](box)
    return objects.where(F.col("ds").isin(datasets) & test)


def extents(objects: DataFrame, dims: int) -> DataFrame:
    """Largest half-extent of each dataset and axis."""
    return objects.groupBy("ds").agg(*(F.max(f"h{a}").alias(f"max_h{a}") for a in range(dims)))


def global_extent(objects: DataFrame, dims: int) -> tuple[float, ...]:
    found = objects.agg(*(F.max(f"h{a}") for a in range(dims))).first()
    return tuple(x or 0.0 for x in found)


def extended_range(objects: DataFrame, box: Box, datasets: list[int], extent: tuple[float, ...]) -> DataFrame:
    """Window extension: plain, pushable bounds on the centres select candidates, the true box decides."""
    return objects.where(F.col("ds").isin(datasets) & centre_within(box.widened(extent)) & intersects(box))


def assign_centre(objects: DataFrame, scheme: Scheme, level: int) -> DataFrame:
    """Each object in the one cell of its centre."""
    return objects.withColumn("cell", scheme.cell_column(level, scheme.place_columns()))


def _overlapped(objects: DataFrame, scheme: Scheme, level: int) -> DataFrame:
    step = scheme.splits ** (scheme.depth - level)
    out = objects
    for a in range(scheme.dims):
        lo = F.floor(scheme.place_column(F.col(f"c{a}") - F.col(f"h{a}"), a) / step).cast("long")
        hi = F.floor(scheme.place_column(F.col(f"c{a}") + F.col(f"h{a}"), a) / step).cast("long")
        out = out.withColumn(f"o{a}", lo).withColumn(f"j{a}", F.explode(F.sequence(lo, hi)))
    return out


def assign_overlap(objects: DataFrame, scheme: Scheme, level: int) -> DataFrame:
    """Each object in every cell its box overlaps (replicated)."""
    side, out = scheme.splits**level, F.lit(0).cast("long")
    for a in range(scheme.dims):
        out = out * side + F.col(f"j{a}")
    return _overlapped(objects, scheme, level).withColumn("cell", out).drop(*(f"{p}{a}" for p in "oj" for a in range(scheme.dims)))


def overlap_range(objects: DataFrame, scheme: Scheme, level: int, box: Box, datasets: list[int]) -> DataFrame:
    """Range query over replicated objects; a replica counts only in the least cell that object and query share."""
    spans = scheme.spans(box, level)
    if spans is None:
        return objects.where(F.lit(False))
    rows = _overlapped(objects.where(F.col("ds").isin(datasets)), scheme, level)
    for a, (lo, hi) in enumerate(spans):
        rows = rows.where(F.col(f"j{a}").between(lo, hi) & (F.col(f"j{a}") == F.greatest(F.col(f"o{a}"), F.lit(lo))))
    return rows.where(intersects(box)).drop(*(f"{p}{a}" for p in "oj" for a in range(scheme.dims)))


def _hits(dims: int) -> Column:
    out = F.lit(True)
    for a in range(dims):
        out = out & (F.col(f"c{a}") - F.col(f"h{a}") <= F.col(f"hi{a}")) & (F.col(f"c{a}") + F.col(f"h{a}") >= F.col(f"lo{a}"))
    return out


def query_cells(queries: DataFrame, extent: tuple[float, ...], scheme: Scheme, level: int) -> DataFrame:
    """seq, ds, the box and one row for each cell of the level that the widened box meets."""
    step, side = scheme.splits ** (scheme.depth - level), scheme.splits**level
    out = queries.withColumn("ds", F.explode("combo")).drop("combo", "mask")
    cell = F.lit(0).cast("long")
    for a, e in enumerate(extent):
        pad = lambda c: F.abs(c) * 1e-12 + 1e-9
        lo, hi = F.col(f"lo{a}") - F.lit(e), F.col(f"hi{a}") + F.lit(e)
        first = F.floor(scheme.place_column(lo - pad(lo), a) / step).cast("long")
        last = F.floor(scheme.place_column(hi + pad(hi), a) / step).cast("long")
        out = out.withColumn(f"j{a}", F.explode(F.sequence(first, last)))
        cell = cell * side + F.col(f"j{a}")
    return out.withColumn("cell", cell).drop(*(f"j{a}" for a in range(scheme.dims)))


def range_batch(objects: DataFrame, queries: DataFrame, extent: tuple[float, ...], scheme: Scheme, level: int, strategy: str | None = None) -> DataFrame:
    """All answers of a query table in one job: queries exploded to cells, an equi-join on (ds, cell), the box decides.

    A range condition would be a nested loop; the equi-join is a hash join. The query cells are broadcast only while their
    counted rows are few; beyond that the join exchanges both sides by (ds, cell). ``strategy`` names a join hint instead.
    """
    cells = query_cells(queries, extent, scheme, level)
    if strategy:
        cells = cells.hint(strategy)
    elif cells.count() <= BROADCAST_CELLS:
        cells = F.broadcast(cells)
    return assign_centre(objects, scheme, level).join(cells, ["ds", "cell"]).where(_hits(scheme.dims)).drop("cell", *(f"{p}{a}" for p in ("lo", "hi") for a in range(scheme.dims)))


def theta_batch(objects: DataFrame, queries: DataFrame, dims: int) -> DataFrame:
    """The same by the plain overlap condition: a nested loop, for checks on small tables only."""
    flat = queries.withColumn("qds", F.explode("combo")).drop("combo", "mask")
    return objects.join(F.broadcast(flat), (F.col("ds") == F.col("qds")) & _hits(dims)).drop("qds", *(f"{p}{a}" for p in ("lo", "hi") for a in range(dims)))
