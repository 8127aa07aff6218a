"""The static competitors: uniform grid, packed R-tree, neighbour-crawling tiles and the fully built tree.

Each comes in both strategies: one index a dataset (only the queried ones are probed) and one for all (probed whole,
unqueried datasets filtered out). Indexes are frames; leaf tables are small compared with the objects (one row a page).
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import Box, Scheme, intersects
from ..sources.store import shared_folder
from .range_query import extents

#: Cuts of an axis, of all groups, up to which a build broadcasts them (8 bytes each); their groups are counted.
BROADCAST_CUTS = 1 << 21


@dataclass(frozen=True)
class Grid:
    """g cells an axis; objects by centre, queries by the widened window."""

    rows: DataFrame
    extents: dict[int, tuple[float, ...]]
    cells: int
    scheme: Scheme
    per_dataset: bool


def grid_coordinate(x: Column, lo: float, hi: float, g: int) -> Column:
    return F.greatest(F.lit(0), F.least(F.lit(g - 1), F.floor((x - F.lit(lo)) / F.lit(hi - lo) * float(g)))).cast("int")


def grid_build(objects: DataFrame, scheme: Scheme, g: int = 60, per_dataset: bool = True, path: str | None = None, max_records_per_file: int = 0) -> Grid:
    """Assigns all objects; with a path they are also written in cell order, a bounded number to a file."""
    u = scheme.universe
    rows = objects.withColumns({f"g{a}": grid_coordinate(F.col(f"c{a}"), float(u.lo[a]), float(u.hi[a]), g) for a in range(scheme.dims)})
    found = {r[0]: tuple(r[1:]) for r in extents(objects, scheme.dims).collect()}  # one row a dataset
    if path:
        order = (["ds"] if per_dataset else []) + [f"g{a}" for a in range(scheme.dims)]
        spark = objects.sparkSession
        laid = rows.repartitionByRange(spark.sparkContext.defaultParallelism, *order).sortWithinPartitions(*order)
        laid.write.option("maxRecordsPerFile", max_records_per_file).mode("overwrite").parquet(path)
        rows = spark.read.parquet(path)
    return Grid(rows, found, g, scheme, per_dataset)


def grid_candidates(grid: Grid, box: Box, datasets: list[int]) -> DataFrame:
    """What the grid's cells bring up: per dataset with its own extent, or from all datasets with the largest."""
    out = F.lit(False)
    dims, g, u = grid.scheme.dims, grid.cells, grid.scheme.universe
    zero = (0.0,) * dims
    groups = [([d], grid.extents.get(d, zero)) for d in datasets] if grid.per_dataset else [(None, tuple(max(x) for x in zip(*grid.extents.values(), strict=True)) if grid.extents else zero)]
    at = lambda x, a: max(0, min(g - 1, int((x - u.lo[a]) / (u.hi[a] - u.lo[a]) * g // 1)))
    for ds, e in groups:
        w = box.widened(e)
        if any(b < lo or a > hi for a, b, lo, hi in zip(w.lo, w.hi, u.lo, u.hi, strict=True)):
            continue
        own = F.lit(True) if ds is None else F.col("ds").isin(ds)
        for a in range(dims):
            own = own & F.col(f"g{a}").between(at(w.lo[a], a), at(w.hi[a], a))
        out = out | own
    return grid.rows.where(out)


def grid_query(grid: Grid, box: Box, datasets: list[int]) -> DataFrame:
    found = grid_candidates(grid, box, datasets).where(F.col("ds").isin(datasets) & intersects(box))
    return found.drop(*(f"g{a}" for a in range(grid.scheme.dims)))


def grid_sweep(objects: DataFrame, scheme: Scheme, sizes: list[int], box: Box, datasets: list[int]) -> DataFrame:
    """Candidates of a query for each grid size: what a tuning run compares."""
    out = None
    for g in sizes:
        one = grid_candidates(grid_build(objects, scheme, g), box, datasets).agg(F.count("*").alias("candidates")).select(F.lit(g).alias("g"), "candidates")
        out = one if out is None else out.unionByName(one)
    return out


@dataclass(frozen=True)
class Pages:
    """Packed pages: objects with a page number, and one row a page with its box and, if it has one, its tile.

    The tiles of a packing cover all space without a gap; outer ones have infinite sides.
    """

    rows: DataFrame
    pages: DataFrame
    per_dataset: bool
    dims: int
    #: Inner levels of the tree, the leaves' parents first; each node with its parent's name.
    levels: tuple[DataFrame, ...] = ()


def _cuts(n: int, capacity: int, dims: int) -> int:
    """Slabs of an axis: the dims-th root of the number of pages, rounded up."""
    pages, s = -(-n // capacity), 1
    while s**dims < pages:
        s += 1
    return s


def str_build(objects: DataFrame, capacity: int, dims: int, key: tuple[str, ...], per_dataset: bool = True, slabs: int | None = None) -> Pages:
    """Sort-tile-recursive packing by nested ranks: slabs of axis 0, in them slabs of axis 1, and so on; ties by key.

    Ranks are taken within a dataset and slab. All objects together have no such group on the first axis, so their first
    slabs are cut at quantiles.
    """
    n = _largest(objects, per_dataset)
    s = slabs or _cuts(n, capacity, dims)
    rows, by = objects, ["ds"] if per_dataset else []
    for a in range(dims):
        if by:
            rows = rows.withColumn(f"s{a}", F.ntile(s).over(Window.partitionBy(*by).orderBy(f"c{a}", *key)))
        else:
            rows = _slabbed(rows, [], F.col(f"c{a}"), s, f"s{a}").drop("below", "above")
        by.append(f"s{a}")
    return _paged(rows, [f"s{a}" for a in range(dims)], dims, per_dataset)


def _largest(objects: DataFrame, per_dataset: bool) -> int:
    return (objects.groupBy("ds").count().agg(F.max("count")) if per_dataset else objects.agg(F.count("*"))).first()[0] or 1


def _slabbed(rows: DataFrame, by: list[str], x: Column, s: int, name: str, accuracy: int = 10_000) -> DataFrame:
    """The slab of each row among ``s`` cut at quantiles of its group, and the slab's borders: above the lower one, up to
    the upper one. The first and the last slab that hold a value reach to infinity, so that the slabs leave no gap."""
    if s == 1:
        return rows.withColumns({name: F.lit(1), "below": F.lit(float("-inf")), "above": F.lit(float("inf"))})
    shares = [k / s for k in range(1, s)]
    keyed = rows.withColumn("slab_value", x.cast("double")).withColumn("slab_all", F.lit(0))
    keys = [*by, "slab_all"]
    cuts = keyed.groupBy(*keys).agg(F.percentile_approx("slab_value", shares, accuracy).alias("slab_cuts"), F.max("slab_value").alias("slab_top"))
    # a row a group; written, so that the next axis does not compute this one's cuts again
    cuts = kept(cuts.withColumn("slab_cuts", F.filter("slab_cuts", _under(F.col("slab_top")))))
    if cuts.count() * s <= BROADCAST_CUTS:
        cuts = F.broadcast(cuts)
    found = _placed(keyed.join(cuts, keys), s, name).withColumn(name, F.col(name) + 1)
    below = F.coalesce(F.get("slab_cuts", F.col(name) - 2), F.lit(float("-inf")))
    above = F.coalesce(F.get("slab_cuts", F.col(name) - 1), F.lit(float("inf")))
    return found.withColumns({"below": below, "above": above}).drop("slab_value", "slab_all", "slab_cuts", "slab_top")


def kept(small: DataFrame) -> DataFrame:
    """A small table of a build, written to the shared folder and read again."""
    path = f"{shared_folder(small.sparkSession)}/build-{uuid.uuid4().hex}"
    small.write.parquet(path)
    return small.sparkSession.read.schema(small.schema).parquet(path)


def pages_kept(index: Pages) -> Pages:
    """The same packing with its page table written, for those that read the table often."""
    return replace(index, pages=kept(index.pages))


def pages_placed(index: Pages) -> DataFrame:
    """The sides and the reach of the pages with ``at``, their place on disk: by dataset, then slab by slab.

    Places are ranks within a dataset's slab of the first axis after the pages of the slabs before; the table of such slabs is
    all that one task sums up.
    """
    d = index.dims
    owner, slabs = ["ds"] if index.per_dataset else [], [f"s{a}" for a in range(d)]
    group = [*owner, *(slabs[:1] if d > 1 else [])]
    rank = F.row_number().over(Window.partitionBy(*group, F.lit(0)).orderBy(*(slabs[1:] if d > 1 else slabs)))
    counted = index.pages.groupBy(*group).agg(F.count("*").alias("pages"))
    before = counted.withColumn("before", F.sum("pages").over(Window.orderBy(*group, "pages")) - F.col("pages")).drop("pages")
    placed = index.pages.withColumn("rank", rank)
    placed = placed.join(F.broadcast(before), group) if group else placed.crossJoin(before)
    sides = [f"{m}{a}" for m in ("min", "max") for a in range(d)]
    return placed.select(*owner, (F.col("before") + F.col("rank")).alias("at"), "n", *sides, *_reach("", d))


def _under(x: Column):
    return lambda cut: cut < x


def _placed(rows: DataFrame, s: int, name: str) -> DataFrame:
    """The number of sorted ``slab_cuts`` below ``slab_value``, by halving: a step a column, as each is used twice."""
    rows = rows.withColumn(name, F.lit(0))
    for k in reversed(range((s - 1).bit_length())):
        rows = rows.withColumn(name, F.when(F.get("slab_cuts", F.col(name) + (2**k - 1)) < F.col("slab_value"), F.col(name) + 2**k).otherwise(F.col(name)))
    return rows


def str_build_by_quantiles(objects: DataFrame, capacity: int, dims: int, per_dataset: bool = True, path: str | None = None) -> Pages:
    """The same packing with cuts from quantile sketches instead of total ranks: no window over a whole dataset.

    Slabs know their borders, so the pages have tiles. With a path the rows are written there with their slabs, and the pages
    are made of what was written.
    """
    s = _cuts(_largest(objects, per_dataset), capacity, dims)
    rows, by = objects, ["ds"] if per_dataset else []
    for a in range(dims):
        rows = _slabbed(rows, by, F.col(f"c{a}"), s, f"s{a}").withColumnsRenamed({"below": f"tlo{a}", "above": f"thi{a}"})
        by.append(f"s{a}")
    return _paged(rows, [f"s{a}" for a in range(dims)], dims, per_dataset, tiled=True, path=path)


def mbr(dims: int) -> list[Column]:
    """Bounding box of a group, as plain minima and maxima."""
    return [F.min(F.col(f"c{a}") - F.col(f"h{a}")).alias(f"min{a}") for a in range(dims)] + [F.max(F.col(f"c{a}") + F.col(f"h{a}")).alias(f"max{a}") for a in range(dims)]


def _paged(rows: DataFrame, slabs: list[str], dims: int, per_dataset: bool, tiled: bool = False, path: str | None = None) -> Pages:
    tile = [f"{t}{a}" for t in ("tlo", "thi") for a in range(dims)] if tiled else []
    owner = ["ds"] if per_dataset else []
    page = F.concat_ws("-", *map(F.col, [*owner, *slabs])).alias("page")
    rows = rows.select("*", page)
    if path:
        rows.write.mode("overwrite").parquet(path)
        rows = rows.sparkSession.read.schema(rows.schema).parquet(path)
    # grouped by numbers, named afterwards; equal slabs of an axis lie side by side on disk: the place in that order
    pages = rows.groupBy(*owner, *slabs).agg(F.count("*").alias("n"), *mbr(dims), *(F.min(t).alias(t) for t in tile))
    sides = [f"{m}{a}" for m in ("min", "max") for a in range(dims)]
    return Pages(rows.drop(*slabs, *tile), pages.select(page, "n", *owner, *sides, *slabs, *tile), per_dataset, dims)


def tree_build(index: Pages, fanout: int = 64) -> Pages:
    """The packed tree over the pages: nodes of a level are packed like objects, by their boxes' centres, up to a root (a
    dataset). Cuts are quantiles again, so no task sees a whole level."""
    own = [F.col("ds")] if index.per_dataset else [F.lit(0).alias("ds")]
    box = [f"{m}{a}" for a in range(index.dims) for m in ("min", "max")]
    level, out = kept(index.pages.select(F.col("page").alias("node"), *own, *box)), []
    while (n := _largest(level, True)) > 1:
        s, rows, by = _cuts(n, fanout, index.dims), level, ["ds"]
        for a in range(index.dims):
            rows = _slabbed(rows, by, (F.col(f"min{a}") + F.col(f"max{a}")) / 2, s, f"s{a}").drop("below", "above")
            by.append(f"s{a}")
        rows = rows.withColumn("parent", F.concat_ws("-", F.lit(f"L{len(out)}"), *by)).select("node", "parent", "ds", *box)
        rows = kept(rows)
        out.append(rows)
        if s == 1:
            break
        level = rows.groupBy(F.col("parent").alias("node"), "ds").agg(*(F.min(f"min{a}").alias(f"min{a}") for a in range(index.dims)), *(F.max(f"max{a}").alias(f"max{a}") for a in range(index.dims)))
    return replace(index, levels=tuple(out))


def tree_descent(tree: Pages, box: Box, datasets: list[int]) -> list[DataFrame]:
    """The nodes of each level, the root's children first, that the query's box meets below nodes that it meets."""
    out: list[DataFrame] = []
    for k, level in enumerate(reversed(tree.levels)):
        met = level.where(_meets_box(box, tree.dims))
        if tree.per_dataset and k == 0:
            met = met.where(F.col("ds").isin(datasets))
        out.append(met if not out else met.join(out[-1].select(F.col("node").alias("parent")), "parent", "left_semi"))
    return out


def _meets_box(box: Box, dims: int, lo: str = "min", hi: str = "max") -> Column:
    test = F.lit(True)
    for a in range(dims):
        test = test & (F.col(f"{lo}{a}") <= box.hi[a]) & (F.col(f"{hi}{a}") >= box.lo[a])
    return test


def pages_hit(index: Pages, box: Box, datasets: list[int]) -> DataFrame:
    """Pages whose boxes meet the query's, from the flat page table."""
    own = F.col("ds").isin(datasets) if index.per_dataset else F.lit(True)
    return index.pages.where(own & _meets_box(box, index.dims))


def rtree_query(index: Pages, box: Box, datasets: list[int]) -> DataFrame:
    """Down the tree, or without inner levels (one page only, or no tree built) over the page table; then the objects."""
    found = tree_descent(index, box, datasets)
    hit = found[-1].select(F.col("node").alias("page")) if found else pages_hit(index, box, datasets).select("page")
    return index.rows.join(hit, "page", "left_semi").where(F.col("ds").isin(datasets) & intersects(box)).drop("page")


def tile_neighbours(index: Pages) -> DataFrame:
    """Pairs of pages (of one dataset, or of all) whose boxes overlap: the links that a crawl follows.

    The tables joined have a row a page; a first-axis band makes the join an equi-join.
    """
    d = index.dims
    width = index.pages.agg(F.avg(F.col("max0") - F.col("min0"))).first()[0] or 1.0
    band = F.explode(F.sequence(F.floor(F.col("min0") / width).cast("long"), F.floor(F.col("max0") / width).cast("long")))
    side = lambda p: index.pages.select(F.col("page").alias(f"{p}page"), *([F.col("ds").alias("ds")] if index.per_dataset else [F.lit(0).alias("ds")]), *(F.col(f"{m}{a}").alias(f"{p}{m}{a}") for a in range(d) for m in ("min", "max")), band.alias("band"))
    test = F.col("apage") != F.col("bpage")
    for a in range(d):
        test = test & (F.col(f"amin{a}") <= F.col(f"bmax{a}")) & (F.col(f"bmin{a}") <= F.col(f"amax{a}"))
    return side("a").join(side("b"), ["ds", "band"]).where(test).select("ds", F.col("apage").alias("page"), F.col("bpage").alias("neighbour")).distinct()


def _reach(p: str, dims: int) -> list[Column]:
    """What a page stands for in a crawl: its tile and its objects' box together."""
    lo = [F.least(f"tlo{a}", f"min{a}").alias(f"{p}lo{a}") for a in range(dims)]
    return lo + [F.greatest(f"thi{a}", f"max{a}").alias(f"{p}hi{a}") for a in range(dims)]


def crawl_links(index: Pages, bands: int | None = None) -> DataFrame:
    """page, neighbour and the neighbour's reach, for pages (of one dataset, or of all) whose reaches touch.

    Tiles cover space, so the pages that any box meets are connected by these links. Pages are joined on the cells of a
    coarse raster of the data's box that they cover, as many a axis as the packing has slabs; a pair counts in the first
    cell that both cover, so that no pair comes twice.
    """
    d = index.dims
    edges = index.pages.agg(*(F.min(f"min{a}").alias(f"l{a}") for a in range(d)), *(F.max(f"max{a}").alias(f"h{a}") for a in range(d)), F.count("*").alias("n")).first()
    if not edges["n"]:
        return index.pages.select("page", F.col("page").alias("neighbour"), *_reach("n", d))
    s = bands or max(1, round((edges["n"] / (index.pages.select("ds").distinct().count() if index.per_dataset else 1)) ** (1 / d)))
    own = [F.col("ds") if index.per_dataset else F.lit(0).alias("ds")]

    def side(p: str) -> DataFrame:
        rows = index.pages.select(F.col("page").alias(f"{p}page"), *own, *_reach(p, d))
        for a in range(d):
            width = max((edges[f"h{a}"] - edges[f"l{a}"]) / s, 1e-12)
            at = lambda c: F.floor((F.greatest(F.lit(edges[f"l{a}"]), F.least(F.lit(edges[f"h{a}"]), F.col(c))) - edges[f"l{a}"]) / width)  # noqa: B023, E731
            rows = rows.withColumn(f"{p}band{a}", at(f"{p}lo{a}")).withColumn(f"band{a}", F.explode(F.sequence(F.col(f"{p}band{a}"), at(f"{p}hi{a}"))))
        return rows

    test = F.col("apage") != F.col("bpage")
    for a in range(d):
        test = test & (F.col(f"band{a}") == F.greatest(f"aband{a}", f"bband{a}"))
        test = test & (F.col(f"alo{a}") <= F.col(f"bhi{a}")) & (F.col(f"blo{a}") <= F.col(f"ahi{a}"))
    met = side("a").join(side("b"), ["ds", *(f"band{a}" for a in range(d))]).where(test)
    reach = [F.col(f"b{e}{a}").alias(f"n{e}{a}") for e in ("lo", "hi") for a in range(d)]
    return met.select(F.col("apage").alias("page"), F.col("bpage").alias("neighbour"), *reach)


def crawled(index: Pages, links: DataFrame, box: Box, datasets: list[int], folder: str, rounds: int = 10_000) -> tuple[DataFrame, int]:
    """The pages (page, round) that a crawl visits, and its rounds. Seed: the page a dataset whose tile holds the box's centre;
    then, round by round, linked pages whose reach meets the box. Each round's new pages are a small table of its own; the
    links between pages that meet the box, which are all that it can follow, are taken from the others once.
    """
    d, spark = index.dims, index.rows.sparkSession
    middle = [(lo + hi) / 2 for lo, hi in zip(box.lo, box.hi, strict=True)]
    seed = F.col("ds").isin(datasets) if index.per_dataset else F.lit(True)
    for a, x in enumerate(middle):
        seed = seed & (F.col(f"tlo{a}") < x) & (F.col(f"thi{a}") >= x)
    base = f"{folder}/crawl-{uuid.uuid4().hex}"
    index.pages.where(seed).select("page").write.parquet(f"{base}/round=0")
    schema = "page string, round int"
    within = index.pages.select("page", *_reach("n", d)).where(_meets_box(box, d, "nlo", "nhi")).select("page")
    links = kept(links.where(_meets_box(box, d, "nlo", "nhi")).join(within, "page", "left_semi").select("page", "neighbour"))
    for k in range(1, rounds):
        seen = spark.read.schema(schema).parquet(base)
        near = links.join(seen.where(F.col("round") == k - 1), "page", "left_semi").select(F.col("neighbour").alias("page")).distinct()
        near.join(seen, "page", "left_anti").write.parquet(f"{base}/round={k}")
        if spark.read.parquet(f"{base}/round={k}").isEmpty():
            break
    return spark.read.schema(schema).parquet(base), k


def crawl_query(index: Pages, links: DataFrame, box: Box, datasets: list[int], folder: str | None = None) -> DataFrame:
    """The objects of the pages that the crawl reaches and whose boxes meet the query's."""
    reached, _ = crawled(index, links, box, datasets, folder or shared_folder(index.rows.sparkSession))
    pages = pages_hit(index, box, datasets).join(reached, "page", "left_semi").select("page")
    return index.rows.join(pages, "page", "left_semi").where(F.col("ds").isin(datasets) & intersects(box)).drop("page")


def full_tree_build(objects: DataFrame, scheme: Scheme, depth: int) -> DataFrame:
    """All leaves at the target depth at once."""
    return objects.withColumn("cell", scheme.cell_column(depth, scheme.place_columns()))


def full_tree_query(tree: DataFrame, scheme: Scheme, depth: int, box: Box, datasets: list[int], extent: tuple[float, ...]) -> DataFrame:
    cells = list(scheme.cells(box.widened(extent), depth))
    if not cells:
        return tree.where(F.lit(False)).drop("cell")
    listed = F.array_contains(F.lit(cells), F.col("cell")) if len(cells) > 64 else F.col("cell").isin(cells)
    return tree.where(F.col("ds").isin(datasets) & F.col("cell").between(min(cells), max(cells)) & listed & intersects(box)).drop("cell")


def assign_median(objects: DataFrame, dims: int, levels: int) -> DataFrame:
    """The data-oriented alternative: each level halves every group at its median, one axis after the other."""
    rows = objects.withColumn("path", F.lit(""))
    for level in range(levels):
        a = level % dims
        # the lower median, exactly: the least value that half of the group does not exceed; values are counted first
        own = Window.partitionBy("ds", "path")
        counted = rows.groupBy("ds", "path", F.col(f"c{a}").alias("cut")).count()
        counted = counted.withColumns({"below": F.sum("count").over(own.orderBy("cut")), "all": F.sum("count").over(own)})
        cut = counted.where(2 * F.col("below") >= F.col("all")).groupBy("ds", "path").agg(F.min("cut").alias("cut"))
        rows = rows.join(cut, ["ds", "path"]).withColumn("path", F.concat("path", F.when(F.col(f"c{a}") <= F.col("cut"), "0").otherwise("1"))).drop("cut")
    return rows
