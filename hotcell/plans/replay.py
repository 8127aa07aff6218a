"""Batch replay of refinement: the adaptive state of a whole query sequence without a job per query.

A cell is born when its parent splits (level 1: when its dataset is first named) and splits at the first later query that
hits it and is small enough. One equi-join of query cells with occupied cells a level gives every birth and split, so the
number of jobs depends on the depth, not on the number of queries. Merging is off here (``merge_timeline`` adds it).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geometry import Scheme


def occupied(objects: DataFrame, scheme: Scheme, level: int) -> DataFrame:
    """ds, cell, parent and the objects of each occupied cell of a level."""
    places = scheme.place_columns()
    cell, parent = scheme.cell_column(level, places), scheme.cell_column(level - 1, places)
    return objects.select("ds", cell.alias("cell"), parent.alias("parent")).groupBy("ds", "cell", "parent").agg(F.count("*").alias("n_obj"))


def _windows(queries: DataFrame, extent: DataFrame, scheme: Scheme) -> DataFrame:
    """seq, ds, relative volume and first and last places of the widened box at the depth cap."""
    u = scheme.universe
    volume = F.lit(1.0)
    flat = queries.withColumn("ds", F.explode("combo")).join(F.broadcast(extent), "ds")
    for a in range(scheme.dims):
        volume = volume * ((F.col(f"hi{a}") - F.col(f"lo{a}")) / F.lit(float(u.hi[a] - u.lo[a])))
        lo, hi = F.col(f"lo{a}") - F.col(f"max_h{a}"), F.col(f"hi{a}") + F.col(f"max_h{a}")
        pad = lambda c: F.abs(c) * 1e-15
        flat = flat.withColumn(f"p{a}", scheme.place_column(lo - pad(lo), a)).withColumn(f"q{a}", scheme.place_column(hi + pad(hi), a))
    return flat.withColumn("v", volume).select("seq", "ds", "v", *(f"{p}{a}" for a in range(scheme.dims) for p in "pq"))


def _hit_cells(windows: DataFrame, scheme: Scheme, level: int) -> DataFrame:
    step, side = scheme.splits ** (scheme.depth - level), scheme.splits**level
    out, cell = windows, F.lit(0).cast("long")
    for a in range(scheme.dims):
        out = out.withColumn(f"j{a}", F.explode(F.sequence(F.floor(F.col(f"p{a}") / step).cast("long"), F.floor(F.col(f"q{a}") / step).cast("long"))))
        cell = cell * side + F.col(f"j{a}")
    return out.select("seq", "ds", "v", cell.alias("cell"))


def refinement_timeline(objects: DataFrame, queries: DataFrame, extent: DataFrame, scheme: Scheme, rt: float, depth: int) -> DataFrame:
    """ds, level, cell, n_obj, born_seq and split_seq (null: never) of every occupied cell that ever was a leaf.

    ``extent`` is (ds, max_h0..). Cells of the last level do not split.
    """
    windows = _windows(queries, extent, scheme)
    born = windows.groupBy("ds").agg(F.min("seq").alias("born_seq"))
    level1 = occupied(objects, scheme, 1).join(F.broadcast(born), "ds").select("ds", "cell", "n_obj", "born_seq")
    out, now = None, level1
    for level in range(1, depth + 1):
        if level < depth:
            fine = float(scheme.ppl) ** -level
            small = _hit_cells(windows.where(F.lit(fine) > F.lit(rt) * F.col("v")), scheme, level).select("seq", "ds", "cell")
            first = now.join(small, ["ds", "cell"]).where(F.col("seq") > F.col("born_seq")).groupBy("ds", "cell").agg(F.min("seq").alias("split_seq"))
            now = now.join(first, ["ds", "cell"], "left")
        else:
            now = now.withColumn("split_seq", F.lit(None).cast("long"))
        made = now.select("ds", F.lit(level).alias("level"), "cell", "n_obj", "born_seq", "split_seq")
        out = made if out is None else out.unionByName(made)
        if level < depth:
            parents = now.where("split_seq IS NOT NULL").select("ds", F.col("cell").alias("parent"), F.col("split_seq").alias("born_seq"))
            now = occupied(objects, scheme, level + 1).join(parents, ["ds", "parent"]).select("ds", "cell", "n_obj", "born_seq")
    return out


def leaves_after(timeline: DataFrame, seq: int) -> DataFrame:
    """Occupied leaves once query ``seq`` has been processed."""
    alive = (F.col("born_seq") <= seq) & (F.col("split_seq").isNull() | (F.col("split_seq") > seq))
    return timeline.where(alive).select("ds", "level", "cell", "n_obj")


def all_leaves(timeline: DataFrame, scheme: Scheme, seq: int) -> DataFrame:
    """ds, level, cell, n_obj of every leaf once query ``seq`` has been processed, empty ones among them.

    The leaves are the cells of the first level of each touched dataset and the children of split cells, but for those
    that split themselves; an empty cell never splits.
    """
    first = timeline.where(F.col("born_seq") <= seq).select("ds").distinct().select("ds", F.lit(1).alias("level"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(scheme.ppl - 1).cast("long"))).alias("cell"))
    split = timeline.where(F.col("split_seq") <= seq).select("ds", "level", "cell")
    children = split.select("ds", (F.col("level") + 1).alias("level"), "cell", F.explode(F.sequence(F.lit(0), F.lit(scheme.ppl - 1))).alias("part"))
    made, k = None, scheme.splits
    for level in range(2, 9):
        side, cell = k ** (level - 1), F.lit(0).cast("long")
        for a in range(scheme.dims):
            up = F.floor(F.col("cell") / side ** (scheme.dims - 1 - a)).cast("long") % side
            own = F.floor(F.col("part") / k ** (scheme.dims - 1 - a)).cast("long") % k
            cell = cell * (side * k) + up * k + own
        part = children.where(F.col("level") == level).select("ds", "level", cell.alias("cell"))
        made = part if made is None else made.unionByName(part)
        if k ** (level * scheme.dims) > 2**40:
            break
    known = timeline.where(F.col("born_seq") <= seq).select("ds", "level", "cell", "n_obj")
    alive = first.unionByName(made).join(split, ["ds", "level", "cell"], "left_anti")
    return alive.join(known, ["ds", "level", "cell"], "left").withColumn("n_obj", F.coalesce("n_obj", F.lit(0).cast("long")))


def hits(timeline: DataFrame, queries: DataFrame, extent: DataFrame, scheme: Scheme, depth: int) -> DataFrame:
    """seq, ds, level, cell, n_obj of the leaves each query reads (after its own splits)."""
    windows, out = _windows(queries, extent, scheme), None
    for level in range(1, depth + 1):
        own = timeline.where(F.col("level") == level)
        met = own.join(_hit_cells(windows, scheme, level), ["ds", "cell"])
        met = met.where((F.col("seq") >= F.col("born_seq")) & (F.col("split_seq").isNull() | (F.col("seq") < F.col("split_seq"))))
        met = met.select("seq", "ds", "level", "cell", "n_obj")
        out = met if out is None else out.unionByName(met)
    return out


def rewritten(timeline: DataFrame) -> DataFrame:
    """Objects that each query rewrites: first touches and splits."""
    touched = timeline.where("level = 1").select(F.col("born_seq").alias("seq"), "n_obj")
    split = timeline.where("split_seq IS NOT NULL").select(F.col("split_seq").alias("seq"), "n_obj")
    return touched.unionByName(split).groupBy("seq").agg(F.sum("n_obj").alias("objects_rewritten"))


def merge_timeline(all_hits: DataFrame, queries: DataFrame, mt: int = 2, min_size: int = 3) -> DataFrame:
    """(mask, level, cell, merged_seq): when each cell enters its combination's file, without a budget and with leaves
    that no longer split; a cell counts once every member has retrieved it at that level.

    ``all_hits`` may leave empty cells out; a member without objects there then keeps the cell from being merged.
    """
    own = all_hits.join(queries.select("seq", "mask"), "seq")
    nth = F.row_number().over(Window.partitionBy("mask").orderBy("seq"))
    trigger = queries.where(F.bit_count("mask") >= min_size).withColumn("nth", nth).where(F.col("nth") == mt + 1).select("mask", F.col("seq").alias("trigger_seq"))
    whole = own.groupBy("mask", "level", "cell", "seq").agg(F.count_distinct("ds").alias("held")).where(F.col("held") == F.bit_count("mask"))
    first = whole.groupBy("mask", "level", "cell").agg(F.min("seq").alias("seq"))
    return first.join(trigger, "mask").select("mask", "level", "cell", F.greatest("seq", "trigger_seq").alias("merged_seq"))


def timeline_sql(objects: str, values: str, scheme: Scheme, rt: float, depth: int) -> str:
    """The timeline as one DuckDB statement: nested tables level by level over brute-force window tests."""
    d, u, side = scheme.dims, scheme.universe, scheme.splits**scheme.depth
    place = lambda x, a: f"CAST(greatest(0, least({side - 1}, floor(({x} - {float(u.lo[a])!r}e0) / {float(u.hi[a] - u.lo[a])!r}e0 * {float(side)!r}e0))) AS BIGINT)"
    volume = " * ".join(f"((hi{a} - lo{a}) / {float(u.hi[a] - u.lo[a])!r}e0)" for a in range(d))
    lo = lambda a: f"((lo{a} - m{a}) - abs(lo{a} - m{a}) * 1e-15)"
    hi = lambda a: f"((hi{a} + m{a}) + abs(hi{a} + m{a}) * 1e-15)"
    parts = [
        f"obj AS ({objects})",
        f"ext AS (SELECT ds, {', '.join(f'max(h{a}) AS m{a}' for a in range(d))} FROM obj GROUP BY ds)",
        f"q AS (SELECT seq, q.ds, {volume} AS v, {', '.join(f'{place(lo(a), a)} AS p{a}, {place(hi(a), a)} AS q{a}' for a in range(d))} FROM {values} q JOIN ext ON q.ds = ext.ds)",
        f"pl AS (SELECT ds, {', '.join(f'{place(f"c{a}", a)} AS i{a}' for a in range(d))} FROM obj)",
    ]
    packed = lambda level: " + ".join(f"j{a} * {(scheme.splits**level) ** (d - 1 - a)}" for a in range(d))
    for level in range(1, depth + 1):
        step = scheme.splits ** (scheme.depth - level)
        js = ", ".join(f"i{a} // {step} AS j{a}" for a in range(d))
        jn = ", ".join(f"j{a}" for a in range(d))
        parts.append(f"o{level} AS (SELECT ds, {jn}, count(*) AS n_obj FROM (SELECT ds, {js} FROM pl) GROUP BY ALL)")
        if level == 1:
            parts.append(f"b1 AS (SELECT o1.*, f.born AS born_seq FROM o1 JOIN (SELECT ds, min(seq) AS born FROM q GROUP BY ds) f ON o1.ds = f.ds)")
        else:
            up = " AND ".join(f"o.j{a} // {scheme.splits} = t.j{a}" for a in range(d))
            parts.append(f"b{level} AS (SELECT o.*, t.split_seq AS born_seq FROM o{level} o JOIN t{level - 1} t ON o.ds = t.ds AND {up} WHERE t.split_seq IS NOT NULL)")
        if level < depth:
            within = " AND ".join(f"b.j{a} BETWEEN q.p{a} // {step} AND q.q{a} // {step}" for a in range(d))
            fine = repr(float(scheme.ppl) ** -level)
            parts.append(f"t{level} AS (SELECT b.*, (SELECT min(q.seq) FROM q WHERE q.ds = b.ds AND {fine}{'' if 'e' in fine else 'e0'} > {float(rt)!r}e0 * q.v AND q.seq > b.born_seq AND {within}) AS split_seq FROM b{level} b)")
        else:
            parts.append(f"t{level} AS (SELECT b.*, CAST(NULL AS BIGINT) AS split_seq FROM b{level} b)")
    union = " UNION ALL ".join(f"SELECT ds, {lv} AS level, CAST({packed(lv)} AS BIGINT) AS cell, n_obj, born_seq, split_seq FROM t{lv}" for lv in range(1, depth + 1))
    return f"WITH {', '.join(parts)}, timeline AS ({union})"


def leaves_sql(scheme: Scheme, depth: int, seq: int) -> str:
    """All leaves after a query, empty ones among them, as SQL over the tables of ``timeline_sql``."""
    d, k = scheme.dims, scheme.splits
    packed = lambda level: " + ".join(f"j{a} * {(k**level) ** (d - 1 - a)}" for a in range(d))
    js = ", ".join(f"j{a}" for a in range(d))
    digits = ", ".join(f"range({k}) r{a}(x{a})" for a in range(d))
    parts = []
    for level in range(1, depth + 1):
        if level == 1:
            cells = f"SELECT f.ds, {', '.join(f'x{a} AS j{a}' for a in range(d))} FROM (SELECT DISTINCT ds FROM t1 WHERE born_seq <= {seq}) f, {digits}"
        else:
            cells = f"SELECT t.ds, {', '.join(f't.j{a} * {k} + x{a} AS j{a}' for a in range(d))} FROM t{level - 1} t, {digits} WHERE t.split_seq <= {seq}"
        parts.append(f"SELECT c.ds, {level} AS level, CAST({packed(level).replace('j', 'c.j')} AS BIGINT) AS cell, coalesce(t.n_obj, 0) AS n_obj FROM ({cells}) c LEFT JOIN t{level} t USING (ds, {js}) WHERE t.split_seq IS NULL OR t.split_seq > {seq}")
    return " UNION ALL ".join(parts)
