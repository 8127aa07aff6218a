"""Objects, cells and range queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.geometry import Box
from ..operators.range_query import assign_centre, assign_overlap, extended_range, extents, global_extent, overlap_range, range_batch, scan_range
from ..plans.workload import to_frame
from ..sources.mapping import CUST, DOC, EVENT, LINE, MAPPINGS, ORDER, PART, SUPP, vectors
from .common import ALL, CENTRAL, TREE, answer_sql, answers, batch_sql, cell_sql, count_by, place_sql, standard

QUERIES, SQL = {}, {}


def _objects(name, mapping):
    QUERIES[f"objects_m{name}"] = lambda s, d: mapping.load(s, d)
    SQL[f"objects_m{name}"] = mapping.duckdb()


for _name, _mapping in MAPPINGS.items():
    _objects(_name, _mapping)

_O = f"({LINE.duckdb()})"
QUERIES["dataset_registry_counts"] = lambda s, d: count_by(LINE.load(s, d), "ds")
SQL["dataset_registry_counts"] = f"SELECT ds, count(*) AS n FROM {_O} GROUP BY ds"
QUERIES["max_extent_by_dataset"] = lambda s, d: extents(LINE.load(s, d), 3)
SQL["max_extent_by_dataset"] = f"SELECT ds, max(h0) AS max_h0, max(h1) AS max_h1, max(h2) AS max_h2 FROM {_O} GROUP BY ds"
QUERIES["universe_bounds"] = lambda s, d: LINE.load(s, d).agg(*(f(f"c{a}").alias(f"{n}{a}") for a in range(3) for f, n in ((F.min, "lo"), (F.max, "hi"))))
SQL["universe_bounds"] = f"SELECT {', '.join(f'min(c{a}) AS lo{a}, max(c{a}) AS hi{a}' for a in range(3))} FROM {_O}"
QUERIES["rejected_rows"] = lambda s, d: LINE.rejects(s.read.parquet(f"{d}/lineitem.parquet"))
SQL["rejected_rows"] = f"SELECT * FROM {_O} WHERE ds IS NULL OR c0 IS NULL OR c1 IS NULL OR c2 IS NULL"


def _cells(level):
    QUERIES[f"cells_level{level}_counts"] = lambda s, d: count_by(assign_centre(LINE.load(s, d), TREE, level), "ds", "cell")
    SQL[f"cells_level{level}_counts"] = f"SELECT ds, {cell_sql(TREE, level)} AS cell, count(*) AS n FROM {_O} GROUP BY ALL"


for _level in (1, 2, 3):
    _cells(_level)


def _replication(s, d):
    objects, out = LINE.load(s, d), None
    for level in (1, 2, 3):
        one = assign_overlap(objects, TREE, level).groupBy("ds").agg(F.count("*").alias("n")).withColumn("level", F.lit(level))
        out = one if out is None else out.unionByName(one)
    return out


def _cells_over(level):
    step = TREE.splits ** (TREE.depth - level)
    return " * ".join(f"({place_sql(TREE, f'(c{a} + h{a})', a)} // {step} - {place_sql(TREE, f'(c{a} - h{a})', a)} // {step} + 1)" for a in range(3))


QUERIES["assign_overlap_replication"] = _replication
SQL["assign_overlap_replication"] = " UNION ALL ".join(f"SELECT ds, CAST(sum({_cells_over(lv)}) AS BIGINT) AS n, {lv} AS level FROM {_O} GROUP BY ds" for lv in (1, 2, 3))
QUERIES["assign_overlap_dedup_range"] = lambda s, d: answers(overlap_range(LINE.load(s, d), TREE, 2, CENTRAL, ALL), LINE)
SQL["assign_overlap_dedup_range"] = answer_sql(LINE, CENTRAL, ALL)

_E = lambda m, o: global_extent(o, m.dims)


def _range(name, mapping, box, datasets, mode="intersects"):
    def query(s, d):
        objects = mapping.load(s, d)
        if mode == "inside":
            return answers(scan_range(objects, box, datasets, mode), mapping)
        return answers(extended_range(objects, box, datasets, _E(mapping, objects)), mapping)

    QUERIES[name], SQL[name] = query, answer_sql(mapping, box, datasets, mode)


_range("range_single", LINE, CENTRAL, [3])
_range("range_multi_dataset", LINE, CENTRAL, [0, 2, 5, 7])
_range("range_inside", LINE, CENTRAL, ALL, "inside")
_range("range_whole_universe", LINE, Box(LINE.universe.lo, LINE.universe.hi), ALL)
_range("range_outside", LINE, Box((9000.0, 0.0, 0.0), (9001.0, 1.0, 1.0)), ALL)
_range("range_events", EVENT, Box((500000.0, 100.0, 0.0), (900000.0, 700.0, 90.0)), ALL)
_range("range_orders_2d", ORDER, Box((500.0, 100000.0), (900.0, 200000.0)), list(range(15)))
_range("range_vec_4d", vectors(4), Box((-0.1,) * 4, (0.12,) * 4), ALL)
_range("range_cust_1d", CUST, Box((-500.0,), (0.0,)), [0, 1, 2, 3, 4])
_range("range_doc_heavy_tail", DOC, Box((8000.0,), (262144.0,)), [0, 1, 2, 3])
_range("range_supp_1d", SUPP, Box((0.0,), (3000.0,)), [0, 1, 2, 3, 4])
_range("range_part_ties", PART, Box((10.0, 900.0), (20.0, 1000.0)), [0, 1, 2, 3, 4, 5])
QUERIES["range_no_extension_misses"] = lambda s, d: answers(LINE.load(s, d).where(" AND ".join(f"c{a} BETWEEN {lo} AND {hi}" for a, (lo, hi) in enumerate(zip(CENTRAL.lo, CENTRAL.hi)))), LINE)
SQL["range_no_extension_misses"] = f"SELECT ds, {', '.join(LINE.key)} FROM {_O} WHERE " + " AND ".join(f"c{a} BETWEEN {lo!r}e0 AND {hi!r}e0" for a, (lo, hi) in enumerate(zip(CENTRAL.lo, CENTRAL.hi)))

_Q = list(standard("zipf", 60))


def _batch(s, d, queries=_Q):
    objects = LINE.load(s, d)
    return range_batch(objects, to_frame(s, queries), global_extent(objects, 3), TREE, 2)


QUERIES["range_batch"] = lambda s, d: answers(_batch(s, d), LINE, "seq")
SQL["range_batch"] = batch_sql(LINE, _Q)
QUERIES["range_agg"] = lambda s, d: _batch(s, d).groupBy("seq", "ds").agg(F.count("*").alias("n"), F.min("c1").alias("least"), F.max("c1").alias("most"))
SQL["range_agg"] = batch_sql(LINE, _Q, "q.seq, o.ds, count(*) AS n, min(c1) AS least, max(c1) AS most") + " GROUP BY q.seq, o.ds"
