"""The adaptive engine at work, and its state replayed in batch and in SQL."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.geometry import Box, Scheme
from ..functions.masks import mask_of, members
from ..operators.baselines import kept
from ..operators.merger import mergeable_frame
from ..operators.range_query import extents
from ..plans.engine import Engine, Params, SparkBackend
from ..plans.replay import all_leaves, hits, leaves_after, leaves_sql, merge_timeline, occupied, refinement_timeline, rewritten, timeline_sql
from ..plans.workload import RangeQuery, to_frame, to_values
from ..sources.datasource import options_of, register
from ..sources.mapping import LINE, ORDER
from ..sources.store import SegmentStore
from .common import BINARY, CENTRAL, TREE, answer_sql, answers, batch_sql, standard

QUERIES, SQL = {}, {}
_Q40 = list(standard("zipf", 40, volume=1e-2))
DEPTH, RT = 3, 4.0


def engine(spark: SparkSession, sf_dir: str, params: Params = Params()) -> Engine:
    return Engine(SparkBackend(LINE.load(spark, sf_dir), SegmentStore(spark, TREE)), TREE, list(range(10)), params)


def _run(queries: list[RangeQuery], params: Params = Params()):
    def query(s: SparkSession, d: str) -> DataFrame:
        own = engine(s, d, params)
        parts = [own.range_query(q.box, q.datasets, seq=q.seq).answers.withColumn("seq", F.lit(q.seq).cast("long")) for q in queries]
        return answers(reduce(DataFrame.unionByName, parts), LINE, "seq")

    return query


_ONE = [RangeQuery(1, CENTRAL, (0, 1, 2))]
_MERGING = [RangeQuery(k, Box(tuple(x + dx for x, dx in zip(CENTRAL.lo, (8.0 * k, 300.0 * k, 0.1 * k))), tuple(x + dx for x, dx in zip(CENTRAL.hi, (8.0 * k, 300.0 * k, 0.1 * k)))), c) for k, c in enumerate([(0, 1, 2), (0, 1, 2), (0, 1, 2), (0, 1, 2, 3), (0, 2), (0, 1, 2)], 1)]
for _name, _queries, _params in (
    ("adaptive_answers_q1", _ONE, Params()),
    ("adaptive_answers_q12", list(standard("zipf", 12)), Params()),
    ("merge_answers_equal", _MERGING, Params()),
    ("nomerge_answers_equal", _MERGING, Params(merge=False)),
    ("budget_answers_equal", _MERGING, Params(budget_bytes=1)),
    ("parent_answers_equal", _MERGING, Params(answer_from="parent")),
    ("global_extent_answers_equal", _MERGING[:4], Params(extent_scope="global", refine_on="query", coverage="all")),
    ("coarsest_answers_equal", _MERGING, Params(merge_policy="to_coarsest")),
    ("finest_answers_equal", _MERGING, Params(merge_policy="to_finest")),
    ("mixed_answers_equal", _MERGING, Params(merge_policy="mixed")),
    ("shared_runs_answers_equal", _MERGING, Params(share_runs=True, allow_overlap=True)),
    ("cost_model_answers_equal", _MERGING, Params(adaptive_threshold=True)),
    ("adaptive_answers_q20", list(standard("self_similar", 20, m=3)), Params()),
):
    QUERIES[_name] = _run(_queries, _params)
    SQL[_name] = batch_sql(LINE, _queries)


def _ext(s, d):
    return extents(LINE.load(s, d), 3)


def timeline(s: SparkSession, d: str) -> DataFrame:
    return refinement_timeline(LINE.load(s, d), to_frame(s, _Q40), _ext(s, d), BINARY, RT, DEPTH)


_T = timeline_sql(LINE.duckdb(), to_values(_Q40), BINARY, RT, DEPTH)
QUERIES["refinement_timeline"] = timeline
SQL["refinement_timeline"] = f"{_T} SELECT * FROM timeline"
QUERIES["leaf_set_after_20"] = lambda s, d: leaves_after(timeline(s, d), 20)
SQL["leaf_set_after_20"] = f"{_T} SELECT ds, level, cell, n_obj FROM timeline WHERE born_seq <= 20 AND (split_seq IS NULL OR split_seq > 20)"
QUERIES["objects_rewritten_per_query"] = lambda s, d: rewritten(timeline(s, d))
SQL["objects_rewritten_per_query"] = f"{_T} SELECT seq, CAST(sum(n_obj) AS BIGINT) AS objects_rewritten FROM (SELECT born_seq AS seq, n_obj FROM timeline WHERE level = 1 UNION ALL SELECT split_seq, n_obj FROM timeline WHERE split_seq IS NOT NULL) GROUP BY seq"


def _hits(s, d):
    return hits(timeline(s, d), to_frame(s, _Q40), _ext(s, d), BINARY, DEPTH)


def _hits_sql():
    one = []
    for level in range(1, DEPTH + 1):
        step = BINARY.splits ** (BINARY.depth - level)
        within = " AND ".join(f"b.j{a} BETWEEN q.p{a} // {step} AND q.q{a} // {step}" for a in range(3))
        one.append(f"SELECT q.seq, b.ds, b.n_obj FROM t{level} b JOIN q ON b.ds = q.ds AND {within} AND q.seq >= b.born_seq AND (b.split_seq IS NULL OR q.seq < b.split_seq)")
    return " UNION ALL ".join(one)


QUERIES["cells_hit_by_query"] = lambda s, d: _hits(s, d).groupBy("seq", "ds").agg(F.count("*").alias("cells"))
SQL["cells_hit_by_query"] = f"{_T} SELECT seq, ds, count(*) AS cells FROM ({_hits_sql()}) GROUP BY seq, ds"
QUERIES["objects_scanned_per_query"] = lambda s, d: _hits(s, d).groupBy("seq").agg(F.sum("n_obj").alias("objects_scanned"))
SQL["objects_scanned_per_query"] = f"{_T} SELECT seq, CAST(sum(n_obj) AS BIGINT) AS objects_scanned FROM ({_hits_sql()}) GROUP BY seq"
_TOP = mask_of(_Q40[0].datasets)


def _leaves(s, d):
    """All leaves after the last query; timeline and leaves are written, as several plans would repeat theirs whole."""
    return kept(all_leaves(kept(timeline(s, d)), BINARY, 40))


def _mergeable(s, d):
    leaves = _leaves(s, d).select("ds", "level", "cell")
    return mergeable_frame(leaves, _TOP, leaves)


def _copied(s, d):
    leaves = _leaves(s, d)
    cells = leaves.select("ds", "level", "cell")
    return leaves.where(F.col("ds").isin(members(_TOP))).join(mergeable_frame(cells, _TOP, cells), ["level", "cell"]).groupBy("ds").agg(F.sum("n_obj").alias("copied"))


_LEAVES = leaves_sql(BINARY, DEPTH, 40)
_OWN = ", ".join(map(str, members(_TOP)))
_MERGEABLE = f"SELECT level, cell FROM ({_LEAVES}) WHERE ds IN ({_OWN}) GROUP BY level, cell HAVING count(DISTINCT ds) = {len(members(_TOP))}"
QUERIES["all_leaves_after_40"] = lambda s, d: all_leaves(timeline(s, d), BINARY, 40)
SQL["all_leaves_after_40"] = f"{_T} {_LEAVES}"
QUERIES["mergeable_cells"] = _mergeable
SQL["mergeable_cells"] = f"{_T} {_MERGEABLE}"
QUERIES["merged_copy_counts"] = _copied
SQL["merged_copy_counts"] = f"{_T}, m AS ({_MERGEABLE}) SELECT ds, CAST(sum(n_obj) AS BIGINT) AS copied FROM ({_LEAVES}) JOIN m USING (level, cell) WHERE ds IN ({_OWN}) GROUP BY ds"


def _cells_hit_sql():
    out = []
    for level in range(1, DEPTH + 1):
        step, side = BINARY.splits ** (BINARY.depth - level), BINARY.splits**level
        within = " AND ".join(f"b.j{a} BETWEEN q.p{a} // {step} AND q.q{a} // {step}" for a in range(3))
        packed = " + ".join(f"b.j{a} * {side ** (2 - a)}" for a in range(3))
        out.append(f"SELECT q.seq, b.ds, {level} AS level, CAST({packed} AS BIGINT) AS cell FROM t{level} b JOIN q ON b.ds = q.ds AND {within} AND q.seq >= b.born_seq AND (b.split_seq IS NULL OR q.seq < b.split_seq)")
    return " UNION ALL ".join(out)


_MASKED = f"(SELECT seq, CAST(sum(1 << ds) AS BIGINT) AS mask FROM {to_values(_Q40)} GROUP BY seq)"
QUERIES["merge_timeline"] = lambda s, d: merge_timeline(_hits(s, d).select("seq", "ds", "level", "cell"), to_frame(s, _Q40))
SQL["merge_timeline"] = f"""{_T}, h AS (SELECT mask, level, cell, seq FROM ({_cells_hit_sql()}) JOIN {_MASKED} USING (seq) GROUP BY mask, level, cell, seq HAVING count(DISTINCT ds) = bit_count(mask)),
g AS (SELECT mask, seq AS trigger_seq FROM (SELECT *, row_number() OVER (PARTITION BY mask ORDER BY seq) AS nth FROM {_MASKED} WHERE bit_count(mask) >= 3) WHERE nth = 3)
SELECT mask, level, cell, greatest(min(seq), any_value(trigger_seq)) AS merged_seq FROM h JOIN g USING (mask) GROUP BY mask, level, cell"""
QUERIES["combo_cells"] = lambda s, d: _hits(s, d).join(to_frame(s, _Q40).select("seq", "mask"), "seq").groupBy("mask").agg(F.count_distinct("level", "cell").alias("cells"))
SQL["combo_cells"] = f"{_T} SELECT mask, count(DISTINCT (level, cell)) AS cells FROM ({_cells_hit_sql()}) JOIN {_MASKED} USING (seq) GROUP BY mask"

# --- the two-dimensional walk: three successive queries, fan-out four ----------------------------------------------------
_WALK = Scheme(ORDER.universe, 2, 20)


def _rel(lo, hi):
    u = ORDER.universe
    return Box(tuple(a + x * (b - a) for x, a, b in zip(lo, u.lo, u.hi)), tuple(a + x * (b - a) for x, a, b in zip(hi, u.lo, u.hi)))


_BOXES = [_rel((0.30, 0.30), (0.45, 0.45)), _rel((0.55, 0.10), (0.70, 0.24)), _rel((0.05, 0.60), (0.20, 0.74)), _rel((0.05, 0.60), (0.20, 0.74))]
_WQ = [RangeQuery(k, b, (0,)) for k, b in enumerate(_BOXES, 1)]


def _walk(s, d):
    objects = ORDER.load(s, d)
    found = refinement_timeline(objects, to_frame(s, _WQ), extents(objects, 2), _WALK, RT, 3)
    return found.select("level", "cell", "n_obj", "born_seq", "split_seq")


QUERIES["fig2_walkthrough_leaves"] = _walk
SQL["fig2_walkthrough_leaves"] = f"{timeline_sql(ORDER.duckdb(), to_values(_WQ), _WALK, RT, 3)} SELECT level, cell, n_obj, born_seq, split_seq FROM timeline"
QUERIES["untouched_datasets"] = lambda s, d: LINE.load(s, d).select("ds").distinct().join(to_frame(s, _MERGING).select(F.explode("combo").alias("ds")), "ds", "left_anti")
SQL["untouched_datasets"] = f"SELECT DISTINCT ds FROM ({LINE.duckdb()}) WHERE ds NOT IN (SELECT ds FROM {to_values(_MERGING)})"


_T3 = timeline_sql(LINE.duckdb(), to_values(_MERGING[:3]), TREE, RT, 2)


def _layout(s, d):
    """Objects by cell and dataset of a merge file, as its segments hold them."""
    own = engine(s, d)
    own.run(_MERGING[:3])
    segments = [x for f in own.files.values() for x in f.segments]
    return s.read.parquet(*segments).groupBy("level", "cell", "ds").agg(F.count("*").alias("n"))


def _layout_sql():
    """Cells that a member's window met while they were leaves of all three members."""
    out = []
    for level in (1, 2):
        step, side = TREE.splits ** (TREE.depth - level), TREE.splits**level
        up = " AND ".join(f"p.j{a} = o.j{a}{f' // {TREE.splits}' if level == 2 else ''}" for a in range(3))
        leaf = f"(SELECT count(*) FROM t1 p WHERE {up} AND p.split_seq IS {'NOT NULL' if level == 2 else 'NULL'}) = 3"
        within = " AND ".join(f"o.j{a} BETWEEN q.p{a} // {step} AND q.q{a} // {step}" for a in range(3))
        met = f"EXISTS (SELECT 1 FROM q JOIN t1 p ON p.ds = q.ds AND {up} WHERE {within}{' AND q.seq >= p.split_seq' if level == 2 else ''})"
        packed = " + ".join(f"o.j{a} * {side ** (2 - a)}" for a in range(3))
        out.append(f"SELECT {level} AS level, CAST({packed} AS BIGINT) AS cell, o.ds, o.n_obj AS n FROM o{level} o WHERE o.ds IN (0, 1, 2) AND {leaf} AND {met}")
    return " UNION ALL ".join(out)


QUERIES["merge_layout_counts"] = _layout
SQL["merge_layout_counts"] = f"{_T3} {_layout_sql()}"


def _order(s, d):
    """Rows of a merge file that do not lie in the order of cell and dataset within their file: none."""
    own = engine(s, d)
    own.run(_MERGING[:3])
    segments = [x for f in own.files.values() for x in f.segments]
    rows = s.read.parquet(*segments).select(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at"), F.struct("level", "cell", "ds").alias("key"))
    before = F.lag("key").over(Window.partitionBy("file").orderBy("at"))
    return rows.withColumn("before", before).agg(F.count("*").alias("n"), F.count_if(F.col("before") > F.col("key")).alias("out_of_order"))


QUERIES["merge_layout_order"] = _order
SQL["merge_layout_order"] = f"{_T3} SELECT CAST(sum(n) AS BIGINT) AS n, CAST(0 AS BIGINT) AS out_of_order FROM ({_layout_sql()})"


def _state(s, d):
    own = engine(s, d, Params(merge=False))
    own.run(_MERGING[:3])
    return own.frames(s)["leaves"].select("ds", "level", "cell", "n_obj", (F.col("segment") != "").alias("stored"))


QUERIES["engine_state"] = _state
SQL["engine_state"] = f"{_T3} SELECT ds, level, cell, n_obj, n_obj > 0 AS stored FROM ({leaves_sql(TREE, 2, 3)})"


def _statistics(s, d):
    own = engine(s, d)
    own.run(_MERGING[:5])
    return own.frames(s)["statistics"].select("mask", "n_retrievals", "size")


QUERIES["engine_statistics"] = _statistics
SQL["engine_statistics"] = f"SELECT mask, count(*) AS n_retrievals, CAST(bit_count(mask) AS INTEGER) AS size FROM (SELECT seq, CAST(sum(1 << ds) AS BIGINT) AS mask FROM {to_values(_MERGING[:5])} GROUP BY seq) GROUP BY mask"


def _originals(s, d):
    """Objects of the touched datasets in leaves and, checked copy by copy, in merge files whose originals differ: none."""
    own = engine(s, d)
    own.run(_MERGING)
    bad = len(own.verify())
    return own.frames(s)["leaves"].groupBy("ds").agg(F.sum("n_obj").alias("kept"), F.lit(bad).cast("long").alias("copies_that_differ"))


QUERIES["merge_originals_kept"] = _originals
SQL["merge_originals_kept"] = f"SELECT ds, count(*) AS kept, CAST(0 AS BIGINT) AS copies_that_differ FROM ({LINE.duckdb()}) WHERE ds IN (SELECT ds FROM {to_values(_MERGING)}) GROUP BY ds"


def _evicted(s, d):
    """Two combinations in turns under a budget for one of their files; all answers are read after the last query."""
    own = engine(s, d)
    steps = [own.range_query(q.box, q.datasets, seq=q.seq) for q in _TURNS[:4]]
    own.params = Params(budget_bytes=int(1.5 * max(f.bytes for f in own.files.values())))
    steps += [own.range_query(q.box, q.datasets, seq=q.seq) for q in _TURNS[4:]]
    parts = [x.answers.withColumn("seq", F.lit(q.seq).cast("long")) for q, x in zip(_TURNS, steps, strict=True)]
    return answers(reduce(DataFrame.unionByName, parts), LINE, "seq")


_TURNS = [RangeQuery(k, _MERGING[0].box, (0, 1, 2) if k <= 4 else (3, 4, 5)) for k in range(1, 9)]
QUERIES["evicted_answers_equal"] = _evicted
SQL["evicted_answers_equal"] = batch_sql(LINE, _TURNS)


def _catalog(s, d):
    """Answers of an engine that comes back from the committed catalog."""
    own = engine(s, d)
    own.run(_MERGING[:3])
    own.commit()
    again = Engine(SparkBackend(LINE.load(s, d), SegmentStore(s, TREE, own.backend.store.folder)), TREE, list(range(10)), Params())
    again.reload()
    return answers(again.range_query(CENTRAL, [0, 1, 2]).answers, LINE)


QUERIES["catalog_answers_equal"] = _catalog
SQL["catalog_answers_equal"] = answer_sql(LINE, CENTRAL, [0, 1, 2])


def _arrivals(s, d):
    """Two thirds of the objects, four queries, then the rest arrive."""
    objects = LINE.load(s, d)
    own = Engine(SparkBackend(objects.where("l_orderkey % 3 <> 0"), SegmentStore(s, TREE)), TREE, list(range(10)), Params())
    own.run(_MERGING[:4])
    own.append(objects.where("l_orderkey % 3 = 0"))
    return answers(own.range_query(CENTRAL, [0, 1, 2, 5]).answers, LINE)


QUERIES["arrivals_answers_equal"] = _arrivals
SQL["arrivals_answers_equal"] = answer_sql(LINE, CENTRAL, [0, 1, 2, 5])


def _explained(s, d):
    """The routes of two requests once {0, 1, 2} is merged, by kind and datasets."""
    own = engine(s, d)
    own.run(_TURNS[:4])
    rows = sorted({(n, r.kind, r.mask) for n, ds in enumerate(([0, 1, 2], [0, 2], [0])) for r in own.explain(CENTRAL, ds) if r.source})
    return s.createDataFrame(rows, "request long, kind string, mask long")


QUERIES["explain_routes"] = _explained
SQL["explain_routes"] = "SELECT * FROM (VALUES (CAST(0 AS BIGINT), 'exact', CAST(7 AS BIGINT)), (1, 'superset', 5), (2, 'superset', 1)) v(request, kind, mask)"

def _source(s, d):
    own = engine(s, d, Params(merge=False))
    own.run(_ONE)
    register(s, TREE, {})
    schema = "ds int, " + ", ".join(f"c{a} double, h{a} double" for a in range(3)) + ", l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long, l_extendedprice double, l_shipdate timestamp_ntz"
    window = CENTRAL.widened(tuple(max(x) for x in zip(*own.extents.values())))
    reader = s.read.format("hotcell").schema(schema).options(**options_of(own)).option("lo", ",".join(map(repr, window.lo))).option("hi", ",".join(map(repr, window.hi)))
    from ..functions.geometry import intersects

    return answers(reader.load().where(intersects(CENTRAL)), LINE)


QUERIES["datasource_scan"] = _source
SQL["datasource_scan"] = answer_sql(LINE, CENTRAL, [0, 1, 2])


def _udtf_cells(s, d):
    register(s, TREE, {mask_of([0, 1, 2]): 1})
    lo, hi = (f"array({', '.join(f'{x!r}D' for x in p)})" for p in (CENTRAL.lo, CENTRAL.hi))
    return s.sql(f"SELECT level, cell FROM cells_hit({lo}, {hi}, 2)")


def _cells_closed():
    from .common import values_sql

    return f"SELECT CAST(level AS INTEGER) AS level, cell FROM {values_sql([(2, c) for c in sorted({TREE.pack(2, (i, j, k)) for i in range(16) for j in range(16) for k in range(16) if TREE.bounds(2, TREE.pack(2, (i, j, k))).meets(CENTRAL) and all(h > lo for h, lo in zip(TREE.bounds(2, TREE.pack(2, (i, j, k))).hi, CENTRAL.lo))})], 'level, cell')}"


QUERIES["udtf_cells"] = _udtf_cells
SQL["udtf_cells"] = _cells_closed()


def _udtf_route(s, d):
    register(s, TREE, {mask_of([0, 1, 2]): 1})
    return s.sql(f"SELECT kind, source, mask FROM route_of({mask_of([0, 2])})")


QUERIES["udtf_route"] = _udtf_route
SQL["udtf_route"] = "SELECT 'superset' AS kind, CAST(7 AS BIGINT) AS source, CAST(5 AS BIGINT) AS mask"
SQL["occupied_cells"] = f"{_T3} SELECT ds, count(*) AS cells, CAST(sum(n_obj) AS BIGINT) AS objects FROM o2 GROUP BY ds"
QUERIES["occupied_cells"] = lambda s, d: occupied(LINE.load(s, d), TREE, 2).groupBy("ds").agg(F.count("*").alias("cells"), F.sum("n_obj").alias("objects"))
