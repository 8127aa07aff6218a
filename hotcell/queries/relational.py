"""The relational surface around the methods: joins, aggregates, windows, sets and functions on spatial objects."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.geometry import intersects
from ..functions.zorder import zorder_column
from ..operators.merger import heavy_hitters
from ..operators.range_query import assign_centre, global_extent, range_batch, scan_range, theta_batch
from ..plans.workload import to_frame, to_values
from ..sources.mapping import EVENT, LINE, ORDER, load_any, vectors
from ..sources.store import SegmentStore, shared_folder
from .common import ALL, CENTRAL, TREE, answer_sql, answers, batch_sql, cell_sql, place_sql, standard, values_frame, values_sql

QUERIES, SQL = {}, {}
_O = f"({LINE.duckdb()})"
_Q = list(standard("zipf", 30))
_KEY = ", ".join(LINE.key)
_V = to_values(_Q)
_MEETS = " AND ".join(f"o.c{a} - o.h{a} <= q.hi{a} AND o.c{a} + o.h{a} >= q.lo{a}" for a in range(3))

QUERIES["join_range_theta"] = lambda s, d: answers(theta_batch(LINE.load(s, d), to_frame(s, _Q), 3), LINE, "seq")
SQL["join_range_theta"] = batch_sql(LINE, _Q)


def _flat(s):
    return to_frame(s, _Q).withColumn("qds", F.explode("combo")).drop("mask", "combo")


def _hit(kind):
    def query(s, d):
        test = F.col("ds") == F.col("qds")
        for a in range(3):
            test = test & (F.col(f"c{a}") - F.col(f"h{a}") <= F.col(f"hi{a}")) & (F.col(f"c{a}") + F.col(f"h{a}") >= F.col(f"lo{a}"))
        return LINE.load(s, d).join(F.broadcast(_flat(s)), test, kind).groupBy("ds").agg(F.count("*").alias("n"))

    return query


QUERIES["join_semi_hit"], QUERIES["join_anti_never"] = _hit("left_semi"), _hit("left_anti")
for _name, _not in (("join_semi_hit", ""), ("join_anti_never", "NOT ")):
    SQL[_name] = f"SELECT ds, count(*) AS n FROM {_O} o WHERE {_not}EXISTS (SELECT 1 FROM {_V} q WHERE o.ds = q.ds AND {_MEETS}) GROUP BY ds"
_ON, _OFF = [(1, 3.0), (2, 4.0), (4, 1.0)], [(1, 4.0), (3, 2.0), (4, 1.5)]
QUERIES["join_full_ledger"] = lambda s, d: values_frame(s, _ON, "seq long, with_merge double").join(values_frame(s, _OFF, "seq long, without double"), "seq", "full")
SQL["join_full_ledger"] = f"SELECT coalesce(a.seq, b.seq) AS seq, with_merge, without FROM {values_sql(_ON, 'seq, with_merge')} a FULL JOIN {values_sql(_OFF, 'seq, without')} b ON a.seq = b.seq"
QUERIES["join_left_unanswered"] = lambda s, d: _flat(s).select("seq", "qds").join(theta_batch(LINE.load(s, d), to_frame(s, _Q), 3).groupBy("seq", F.col("ds").alias("qds")).agg(F.count("*").alias("n")), ["seq", "qds"], "left").where("n IS NULL").select("seq", F.col("qds").alias("ds"))
SQL["join_left_unanswered"] = f"SELECT q.seq, q.ds FROM {_V} q WHERE NOT EXISTS (SELECT 1 FROM {_O} o WHERE o.ds = q.ds AND {_MEETS})"
# ten datasets on either side, whatever the data
QUERIES["join_combos"] = lambda s, d: s.range(10).toDF("a").crossJoin(s.range(10).toDF("b")).where("a < b").select(F.expr("shiftleft(1L, int(a)) + shiftleft(1L, int(b))").alias("mask"))
SQL["join_combos"] = "SELECT CAST((1 << a) + (1 << b) AS BIGINT) AS mask FROM range(10) x(a), range(10) y(b) WHERE a < b"
for _strategy in ("merge", "shuffle_hash"):
    QUERIES[f"join_batch_{_strategy}"] = lambda s, d, _strategy=_strategy: answers(range_batch(o := LINE.load(s, d), to_frame(s, _Q), global_extent(o, 3), TREE, 2, _strategy), LINE, "seq")
    SQL[f"join_batch_{_strategy}"] = batch_sql(LINE, _Q)
QUERIES["join_right_suppliers"] = lambda s, d: LINE.load(s, d).where("c2 > 49").groupBy("l_suppkey").agg(F.count("*").alias("n")).join(s.read.parquet(f"{d}/supplier.parquet").select("s_suppkey"), F.col("l_suppkey") == F.col("s_suppkey"), "right").select("s_suppkey", F.coalesce("n", F.lit(0)).alias("n"))
SQL["join_right_suppliers"] = f"SELECT s_suppkey, count(l_suppkey) AS n FROM (SELECT * FROM {_O} WHERE c2 > 49) o RIGHT JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_suppkey"


def _views(s, d):
    name = f"objects_{uuid.uuid4().hex}"
    LINE.load(s, d).createOrReplaceTempView(name)
    return name


# the order's columns are selected below the limit: over a projection of them Spark's lateral join loses the order
QUERIES["join_lateral"] = lambda s, d: s.sql(f"SELECT t.ds, {', '.join(f't.{k}' for k in LINE.key)} FROM (SELECT DISTINCT ds FROM {(v := _views(s, d))}) d, LATERAL (SELECT ds, c1, {_KEY} FROM {v} o WHERE o.ds = d.ds ORDER BY c1 DESC, {_KEY} LIMIT 1) t")
SQL["join_lateral"] = f"SELECT ds, {_KEY} FROM (SELECT *, row_number() OVER (PARTITION BY ds ORDER BY c1 DESC, {_KEY}) AS k FROM {_O}) WHERE k = 1"
_SUB = "c1 > (SELECT avg(c1) FROM {v}) AND EXISTS (SELECT 1 FROM {v} p WHERE p.ds = o.ds AND p.c2 > 50.0 AND p.l_linenumber = o.l_linenumber) AND o.ds IN (SELECT ds FROM {v} WHERE h0 > 7.0)"
QUERIES["subqueries"] = lambda s, d: s.sql(f"SELECT ds, count(*) AS n FROM {(v := _views(s, d))} o WHERE {_SUB.format(v=v)} GROUP BY ds")
SQL["subqueries"] = f"WITH v AS {_O} SELECT ds, count(*) AS n FROM v o WHERE {_SUB.format(v='v')} GROUP BY ds"
_PAYLOAD = "l_linenumber IN (1, 3) AND l_partkey BETWEEN 10 AND 900 AND CASE WHEN l_linenumber = 1 THEN c2 < 20 ELSE c2 >= 20 END"
QUERIES["payload_filters"] = lambda s, d: answers(LINE.load(s, d).withColumn("payload", F.struct("l_partkey", "l_suppkey")).where(_PAYLOAD).where("payload.l_suppkey <=> l_suppkey AND payload.l_partkey IS NOT NULL AND startswith(CAST(l_orderkey AS STRING), '1')"), LINE)
SQL["payload_filters"] = f"SELECT ds, {_KEY} FROM {_O} WHERE {_PAYLOAD} AND starts_with(CAST(l_orderkey AS VARCHAR), '1')"


def _formats(kind):
    def query(s, d):
        path, raw = f"{shared_folder(s)}/lines-{uuid.uuid4().hex}", s.read.parquet(f"{d}/lineitem.parquet")
        raw.write.format(kind).save(path)
        return answers(scan_range(load_any(s, LINE, path, kind, raw.schema), CENTRAL, ALL), LINE)

    return query


for _kind in ("orc", "json", "csv"):
    QUERIES[f"source_{_kind}"], SQL[f"source_{_kind}"] = _formats(_kind), answer_sql(LINE, CENTRAL, ALL)


def _bucketed(s, d):
    """Objects and queries' cells bucketed alike: the join needs no exchange of the objects."""
    name, store = f"hotcell_{uuid.uuid4().hex}", SegmentStore(s, TREE)
    objects = LINE.load(s, d)
    store.write_bucketed(assign_centre(objects, TREE, 2), name, 8)
    cells = s.createDataFrame([(c,) for c in TREE.cells(CENTRAL.widened(global_extent(objects, 3)), 2)], "cell long")
    return answers(s.table(name).join(cells.hint("merge"), "cell", "left_semi").where(intersects(CENTRAL)), LINE)


QUERIES["source_bucketed"], SQL["source_bucketed"] = _bucketed, answer_sql(LINE, CENTRAL, ALL)
_VERSIONS = [(1, 1), (4, 2), (9, 3), (20, 4)]


def _asof(s, d):
    versions = values_frame(s, _VERSIONS, "seq long, version long")
    both = to_frame(s, _Q).select("seq", F.lit(None).cast("long").alias("version"), F.lit(1).alias("side")).unionByName(versions.withColumn("side", F.lit(0)))
    w = Window.orderBy("seq", "side").rowsBetween(Window.unboundedPreceding, 0)  # a query log and its catalog versions are metadata
    return both.withColumn("version", F.last("version", ignorenulls=True).over(w)).where("side = 1").select("seq", "version")


QUERIES["join_asof_catalog"] = _asof
SQL["join_asof_catalog"] = f"SELECT q.seq, v.version FROM (SELECT DISTINCT seq FROM {_V}) q ASOF JOIN {values_sql(_VERSIONS, 'seq, version')} v ON q.seq >= v.seq"
QUERIES["join_payload_star"] = lambda s, d: s.read.parquet(f"{d}/supplier.parquet").join(F.broadcast(s.read.parquet(f"{d}/nation.parquet")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(s.read.parquet(f"{d}/region.parquet")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count("*").alias("n"), F.min("s_acctbal").alias("least"))
SQL["join_payload_star"] = "SELECT r_name, count(*) AS n, min(s_acctbal) AS least FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name"
_top = lambda: Window.partitionBy("ds").orderBy(F.desc("c1"), *LINE.key)
QUERIES["join_lateral_top"] = lambda s, d: answers(LINE.load(s, d).withColumn("k", F.row_number().over(_top())).where("k = 1"), LINE)
SQL["join_lateral_top"] = f"SELECT ds, {_KEY} FROM (SELECT *, row_number() OVER (PARTITION BY ds ORDER BY c1 DESC, {_KEY}) AS k FROM {_O}) WHERE k = 1"

# --- aggregates over a ledger: lines by number, flag and status, with what they move -------------------------------------
_LS = "(SELECT CAST(l_linenumber AS BIGINT) AS m, l_returnflag AS approach, l_linestatus AS phase, l_quantity AS value FROM lineitem)"
_led = lambda s, d: s.read.parquet(f"{d}/lineitem.parquet").select(F.col("l_linenumber").cast("long").alias("m"), F.col("l_returnflag").alias("approach"), F.col("l_linestatus").alias("phase"), F.col("l_quantity").alias("value"))
_KINDS = ["A", "N", "R"]
#: An order as a query: the datasets that its lines lie in are its combination.
_LOG = f"(SELECT l_orderkey AS seq, CAST(bit_or(1 << ds) AS BIGINT) AS mask FROM {_O} GROUP BY l_orderkey)"
_log = lambda s, d: LINE.load(s, d).groupBy(F.col("l_orderkey").alias("seq")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("ds"))).alias("mask"))
QUERIES["agg_rollup_fig4"] = lambda s, d: _led(s, d).rollup("m", "approach", "phase").agg(F.sum("value").alias("total"))
SQL["agg_rollup_fig4"] = f"SELECT m, approach, phase, sum(value) AS total FROM {_LS} GROUP BY ROLLUP (m, approach, phase)"
QUERIES["agg_cube"] = lambda s, d: _led(s, d).cube("m", "approach").agg(F.sum("value").alias("total"))
SQL["agg_cube"] = f"SELECT m, approach, sum(value) AS total FROM {_LS} GROUP BY CUBE (m, approach)"
QUERIES["agg_grouping_sets"] = lambda s, d: _led(s, d).groupingSets([[F.col("m")], [F.col("approach")]], "m", "approach").agg(F.sum("value").alias("total"))
SQL["agg_grouping_sets"] = f"SELECT m, approach, sum(value) AS total FROM {_LS} GROUP BY GROUPING SETS ((m), (approach))"
QUERIES["agg_pivot"] = lambda s, d: _led(s, d).groupBy("m").pivot("approach", _KINDS).agg(F.sum("value"))
SQL["agg_pivot"] = f"SELECT m, {', '.join(f"sum(value) FILTER (approach = '{k}') AS {k}" for k in _KINDS)} FROM {_LS} GROUP BY m"
QUERIES["agg_distinct_combos"] = lambda s, d: _log(s, d).agg(F.count_distinct("mask").alias("combos"))
SQL["agg_distinct_combos"] = f"SELECT count(DISTINCT mask) AS combos FROM {_LOG}"
QUERIES["agg_percentile"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(F.percentile("c2", 0.5).alias("middle"))
SQL["agg_percentile"] = f"SELECT ds, quantile_cont(c2, 0.5) AS middle FROM {_O} GROUP BY ds"
QUERIES["agg_filtered"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(F.count_if(F.col("h0") > 4).alias("large"), F.max_by("c0", F.struct("c1", *LINE.key)).alias("at_dearest"))
SQL["agg_filtered"] = f"SELECT ds, count(*) FILTER (h0 > 4) AS large, max_by(c0, (c1, {_KEY})) AS at_dearest FROM {_O} GROUP BY ds"
QUERIES["agg_bit_or_mask"] = lambda s, d: LINE.load(s, d).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("ds"))).alias("mask"))
SQL["agg_bit_or_mask"] = f"SELECT CAST(bit_or(1 << ds) AS BIGINT) AS mask FROM {_O}"
QUERIES["agg_mbr"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(*(f(F.col(f"c{a}") + k * F.col(f"h{a}")).alias(f"{n}{a}") for a in range(3) for f, n, k in ((F.min, "min", -1), (F.max, "max", 1))))
SQL["agg_mbr"] = f"SELECT ds, {', '.join(f'min(c{a} - h{a}) AS min{a}, max(c{a} + h{a}) AS max{a}' for a in range(3))} FROM {_O} GROUP BY ds"
_close = lambda x, y, by: F.abs(x - y) <= by * y
QUERIES["agg_distinct_approximate"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(_close(F.approx_count_distinct("l_partkey", 0.02), F.count_distinct("l_partkey"), 0.1).alias("counted"), _close(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(14))), F.count_distinct("l_partkey"), 0.1).alias("sketched"))
SQL["agg_distinct_approximate"] = f"SELECT DISTINCT ds, true AS counted, true AS sketched FROM {_O}"
QUERIES["agg_quantile_sketch"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(_close(F.percentile_approx("c1", 0.5, 1000), F.percentile("c1", 0.5), 0.05).alias("middle"))
SQL["agg_quantile_sketch"] = f"SELECT DISTINCT ds, true AS middle FROM {_O}"
QUERIES["agg_mode"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(F.mode("h0", deterministic=True).alias("usual"))
SQL["agg_mode"] = f"SELECT ds, h0 AS usual FROM (SELECT ds, h0, row_number() OVER (PARTITION BY ds ORDER BY count(*) DESC, h0) AS k FROM {_O} GROUP BY ds, h0) WHERE k = 1"
QUERIES["agg_grouping_id"] = lambda s, d: _led(s, d).rollup("m", "approach").agg(F.grouping_id().alias("level"), F.sum("value").alias("total"))
SQL["agg_grouping_id"] = f"SELECT m, approach, CAST(grouping(m, approach) AS BIGINT) AS level, sum(value) AS total FROM {_LS} GROUP BY ROLLUP (m, approach)"
QUERIES["agg_unpivot"] = lambda s, d: QUERIES["agg_pivot"](s, d).unpivot("m", _KINDS, "approach", "total")
SQL["agg_unpivot"] = f"SELECT m, approach, (SELECT sum(value) FROM {_LS} x WHERE x.m IS NOT DISTINCT FROM y.m AND x.approach = k.approach) AS total FROM (SELECT DISTINCT m FROM {_LS}) y, (VALUES {', '.join(f"('{k}')" for k in _KINDS)}) k(approach)"
QUERIES["agg_heavy_hitters"] = lambda s, d: heavy_hitters(_log(s, d), "mask", 1, slots=4096).select("mask")  # ten datasets have 1,023 combinations: exact
SQL["agg_heavy_hitters"] = f"SELECT mask FROM {_LOG} GROUP BY mask ORDER BY count(*) DESC, mask LIMIT 1"
QUERIES["agg_histogram"] = lambda s, d: EVENT.load(s, d).groupBy((F.floor(F.col("c2") / 150.0) + 1).alias("quarter")).agg(F.count("*").alias("n"))
SQL["agg_histogram"] = f"SELECT CAST(floor(c2 / 150e0) AS BIGINT) + 1 AS quarter, count(*) AS n FROM ({EVENT.duckdb()}) GROUP BY ALL"

# --- windows -------------------------------------------------------------------------------------------------------------
_C = f"(SELECT ds, {cell_sql(TREE, 1)} AS cell, count(*) AS n FROM {_O} GROUP BY ALL)"
_cells = lambda s, d: assign_centre(LINE.load(s, d), TREE, 1).groupBy("ds", "cell").agg(F.count("*").alias("n"))
_hot = lambda: Window.partitionBy("ds").orderBy(F.desc("n"), "cell")
QUERIES["win_rank_hot_cells"] = lambda s, d: _cells(s, d).select("ds", "cell", F.row_number().over(_hot()).alias("place"), F.rank().over(Window.partitionBy("ds").orderBy(F.desc("n"))).alias("rank"), F.dense_rank().over(Window.partitionBy("ds").orderBy(F.desc("n"))).alias("dense"))
SQL["win_rank_hot_cells"] = f"SELECT ds, cell, CAST(row_number() OVER (PARTITION BY ds ORDER BY n DESC, cell) AS INTEGER) AS place, CAST(rank() OVER (PARTITION BY ds ORDER BY n DESC) AS INTEGER) AS rank, CAST(dense_rank() OVER (PARTITION BY ds ORDER BY n DESC) AS INTEGER) AS dense FROM {_C}"
QUERIES["win_running_total"] = lambda s, d: _cells(s, d).select("ds", "cell", F.sum("n").over(_hot().rowsBetween(Window.unboundedPreceding, 0)).alias("running"))
SQL["win_running_total"] = f"SELECT ds, cell, CAST(sum(n) OVER (PARTITION BY ds ORDER BY n DESC, cell ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM {_C}"
QUERIES["win_moving_avg"] = lambda s, d: _cells(s, d).select("ds", "cell", F.avg("n").over(Window.partitionBy("ds").orderBy("cell").rowsBetween(-4, 0)).alias("smooth"))
SQL["win_moving_avg"] = f"SELECT ds, cell, avg(n) OVER (PARTITION BY ds ORDER BY cell ROWS 4 PRECEDING) AS smooth FROM {_C}"
QUERIES["win_lag_change"] = lambda s, d: _cells(s, d).select("ds", "cell", (F.col("n") - F.lag("n").over(Window.partitionBy("ds").orderBy("cell"))).alias("change"))
SQL["win_lag_change"] = f"SELECT ds, cell, n - lag(n) OVER (PARTITION BY ds ORDER BY cell) AS change FROM {_C}"
QUERIES["win_shares"] = lambda s, d: _cells(s, d).select("ds", "cell", F.percent_rank().over(Window.partitionBy("ds").orderBy("n")).alias("percent"), F.cume_dist().over(Window.partitionBy("ds").orderBy("n")).alias("cumulative"))
SQL["win_shares"] = f"SELECT ds, cell, percent_rank() OVER (PARTITION BY ds ORDER BY n) AS percent, cume_dist() OVER (PARTITION BY ds ORDER BY n) AS cumulative FROM {_C}"
_whole = lambda: _hot().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
QUERIES["win_lead_nth"] = lambda s, d: _cells(s, d).select("ds", "cell", F.lead("n", 2).over(_hot()).alias("later"), F.nth_value("n", 3).over(_whole()).alias("third"), F.first("n").over(_whole()).alias("most"))
SQL["win_lead_nth"] = f"SELECT ds, cell, lead(n, 2) OVER w AS later, nth_value(n, 3) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third, first_value(n) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS most FROM {_C} WINDOW w AS (PARTITION BY ds ORDER BY n DESC, cell)"
QUERIES["page_of_cells"] = lambda s, d: _cells(s, d).orderBy(F.desc("n"), "ds", "cell").offset(10).limit(10)
SQL["page_of_cells"] = f"SELECT * FROM {_C} ORDER BY n DESC, ds, cell LIMIT 10 OFFSET 10"


def _sorted(s, d):
    """A global order by range partitions: each partition is sorted and begins after the one before it ends."""
    laid = LINE.load(s, d).repartitionByRange(5, "c1", *LINE.key).sortWithinPartitions("c1", *LINE.key)
    ends = laid.withColumn("part", F.spark_partition_id()).groupBy("part").agg(F.min(F.struct("c1", *LINE.key)).alias("lo"), F.max(F.struct("c1", *LINE.key)).alias("hi"), F.count("*").alias("n"))
    w = Window.orderBy("part")  # a row a partition
    return ends.withColumn("after", F.coalesce(F.lag("hi").over(w) <= F.col("lo"), F.lit(True))).agg(F.sum("n").alias("n"), F.bool_and("after").alias("ordered"))


QUERIES["global_sort"], SQL["global_sort"] = _sorted, f"SELECT count(*) AS n, true AS ordered FROM {_O}"
QUERIES["drop_duplicate_cells"] = lambda s, d: assign_centre(LINE.load(s, d), TREE, 1).dropDuplicates(["ds", "cell"]).groupBy("ds").agg(F.count("*").alias("cells"))
SQL["drop_duplicate_cells"] = f"SELECT ds, count(*) AS cells FROM {_C} GROUP BY ds"
QUERIES["win_ntile_slabs"] = lambda s, d: LINE.load(s, d).withColumn("slab", F.ntile(4).over(Window.partitionBy("ds").orderBy("c0", *LINE.key))).groupBy("ds", "slab").agg(F.count("*").alias("n"), F.min("c0").alias("least"))
SQL["win_ntile_slabs"] = f"SELECT ds, slab, count(*) AS n, min(c0) AS least FROM (SELECT *, CAST(ntile(4) OVER (PARTITION BY ds ORDER BY c0, {_KEY}) AS INTEGER) AS slab FROM {_O}) GROUP BY ds, slab"
QUERIES["win_range_frame"] = lambda s, d: EVENT.load(s, d).select("event_id", F.count("*").over(Window.partitionBy("ds").orderBy("c0").rangeBetween(-3600, 0)).alias("last_hour"))
SQL["win_range_frame"] = f"SELECT event_id, count(*) OVER (PARTITION BY ds ORDER BY c0 RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM ({EVENT.duckdb()})"
QUERIES["topk_cells"] = lambda s, d: _cells(s, d).orderBy(F.desc("n"), "ds", "cell").limit(10)
SQL["topk_cells"] = f"SELECT * FROM {_C} ORDER BY n DESC, ds, cell LIMIT 10"

# --- sets and functions --------------------------------------------------------------------------------------------------
_SHIFTED = type(CENTRAL)(tuple(x + d for x, d in zip(CENTRAL.lo, (100.0, 4000.0, 2.0), strict=True)), tuple(x + d for x, d in zip(CENTRAL.hi, (100.0, 4000.0, 2.0), strict=True)))


def _pair(s, d):
    from ..operators.range_query import scan_range

    objects = LINE.load(s, d)
    return answers(scan_range(objects, CENTRAL, ALL), LINE), answers(scan_range(objects, _SHIFTED, ALL), LINE)


for _name, _word, _do in (("set_except_answers", "EXCEPT ALL", "exceptAll"), ("set_intersect_answers", "INTERSECT ALL", "intersectAll"), ("set_union_1fe", "UNION ALL", "unionByName")):
    QUERIES[_name] = lambda s, d, _do=_do: getattr((p := _pair(s, d))[0], _do)(p[1])
    SQL[_name] = f"{answer_sql(LINE, CENTRAL, ALL)} {_word} {answer_sql(LINE, _SHIFTED, ALL)}"
QUERIES["fn_date_axis"] = lambda s, d: ORDER.load(s, d).select("o_orderkey", "c0", F.date_add(F.lit("1995-01-01").cast("date"), F.col("c0").cast("int")).alias("day"))
SQL["fn_date_axis"] = f"SELECT o_orderkey, c0, DATE '1995-01-01' + CAST(c0 AS INTEGER) AS day FROM ({ORDER.duckdb()})"
QUERIES["fn_json_axis"] = lambda s, d: s.read.parquet(f"{d}/events.parquet").select("event_id", F.get_json_object("props", "$.k").alias("k"))
SQL["fn_json_axis"] = "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events"
QUERIES["fn_variant_axis"] = lambda s, d: s.read.parquet(f"{d}/events.parquet").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "string").alias("k"))
SQL["fn_variant_axis"] = "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events"
QUERIES["fn_array_axis"] = lambda s, d: vectors(2).load(s, d).select("vec_id", "c0", "c1", F.sqrt(F.col("c0") * F.col("c0") + F.col("c1") * F.col("c1")).alias("norm"))
SQL["fn_array_axis"] = f"SELECT vec_id, c0, c1, sqrt(c0 * c0 + c1 * c1) AS norm FROM ({vectors(2).duckdb()})"
QUERIES["fn_bitmask"] = lambda s, d: to_frame(s, _Q).select("seq", "mask", F.bit_count("mask").alias("size"))
SQL["fn_bitmask"] = f"SELECT seq, CAST(sum(1 << ds) AS BIGINT) AS mask, CAST(count(*) AS INTEGER) AS size FROM {_V} GROUP BY seq"


def _zorder(s, d):
    step = TREE.splits ** (TREE.depth - 2)
    places = [F.floor(p / step).cast("long") for p in TREE.place_columns()]
    out = F.lit(0).cast("long")
    for bit in range(4):
        for a, p in enumerate(places):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(p, bit).bitwiseAND(1), bit * 3 + a))
    return LINE.load(s, d).groupBy("ds", out.alias("z")).agg(F.count("*").alias("n"))


QUERIES["fn_zorder"] = _zorder
SQL["fn_zorder"] = f"SELECT ds, CAST({' + '.join(f'((({place_sql(TREE, f"c{a}", a)} // {TREE.splits ** (TREE.depth - 2)}) >> {b} & 1) << {b * 3 + a})' for b in range(4) for a in range(3))} AS BIGINT) AS z, count(*) AS n FROM {_O} GROUP BY ALL"
QUERIES["fn_map_extent"] = lambda s, d: LINE.load(s, d).groupBy("ds").agg(F.max("h1").alias("e")).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("ds", "e")))).alias("m")).select(F.explode("m").alias("ds", "extent"))
SQL["fn_map_extent"] = f"SELECT ds, max(h1) AS extent FROM {_O} GROUP BY ds"
QUERIES["fn_string_names"] = lambda s, d: EVENT.load(s, d).select("ds").distinct().select("ds", F.concat_ws("/", F.lit("event"), F.lpad(F.col("ds").cast("string"), 3, "0")).alias("name"))
SQL["fn_string_names"] = f"SELECT DISTINCT ds, 'event/' || lpad(CAST(ds AS VARCHAR), 3, '0') AS name FROM ({EVENT.duckdb()})"
QUERIES["fn_digit_path"] = lambda s, d: _cells(s, d).select("ds", "cell", F.lower(F.conv(F.col("cell").cast("string"), 10, 16)).alias("path"))
SQL["fn_digit_path"] = f"SELECT ds, cell, format('{{:x}}', cell) AS path FROM {_C}"
QUERIES["fn_zorder_vectorised"] = lambda s, d: LINE.load(s, d).groupBy("ds", zorder_column(TREE, 2).alias("z")).agg(F.count("*").alias("n"))
SQL["fn_zorder_vectorised"] = SQL["fn_zorder"]
