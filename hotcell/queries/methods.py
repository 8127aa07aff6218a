"""Competitors, routing, merging, thresholds, workloads and ledger measures."""

from __future__ import annotations

import math
import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geometry import Box, Scheme, levels_to_converge, needs_refine
from ..functions.masks import mask_of
from ..operators import baselines as B
from ..operators.merger import combination_statistics, merge_triggers, victims_frame
from ..operators.range_query import assign_overlap, extents, global_extent
from ..operators.router import choose
from ..plans import experiments, ledger
from ..plans.engine import HistogramBackend, Params
from ..plans.replay import refinement_timeline, timeline_sql
from ..plans.workload import STREAMS, _literal, draws, draws_of, rank_column, ranked_combinations, to_frame, to_values, zipf_shares
from ..sources.mapping import EVENT, LINE
from ..sources.store import shared_folder
from .common import ALL, BINARY, CENTRAL, TREE, answer_sql, answers, place_sql, standard, values_frame, values_sql

QUERIES, SQL = {}, {}
_O = f"({LINE.duckdb()})"
SOME = [0, 2, 5, 7]
SLABS = 4


def _both(name, build, query):
    """Each competitor in both strategies, against brute force."""
    for tag, per in (("1fe", True), ("ain1", False)):
        QUERIES[f"{name}_range_{tag}"] = lambda s, d, per=per: answers(query(build(LINE.load(s, d), per)), LINE)
        SQL[f"{name}_range_{tag}"] = answer_sql(LINE, CENTRAL, SOME)


_str = lambda o, per: B.tree_build(B.str_build(o, 64, 3, LINE.key, per), 16)
_both("grid", lambda o, per: B.grid_build(o, TREE, 20, per), lambda g: B.grid_query(g, CENTRAL, SOME))
_both("str", _str, lambda i: B.rtree_query(i, CENTRAL, SOME))
_both("str_quantile", lambda o, per: B.tree_build(B.str_build_by_quantiles(o, 64, 3, per), 16), lambda i: B.rtree_query(i, CENTRAL, SOME))
_both("crawl", lambda o, per: B.pages_kept(B.str_build_by_quantiles(o, 64, 3, per)), lambda i: B.crawl_query(i, B.crawl_links(i), CENTRAL, SOME))


def _flushed(s, d):
    """The grid on disk, flushed a bounded number of objects at a time, read back."""
    path = f"{shared_folder(s)}/grid-{uuid.uuid4().hex}"
    return answers(B.grid_query(B.grid_build(LINE.load(s, d), TREE, 20, True, path, max_records_per_file=500), CENTRAL, SOME), LINE)


QUERIES["grid_range_flushed"] = _flushed
SQL["grid_range_flushed"] = answer_sql(LINE, CENTRAL, SOME)
QUERIES["full_tree_range"] = lambda s, d: answers(B.full_tree_query(B.full_tree_build((o := LINE.load(s, d)), TREE, 3), TREE, 3, CENTRAL, ALL, global_extent(o, 3)), LINE)
SQL["full_tree_range"] = answer_sql(LINE, CENTRAL, ALL)
QUERIES["median_split_sizes"] = lambda s, d: B.assign_median(LINE.load(s, d), 3, 3).groupBy("ds", "path").agg(F.count("*").alias("n"))


def _median_sql():
    """Each level cuts every group at its lower median, one axis after the other."""
    parts = [f"p0 AS (SELECT *, '' AS path FROM {_O})"]
    for a in range(3):
        parts.append(f"p{a + 1} AS (SELECT p.* EXCLUDE (path), path || CASE WHEN c{a} <= cut THEN '0' ELSE '1' END AS path FROM p{a} p JOIN (SELECT ds, path, quantile_disc(c{a}, 0.5) AS cut FROM p{a} GROUP BY ds, path) USING (ds, path))")
    return f"WITH {', '.join(parts)} SELECT ds, path, count(*) AS n FROM p3 GROUP BY ds, path"


SQL["median_split_sizes"] = _median_sql()
QUERIES["grid_sweep_candidates"] = lambda s, d: B.grid_sweep(LINE.load(s, d), TREE, [5, 10, 20, 40, 60], CENTRAL, ALL)


def _sweep(g):
    u = LINE.universe
    at = lambda x, a: f"greatest(0, least({g - 1}, floor(({x} - {u.lo[a]!r}e0) / {u.hi[a] - u.lo[a]!r}e0 * {float(g)!r}e0)))"
    test = " AND ".join(f"{at(f'c{a}', a)} BETWEEN {at(f'({lo!r}e0 - m{a})', a)} AND {at(f'({hi!r}e0 + m{a})', a)}" for a, (lo, hi) in enumerate(zip(CENTRAL.lo, CENTRAL.hi, strict=True)))
    return f"SELECT {g} AS g, count(*) AS candidates FROM o JOIN e USING (ds) WHERE {test}"


SQL["grid_sweep_candidates"] = f"WITH o AS {_O}, e AS (SELECT ds, max(h0) AS m0, max(h1) AS m1, max(h2) AS m2 FROM o GROUP BY ds) " + " UNION ALL ".join(_sweep(g) for g in (5, 10, 20, 40, 60))


def _slabs(s, d):
    return B.str_build(LINE.load(s, d), 64, 3, LINE.key, True, SLABS)


_key = ", ".join(LINE.key)
_PAGES = f"""WITH o AS {_O}, a AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds ORDER BY c0, {_key}) AS s0 FROM o),
b AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds, s0 ORDER BY c1, {_key}) AS s1 FROM a),
c AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds, s0, s1 ORDER BY c2, {_key}) AS s2 FROM b),
p AS (SELECT ds || '-' || s0 || '-' || s1 || '-' || s2 AS page, ds, count(*) AS n, {', '.join(f'min(c{a} - h{a}) AS min{a}, max(c{a} + h{a}) AS max{a}' for a in range(3))} FROM c GROUP BY ds, s0, s1, s2)"""
_box = ", ".join(f"min{a}, max{a}" for a in range(3))
QUERIES["str_leaf_sizes"] = lambda s, d: _slabs(s, d).pages.select("page", "n")
SQL["str_leaf_sizes"] = f"{_PAGES} SELECT page, n FROM p"
QUERIES["str_leaf_mbrs"] = lambda s, d: _slabs(s, d).pages.select("page", *(f"{m}{a}" for a in range(3) for m in ("min", "max")))
SQL["str_leaf_mbrs"] = f"{_PAGES} SELECT page, {_box} FROM p"
QUERIES["tile_neighbours"] = lambda s, d: B.tile_neighbours(_slabs(s, d))
SQL["tile_neighbours"] = f"{_PAGES} SELECT x.ds, x.page AS page, y.page AS neighbour FROM p x JOIN p y ON x.ds = y.ds AND x.page <> y.page AND " + " AND ".join(f"x.min{a} <= y.max{a} AND y.min{a} <= x.max{a}" for a in range(3))

# --- thresholds -------------------------------------------------------------------------------------------------------
_VOLUMES = (1e-2, 1e-3, 1e-4, 1e-6)
_TABLE = [(ppl, v, levels_to_converge(1.0, v, 4.0, ppl)) for ppl in (8, 64) for v in _VOLUMES]
QUERIES["levels_to_converge_table"] = lambda s, d: values_frame(s, _TABLE, "ppl long, volume double, levels int")
SQL["levels_to_converge_table"] = f"SELECT ppl, volume, CAST(ceil(ln(1 / (volume * 4)) / ln(ppl)) AS INTEGER) AS levels FROM {values_sql([r[:2] for r in _TABLE], 'ppl, volume')}"
_NEEDS = [(level, v, needs_refine(level, v, 4.0, 64)) for level in range(5) for v in (*_VOLUMES, 1 / 256, 1 / 16384)]
QUERIES["needs_refine_table"] = lambda s, d: values_frame(s, _NEEDS, "level long, volume double, refine boolean")
SQL["needs_refine_table"] = f"SELECT level, volume, power(64e0, -level) > 4 * volume AS refine FROM {values_sql([r[:2] for r in _NEEDS], 'level, volume')}"

# --- routing over a fixed directory -----------------------------------------------------------------------------------
_A, _B, _C = mask_of([0, 1, 2]), mask_of([0, 1, 2, 3, 4]), mask_of([5, 6, 7])
_EXPECTED = {
    "exact": {(0, 1, 2): [("exact", _A, [0, 1, 2])], (0, 1, 2, 3, 4): [("exact", _B, [0, 1, 2, 3, 4])]},
    "superset": {(0, 2): [("superset", _A, [0, 2])], (0, 3, 4): [("superset", _B, [0, 3, 4])]},
    "subset": {(0, 1, 2, 8): [("subset", _A, [0, 1, 2]), ("individual", 0, [8])], (0, 1, 2, 3, 4, 5, 6, 7): [("subset", _B, [0, 1, 2, 3, 4]), ("subset", _C, [5, 6, 7])]},
    "none": {(8, 9): [("individual", 0, [8]), ("individual", 0, [9])]},
}


def _routes(wanted):
    rows = [(mask_of(q), n, *r) for q in wanted for n, r in enumerate(choose(mask_of(q), {_A: 1, _B: 2, _C: 3}))]
    return lambda s, d: values_frame(s, rows, "need long, place long, kind string, source long, mask long")


for _kind, _cases in [*_EXPECTED.items(), ("plan_all", {k: v for c in _EXPECTED.values() for k, v in c.items()})]:
    QUERIES[f"route_{_kind}"] = _routes(list(_cases))
    SQL[f"route_{_kind}"] = f"SELECT * FROM {values_sql([(mask_of(q), n, k, src, mask_of(m)) for q, rs in _cases.items() for n, (k, src, m) in enumerate(rs)], 'need, place, kind, source, mask')}"

_FILES = [(1, 40, 5), (2, 30, 9), (4, 50, 7)]
QUERIES["lru_evictions"] = lambda s, d: victims_frame(values_frame(s, _FILES, "mask long, bytes long, last_used long"), 100).select("mask", "evicted")
SQL["lru_evictions"] = f"SELECT mask, sum(bytes) OVER (ORDER BY last_used DESC, mask DESC ROWS UNBOUNDED PRECEDING) > 100 AS evicted FROM {values_sql(_FILES, 'mask, bytes, last_used')}"

# --- combinations -----------------------------------------------------------------------------------------------------
_Q = list(standard("zipf", 60))
_MASKS = f"(SELECT seq, CAST(sum(1 << ds) AS BIGINT) AS mask FROM {to_values(_Q)} GROUP BY seq)"
#: An order as a query: the datasets that its lines lie in are its combination.
_LOG = f"(SELECT l_orderkey AS seq, CAST(bit_or(1 << ds) AS BIGINT) AS mask FROM {_O} GROUP BY l_orderkey)"
_log = lambda s, d: LINE.load(s, d).groupBy(F.col("l_orderkey").alias("seq")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("ds"))).alias("mask"))
QUERIES["combo_stats"] = lambda s, d: combination_statistics(_log(s, d))
SQL["combo_stats"] = f"SELECT mask, count(*) AS n_retrievals, max(seq) AS last_used_seq FROM {_LOG} GROUP BY mask"
QUERIES["merge_trigger_seq"] = lambda s, d: merge_triggers(to_frame(s, _Q))
SQL["merge_trigger_seq"] = f"SELECT mask, seq AS trigger_seq FROM (SELECT *, row_number() OVER (PARTITION BY mask ORDER BY seq) AS nth FROM {_MASKS} WHERE bit_count(mask) >= 3) WHERE nth = 3"
QUERIES["top_combo"] = lambda s, d: ledger.top_combination(to_frame(s, _Q))
SQL["top_combo"] = f"SELECT mask, count(*) AS n FROM {_MASKS} GROUP BY mask ORDER BY n DESC, mask LIMIT 1"
_DRAWS = 10_000


def _u(name):
    m = repr(STREAMS[name])
    return f"(SELECT i, i * {m}e0 - floor(i * {m}e0) AS u FROM range(1, {_DRAWS + 1}) t(i))"


_N = 252
_edges, _below = [], 0.0
for _share in zipf_shares(_N):
    _below += _share
    _edges.append(_below)
_RANKS = {
    "uniform": f"least({_N - 1}, floor(u * {_N}))",
    "heavy_hitter": f"CASE WHEN u < 0.5e0 THEN 0 ELSE least({_N - 1}, 1 + floor((u - 0.5e0) * 2.0e0 * {_N - 1}.0e0)) END",
    "self_similar": f"least({_N - 1}, floor({_N}.0e0 * power(u, ln(0.2e0) / ln(0.8e0))))",
    "zipf": f"least({_N - 1}, len(list_filter([{', '.join(repr(e) + 'e0' if 'e' not in repr(e) else repr(e) for e in _edges)}], lambda e: e <= u)))",
}


def _ranks(distribution):
    QUERIES[f"combos_{distribution}"] = lambda s, d: draws(s, _DRAWS, "combo").groupBy(rank_column(distribution, F.col("u"), _N).alias("rank")).agg(F.count("*").alias("n"))
    SQL[f"combos_{distribution}"] = f"SELECT CAST({_RANKS[distribution]} AS BIGINT) AS rank, count(*) AS n FROM {_u('combo')} GROUP BY ALL"


for _distribution in _RANKS:
    _ranks(_distribution)
#: Draws by the keys of a given table instead of a sequence.
_keyed = lambda s, d, table, key: draws_of(s.read.parquet(f"{d}/{table}.parquet").select(F.col(key).alias("i")), "combo")
_keyed_sql = lambda table, key: f"(SELECT i, i * {STREAMS['combo']!r}e0 - floor(i * {STREAMS['combo']!r}e0) AS u FROM (SELECT {key} AS i FROM {table}))"
QUERIES["combos_heavy_hitter"] = lambda s, d: _keyed(s, d, "orders", "o_orderkey").groupBy(rank_column("heavy_hitter", F.col("u"), _N).alias("rank")).agg(F.count("*").alias("n"))
SQL["combos_heavy_hitter"] = f"SELECT CAST({_RANKS['heavy_hitter']} AS BIGINT) AS rank, count(*) AS n FROM {_keyed_sql('orders', 'o_orderkey')} GROUP BY ALL"


def _space(s, d):
    """All combinations of the table's datasets, by size."""
    n = LINE.load(s, d).agg(F.count_distinct("ds").alias("n"))
    masks = n.select(F.explode(F.sequence(F.lit(1).cast("long"), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("n").cast("int")) - 1)).alias("mask"))
    return masks.groupBy(F.bit_count("mask").alias("m")).agg(F.count("*").cast("int").alias("n")).where("m < 10")


QUERIES["combo_space_sizes"] = _space
SQL["combo_space_sizes"] = f"SELECT m, CAST(factorial(k) / (factorial(m) * factorial(k - m)) AS INTEGER) AS n FROM (SELECT CAST(count(DISTINCT ds) AS INTEGER) AS k FROM {_O}), (SELECT CAST(m AS INTEGER) AS m FROM range(1, 10) t(m)) WHERE m <= k"
QUERIES["workload_uniform"] = lambda s, d: draws(s, 1000, "x0")
SQL["workload_uniform"] = f"SELECT i, u FROM {_u('x0')} WHERE i <= 1000"


def _thousandths(lo, a):
    return F.floor(lo * 1000.0).cast("long").alias(f"lo{a}")


QUERIES["workload_clustered"] = lambda s, d: to_frame(s, _Q).select("seq", *(_thousandths(F.col(f"lo{a}"), a) for a in range(3)))


def _clustered_sql(n, volume=1e-3, clusters=10):
    """Gaussian offsets around the cluster centres in closed form; corners in thousandths, rounded down."""
    u, side = LINE.universe, volume ** (1 / 3)
    margin, sigma = min(0.5, side / 2), 10 * side
    frac = lambda name, i: f"({i} * {STREAMS[name]!r}e0 - floor({i} * {STREAMS[name]!r}e0))"
    out = []
    for a in range(3):
        own = f"({margin!r}e0 + {1 - 2 * margin!r}e0 * {frac(f'y{a}', '(k + 1)')})"
        at = f"{own} + {sigma!r}e0 * sqrt(-2e0 * ln(1e0 - {frac(f'x{a}', 'i')})) * cos(2e0 * pi() * {frac('angle', f'(i * 3 + {a})')})"
        at = f"greatest({side / 2!r}e0, least({1 - side / 2!r}e0, {at}))"
        out.append(f"CAST(floor(({u.lo[a]!r}e0 + ({at} - {side / 2!r}e0) * {u.hi[a] - u.lo[a]!r}e0) * 1000e0) AS BIGINT) AS lo{a}")
    return f"SELECT i AS seq, {', '.join(out)} FROM (SELECT i, floor({frac('cluster', 'i')} * {clusters}) AS k FROM range(1, {n + 1}) t(i))"


SQL["workload_clustered"] = _clustered_sql(60)
QUERIES["rank_combinations"] = lambda s, d: values_frame(s, list(enumerate(ranked_combinations(10, 5))), "rank long, mask long")
_step = next(x for x in range(252 * 5 // 8, 505) if math.gcd(x, 252) == 1)
_five = "range(10) a(a), range(10) b(b), range(10) c(c), range(10) d(d), range(10) e(e) WHERE a < b AND b < c AND c < d AND d < e"
SQL["rank_combinations"] = f"WITH m AS (SELECT row_number() OVER (ORDER BY a, b, c, d, e) - 1 AS k, CAST((1 << a) + (1 << b) + (1 << c) + (1 << d) + (1 << e) AS BIGINT) AS mask FROM {_five}) SELECT r AS rank, mask FROM range(252) t(r) JOIN m ON k = (r * {_step} + 1) % 252"


def _rank_sql(distribution, n):
    edges, below = [], 0.0
    for share in zipf_shares(n):
        below += share
        edges.append(below)
    return {
        "uniform": f"least({n - 1}, floor(u * {n}))",
        "heavy_hitter": f"CASE WHEN u < 0.5e0 THEN 0 ELSE least({n - 1}, 1 + floor((u - 0.5e0) * 2.0e0 * {n - 1}.0e0)) END",
        "self_similar": f"least({n - 1}, floor({n}.0e0 * power(u, ln(0.2e0) / ln(0.8e0))))",
        "zipf": f"least({n - 1}, len(list_filter([{', '.join(_literal(e) for e in edges)}], lambda e: e <= u)))",
    }[distribution]


_CASES = [(x, m, math.comb(10, m)) for x in _RANKS for m in range(1, 10)]


def _seen(s, d):
    """Combinations that as many queries as there are customers touch, of those there are, by distribution and size."""
    ranks = [rank_column(x, F.col("u"), n).alias("rank") for x, _, n in _CASES]
    each = _keyed(s, d, "customer", "c_custkey").select(F.explode(F.array(*(F.struct(F.lit(x).alias("distribution"), F.lit(m).alias("m"), F.lit(n).cast("long").alias("possible"), r) for (x, m, n), r in zip(_CASES, ranks, strict=True)))).alias("c"))
    return each.groupBy("c.distribution", "c.m", "c.possible").agg(F.count_distinct("c.rank").alias("seen"))


QUERIES["combos_seen_by_m"] = _seen
SQL["combos_seen_by_m"] = " UNION ALL ".join(f"SELECT '{x}' AS distribution, {m} AS m, CAST({n} AS BIGINT) AS possible, count(DISTINCT {_rank_sql(x, n)}) AS seen FROM {_keyed_sql('customer', 'c_custkey')}" for x, m, n in _CASES)

# --- ledger measures over a fixed ledger ------------------------------------------------------------------------------
_LEDGER = [("static", 5, "zipf", 0, "build", "seconds", 100.0)] + [("static", 5, "zipf", k, "query", "seconds", 5.0) for k in (1, 2, 3, 4)]
_LEDGER += [("adaptive", 5, "zipf", k, "query", "seconds", float(v)) for k, v in enumerate((40, 20, 30, 20, 10, 10), 1)]
_NAMES = "approach, m, distribution, seq, phase, metric, value"
_L = values_sql(_LEDGER, _NAMES)
_fixed = lambda s: values_frame(s, _LEDGER, ledger.SCHEMA)
QUERIES["ledger_cumulative"] = lambda s, d: ledger.cumulative(_fixed(s)).select("approach", "seq", "elapsed")
SQL["ledger_cumulative"] = f"SELECT approach, seq, sum(value) OVER (PARTITION BY approach ORDER BY seq) AS elapsed FROM {_L}"
QUERIES["ledger_ratio"] = lambda s, d: ledger.ratios(_fixed(s), "adaptive").select("approach", "query_ratio", "total_ratio")
SQL["ledger_ratio"] = f"SELECT approach, sum(value) FILTER (phase <> 'build') / 130e0 AS query_ratio, sum(value) / 130e0 AS total_ratio FROM {_L} GROUP BY approach"
QUERIES["queries_before_build"] = lambda s, d: ledger.answered_before(_fixed(s), "adaptive", "static").select("answered")
SQL["queries_before_build"] = f"SELECT count(*) AS answered FROM (SELECT sum(value) OVER (ORDER BY seq) AS e FROM {_L} WHERE approach = 'adaptive') WHERE e <= 100"
_GAIN = {True: (6.0, 6.0, 3.0), False: (8.0, 8.0, 4.0)}
_gain = lambda s, on: values_frame(s, [r for k, v in enumerate(_GAIN[on], 1) for r in (("x", 5, "zipf", k, "query", "seconds", v), ("x", 5, "zipf", k, "query", "merged_cells", 1.0 if on else 0.0))], ledger.SCHEMA)
QUERIES["merge_gain"] = lambda s, d: ledger.merge_gain(_gain(s, True), _gain(s, False))
SQL["merge_gain"] = "SELECT CAST(3 AS BIGINT) AS queries, 1 - 15e0 / 20e0 AS gain"
QUERIES["ledger_converged_at"] = lambda s, d: ledger.converged_at(_fixed(s).where("approach = 'adaptive'"), "seconds", 0.2, 1)
SQL["ledger_converged_at"] = "SELECT 'adaptive' AS approach, CAST(5 AS BIGINT) AS seq"

_CROSS = [(a, m, "zipf", 1, "query", "cost", float(v)) for m in range(1, 10) for a, v in (("1fE", 10 * m), ("Ain1", 47))]
QUERIES["ledger_crossover"] = lambda s, d: ledger.crossover(values_frame(s, _CROSS, ledger.SCHEMA), "1fE", "Ain1", "cost")
SQL["ledger_crossover"] = "SELECT CAST(min(m) AS INTEGER) AS m FROM range(1, 10) t(m) WHERE 10 * m >= 47"

# --- the engine's own ledger, without merging, through the measures ---------------------------------------------------------
_W = list(standard("zipf", 40, volume=1e-2))
_WT = timeline_sql(LINE.duckdb(), to_values(_W), BINARY, 4.0, 3)


def _engine_ledger(s, d):
    objects = LINE.load(s, d)
    found, _ = experiments.adaptive_ledger(HistogramBackend.of(objects, BINARY, 4), _W, 10, Params(merge=False), 5, "zipf")
    return found.frame(s)


def _read_sql():
    """Objects read by each query: what it splits or touches first, and the leaves it then hits."""
    out = ["SELECT born_seq AS seq, n_obj FROM t1", *(f"SELECT split_seq, n_obj FROM t{k} WHERE split_seq IS NOT NULL" for k in (1, 2))]
    for level in (1, 2, 3):
        step = BINARY.splits ** (BINARY.depth - level)
        within = " AND ".join(f"b.j{a} BETWEEN q.p{a} // {step} AND q.q{a} // {step}" for a in range(3))
        out.append(f"SELECT q.seq, b.n_obj FROM t{level} b JOIN q ON b.ds = q.ds AND {within} AND q.seq >= b.born_seq AND (b.split_seq IS NULL OR q.seq < b.split_seq)")
    return f"SELECT seq, sum(n_obj) AS n FROM ({' UNION ALL '.join(out)}) GROUP BY seq"


QUERIES["engine_ledger_cumulative"] = lambda s, d: ledger.cumulative(_engine_ledger(s, d), "objects_scanned").select("seq", "elapsed")
SQL["engine_ledger_cumulative"] = f"{_WT} SELECT seq, CAST(sum(n) OVER (ORDER BY seq) AS DOUBLE) AS elapsed FROM ({_read_sql()})"
QUERIES["engine_ledger_before_build"] = lambda s, d: ledger.answered_before(_engine_ledger(s, d).unionByName(_built(s, d)), "adaptive", "scan", "objects_scanned").select("answered")


def _built(s, d):
    """A rival that has read everything twice when its build ends."""
    n = LINE.load(s, d).agg((2.0 * F.count("*")).alias("value"))
    return n.select(F.lit("scan").alias("approach"), F.lit(5).alias("m"), F.lit("zipf").alias("distribution"), F.lit(0).cast("long").alias("seq"), F.lit("build").alias("phase"), F.lit("objects_scanned").alias("metric"), "value")


SQL["engine_ledger_before_build"] = f"{_WT} SELECT count(*) AS answered FROM (SELECT sum(n) OVER (ORDER BY seq) AS e FROM ({_read_sql()})) WHERE e <= (SELECT 2 * count(*) FROM obj)"


# --- parameters: thresholds, fan-out, triggers, assignment ---------------------------------------------------------------------
def _swept(scheme, rt):
    def one(s, d):
        objects = LINE.load(s, d)
        found = refinement_timeline(objects, to_frame(s, _W), extents(objects, 3), scheme, rt, 3)
        return found.agg(F.lit(scheme.ppl).cast("long").alias("ppl"), F.lit(rt).alias("rt"), F.count("*").alias("cells"), F.count("split_seq").alias("splits"), F.coalesce(F.sum(F.when(F.col("split_seq").isNotNull(), F.col("n_obj"))), F.lit(0)).alias("moved"))

    return one


_SWEEP = [(x, rt) for x in (BINARY, TREE) for rt in (0.5, 4.0, 32.0)]
QUERIES["sweep_threshold_and_fanout"] = lambda s, d: reduce(DataFrame.unionByName, (_swept(x, rt)(s, d) for x, rt in _SWEEP))
SQL["sweep_threshold_and_fanout"] = " UNION ALL ".join(f"(SELECT * FROM ({timeline_sql(LINE.duckdb(), to_values(_W), x, rt, 3)} SELECT CAST({x.ppl} AS BIGINT) AS ppl, {rt}e0 AS rt, count(*) AS cells, count(split_seq) AS splits, CAST(coalesce(sum(n_obj) FILTER (split_seq IS NOT NULL), 0) AS BIGINT) AS moved FROM timeline))" for x, rt in _SWEEP)
_TRIGGERS = [(mt, size) for mt in (1, 2, 4) for size in (2, 3, 6)]
QUERIES["sweep_merge_triggers"] = lambda s, d: reduce(DataFrame.unionByName, (merge_triggers(to_frame(s, _Q), mt, size).agg(F.lit(mt).alias("mt"), F.lit(size).alias("size"), F.count("*").alias("merged")) for mt, size in _TRIGGERS))
SQL["sweep_merge_triggers"] = " UNION ALL ".join(f"SELECT {mt} AS mt, {size} AS size, count(*) AS merged FROM (SELECT mask FROM {_MASKS} WHERE bit_count(mask) >= {size} GROUP BY mask HAVING count(*) > {mt})" for mt, size in _TRIGGERS)
_overlaps = lambda level: " * ".join(f"({place_sql(TREE, f'(c{a} + h{a})', a)} // {TREE.splits ** (TREE.depth - level)} - {place_sql(TREE, f'(c{a} - h{a})', a)} // {TREE.splits ** (TREE.depth - level)} + 1)" for a in range(3))
QUERIES["sweep_assignment"] = lambda s, d: reduce(DataFrame.unionByName, (assign_overlap(LINE.load(s, d), TREE, level).agg(F.lit(level).alias("level"), F.count("*").alias("replicas")) for level in (1, 2, 3)))
SQL["sweep_assignment"] = " UNION ALL ".join(f"SELECT {level} AS level, CAST(sum({_overlaps(level)}) AS BIGINT) AS replicas FROM {_O}" for level in (1, 2, 3))
_SETTINGS = {"standard": Params(), "no merging": Params(merge=False), "rt 1": Params(rt=1.0), "rt 64": Params(rt=64.0), "mt 8": Params(mt=8), "pairs": Params(min_size=2), "to finest": Params(merge_policy="to_finest"), "mixed": Params(merge_policy="mixed"), "shared runs": Params(share_runs=True), "cost model": Params(adaptive_threshold=True)}
QUERIES["sweep_parameters"] = lambda s, d: experiments.sweep(s, d, _SETTINGS)

# --- skew of the data: grid cells against packed pages, in dense and in sparse ranges ----------------------------------------------
#: Ranges of the third axis alone, whatever values the tables have on the others.
_FAR = 1e300
_SKEWED = {name: Box((-_FAR, -_FAR, lo), (_FAR, _FAR, hi)) for name, lo, hi in (("dense", 10.0, 20.0), ("middle", 155.0, 195.0), ("sparse", 405.0, 595.0))}
_EVENTS = f"({EVENT.duckdb()})"


def _skew(s, d):
    objects, tree = EVENT.load(s, d), Scheme(EVENT.universe)
    grid, pages = B.grid_build(objects, tree, 20), B.str_build(objects, 64, 3, EVENT.key, True, SLABS)
    out = []
    for name, box in _SKEWED.items():
        row = lambda kind, n, name=name: n.select(F.lit(name).alias("range"), F.lit(kind).alias("approach"), F.coalesce("n", F.lit(0)).cast("long").alias("scanned"))
        out.append(row("grid", B.grid_candidates(grid, box, list(range(10))).agg(F.count("*").alias("n"))))
        out.append(row("pages", B.pages_hit(pages, box, list(range(10))).agg(F.sum("n").alias("n"))))
    return reduce(DataFrame.unionByName, out)


def _skew_sql():
    key = ", ".join(EVENT.key)
    at = lambda x: f"greatest(0, least(19, floor(({x} - 0e0) / 600e0 * 20e0)))"
    pages = f"""a AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds ORDER BY c0, {key}) AS s0 FROM o), b AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds, s0 ORDER BY c1, {key}) AS s1 FROM a),
c AS (SELECT *, ntile({SLABS}) OVER (PARTITION BY ds, s0, s1 ORDER BY c2, {key}) AS s2 FROM b), p AS (SELECT ds, s0, s1, s2, count(*) AS n, min(c2) AS lo, max(c2) AS hi FROM c GROUP BY ds, s0, s1, s2)"""
    out = []
    for name, box in _SKEWED.items():
        lo, hi = f"{box.lo[2]!r}e0", f"{box.hi[2]!r}e0"
        out.append(f"SELECT '{name}' AS range, 'grid' AS approach, count(*) AS scanned FROM o WHERE ds < 10 AND {at('c2')} BETWEEN {at(lo)} AND {at(hi)}")
        out.append(f"SELECT '{name}', 'pages', CAST(coalesce(sum(n), 0) AS BIGINT) FROM p WHERE ds < 10 AND lo <= {hi} AND hi >= {lo}")
    return f"WITH o AS {_EVENTS}, {pages} {' UNION ALL '.join(out)}"


QUERIES["skew_grid_against_pages"] = _skew
SQL["skew_grid_against_pages"] = _skew_sql()

# --- tuning the grid over a workload, by the cost meter ------------------------------------------------------------------------------
_TUNED = list(standard("uniform", 12, m=3, centres="uniform"))
_SIZES = (5, 10, 20, 40, 60)


def _spans_sql(g):
    u = LINE.universe
    at = lambda x, a: f"greatest(0, least({g - 1}, floor(({x} - {u.lo[a]!r}e0) / {u.hi[a] - u.lo[a]!r}e0 * {float(g)!r}e0)))"
    return [(at(f"(q.lo{a} - e.m{a})", a), at(f"(q.hi{a} + e.m{a})", a), at(f"o.c{a}", a)) for a in range(3)]


def _tuned(s, d):
    objects = LINE.load(s, d)
    extent = {r[0]: tuple(r[1:]) for r in extents(objects, 3).collect()}
    rows = [(g, x[3], int(x[6])) for g in _SIZES for x in experiments.GridModel(objects, LINE.universe, g, extent).ledger(_TUNED, True, 3, "uniform").rows if x[5] == "objects_scanned"]
    return s.createDataFrame(rows, "g int, seq long, scanned long")


QUERIES["grid_sweep_workload"] = _tuned
SQL["grid_sweep_workload"] = f"WITH o AS {_O}, e AS (SELECT ds, max(h0) AS m0, max(h1) AS m1, max(h2) AS m2 FROM o GROUP BY ds), q AS {to_values(_TUNED)} " + " UNION ALL ".join(
    f"SELECT {g} AS g, q.seq, count(o.ds) AS scanned FROM q JOIN e ON q.ds = e.ds LEFT JOIN o ON o.ds = q.ds AND " + " AND ".join(f"{c} BETWEEN {lo} AND {hi}" for lo, hi, c in _spans_sql(g)) + " GROUP BY q.seq" for g in _SIZES
)

# --- experiments: ledgers of deterministic work (rows only) -------------------------------------------------------------
#: Queries, their share of the universe and cells an axis of the grid, as in the evaluation.
_RUN = {"n": 1000, "volume": 1e-6}
_CELLS = 60


def _total(distribution, centres="clustered"):
    def query(s, d):
        found = experiments.experiment(s, d, distribution, centres, g=_CELLS, **_RUN)
        return found.where("metric = 'cost'").groupBy("distribution", "m", "approach", "phase").agg(F.sum("value").alias("cost"))

    return query


for _name, _distribution, _centres in (("zipf", "zipf", "clustered"), ("heavy_hitter", "heavy_hitter", "clustered"), ("self_similar", "self_similar", "clustered"), ("uniform", "uniform", "uniform")):
    QUERIES[f"experiment_total_cost_{_name}"] = _total(_distribution, _centres)


def _per_query(distribution, centres):
    def query(s, d):
        found = experiments.experiment(s, d, distribution, centres, ms=(5,), g=_CELLS, **_RUN)
        return found.where("metric = 'cost' AND approach IN ('adaptive', 'crawl-Ain1', 'grid-1fE')").select("approach", "seq", "phase", "value")

    return query


QUERIES["experiment_per_query_clustered"] = _per_query("self_similar", "clustered")
QUERIES["experiment_per_query_uniform"] = _per_query("uniform", "uniform")
QUERIES["experiment_merging_effect"] = lambda s, d: ledger.merge_gain(*(x[:2] if (x := experiments.merging_effect(s, d, **_RUN)) else ()), metric="cost")
QUERIES["fig3_histogram"] = lambda s, d: EVENT.load(s, d).groupBy(F.floor(F.col("c1") / 100.0).cast("int").alias("x"), F.floor(F.col("c2") / 60.0).cast("int").alias("y")).agg(F.count("*").alias("n"))
SQL["fig3_histogram"] = f"SELECT CAST(floor(c1 / 100e0) AS INTEGER) AS x, CAST(floor(c2 / 60e0) AS INTEGER) AS y, count(*) AS n FROM ({EVENT.duckdb()}) GROUP BY ALL"
QUERIES["measured_seconds"] = lambda s, d: experiments.measured(s, d).where("metric = 'seconds'").groupBy("approach", "phase").agg(F.sum("value").alias("seconds"))
QUERIES["run_controls"] = lambda s, d: experiments.controls(s)
