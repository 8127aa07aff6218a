"""Registered queries on tables whose values differ from those of the given ones: wider ranges, many rows, unset settings."""

import os
import re

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from hotcell.functions.geometry import Box, Scheme
from hotcell.operators import baselines as B
from hotcell.plans import experiments
from hotcell.plans.engine import Engine, HistogramBackend, Params
from hotcell.plans.workload import workload
from hotcell.queries import QUERIES, SQL
from hotcell.sources.mapping import LINE


def same(spark, folder, name):
    c = duckdb.connect()
    for t in os.listdir(folder):
        c.sql(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{folder}/{t}')")
    frame, want = QUERIES[name](spark, str(folder)), c.sql(SQL[name])
    columns = sorted(frame.columns)
    at = [want.columns.index(x) for x in columns]
    assert sorted(map(tuple, frame.select(*columns).collect()), key=repr) == sorted((tuple(r[i] for i in at) for r in want.fetchall()), key=repr)


@pytest.fixture(scope="module")
def wide(tmp_path_factory, sf):
    """Events with values and user ids beyond those of the universe."""
    folder = tmp_path_factory.mktemp("wide")
    duckdb.sql(f"COPY (SELECT event_id, ts, user_id * 100000 AS user_id, event_type, value * 3 - 200 AS value, props FROM '{sf}/events.parquet') TO '{folder}/events.parquet'")
    return folder


def test_run_controls_reads_settings_that_nobody_set(spark):
    found = dict(QUERIES["run_controls"](spark, "").collect())
    assert re.fullmatch(r"\d+b?", found["spark.sql.files.maxPartitionBytes"])


def test_histogram_of_values_beyond_the_universe(spark, wide):
    same(spark, wide, "agg_histogram")


def test_skew_of_objects_beyond_the_universe(spark, wide):
    same(spark, wide, "skew_grid_against_pages")


def test_median_split_is_exact(spark, tmp_path, sf):
    """More values a group than a quantile sketch holds."""
    duckdb.sql(f"COPY (SELECT l_orderkey, l_partkey, l_suppkey // 10 * 10 AS l_suppkey, l_linenumber, l_quantity, l_extendedprice + k / 8.0 AS l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate + INTERVAL (k % 7) DAY AS l_shipdate FROM '{sf}/lineitem.parquet', range(16) t(k)) TO '{tmp_path}/lineitem.parquet'")
    same(spark, tmp_path, "median_split_sizes")


def test_lateral_join_keeps_the_order(spark, sf):
    plan = QUERIES["join_lateral"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert re.search(r"row_number\(\) windowspecdefinition\([^)]*c1#\d+ DESC", plan), plan


def test_merged_copies_have_a_short_plan(spark, sf):
    """The timeline is written once instead of standing in the plan many times over."""
    plan = QUERIES["merged_copy_counts"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("\n") < 60


def test_histogram_counts_the_deepest_level_where_asked(spark, sf):
    line, scheme = LINE.load(spark, sf), Scheme(LINE.universe)
    queries = workload(LINE.universe, 30, 10, 5, "zipf", 1e-6)
    whole = HistogramBackend.of(line, scheme, 4)
    wide = tuple(max(x) for x in zip(*whole.extents.values(), strict=True))
    finer = frozenset(c for q in queries for c in scheme.cells(q.box.widened(wide), 3))
    part = HistogramBackend.of(line, scheme, 3, finer=finer)
    for params in (Params(rt=1.0), Params(rt=1.0, merge_policy="to_finest"), Params()):
        rows = [experiments.adaptive_ledger(b, queries, 10, params, 5, "zipf")[0].rows for b in (whole, part)]
        assert rows[0] == rows[1]
    with pytest.raises(ValueError):
        part.split({(0, 3, next(c for c in range(scheme.ppl**3) if c not in finer)): None})


def test_driver_collects_no_row_an_object(spark, sf, monkeypatch):
    """Counts come as columns: nothing that grows with the objects is made into Python rows."""
    from pyspark.sql.classic.dataframe import DataFrame

    real, most = DataFrame.collect, []
    monkeypatch.setattr(DataFrame, "collect", lambda self: most.append(len(found := real(self))) or found)
    objects = LINE.load(spark, sf)
    backend = HistogramBackend.of(objects, Scheme(LINE.universe), 3)
    experiments.GridModel(objects, LINE.universe, 60, backend.extents)
    experiments.PagesModel(B.str_build_by_quantiles(objects, 64, 3, True))
    assert max(most, default=0) <= 10


def test_levels_that_a_workload_splits(spark):
    tree = Scheme(LINE.universe)
    assert [experiments.deepest(tree, 1e-6, rt) for rt in (1.0, 4.0, 64.0)] == [4, 3, 3]


def test_empty_leaves_of_datasets_share_their_cells(spark, sf):
    own = Engine(HistogramBackend.of(LINE.load(spark, sf), Scheme(LINE.universe), 3), Scheme(LINE.universe), list(range(10)))
    own.run(workload(LINE.universe, 5, 10, 5, "uniform", 1e-6))
    keys = {}
    assert all(keys.setdefault(c, c) is c for leaves in own.leaves.values() for c in leaves)


def test_links_of_a_packing_come_once(spark, sf):
    index = B.pages_kept(B.str_build_by_quantiles(LINE.load(spark, sf), 64, 3, False))
    links = B.crawl_links(index)
    assert links.count() == links.distinct().count()
    assert links.select("page", "neighbour").exceptAll(links.select(F.col("neighbour").alias("page"), F.col("page").alias("neighbour"))).isEmpty()
    box = Box((1000.0, 40000.0, 20.0), (1300.0, 60000.0, 30.0))
    assert "percentile" not in B.crawl_links(index)._jdf.queryExecution().optimizedPlan().toString()
    rows = [tuple(r) for r in index.pages.select(*(f"{t}{a}" for a in range(3) for t in ("tlo", "min", "thi", "max"))).collect()]
    at = np.array(rows).reshape(-1, 3, 4)
    lo, hi = at[:, :, :2].min(2), at[:, :, 2:].max(2)
    touch = ((lo[:, None] <= hi[None]) & (hi[:, None] >= lo[None])).all(2)
    assert links.count() == touch.sum() - len(rows)
    assert B.crawl_query(index, links, box, list(range(10))).count() > 0


@pytest.mark.parametrize("name", ["agg_cube", "agg_distinct_combos", "agg_grouping_id", "agg_grouping_sets", "agg_heavy_hitters", "agg_pivot", "agg_rollup_fig4", "agg_unpivot", "combo_space_sizes", "combo_stats", "combos_heavy_hitter", "combos_seen_by_m"])
def test_reads_a_given_table(spark, sf, name):
    assert [x for x in QUERIES[name](spark, sf).inputFiles() if sf in x]


def test_slabs_are_found_by_halving(spark, sf):
    index = B.str_build_by_quantiles(LINE.load(spark, sf), 64, 3, True)
    assert "lambda" not in index.rows._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("s", [2, 3, 8, 9])
def test_slabs_count_the_cuts_below(spark, s):
    cuts = sorted([1.0, 1.0, 2.0, 3.5, 5.0, 5.0, 8.0, 9.0][: s - 1])
    values = [0.0, 1.0, 1.5, 2.0, 4.0, 5.0, 5.5, 9.0, 10.0]
    rows = spark.createDataFrame([(x, cuts) for x in values], "slab_value double, slab_cuts array<double>")
    assert dict(B._placed(rows, s, "at").select("slab_value", "at").collect()) == {x: sum(c < x for c in cuts) for x in values}


@pytest.mark.parametrize("per", [True, False])
def test_visits_of_pages_are_counted_where_the_pages_are(spark, sf, monkeypatch, per):
    """No table of pages or nodes reaches the driver; runs of pages go on from one dataset to the next."""
    from pyspark.sql.classic.dataframe import DataFrame

    index = B.pages_kept(B.str_build_by_quantiles(LINE.load(spark, sf), 8, 3, per))
    queries = workload(LINE.universe, 20, 10, 5, "uniform", 0.2)
    real, most = DataFrame.toArrow, []
    monkeypatch.setattr(DataFrame, "toArrow", lambda self: most.append((found := real(self)).num_rows) or found)
    model = experiments.PagesModel(index)
    inner = [p for level in model._levels for p in level.collect()]
    own = model.ledgers(queries, 5, "uniform")[0]
    assert max(most) <= len(queries) * 10 < model.pages
    order = [*(["ds"] if per else []), "s0", "s1", "s2"]
    pages = index.pages.orderBy(*order).collect()
    for q in queries:
        hit = [k for k, p in enumerate(pages) if (not per or p["ds"] in q.datasets) and all(p[f"min{a}"] <= q.box.hi[a] and p[f"max{a}"] >= q.box.lo[a] for a in range(3))]
        got = {r[5]: r[6] for r in own.rows if r[3] == q.seq}
        nodes = sum(1 for p in inner if (not per or p["ds"] in q.datasets) and all(p[f"min{a}"] <= q.box.hi[a] and p[f"max{a}"] >= q.box.lo[a] for a in range(3)))
        assert got["objects_scanned"] == sum(pages[k]["n"] for k in hit)
        assert got["segments_opened"] == (5 if per else 1) + nodes + sum(k - 1 not in hit for k in hit)


def test_measured_builds_write_their_rows_once(spark, sf, tmp_path):
    """Pages are made of the written rows; the slabs are not computed again for them."""
    index = B.str_build_by_quantiles(LINE.load(spark, sf), 64, 3, True, f"{tmp_path}/rows")
    assert not [x for x in index.pages.inputFiles() if "lineitem" in x]
    plain = B.str_build_by_quantiles(LINE.load(spark, sf), 64, 3, True)
    assert index.pages.exceptAll(plain.pages).isEmpty() and plain.pages.exceptAll(index.pages).isEmpty()
    assert index.rows.columns == plain.rows.columns and index.rows.exceptAll(plain.rows).isEmpty()
