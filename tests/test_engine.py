"""The engine against the scan, its own histogram twin and the batch replay."""

import pytest

from hotcell.functions.geometry import Box, Scheme, Universe
from hotcell.functions.masks import mask_of
from hotcell.operators.range_query import extended_range, extents, global_extent, overlap_range, range_batch, scan_range, theta_batch
from hotcell.plans.engine import Engine, HistogramBackend, Params, SparkBackend
from hotcell.plans.ledger import Ledger
from hotcell.plans.replay import leaves_after, refinement_timeline
from hotcell.plans.workload import RangeQuery, to_frame, workload
from hotcell.sources.mapping import LINE, ORDER
from hotcell.sources.store import SegmentStore


@pytest.fixture(scope="module")
def line(spark, sf):
    return LINE.load(spark, sf).cache()


def engine(spark, objects, scheme, params=Params(), datasets=10, folder=None):
    return Engine(SparkBackend(objects, SegmentStore(spark, scheme, folder)), scheme, list(range(datasets)), params)


def same(a, b):
    b = b.select(*a.columns)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


CENTRAL = Box((1152.0, 47250.0, 23.4), (1408.0, 57750.0, 28.6))


def test_pinned_counts(line):
    got = {r[0]: r[1] for r in scan_range(line, CENTRAL, list(range(10))).groupBy("ds").count().collect()}
    assert got == {0: 1, 1: 1, 2: 2, 4: 4, 6: 3, 8: 2}


def test_extension_and_overlap_find_the_same(line):
    want = scan_range(line, CENTRAL, [0, 4, 8])
    same(want, extended_range(line, CENTRAL, [0, 4, 8], global_extent(line, 3)))
    same(want, overlap_range(line, Scheme(LINE.universe, 4), 2, CENTRAL, [0, 4, 8]))


def test_answers_and_work_with_merging_and_budget(spark, line):
    scheme = Scheme(LINE.universe, 2)
    queries = workload(LINE.universe, 7, 10, 3, "zipf", 1e-2, clusters=2)
    for params in (Params(), Params(budget_bytes=1), Params(extent_scope="global", refine_on="query", coverage="all", allow_overlap=True)):
        own = engine(spark, line, scheme, params)
        twin = Engine(HistogramBackend.of(line, scheme, 4), scheme, list(range(10)), params) if params == Params() else None
        for q in queries:
            step = own.range_query(q.box, q.datasets, seq=q.seq)
            same(scan_range(line, q.box, list(q.datasets)), step.answers)
            if twin:
                assert twin.range_query(q.box, q.datasets, seq=q.seq).work == step.work
        sizes = {r[0]: r[1] for r in line.groupBy("ds").count().collect()}
        for d, leaves in own.leaves.items():  # the leaves tile the universe and hold each object once
            assert sum(r.n for r in leaves.values()) == sizes[d]
            assert abs(sum(scheme.volume(level) for level, _ in leaves) - 1) < 1e-9
        assert (sum(f.bytes for f in own.files.values()) <= 1) == (params.budget_bytes == 1)


def test_batch_replay_equals_the_sequence(spark, line):
    scheme = Scheme(LINE.universe, 2)
    queries = workload(LINE.universe, 12, 10, 4, "self_similar", 1e-2)
    own = Engine(HistogramBackend.of(line, scheme, 3), scheme, list(range(10)), Params(merge=False))
    found = refinement_timeline(line, to_frame(spark, queries), extents(line, 3), scheme, 4.0, 3).cache()
    for q in queries:
        own.range_query(q.box, q.datasets, seq=q.seq)
        if q.seq % 4 == 0:
            got = {tuple(r) for r in leaves_after(found, q.seq).collect()}
            assert got == {(d, *c, r.n) for d, ls in own.leaves.items() for c, r in ls.items() if r.n}


def test_two_dimensional_walk(spark, sf):
    objects = ORDER.load(spark, sf)
    scheme = Scheme(ORDER.universe, 2, 20)
    rel = lambda lo, hi: Box(*(tuple(a + x * (b - a) for x, a, b in zip(p, ORDER.universe.lo, ORDER.universe.hi)) for p in (lo, hi)))
    boxes = [rel((0.30, 0.30), (0.45, 0.45)), rel((0.55, 0.10), (0.70, 0.24)), rel((0.05, 0.60), (0.20, 0.74)), rel((0.05, 0.60), (0.20, 0.74))]
    own = engine(spark, objects, scheme, datasets=15)
    assert [(s.answers.count(), len(own.leaves[0])) for b in boxes for s in [own.range_query(b, [0])]] == [(4, 4), (3, 7), (0, 10), (0, 10)]
    assert len(own.leaves[0]) == 10


def test_first_touch_only_of_named_datasets(spark, line):
    own = engine(spark, line, Scheme(LINE.universe, 4))
    own.range_query(CENTRAL, [1, 2])
    assert sorted(own.leaves) == [1, 2]
    with pytest.raises(ValueError):
        own.range_query(CENTRAL, [])
    with pytest.raises(ValueError):
        own.range_query(CENTRAL, [77])


def test_merged_cells_are_frozen_until_evicted(line):
    scheme = Scheme(LINE.universe, 2)
    own = Engine(HistogramBackend.of(line, scheme, 4), scheme, list(range(10)))
    big = Box((0.0, 0.0, 0.0), (1280.0, 52500.0, 26.0))
    for _ in range(3):
        own.range_query(big, [0, 1, 2])
    assert mask_of([0, 1, 2]) in own.files and own.frozen
    before = set(own.leaves[0])
    own.range_query(CENTRAL, [0, 1, 2])
    assert {c for c in before if (0, *c) in own.frozen} <= set(own.leaves[0])
    assert own.frozen_above_target(1e-6) == len(own.frozen)
    own._enforce(0, set())
    assert not own.frozen and not own.files


def test_state_survives_a_restart(spark, line, tmp_path):
    scheme = Scheme(LINE.universe, 4)
    folder = str(tmp_path / "store")
    own = engine(spark, line, scheme, folder=folder)
    own.range_query(CENTRAL, [0, 1, 2])
    own.backend.store.commit(own.version, own.state())
    again = engine(spark, line, scheme, folder=folder)
    again.restore(again.backend.store.load())
    assert again.leaves == own.leaves and again.extents == own.extents
    same(scan_range(line, CENTRAL, [0, 1, 2]), again.range_query(CENTRAL, [0, 1, 2]).answers)


def test_batch_join_equals_theta_and_has_no_nested_loop(spark, line):
    queries = to_frame(spark, workload(LINE.universe, 20, 10, 5, "uniform", 1e-2, "uniform"))
    batch = range_batch(line, queries, global_extent(line, 3), Scheme(LINE.universe, 4), 2)
    same(theta_batch(line, queries, 3), batch)
    plan = batch._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "Python" not in plan


EDGE = Universe((0.0,), (8.0,))


@pytest.mark.parametrize("rows", [[], [(3.0, 0.0)], [(3.0, 0.5)] * 20, [(8.0, 0.0), (0.0, 0.0)], [(4.0, 100.0), (1.0, 0.0)]])
def test_edges(spark, rows):
    objects = spark.createDataFrame([(0, c, h, k) for k, (c, h) in enumerate(rows)], "ds int, c0 double, h0 double, k int")
    scheme = Scheme(EDGE, 2, 3)
    own = Engine(SparkBackend(objects, SegmentStore(spark, scheme)), scheme, [0])
    for box in (Box((3.0,), (3.0,)), Box((3.0,), (3.0,)), Box((0.0,), (8.0,)), Box((7.5,), (8.0,)), Box((2.0,), (3.5,))):
        same(scan_range(objects, box, [0]), own.range_query(box, [0]).answers)
    assert all(level <= 3 for level, _ in own.leaves[0])


def test_rejects_and_bad_mapping(spark, sf):
    bad = spark.createDataFrame([(None, 1.0), (2.0, None), (float("nan"), 1.0), (1.0, 1.0)], "l_extendedprice double, l_quantity double").selectExpr("1L AS l_suppkey", "TIMESTAMP_NTZ'1996-01-01' AS l_shipdate", "*", "1 AS l_linenumber", "0.0D AS l_discount", "0.0D AS l_tax", "1L AS l_orderkey", "1L AS l_partkey")
    assert (LINE.objects(bad).count(), LINE.rejects(bad).count()) == (1, 3)
    with pytest.raises(ValueError):
        LINE.objects(spark.read.parquet(f"{sf}/benchmark.parquet"))
    assert Ledger("x").total("seconds") == 0


def test_overlong_query_lists_are_ordered():
    assert [q.seq for q in workload(LINE.universe, 5, 10, 2, "zipf", 1e-3)] == [1, 2, 3, 4, 5]
    assert isinstance(workload(LINE.universe, 1, 10, 9, "uniform", 1e-6)[0], RangeQuery)


def test_coarser_members_can_be_split_to_the_finest(spark, line):
    scheme = Scheme(LINE.universe, 2)
    own = engine(spark, line, scheme, Params(merge_policy="to_finest"))
    for _ in range(3):  # dataset 0 goes deeper alone
        own.range_query(CENTRAL, [0])
    for _ in range(3):
        step = own.range_query(CENTRAL, [0, 1, 2])
    assert mask_of([0, 1, 2]) in own.files
    same(scan_range(line, CENTRAL, [0, 1, 2]), step.answers)
    same(scan_range(line, CENTRAL, [0, 1, 2]), own.range_query(CENTRAL, [0, 1, 2]).answers)
    assert {r.kind for r in own.explain(CENTRAL, [0, 1, 2])} == {"exact"}
    for d in (0, 1, 2):
        assert abs(sum(scheme.volume(level) for level, _ in own.leaves[d]) - 1) < 1e-9


def test_arrivals_reach_leaves_and_leave_merge_files(spark, line):
    early, late = line.where("l_orderkey % 3 <> 0"), line.where("l_orderkey % 3 = 0")
    own = engine(spark, early, Scheme(LINE.universe, 2))
    for _ in range(4):
        own.range_query(CENTRAL, [0, 1, 2])
    own.append(late)
    same(scan_range(line, CENTRAL, [0, 1, 2, 5]), own.range_query(CENTRAL, [0, 1, 2, 5]).answers)
    sizes = {r[0]: r[1] for r in line.groupBy("ds").count().collect()}
    assert all(sum(r.n for r in own.leaves[d].values()) == sizes[d] for d in (0, 1, 2, 5))


@pytest.mark.parametrize("option", [{"merge_policy": "other"}, {"answer_from": "raw"}, {"coverage": "some"}, {"refine_on": "none"}, {"extent_scope": "cell"}])
def test_unknown_options_are_refused(option):
    with pytest.raises(ValueError):
        Params(**option)


def shifted(k):
    return Box(tuple(x + d * k for x, d in zip(CENTRAL.lo, (8.0, 300.0, 0.1))), tuple(x + d * k for x, d in zip(CENTRAL.hi, (8.0, 300.0, 0.1))))


def two_files(spark, line, params):
    """Combinations {0, 1, 2} and {3, 4, 5} in turns, three times each; the budget is set when the first file is there."""
    own = engine(spark, line, Scheme(LINE.universe, 2), params)
    queries = [RangeQuery(k, shifted(k), c) for k, c in enumerate([(0, 1, 2)] * 4 + [(3, 4, 5)] * 4, 1)]
    return own, queries


def test_answers_read_last_survive_eviction_and_splits(spark, line):
    own, queries = two_files(spark, line, Params())
    steps = [own.range_query(q.box, q.datasets, seq=q.seq) for q in queries[:4]]
    own.params = Params(budget_bytes=int(1.5 * own.files[mask_of([0, 1, 2])].bytes))  # room for one of two files
    steps += [own.range_query(q.box, q.datasets, seq=q.seq) for q in queries[4:]]
    assert own.evicted == [mask_of([0, 1, 2])] and list(own.files) == [mask_of([3, 4, 5])]
    assert any(r.source for r in steps[3].routes)
    for q, step in zip(queries, steps):
        same(scan_range(line, q.box, list(q.datasets)), step.answers)
    assert set(own.backend.store.segments()) > own.live()
    own.close()
    assert set(own.backend.store.segments()) == own.live()


def test_disk_holds_live_segments_only(spark, line):
    own = engine(spark, line, Scheme(LINE.universe, 2))
    for q in workload(LINE.universe, 6, 10, 3, "zipf", 1e-3, clusters=2):
        with own.range_query(q.box, q.datasets) as step:
            same(scan_range(line, q.box, list(q.datasets)), step.answers)
        assert set(own.backend.store.segments()) == own.live() and not own.dead


@pytest.mark.parametrize("params", [Params(merge_policy="to_coarsest"), Params(merge_policy="mixed"), Params(share_runs=True), Params(answer_from="parent"), Params(adaptive_threshold=True), Params(rt=1.0), Params(rt=64.0, freeze_merged=False), Params(mt=1, min_size=2)])
def test_options_change_the_work_but_not_the_answers(spark, line, params):
    own = engine(spark, line, Scheme(LINE.universe, 2), params)
    for _ in range(2):  # dataset 0 goes deeper alone
        own.range_query(CENTRAL, [0])
    kinds = set()
    for k, c in enumerate([(0, 1, 2)] * 4 + [(0, 1, 2, 3)] * 4 + [(0, 2), (0, 1, 2, 3, 4)]):
        with own.range_query(shifted(k % 3), c) as step:
            same(scan_range(line, shifted(k % 3), list(c)), step.answers)
            kinds |= {r.kind for r in step.routes}
    assert own.verify() == []
    assert own.files and kinds > {"individual"}
    if params.share_runs:
        runs = [t for f in own.files.values() for t in f.runs]
        written = sum(sum(own.backend.store.counts(s).values()) for f in own.files.values() for s in f.segments)
        assert len(runs) > len(set(runs)) and written < sum(own.leaves[t[0]][t[1:]].n for t in runs)
    own.append(line.where("l_orderkey % 5 = 0"))
    twice = line.unionByName(line.where("l_orderkey % 5 = 0"))
    same(scan_range(twice, CENTRAL, [0, 1, 2, 3]), own.range_query(CENTRAL, [0, 1, 2, 3]).answers)


def test_merge_files_lie_cell_by_cell_and_dataset_by_dataset(spark, line):
    import glob

    import pyarrow.parquet as pq

    own = engine(spark, line, Scheme(LINE.universe, 2))
    for k in range(5):
        own.range_query(shifted(4 * k), [0, 1, 2])
    f = own.files[mask_of([0, 1, 2])]
    assert len(f.segments) >= 1
    for s in f.segments:
        rows = [(r["level"], r["cell"], r["ds"]) for p in sorted(glob.glob(f"{s.removeprefix('file:')}/part-*")) for r in pq.read_table(p, columns=["level", "cell", "ds"]).to_pylist()]
        assert rows == sorted(rows) and rows


def test_cells_hit_lie_between_one_and_all_children(line):
    scheme = Scheme(LINE.universe, 2)
    own = Engine(HistogramBackend.of(line, scheme, 6), scheme, list(range(10)), Params(merge=False, rt=1.0))
    for _ in range(8):
        step = own.range_query(CENTRAL, [0])
    window = CENTRAL.widened(own.extent(0))
    share = LINE.universe.share(window)
    for level, cell in own.hit(0, window):  # converged: cells are not larger than rt times the query, unless empty or at the cap
        rows = own.leaves[0][level, cell]
        assert not rows.n or level == 6 or scheme.volume(level) <= LINE.universe.share(CENTRAL)
    sides = [min(-(-(b - a) // ((hi - lo) / 2**3)) + 1, 8) for a, b, lo, hi in zip(window.lo, window.hi, LINE.universe.lo, LINE.universe.hi)]
    assert 1 <= len(own.hit(0, window)) and share < 1 and all(x >= 1 for x in sides)
    assert len(list(scheme.cells(Box(*(tuple((lo + hi) / 2 for lo, hi in zip(CENTRAL.lo, CENTRAL.hi)),) * 2), 3))) == 1
    # an untouched region profits from what its neighbours made
    fresh = Engine(HistogramBackend.of(line, scheme, 6), scheme, list(range(10)), Params(merge=False))
    far = Box((0.0, 0.0, 0.0), (200.0, 8000.0, 4.0))
    first = fresh.range_query(far, [1]).work["objects_scanned"]
    own2 = own.range_query(far, [0]).work["objects_scanned"]
    assert own2 < first


def test_the_cost_model_merges_only_what_pays(line):
    scheme = Scheme(LINE.universe, 2)
    runs = {}
    for on in (False, True):
        own = Engine(HistogramBackend.of(line, scheme, 4), scheme, list(range(10)), Params(adaptive_threshold=on))
        for q in workload(LINE.universe, 30, 10, 4, "uniform", 1e-2, "uniform"):
            own.range_query(q.box, q.datasets)
        runs[on] = sum(r[6] for r in own.ledger.rows if r[5] == "objects_merged"), len(own.files)
    assert runs[True][1] != runs[False][1]


def test_the_crawl_follows_its_links(spark, line, tmp_path):
    from hotcell.operators import baselines as B

    for per in (True, False):
        index = B.str_build_by_quantiles(line, 16, 3, per)
        links = B.crawl_links(index).cache()
        box = Box((600.0, 30000.0, 10.0), (1900.0, 80000.0, 40.0))
        want = {r.page for r in B.pages_hit(index, box, [0, 3]).collect()}
        reached, rounds = B.crawled(index, links, box, [0, 3], str(tmp_path))
        got = {r.page for r in reached.collect()}
        seeds = {r.page for r in reached.where("round = 0").collect()}
        assert want <= got and rounds > 1 and len(seeds) == (2 if per else 1)
        cut, _ = B.crawled(index, links.where("page < neighbour"), box, [0, 3], str(tmp_path))
        lost, _ = B.crawled(index, links.where("false"), box, [0, 3], str(tmp_path))
        assert {r.page for r in lost.collect()} == seeds
        assert {r.page for r in cut.collect()} < got  # broken links change the pages read
        same(scan_range(line, box, [0, 3]), B.crawl_query(index, links, box, [0, 3], str(tmp_path)))
        away = Box((9000.0, 0.0, 0.0), (9001.0, 1.0, 1.0))
        assert B.crawl_query(index, links, away, [0, 3], str(tmp_path)).isEmpty()


def test_the_tree_descends(spark, line):
    from hotcell.operators import baselines as B

    for per in (True, False):
        tree = B.tree_build(B.str_build_by_quantiles(line, 16, 3, per), 8)
        assert len(tree.levels) >= 2
        found = B.tree_descent(tree, CENTRAL, [0, 4])
        hit = {r.page for r in B.pages_hit(tree, CENTRAL, [0, 4]).collect()}
        assert {r.node for r in found[-1].collect()} == hit
        assert found[-1].count() < tree.levels[0].count()
        same(scan_range(line, CENTRAL, [0, 4]), B.rtree_query(tree, CENTRAL, [0, 4]))


def test_a_batch_that_comes_again_is_not_counted_twice(spark, line, tmp_path):
    import shutil

    from hotcell.streaming import streams as S

    scheme = Scheme(LINE.universe, 2)
    queries = [RangeQuery(k, shifted(k), (0, 1, 2)) for k in range(1, 4)]
    folder, base, answers = (str(tmp_path / x) for x in ("queries", "progress", "answers"))
    to_frame(spark, queries).coalesce(1).write.parquet(folder)
    own = engine(spark, line, scheme, folder=str(tmp_path / "store"))
    S.drive(S.query_stream(spark, folder), own, answers, base)
    assert own.counts == {7: 3} and own.batch == 0
    before = own.state()
    shutil.rmtree(f"{base}/checkpoint/commits")  # the stream does not know that its batch ended
    again = engine(spark, line, scheme, folder=str(tmp_path / "store"))
    S.drive(S.query_stream(spark, folder), again, answers, base)
    assert again.state() == before
    found = spark.read.parquet(f"{answers}/batch=0")
    for q in queries:
        same(scan_range(line, q.box, list(q.datasets)), found.where(f"seq = {q.seq}").drop("seq"))


def test_bucketed_tables_join_without_an_exchange_of_the_objects(spark, line):
    from hotcell.operators.range_query import assign_centre

    store, scheme = SegmentStore(spark, Scheme(LINE.universe, 4)), Scheme(LINE.universe, 4)
    store.write_bucketed(assign_centre(line, scheme, 2), "bucketed_by_cell", 4)
    try:
        joined = spark.table("bucketed_by_cell").hint("merge").join(spark.table("bucketed_by_cell").groupBy("cell").count(), "cell")
        plan = joined._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and joined.count() == line.count()
    finally:
        spark.sql("DROP TABLE bucketed_by_cell")


def test_named_workloads_cover_the_experiments():
    from hotcell.plans.workload import PRESETS, preset

    assert {"X1", "X2", "X3", "X4", "X5", "X6", "X7"} == set(PRESETS)
    for name in PRESETS:
        queries = preset(LINE.universe, name, 10, n=20)
        assert len(queries) == 20 and all(len(q.datasets) == 5 for q in queries)
        assert all(abs(LINE.universe.share(q.box) - 1e-6) < 1e-12 for q in queries)
