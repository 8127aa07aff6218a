"""Registered queries against their DuckDB twins at the smallest size."""

import os

import duckdb
import pytest

from hotcell.queries import QUERIES, SQL


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    c.sql("SET TimeZone='UTC'")
    for t in os.listdir(sf):
        c.sql(f"CREATE VIEW {t.removesuffix('.parquet')} AS SELECT * FROM read_parquet('{sf}/{t}')")
    return c


def plain(v):
    return float(f"{v:.12g}") if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(SQL))
def test_equals_duckdb(name, spark, sf, duck):
    frame = QUERIES[name](spark, sf)
    columns = sorted(frame.columns)
    want = duck.sql(SQL[name])
    assert sorted(want.columns) == columns
    at = [want.columns.index(c) for c in columns]
    got = sorted((tuple(map(plain, r)) for r in frame.select(*columns).collect()), key=repr)
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in want.fetchall()), key=repr)


def test_experiments_show_the_reported_directions(spark, sf):
    from pyspark.sql import functions as F

    from hotcell.plans import experiments, ledger

    found = experiments.experiment(spark, "/root/testdata/sf0.01", "zipf", ms=(1, 5, 9), n=200).where("metric = 'cost'").cache()
    total = {(r[0], r[1], r[2]): r[3] for r in found.groupBy("approach", "m", "phase").agg(F.sum("value")).collect()}
    for m in (1, 5, 9):
        build = {a: total[a, m, "build"] for a in experiments.APPROACHES if a != "adaptive"}
        query = {a: total[a, m, "query"] for a in experiments.APPROACHES}
        assert build["crawl-1fE"] > build["rtree-1fE"] > build["grid-1fE"]  # the sophisticated indexes are dearer to build
        for tag in ("1fE", "Ain1"):
            assert query[f"crawl-{tag}"] < query[f"rtree-{tag}"] < query[f"grid-{tag}"]  # and cheaper to query
        if m < 9:
            assert query["adaptive"] < min(build[a] + query[a] for a in build)  # the lowest cost from raw data to the answers
    assert all(total[f"{a}-1fE", 9, "query"] > total[f"{a}-1fE", 1, "query"] for a in ("grid", "rtree", "crawl"))  # one index a dataset grows with m
    assert 1 < ledger.crossover(found, "crawl-1fE", "crawl-Ain1", "cost").first()["m"] <= 9
    first = found.where("approach = 'adaptive' AND m = 5").groupBy("seq").agg(F.sum("value").alias("v")).orderBy(F.desc("v")).first()
    assert first["seq"] <= 5  # the first queries are the dearest


def test_measured_runs_count_the_same_answers(spark, sf):
    from pyspark.sql import functions as F

    from hotcell.plans import experiments

    found = experiments.measured(spark, sf, n=2, m=3, volume=1e-2, g=5)
    answers = found.where("metric = 'answers'").groupBy("seq").agg(F.count_distinct("value").alias("d"), F.count("*").alias("n")).collect()
    assert [(r.d, r.n) for r in answers] == [(1, 7)] * 2
    assert found.where("metric = 'seconds' AND value > 0").count() == 7 * 3


def test_experiments_are_registered_over_the_whole_workload(monkeypatch):
    from hotcell.plans import experiments

    class Called(Exception):
        pass

    def caught(*args, **given):
        raise Called(given)

    monkeypatch.setattr(experiments, "experiment", caught)
    monkeypatch.setattr(experiments, "merging_effect", caught)
    names = [n for n in QUERIES if n.startswith("experiment_")]
    assert len(names) == 7
    for name in names:
        with pytest.raises(Called) as said:
            QUERIES[name](None, "")
        given = said.value.args[0]
        assert (given["n"], given["volume"]) == (1000, 1e-6)
        assert name == "experiment_merging_effect" or given["g"] == 60
