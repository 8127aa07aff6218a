"""Streams run to their end, against batch SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..functions.geometry import Box
from ..operators.range_query import global_extent
from ..plans.workload import STREAMS, RangeQuery, to_frame, to_values
from ..sources.mapping import EVENT, LINE
from ..sources.store import shared_folder
from ..streaming import streams as S
from .adaptive import _MERGING, engine
from .common import answers, batch_sql, standard
from ..functions.geometry import Scheme

QUERIES, SQL = {}, {}
_EVENTS = Scheme(EVENT.universe, 4)
_Q = list(standard("zipf", 60))


def _events(s, d):
    return S.with_event_time(S.event_stream(s, d))


QUERIES["stream_tumbling"] = lambda s, d: S.drain(_events(s, d).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")), "complete").select(F.col("w.start").cast("timestamp_ntz").alias("day"), "event_type", "n")
SQL["stream_tumbling"] = "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY ALL"
QUERIES["stream_sliding"] = lambda s, d: S.drain(S.popularity(_events(s, d), "event_type"), "complete").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")
SQL["stream_sliding"] = "SELECT date_trunc('day', ts)::TIMESTAMP - k * INTERVAL 1 DAY AS start, event_type, count(*) AS n FROM events, range(2) r(k) GROUP BY ALL"
QUERIES["stream_session"] = lambda s, d: S.drain(S.user_sessions(_events(s, d)), "complete").select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")
SQL["stream_session"] = """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM g GROUP BY user_id, k"""
QUERIES["stream_dedup"] = lambda s, d: S.drain(S.dedup_events(_events(s, d))).groupBy("event_type").agg(F.count("*").alias("n"))
SQL["stream_dedup"] = "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type"
_BOX = Box((500000.0, 100.0, 0.0), (900000.0, 700.0, 90.0))
_STANDING = [RangeQuery(1, _BOX, (0, 3, 5)), RangeQuery(2, Box((0.0, 0.0, 100.0), (2592000.0, 1500.0, 600.0)), (1, 2))]


def _standing(s, d):
    names = EVENT.names(s.read.parquet(f"{d}/events.parquet"))
    ds = (F.array_position(F.array(*map(F.lit, names)), F.expr(EVENT.dataset)) - 1).cast("int").alias("ds")
    axes = [F.expr(f"CAST({e} AS DOUBLE)").alias(f"c{a}") for a, e in enumerate(EVENT.centre)]
    objects = S.event_stream(s, d).select(ds, *axes, "event_id")
    return S.drain(S.standing_ranges(objects, to_frame(s, _STANDING), _EVENTS, 1)).select("seq", "ds", "event_id")


QUERIES["stream_static_ranges"] = _standing
SQL["stream_static_ranges"] = batch_sql(EVENT, _STANDING)


def _folder_of(s, queries, batches):
    """A folder with the queries in that many files, in order of seq."""
    folder = f"{shared_folder(s)}/queries-{uuid.uuid4().hex}"
    for k in range(batches):
        to_frame(s, queries[k::batches]).coalesce(1).write.mode("append").parquet(folder)
    return folder


QUERIES["stream_merge_orders"] = lambda s, d: S.drain(S.merge_orders(S.query_stream(s, _folder_of(s, _Q, 1)))).select("mask", F.col("seq").alias("trigger_seq"))
SQL["stream_merge_orders"] = f"SELECT mask, seq AS trigger_seq FROM (SELECT *, row_number() OVER (PARTITION BY mask ORDER BY seq) AS nth FROM (SELECT seq, CAST(sum(1 << ds) AS BIGINT) AS mask FROM {to_values(_Q)} GROUP BY seq) WHERE bit_count(mask) >= 3) WHERE nth = 3"


def _replay(s, d):
    out = f"{shared_folder(s)}/answers-{uuid.uuid4().hex}"
    S.drive(S.query_stream(s, _folder_of(s, _MERGING, 1)), engine(s, d), out)
    return answers(s.read.parquet(f"{out}/batch=*"), LINE, "seq")


QUERIES["stream_query_replay"] = _replay
SQL["stream_query_replay"] = batch_sql(LINE, _MERGING)


def _late(s, d):
    """Files in order, one a batch; a row older than the watermark of the batch before its own is dropped in append mode."""
    folder = f"{shared_folder(s)}/late-{uuid.uuid4().hex}"
    for k, rows in enumerate(([("2024-01-01 00:10:00", 1)], [("2024-01-02 12:00:00", 2)], [("2024-01-02 13:00:00", 5)], [("2024-01-01 00:20:00", 3)], [("2024-01-05 00:00:00", 4)])):
        s.createDataFrame(rows, "at string, event_id long").select(F.col("at").cast("timestamp").alias("ts"), "event_id").coalesce(1).write.parquet(f"{folder}/{k}")
    stream = s.readStream.schema("ts timestamp, event_id long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).option("latestFirst", False).parquet(folder)
    counts = stream.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return S.drain(counts).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


QUERIES["stream_watermark_late"] = _late
SQL["stream_watermark_late"] = "SELECT '2024-01-01' AS day, CAST(1 AS BIGINT) AS n UNION ALL SELECT '2024-01-02', 2"


def _rated(s, d):
    """The first hundred boxes that a rate source makes, by their lower corners in thousandths."""
    made = S.drain(S.rate_queries(s, _LINES, 1e-3, 10, 100))
    return made.select("seq", *(F.floor(F.col(f"lo{a}") * 1000.0).cast("long").alias(f"lo{a}") for a in range(3)))


_LINES = Scheme(LINE.universe, 4)
_SIDE = 1e-3 ** (1 / 3)
QUERIES["stream_rate_queries"] = _rated
SQL["stream_rate_queries"] = "SELECT i AS seq, " + ", ".join(
    f"CAST(floor(({u_lo!r}e0 + (greatest({_SIDE / 2!r}e0, least({1 - _SIDE / 2!r}e0, i * {STREAMS[f'x{a}']!r}e0 - floor(i * {STREAMS[f'x{a}']!r}e0))) - {_SIDE / 2!r}e0) * {u_hi - u_lo!r}e0) * 1000e0) AS BIGINT) AS lo{a}"
    for a, (u_lo, u_hi) in enumerate(zip(LINE.universe.lo, LINE.universe.hi))
) + " FROM range(1, 101) t(i)"
QUERIES["stream_memory_sink"] = lambda s, d: S.to_memory(_events(s, d).groupBy("event_type").agg(F.count("*").alias("n")), f"counts_{uuid.uuid4().hex}")
SQL["stream_memory_sink"] = "SELECT event_type, count(*) AS n FROM events GROUP BY event_type"


def _updated(s, d):
    """Update mode: each batch gives the counts it changed; the last ones are the table's."""
    folder = f"{shared_folder(s)}/updates-{uuid.uuid4().hex}"
    events = s.read.parquet(f"{d}/events.parquet").select("event_id", "event_type")
    for k in range(3):
        events.where(F.col("event_id") % 3 == k).coalesce(1).write.mode("append").parquet(folder)
    stream = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    return S.drain(stream.groupBy("event_type").agg(F.count("*").alias("n")), "update").groupBy("event_type").agg(F.max("n").alias("n"))


QUERIES["stream_update_mode"], SQL["stream_update_mode"] = _updated, SQL["stream_memory_sink"]


def _latencies(s, d):
    """Queries answered within ten minutes of their issue; event ids tell how many minutes each took."""
    events = S.with_event_time(S.event_stream(s, d))
    issued = events.select(F.col("event_id").alias("qid"), F.col("ts").alias("issued_at"))
    done = S.event_stream(s, d).select(F.col("event_id").alias("qid"), (F.col("ts").cast("timestamp") + F.expr("make_interval(0, 0, 0, 0, 0, event_id % 20, 0)")).alias("done_at")).withWatermark("done_at", "1 hour")
    return S.drain(S.latency_join(issued, done)).select("qid")


QUERIES["stream_stream_join"] = _latencies
SQL["stream_stream_join"] = "SELECT event_id AS qid FROM events WHERE event_id % 20 <= 10"


def _standing_extents(s, d):
    """Objects with extents that meet standing boxes."""
    folder = f"{shared_folder(s)}/objects-{uuid.uuid4().hex}"
    objects = LINE.load(s, d)
    objects.write.parquet(folder)
    found = S.standing_ranges(s.readStream.schema(objects.schema).parquet(folder), to_frame(s, _MERGING), _LINES, 2, global_extent(objects, 3))
    return answers(S.drain(found), LINE, "seq")


QUERIES["stream_standing_extents"], SQL["stream_standing_extents"] = _standing_extents, batch_sql(LINE, _MERGING)
