"""Streams over the events and over query logs.

The tables' timestamps carry no zone; ``with_event_time`` casts them, since watermarks need a zoned type. Each helper
returns a streaming frame; ``drain`` runs one to the end of what is there and gives the result as a table.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.geometry import Box, Scheme
from ..functions.masks import members
from ..operators.merger import should_merge
from ..operators.range_query import query_cells
from ..plans.engine import Engine
from ..plans.workload import STREAMS
from ..sources.store import shared_folder


def event_stream(spark: SparkSession, sf_dir: str, files_a_trigger: int = 1000) -> DataFrame:
    """The events table read as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_trigger).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*")


def query_stream(spark: SparkSession, folder: str, dims: int = 3) -> DataFrame:
    """Query boxes that arrive as Parquet files: seq, lo0.., hi0.., mask, combo."""
    schema = ", ".join(["seq long", *(f"lo{a} double" for a in range(dims)), *(f"hi{a} double" for a in range(dims)), "mask long", "combo array<int>"])
    return spark.readStream.schema(schema).parquet(folder)


def with_event_time(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def drain(stream: DataFrame, mode: str = "append", name: str = "stream", write: Callable[[DataFrame, int], None] | None = None, base: str | None = None) -> DataFrame:
    """Runs a stream over all that is there and returns its result, written below the shared folder.

    In complete mode the table is the last batch's; in append and update mode the batches are kept side by side.
    """
    spark = stream.sparkSession
    base = base or f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"

    def put(batch: DataFrame, batch_id: int) -> None:
        if mode == "complete":
            batch.write.mode("overwrite").parquet(f"{base}/out/batch=0")
        else:  # a batch that is run again after a failure replaces its own files
            batch.write.mode("overwrite").parquet(f"{base}/out/batch={batch_id}")

    q = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{base}/checkpoint").foreachBatch(write or put).start()
    q.awaitTermination()
    if write:
        return spark.range(0)
    return spark.read.schema(stream.schema).parquet(f"{base}/out/batch=*")


def hot_cells_tumbling(events: DataFrame, scheme: Scheme, level: int, width: str = "1 day") -> DataFrame:
    """Objects by cell and tumbling window."""
    cell = scheme.cell_column(level, scheme.place_columns())
    return events.groupBy(F.window("ts", width).alias("w"), cell.alias("cell")).agg(F.count("*").alias("n"))


def popularity(events: DataFrame, by: str, width: str = "2 days", step: str = "1 day") -> DataFrame:
    """Counts by key in sliding windows."""
    return events.groupBy(F.window("ts", width, step).alias("w"), F.col(by)).agg(F.count("*").alias("n"))


def user_sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Exploration sessions: a user's events with no gap longer than ``gap``."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))


def rate_queries(spark: SparkSession, scheme: Scheme, volume: float, datasets: int, rows: int = 100) -> DataFrame:
    """Query boxes made from a rate source, ``rows`` a batch: uniform centres, all datasets; columns as ``query_stream``."""
    side, u = volume ** (1 / scheme.dims), scheme.universe
    ticks = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows).load().withColumn("seq", F.col("value") + 1)
    lows, highs = [], []
    for a in range(scheme.dims):
        v = F.col("seq") * F.lit(STREAMS[f"x{a}"])
        at = F.greatest(F.lit(side / 2), F.least(F.lit(1 - side / 2), v - F.floor(v)))
        lows.append((F.lit(float(u.lo[a])) + (at - side / 2) * float(u.hi[a] - u.lo[a])).alias(f"lo{a}"))
        highs.append((F.lit(float(u.lo[a])) + (at + side / 2) * float(u.hi[a] - u.lo[a])).alias(f"hi{a}"))
    return ticks.select("seq", *lows, *highs, F.lit((1 << datasets) - 1).cast("long").alias("mask"), F.array(*map(F.lit, range(datasets))).alias("combo"))


def to_memory(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs a small stream to its end into the memory sink; for inspection, since the table lives on the driver."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def standing_ranges(objects: DataFrame, boxes: DataFrame, scheme: Scheme, level: int, extent: tuple[float, ...] | None = None) -> DataFrame:
    """Objects of a stream that meet standing boxes: an equi-join on cells with a static table, then the boxes.

    ``extent`` is the largest half-extent that an object may have on each axis (none: points); the boxes' windows are
    widened by it, and the objects' own h0.. decide. Objects that exceed it are not promised.
    """
    cells = query_cells(boxes, extent or (0.0,) * scheme.dims, scheme, level)
    within = F.lit(True)
    for a in range(scheme.dims):
        half = F.col(f"h{a}") if f"h{a}" in objects.columns else F.lit(0.0)
        within = within & (F.col(f"c{a}") - half <= F.col(f"hi{a}")) & (F.col(f"c{a}") + half >= F.col(f"lo{a}"))
    placed = objects.withColumn("cell", scheme.cell_column(level, scheme.place_columns()))
    return placed.join(cells, ["ds", "cell"]).where(within).drop("cell", *(f"{p}{a}" for p in ("lo", "hi") for a in range(scheme.dims)))


def dedup_events(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def latency_join(issued: DataFrame, done: DataFrame, bound: str = "10 minutes") -> DataFrame:
    """Queries issued and answered within a bound; both sides carry watermarks, so state is dropped."""
    return issued.alias("i").join(done.alias("d"), F.expr(f"i.qid = d.qid AND d.done_at >= i.issued_at AND d.done_at <= i.issued_at + INTERVAL {bound}")).select("i.qid", "i.issued_at", "d.done_at")


def merge_orders(queries: DataFrame, mt: int = 2, min_size: int = 3) -> DataFrame:
    """(mask, seq): the retrieval at which each combination is to be merged, from keyed state (count and fired)."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        count, fired = state.get if state.exists else (0, False)
        seqs = sorted(int(s) for b in batches for s in b["seq"])
        size, out = len(members(int(key[0]))), []
        for s in seqs:
            count += 1
            if not fired and should_merge(count, size, mt, min_size):
                fired = True
                out.append((int(key[0]), s))
        state.update((count, fired))
        yield pd.DataFrame(out, columns=["mask", "seq"]).astype("int64")

    return queries.groupBy("mask").applyInPandasWithState(step, "mask long, seq long", "count long, fired boolean", "append", GroupStateTimeout.NoTimeout)


def drive(queries: DataFrame, engine: Engine, answers: str, base: str | None = None) -> None:
    """A query stream drives the engine: each batch is folded in order of seq, its answers are written under its id.

    After a batch's answers the catalog is committed together with the batch's id. A batch that comes again after a
    failure is folded from the committed catalog: one whose id is committed is answered without being counted again, and
    of one that failed half-way nothing has been counted. ``base`` is the folder of the stream's progress, to go on from
    after a restart with an engine over the same store; without it a stream starts anew.
    """
    dims = engine.scheme.dims
    if not (base and engine.reload()):
        engine.batch = -1
        engine.commit()

    def fold(batch: DataFrame, batch_id: int) -> None:
        engine.reload()
        known = batch_id <= engine.batch
        steps, out = [], None
        # the queries of one batch are metadata: boxes and ids, bounded by the trigger's file limit
        for r in batch.orderBy("seq").collect():
            box = Box(tuple(r[f"lo{a}"] for a in range(dims)), tuple(r[f"hi{a}"] for a in range(dims)))
            steps.append(engine.peek(box, r["combo"]) if known else engine.range_query(box, r["combo"], seq=max(engine.seq + 1, r["seq"])))
            one = steps[-1].answers.withColumn("seq", F.lit(r["seq"]).cast("long"))
            out = one if out is None else out.unionByName(one)
        if out is not None:
            out.write.mode("overwrite").parquet(f"{answers}/batch={batch_id}")
        if not known:
            engine.batch = batch_id
            engine.commit()
        for s in steps:
            s.close()

    drain(queries, write=fold, name="drive", base=base)
