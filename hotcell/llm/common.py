"""Helpers that the operators share: the shared folder, written tables, Arrow blocks."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes above which a table is not broadcast; every broadcast below checks it or has a constant size.
BROADCAST_LIMIT = 64 << 20
#: Bytes of an Arrow batch.
BATCH = 8 << 20
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors see: ``spark.checkpoint.dir``, or one of our own where it is unset (tests)."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors see")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="hotcell-"))
    return sc._jsc.sc().getCheckpointDir().get().rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


_left: list[tuple[SparkSession, str]] = []
#: Tables of finished pipeline stages' work, which the next stage removes.
_stage: list[str] = []


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a written table; a missing one is fine."""
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


@atexit.register
def _sweep() -> None:
    for spark, path in _left:
        try:
            if spark.sparkContext._jsc is not None:
                remove(spark, path)
        except Exception:  # the session has ended; the shared folder is the cluster's to clear
            return


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """Cuts the lineage: writes ``df`` as Parquet in the shared folder and reads it again."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    before = spark.conf.get(CLEANUP)
    spark.conf.set(CLEANUP, "true")  # what the write shuffled goes with it; nothing else reads that
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    _left.append((spark, path))
    _stage.append(path)
    return spark.read.schema(df.schema).parquet(path), path


def begin_stage(docs: DataFrame) -> None:
    """Removes the tables that earlier stages of a pipeline have written for themselves.

    A stage's result is written before the next stage begins, so nothing reads them any more; tables that ``docs`` is
    made of stay all the same.
    """
    used = docs.inputFiles()
    for path in [p for p in _stage if not any(p.rsplit("/", 1)[-1] in f for f in used)]:
        _stage.remove(path)
        remove(docs.sparkSession, path)


def numbered(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """``df`` with a row number, written once, and the number's column, a name that ``df`` does not have.

    Numbers of two scans may differ, since they follow the splits, which follow the cores at hand; written ones stay.
    """
    number = "row"
    while number in df.columns:
        number += "_"
    return written(df.withColumn(number, F.monotonically_increasing_id()), name)[0], number


def arrow_mapped(df: DataFrame, run, schema) -> DataFrame:
    """``mapInArrow`` with batches of bounded bytes, so that long texts do not pile up on both sides of the pipe."""
    df.sparkSession.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BATCH))
    return df.mapInArrow(run, schema)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def blocks(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Cuts Arrow batches so that the texts of one slice hold about ``most`` bytes (one longer text stands alone)."""
    for batch in batches:
        sizes = pc.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
        start = total = 0
        for i, size in enumerate(sizes):
            if i > start and total + size > most:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += int(size)
        if start < len(sizes):
            yield batch.slice(start)


def texts_of(batch: pa.RecordBatch, column: str = "text") -> list[str]:
    return [t or "" for t in batch.column(column).to_pylist()]


def small(df: DataFrame, *columns: str) -> bool:
    """True if the named string columns together are proven to fit a broadcast."""
    total = F.lit(0).cast("long")
    for c in columns:
        total = total + F.coalesce(F.octet_length(F.col(c)), F.lit(0)) + 16
    return (df.agg(F.sum(total).alias("b")).first()["b"] or 0) <= BROADCAST_LIMIT
