"""The cost ledger: one row a measured value, and the measures derived from it."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCHEMA = "approach string, m int, distribution string, seq long, phase string, metric string, value double"


@dataclass
class Ledger:
    approach: str
    m: int = 0
    distribution: str = ""
    rows: list[tuple] = field(default_factory=list)

    def add(self, seq: int, phase: str, metric: str, value: float) -> None:
        self.rows.append((self.approach, self.m, self.distribution, seq, phase, metric, float(value)))

    @contextmanager
    def timed(self, seq: int, phase: str):
        began = time.perf_counter()
        yield
        self.add(seq, phase, "seconds", time.perf_counter() - began)

    def table(self) -> pa.Table:
        names = [x.split()[0] for x in SCHEMA.split(", ")]
        types = [pa.string(), pa.int32(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.float64()]
        columns = [pa.array([r[k] for r in self.rows], t) for k, t in enumerate(types)]
        return pa.Table.from_arrays(columns, names)

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.table(), SCHEMA)

    def total(self, metric: str, phase: str | None = None) -> float:
        return sum(r[6] for r in self.rows if r[5] == metric and phase in (None, r[4]))


def totals(ledger: DataFrame, metric: str = "seconds") -> DataFrame:
    """Totals by m, approach and phase, with their margins."""
    return ledger.where(F.col("metric") == metric).rollup("m", "approach", "phase").agg(F.sum("value").alias("total"))


def cumulative(ledger: DataFrame, metric: str = "seconds") -> DataFrame:
    """Elapsed value from raw data until each answer: builds first (seq 0), then the queries in order."""
    each = ledger.where(F.col("metric") == metric).groupBy("approach", "m", "distribution", "seq").agg(F.sum("value").alias("value"))
    w = Window.partitionBy("approach", "m", "distribution").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)
    return each.withColumn("elapsed", F.sum("value").over(w))


def answered_before(ledger: DataFrame, approach: str, rival: str, metric: str = "seconds") -> DataFrame:
    """Queries that an approach has answered by the time its rival's build ends."""
    build = ledger.where((F.col("approach") == rival) & (F.col("phase") == "build") & (F.col("metric") == metric)).groupBy("m", "distribution").agg(F.sum("value").alias("build"))
    own = cumulative(ledger.where(F.col("approach") == approach), metric).where("seq > 0")
    return own.join(build, ["m", "distribution"]).groupBy("m", "distribution").agg(F.count_if(F.col("elapsed") <= F.col("build")).alias("answered"))


def ratios(ledger: DataFrame, against: str, metric: str = "seconds") -> DataFrame:
    """Each approach's build, query and total value over those of one approach."""
    by = ledger.where(F.col("metric") == metric).groupBy("m", "distribution", "approach").agg(
        F.sum(F.when(F.col("phase") == "build", F.col("value")).otherwise(0.0)).alias("build"),
        F.sum(F.when(F.col("phase") != "build", F.col("value")).otherwise(0.0)).alias("query"),
    )
    by = by.withColumn("total", F.col("build") + F.col("query"))
    base = by.where(F.col("approach") == against).select("m", "distribution", *(F.col(c).alias(f"{c}_base") for c in ("build", "query", "total")))
    return by.join(base, ["m", "distribution"]).select("m", "distribution", "approach", *(F.try_divide(F.col(c), F.col(f"{c}_base")).alias(f"{c}_ratio") for c in ("build", "query", "total")))


def merge_gain(on: DataFrame, off: DataFrame, metric: str = "seconds") -> DataFrame:
    """1 - with / without, over the queries that read merged cells."""
    pick = lambda d, name: d.where((F.col("metric") == metric) & (F.col("phase") == "query")).groupBy("seq").agg(F.sum("value").alias(name))
    merged = on.where((F.col("metric") == "merged_cells") & (F.col("value") > 0)).select("seq").distinct()
    both = pick(on, "with_").join(pick(off, "without"), "seq").join(merged, "seq", "left_semi")
    return both.agg(F.count("*").alias("queries"), (1 - F.try_divide(F.sum("with_"), F.sum("without"))).alias("gain"))


def crossover(ledger: DataFrame, per_dataset: str, all_in_one: str, metric: str) -> DataFrame:
    """Smallest m at which one index a dataset is no longer cheaper than one for all."""
    by = ledger.where((F.col("metric") == metric) & (F.col("phase") == "query")).groupBy("m").pivot("approach", [per_dataset, all_in_one]).agg(F.sum("value"))
    return by.where(F.col(per_dataset) >= F.col(all_in_one)).agg(F.min("m").alias("m"))


def converged_at(ledger: DataFrame, metric: str, eps: float = 0.2, window: int = 50) -> DataFrame:
    """First seq from which the moving median stays within eps of the last one."""
    each = ledger.where(F.col("metric") == metric).groupBy("approach", "seq").agg(F.sum("value").alias("value"))
    w = Window.partitionBy("approach").orderBy("seq")
    held = F.sort_array(F.collect_list("value").over(w.rowsBetween(-(window - 1), 0)))
    moving = each.withColumn("held", held).withColumn("median", F.get("held", F.floor(F.size("held") / 2).cast("int"))).drop("held")
    last = moving.groupBy("approach").agg(F.max_by("median", "seq").alias("last"))
    late = moving.join(last, "approach").where(F.col("median") > F.col("last") * (1 + eps)).groupBy("approach").agg((F.max("seq") + 1).alias("seq"))
    return last.join(late, "approach", "left").select("approach", F.coalesce("seq", F.lit(1)).alias("seq"))


def top_combination(queries: DataFrame) -> DataFrame:
    return queries.groupBy("mask").agg(F.count("*").alias("n")).agg(F.max_by("mask", F.struct("n", -F.col("mask"))).alias("mask"), F.max("n").alias("n"))
