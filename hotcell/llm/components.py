"""Connected components by alternating star operations over DataFrames; every round's edges are written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remove, written


def _signature(edges: DataFrame) -> tuple:
    """Count and order-free digest of an edge table."""
    h = F.xxhash64("v", "m")
    return tuple(edges.agg(F.count("*"), F.sum(h.bitwiseAND((1 << 40) - 1)), F.bit_xor(h)).first())


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for each node of ``edges`` (v, m: long), component being the smallest node of its component.

    Each round connects the larger neighbours of a node to its least neighbour, then the smaller ones; the number of
    rounds grows with the logarithm of a component's diameter. Minima are partial aggregates before the exchange, and
    the joins on a hub's id are plain ones that adaptive execution can split.
    """
    spark = edges.sparkSession
    now, path = written(edges.where("v <> m").select(F.greatest("v", "m").alias("v"), F.least("v", "m").alias("m")).distinct(), "edges")
    seen = _signature(now)
    while True:
        both = now.unionByName(now.select(F.col("m").alias("v"), F.col("v").alias("m")))
        low = both.groupBy("v").agg(F.min("m").alias("l")).select("v", F.least("v", "l").alias("l"))
        large = both.where("m > v").join(low, "v").select(F.col("m").alias("v"), F.col("l").alias("m")).where("v <> m").distinct()
        least = large.groupBy("v").agg(F.min("m").alias("l"))
        small = large.join(least, "v").select(F.col("m").alias("v"), F.col("l").alias("m")).where("v <> m").unionByName(least.select("v", F.col("l").alias("m"))).distinct()
        after, new_path = written(small, "edges")
        remove(spark, path)
        now, path, before = after, new_path, seen
        seen = _signature(now)
        if seen == before:
            break
    roots = now.select(F.col("m").alias("node"), F.col("m").alias("component")).distinct()
    return now.select(F.col("v").alias("node"), F.col("m").alias("component")).unionByName(roots)
