"""Operator 3: shards along a Hilbert curve over quantised metadata (DataFrame functions only).

Source, language, length and id are dimensions of their own, each cut at quantiles of its values over all rows (strings by
the number that their first seven bytes make), so that a run of the curve is a narrow range of each and the statistics of
its file prune on every one. Rows are sorted by curve index, then by text digest (so that copies lie together) and id,
and cut into runs. The law is ``rows``: the shards' row counts differ by one at most. Position in the order comes from a
range exchange whose sorted partitions are written once with their local row numbers; only one count a partition is
accumulated after that, so no task holds more than its range, however hot a source or text is.

Nulls: a null text has size 8 and crc 0; null metadata have a code of their own; null ids sort first. Repeated rows keep a
slot each. An empty table gives no shards. ``write_shards`` carries every column of every row, repeated or not; columns
that are already named shard or slot are replaced by its own. Elsewhere extra columns are ignored.
"""

from __future__ import annotations

from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, written

#: Bits of each quantised dimension; the curve table has 2 ** (DIMENSIONS * BITS) rows, which is its size bound.
BITS = 3
DIMENSIONS = 4


def hilbert_index(point: tuple[int, ...], bits: int) -> int:
    """Position of a lattice point on the Hilbert curve: walks from the top bit, keeping the orientation of the sub-cube.

    The orientation is the entry corner and the axis of travel; the Gray code of a sub-cube, rotated by the axis and
    reflected by the corner, is its digit.
    """
    n, mask = len(point), (1 << len(point)) - 1
    rotate = lambda x, by: ((x >> by) | (x << (n - by))) & mask
    corner = axis = index = 0
    for level in range(bits - 1, -1, -1):
        sub = sum(((p >> level) & 1) << k for k, p in enumerate(point))
        gray = rotate(sub ^ corner, (axis + 1) % n)
        digit = 0
        while gray:  # inverse Gray code
            digit ^= gray
            gray >>= 1
        index = index << n | digit
        even = (digit - 1) // 2 * 2 if digit else 0
        entry = even ^ even >> 1
        turn = 0 if digit == 0 else _trailing_ones(digit - 1 if digit % 2 == 0 else digit)
        corner ^= ((entry << ((axis + 1) % n)) | (entry >> (n - (axis + 1) % n))) & mask
        axis = (axis + turn % n + 1) % n
    return index


def _trailing_ones(x: int) -> int:
    k = 0
    while x & 1:
        x >>= 1
        k += 1
    return k


def curve_table(spark: SparkSession, bits: int = BITS) -> DataFrame:
    """(cell, curve) for each lattice cell, cell being the plain concatenation of the coordinates."""
    points = product(range(1 << bits), repeat=DIMENSIONS)
    rows = [(reduce(lambda cell, x: cell << bits | x, p, 0), hilbert_index(p, bits)) for p in points]
    return spark.createDataFrame(rows, "cell int, curve int")


def measures() -> list[Column]:
    """The dimensions as numbers, in the order of the lattice's coordinates."""
    lead = lambda c: F.conv(F.rpad(F.substring(F.hex(F.col(c)), 1, 14), 14, "0"), 16, 10).cast("long")
    return [lead("source"), lead("lang"), F.octet_length("text").cast("long"), F.col("doc_id").cast("long")]


def cuts(docs: DataFrame, bits: int = BITS) -> list[list[int]]:
    """For each dimension the values from which its codes 2, 3 and so on begin: a few numbers, whatever the input."""
    codes = (1 << bits) - 1  # one code is for null
    at = [k / codes for k in range(1, codes)]
    found = docs.agg(*(F.percentile_approx(m, at).alias(f"q{k}") for k, m in enumerate(measures()))).first()
    return [sorted(set(q or [])) for q in found]


def quantised(bounds: list[list[int]], bits: int = BITS) -> Column:
    """The lattice cell of a row: code 0 for null, else one more than the cuts that lie at or below the value."""
    cell = F.lit(0)
    for m, own in zip(measures(), bounds, strict=True):
        code = reduce(lambda n, b: n + F.when(m > b, 1).otherwise(0), own, F.lit(1))  # noqa: B023
        cell = F.shiftleft(cell, bits).bitwiseOR(F.when(m.isNull(), 0).otherwise(code))
    return cell.cast("int")


def _placed(docs: DataFrame, shards: int, *carried: Column) -> DataFrame:
    """doc_id, size, text_crc32, curve, shard, slot and what is carried, in written partitions that follow the order."""
    spark = docs.sparkSession
    keyed = docs.select(
        F.col("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 8).cast("long").alias("size"),
        F.coalesce(F.crc32("text"), F.lit(0)).cast("long").alias("text_crc32"),
        F.xxhash64("text").alias("digest"),
        quantised(cuts(docs)).alias("cell"),
        F.monotonically_increasing_id().alias("tie"),
        *carried,
    )
    kept = [c for c in keyed.columns if c not in ("digest", "cell", "tie")]
    order = ["curve", "digest", "doc_id", "tie"]
    keyed = keyed.join(F.broadcast(curve_table(spark)), "cell").drop("cell")
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    numbered = keyed.repartitionByRange(parts, *order).sortWithinPartitions(*order).withColumn("place", F.monotonically_increasing_id())
    local, _ = written(numbered.select(*kept, "curve", F.shiftright("place", 33).cast("int").alias("part"), F.col("place").bitwiseAND((1 << 33) - 1).alias("at")), "shard-order")
    # one row a partition: the running count is over a few hundred rows whatever the input
    counts = local.groupBy("part").agg(F.count("*").alias("n"))
    total = counts.agg(F.sum("n")).first()[0] or 0
    before = counts.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    rank = F.col("before") + F.col("at")
    base, extra = divmod(total, shards)
    # the first `extra` shards hold base + 1 rows
    wide = extra * (base + 1)
    shard = F.when(rank < wide, F.floor(rank / F.lit(base + 1))).otherwise(extra + F.floor((rank - wide) / F.lit(max(base, 1))))
    slot = F.when(rank < wide, F.pmod(rank, F.lit(base + 1))).otherwise(F.pmod(rank - wide, F.lit(max(base, 1))))
    return local.join(F.broadcast(before), "part").select(*kept, "curve", shard.cast("int").alias("shard"), slot.cast("long").alias("slot"))


def shard_rows(docs: DataFrame, shards: int = 24) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard, curve for each row of ``docs``."""
    placed = _placed(docs, shards)
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "curve")


def write_shards(docs: DataFrame, path: str, shards: int = 24) -> None:
    """Writes the documents into one folder a shard, in curve order, so that file statistics prune on every dimension.

    The rows themselves are placed and written, so every one comes out once, at its own slot.
    """
    whole = F.struct(F.lit(0).alias("0"), *(F.col(f"`{c}`") for c in docs.columns if c not in ("shard", "slot"))).alias("whole")
    placed = _placed(docs, shards, whole)
    rows = placed.select(*(F.col(f"whole.`{f.name}`") for f in placed.schema["whole"].dataType if f.name != "0"), "shard", "slot")
    # a partition is a run of the order and meets few shards; sorted by both, it is written as it comes
    rows.sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op3_hilbert_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_rows(table(spark, sf_dir, "documents"))
