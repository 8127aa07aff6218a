"""A one-row count sketch of tokens: the order by rarity that the set joins share (DataFrame functions only).

Tokens are counted by hash bucket over the whole corpus. The number of buckets is a constant, so what the plan carries
(one small integer a bucket, as a literal array) is bounded whatever the corpus; a bucket's count is a function of the
token, so any two sets are ordered alike, which is all that prefix filtering needs for exact results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bucket(hashed: Column, bits: int) -> Column:
    return hashed.bitwiseAND(F.lit((1 << bits) - 1)).cast("int")


def sketch(hashes: DataFrame, bits: int, shape: Column, column: str = "h") -> tuple[Column, int]:
    """A literal array over all 2 ** bits buckets: ``shape``, a small integer made from the bucket's count ``n``; else 0.

    Also the number of all occurrences.
    ``hashes`` has a row for each token occurrence. What comes to the driver is one string of at most four characters
    a bucket.
    """
    counted = hashes.groupBy(bucket(F.col(column), bits).alias("b")).agg(F.count("*").alias("n"))
    pairs = F.sort_array(F.collect_list(F.struct("b", shape.cast("int").alias("n"))))
    listed = counted.agg(pairs.alias("pairs"), F.sum("n").alias("total"))
    found = listed.select(F.to_json(_dense(F.col("pairs"), 1 << bits)).alias("j"), "total").first()
    return F.from_json(F.lit(found["j"]), "array<tinyint>"), found["total"] or 0


def _dense(pairs: Column, size: int) -> Column:
    """Sorted (bucket, value) pairs to an array over all buckets, with zeros between them."""
    before = F.transform(pairs, lambda _, i: F.coalesce(F.get(pairs, i - 1)["b"], F.lit(-1)))
    runs = F.zip_with(pairs, before, lambda p, b: F.concat(F.array_repeat(F.lit(0), p["b"] - b - 1), F.array(p["n"])))
    last = F.coalesce(F.get(pairs, F.size(pairs) - 1)["b"], F.lit(-1))
    return F.concat(F.flatten(runs), F.array_repeat(F.lit(0), F.lit(size - 1) - last))
