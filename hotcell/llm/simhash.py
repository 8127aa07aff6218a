"""Operator 5: SimHash near-dedup by tiled exact comparison.

Fingerprints: A-Z lower-cased, words between ASCII white space, shingles of ``size`` words (repeats count; fewer words
make one shingle), XXH64 of each with seed 42, a bit set where it is set in over half of them. Equal fingerprints are one
class. Classes are tiled by population count, tiles whose counts differ by more than the radius are never paired, and
within a pair the counts of the high halves narrow the rows further; what is left is exclusive-or and bit counts in
numpy. A pair of tiles yields a forest of its links, whose edges all together give the components.

No words: fingerprint zero, linked like any other; null texts count as empty. Rows with null ids belong to a class like
others, their component is the smallest id that is not null, or null. Repeated rows and ids give one result row each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_mapped, blocks, table, written
from .components import components
from .forest import Forest

SEED = 42
#: Most classes of a tile (that many longs, twice, in one task) and elements of a block of comparisons.
TILE, BLOCK = 1 << 15, 1 << 21

#: A pair of tiles: population count and number of each.
_PAIR = ("p", "i", "q", "j")

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def fingerprint(raw: bytes, size: int) -> int:
    """Of UTF-8 text, as an unsigned integer."""
    from xxhash import xxh64_intdigest as digest

    words = raw.translate(_LOWER).split()
    if not words:
        return 0
    line = b" ".join(words)
    if len(words) <= size:
        return digest(line, SEED)  # one shingle: each of its bits is set in all
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = (ends - [len(w) + 1 for w in words])[: len(words) - size + 1].tolist()
    h = np.array([digest(line[a : b - 1], SEED) for a, b in zip(starts, ends[size - 1 :].tolist(), strict=True)], np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = np.ascontiguousarray(h[at : at + (1 << 16)]).astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, size: int, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns and fp, the fingerprint as a signed long."""
    fields = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema), "fp long"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in blocks(batches):
            fp = np.array([fingerprint((t or "").encode("utf-8", "surrogatepass"), size) for t in b.column("text").to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([*(b.column(i) for i in range(len(keep))), pa.array(fp.view(np.int64))], [*keep, "fp"])

    return arrow_mapped(docs.select(*keep, "text"), run, fields)


def compare(a: np.ndarray, b: np.ndarray | None, radius: int) -> np.ndarray:
    """Edges (fingerprint, root) of the links between two tiles, or within one if ``b`` is None."""
    ids = np.sort(a if b is None else np.concatenate([a, b]))
    forest = Forest(len(ids))
    left = np.sort(a)
    right = left if b is None else np.sort(b)
    half = lambda x: np.bitwise_count(x.view(np.uint64) >> np.uint64(32)).astype(np.int64)
    lh, rh = half(left), half(right)
    lo, ro = np.argsort(lh, kind="stable"), np.argsort(rh, kind="stable")
    left, lh, right, rh = left[lo], lh[lo], right[ro], rh[ro]
    lat, rat = np.searchsorted(ids, left), np.searchsorted(ids, right)
    lu, ru = left.view(np.uint64), right.view(np.uint64)
    for c in np.unique(lh):
        s, e = np.searchsorted(lh, [c, c + 1])
        # the halves' counts differ by the radius at most
        f, t = np.searchsorted(rh, [c - radius, c + radius + 1])
        step = max(1, BLOCK // max(1, t - f))
        for i in range(s, e, step):
            part = lu[i : min(e, i + step), None] ^ ru[None, f:t]
            x, y = np.nonzero(np.bitwise_count(part) <= radius)
            forest.link(lat[i + x], rat[f + y])
    moved = np.flatnonzero(forest.root != np.arange(len(ids)))
    return np.stack([ids[moved], ids[forest.root[moved]]])


def links(classes: DataFrame, radius: int, tile: int = TILE) -> DataFrame:
    """(v, m) edges that connect the classes (fp) as all links within the radius do."""
    counted = classes.withColumn("pc", F.bit_count("fp"))
    sizes = counted.groupBy("pc").agg(F.ceil(F.count("*") / F.lit(tile)).cast("int").alias("k"))  # 65 rows at most
    tiles = sizes.select("pc", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("t"))
    reach = tiles.select(F.col("pc").alias("p"), F.col("t").alias("i"), F.explode(F.sequence("pc", F.col("pc") + radius)).alias("q"))
    pairs = reach.join(tiles.select(F.col("pc").alias("q"), F.col("t").alias("j")), "q").where("p < q OR i <= j")
    left = pairs.select(F.col("p").alias("pc"), F.col("i").alias("t"), F.lit(0).alias("side"), *_PAIR)
    right = pairs.where("p <> q OR i <> j").select(F.col("q").alias("pc"), F.col("j").alias("t"), F.lit(1).alias("side"), *_PAIR)
    placed = counted.join(F.broadcast(sizes), "pc").withColumn("t", F.pmod(F.xxhash64("fp"), F.col("k")).cast("int"))
    rows = placed.join(left.unionByName(right), ["pc", "t"]).select(*_PAIR, "side", "fp")

    def run(group: pa.Table) -> pa.Table:
        side, fp = group.column("side").to_numpy(), group.column("fp").to_numpy()
        a, b = fp[side == 0], fp[side == 1]
        v, m = compare(a, b if len(b) else None, radius)
        return pa.table({"v": pa.array(v, pa.int64()), "m": pa.array(m, pa.int64())})

    # a side that the hash left empty makes its pair a comparison of the other tile with itself, which adds nothing false
    return rows.groupBy(*_PAIR).applyInArrow(run, "v long, m long")


def near_duplicates(docs: DataFrame, size: int, radius: int, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns, fp, component and component_id of each row.

    ``component`` is the component's own key, its least fingerprint; ``component_id`` is its least id, which is null for
    each component without ids and may be shared by components that hold the same id.
    """
    prints, _ = written(fingerprints(docs, size, keep), "fingerprints")
    classes = prints.groupBy("fp").agg(F.min("doc_id").alias("rep"))
    found = components(links(classes.select("fp"), radius))
    grouped = classes.join(found.withColumnRenamed("node", "fp"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    least = grouped.groupBy("component").agg(F.min("rep").alias("component_id"))
    named, _ = written(grouped.join(least, "component").select("fp", "component", "component_id"), "groups")
    return prints.join(named, "fp").select(*keep, "fp", "component", "component_id")


def op5_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"), size=4, radius=4)
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
