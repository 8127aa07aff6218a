"""Operator 9: repeated passages by sparse suffixes at minimiser positions.

A text is its words between ASCII white space. A suffix is retained where the digest of its first ``gram`` words is the
least in some run of ``passage - gram + 1`` starts, so that every passage of ``passage`` words retains a suffix at the
same offset wherever it occurs. Retained suffixes are brought together by their first words; those alone in the corpus
are dropped. The others are extended left and right over all passages that they anchor, the extensions are brought
together by their contents, and neighbours that agree are repeated passages; overlapping ones are joined per document.
Contents are compared by digests: 64 bits for the retained suffixes, 128 for the extended passages.

Copies of a whole text are settled by the text's digest, and one of them stands for all as a partner of others. Rows of
the result are passages: doc_id, start and end (words, end exclusive); documents without any have no row. Null and short
texts have none; repeated rows with one id give that id's passages once; null ids are kept as null.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_mapped, blocks, table, written

PASSAGE, GRAM = 50, 25
#: Odd bases of the rolling digests, and the entries of a worker's word memory.
BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
MEMORY = 200_000
#: Tasks that the places of one suffix are dealt to.
DEALS = 8


class Hasher:
    """Word digests with a bounded memory, and digests of all runs of a length."""

    def __init__(self):
        self.known: dict[bytes, int] = {}

    def words(self, raw: bytes) -> np.ndarray:
        from xxhash import xxh64_intdigest as digest

        ws = raw.split()
        known = self.known
        if len(known) > MEMORY:
            known.clear()
        for w in set(ws).difference(known):
            known[w] = digest(w, 1)
        return np.array(list(map(known.__getitem__, ws)), np.uint64)

    @staticmethod
    def runs(h: np.ndarray, length: int, base: int) -> np.ndarray:
        """Digest of h[i : i + length] for each i: differences of a running polynomial, brought to the same power."""
        n = len(h)
        back = pow(base, -1, 1 << 64)
        power = lambda b: np.concatenate([np.ones(1, np.uint64), np.full(n - 1, b, np.uint64)]).cumprod(dtype=np.uint64)
        total = np.concatenate([np.zeros(1, np.uint64), (h * power(base)).cumsum(dtype=np.uint64)])
        x = (total[length:] - total[:-length]) * power(back)[: n - length + 1]
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
        return x ^ (x >> np.uint64(31))


def minimisers(grams: np.ndarray, width: int) -> np.ndarray:
    """For each run of ``width`` starts, the place of its least digest (the first of equals)."""
    view = np.lib.stride_tricks.sliding_window_view(grams, width)
    out = np.empty(len(view), np.int64)
    for at in range(0, len(view), 1 << 16):
        part = view[at : at + (1 << 16)]
        out[at : at + len(part)] = part.argmin(1) + np.arange(at, at + len(part))
    return out


def retained(docs: DataFrame, passage: int, gram: int) -> DataFrame:
    """gram digest, times in the text and place for each retained suffix; a null digest heads each text with its length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for b in blocks(batches):
            ids, digests = b.column("doc_id").to_pylist(), b.column("t").to_pylist()
            cols: list[list] = [[], [], []]
            owner = []
            for k, text in enumerate(b.column("text").to_pylist()):
                h = hasher.words((text or "").encode("utf-8", "surrogatepass"))
                if len(h) < passage:
                    continue
                g = hasher.runs(h, gram, BASES[0])
                at = np.unique(minimisers(g, passage - gram + 1))
                values, where, times = np.unique(g[at], return_inverse=True, return_counts=True)
                cols[0].append(np.concatenate([[0], values.view(np.int64)[where]]))
                cols[1].append(np.concatenate([[len(h)], at]))
                cols[2].append(np.concatenate([[0], times[where]]))
                owner.append(np.full(len(at) + 1, k))
            if not owner:
                continue
            owner, (gs, ats, times) = np.concatenate(owner), (np.concatenate(c).astype(np.int64) for c in cols)
            take = pa.array(owner)
            yield pa.RecordBatch.from_arrays([pa.array(gs, mask=times == 0), pa.array(ids, pa.int64()).take(take), pa.array(digests, pa.int64()).take(take), pa.array(ats.astype(np.int32)), pa.array(times.astype(np.int32))], ["g", "doc_id", "t", "place", "times"])

    return arrow_mapped(docs.select("doc_id", "t", "text"), run, "g long, doc_id long, t long, place int, times int")


def extended(docs: DataFrame, passage: int, gram: int) -> DataFrame:
    """Digests and start of every passage whose own retained suffix is among the places of its document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for b in blocks(batches):
            ids, digests, places = (b.column(c).to_pylist() for c in ("doc_id", "t", "places"))
            for i, t, own, text in zip(ids, digests, places, b.column("text").to_pylist(), strict=True):
                h = hasher.words((text or "").encode("utf-8", "surrogatepass"))
                least = minimisers(hasher.runs(h, gram, BASES[0]), passage - gram + 1)
                known = np.zeros(len(h), bool)
                known[own] = True
                start = np.flatnonzero(known[least])
                x, y = (hasher.runs(h, passage, base)[start].view(np.int64) for base in BASES)
                n = len(start)
                yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), pa.array([i] * n, pa.int64()), pa.array([t] * n, pa.int64()), pa.array(start.astype(np.int32))], ["x", "y", "doc_id", "t", "start"])

    return arrow_mapped(docs.select("doc_id", "t", "places", "text"), run, "x long, y long, doc_id long, t long, start int")


def joined_spans(starts: DataFrame, passage: int) -> DataFrame:
    """doc_id, start, end: unions of the passages of each document that overlap or touch."""
    w = F.sort_array(F.collect_set("start"))
    listed = starts.groupBy("doc_id", "t").agg(w.alias("s"))
    heads = F.filter(F.transform("s", lambda v, i: F.when((i == 0) | (v > F.get("s", i - 1) + passage), i)), lambda i: i.isNotNull())
    ends = F.transform("h", lambda i, n: F.struct(F.get("s", i).alias("start"), (F.get("s", F.coalesce(F.get("h", n + 1), F.size("s")) - 1) + passage).alias("end")))
    return listed.select("doc_id", "s", heads.alias("h")).select("doc_id", F.explode(ends).alias("p")).select("doc_id", "p.start", "p.end")


def repeated_passages(docs: DataFrame, passage: int = PASSAGE, gram: int = GRAM) -> DataFrame:
    """doc_id, start, end of the maximal repeated passages of at least ``passage`` words."""
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("t"), F.hash("text").alias("u"), F.octet_length("text").alias("len"), "text").where(F.col("len") >= 2 * passage - 1)
    marks, _ = written(retained(keyed, passage, gram), "suffixes")
    marked = marks.where(F.col("g").isNotNull())
    # in two texts, or twice in one; copies of a text are the same text
    again = marked.groupBy("g").agg(F.min("t").alias("a"), F.max("t").alias("b"), F.max("times").alias("n")).where("a <> b or n > 1").select("g")
    copies = keyed.select("doc_id", "t", "u", "len").groupBy("t", "u", "len").agg(F.count("*").alias("n"), F.min("doc_id").alias("rep"))
    first = copies.select("t", F.col("rep").alias("doc_id")).distinct()
    # a very frequent suffix meets its entry in several tasks
    again = again.withColumn("deal", F.explode(F.sequence(F.lit(0), F.lit(DEALS - 1))))
    places = marked.withColumn("deal", F.pmod(F.xxhash64("t", "place"), F.lit(DEALS)).cast("int")).join(again, ["g", "deal"]).groupBy("doc_id", "t").agg(F.collect_set("place").alias("places"))
    places = places.join(first, (places.t == first.t) & places.doc_id.eqNullSafe(first.doc_id), "left_semi")
    anchored = keyed.join(places.withColumnRenamed("t", "pt").withColumnRenamed("doc_id", "pd"), (F.col("t") == F.col("pt")) & F.col("doc_id").eqNullSafe(F.col("pd"))).select("doc_id", "t", "text", "places")
    windows, _ = written(extended(anchored, passage, gram), "passages")
    shared = windows.groupBy("x", "y").agg(F.count("*").alias("n")).where("n > 1").select("x", "y")
    inside = windows.join(shared, ["x", "y"]).select("doc_id", "t", "start")
    whole = marks.where(F.col("g").isNull()).select("doc_id", "t", F.col("place").alias("end"))
    twice = copies.where("n > 1").select("t").distinct()
    copied = whole.join(twice, "t").select("doc_id", F.lit(0).alias("start"), "end").distinct()
    partial = joined_spans(inside.join(twice, "t", "left_anti"), passage)
    return copied.unionByName(partial)


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_passages(table(spark, sf_dir, "documents"))
