"""Operator 10: benchmark decontamination by a prefix-filtered set join (DataFrame functions only).

A window is a run of ``width`` item words (an item of fewer words, but not none, is one window). All its words must be in
a document that holds it, so the necessary prefix of a window, its words ordered by rarity in the corpus, is its rarest
word. Document words that are some window's prefix are joined to the windows; the word's place in the window and the
document's length bound where the window may lie; the words around it are compared in full.

Nulls: null texts have no words and hit nothing, null item ids take part but are not listed. Empty texts, empty tables,
repeated rows and repeated ids give one result row a document row. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import small, table, written
from .rarity import bucket, sketch

WIDTH = 13
#: Bits of the map of prefix words; a fuller map only lets more candidates through to the join.
MARK_BITS = 16
#: Letters to lower, and what separates words.
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def lowered(text: Column) -> Column:
    """Only A-Z lower-cased; plain ASCII texts take the quick way."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def words(text: Column) -> Column:
    return F.array_remove(F.split(lowered(F.coalesce(text, F.lit(""))), SEPARATORS), "")


def item_windows(benchmark: DataFrame, width: int = WIDTH) -> DataFrame:
    """item_id, win, o, w for every word of every window: o is the word's place in the window, win the window's words."""
    listed = benchmark.select("item_id", words(F.col("text")).alias("ws")).where(F.size("ws") > 0)
    starts = F.sequence(F.lit(0), F.greatest(F.size("ws") - width, F.lit(0)))
    return listed.select("item_id", "ws", F.explode(starts).alias("at")).select("item_id", F.slice("ws", F.col("at") + 1, width).alias("win")).distinct()


def rarest_words(docs: DataFrame, windows: DataFrame) -> DataFrame:
    """Each distinct window with its rarest word (count over all documents, ties by the word) and that word's place."""
    vocabulary = windows.select(F.explode("win").alias("w")).distinct()
    seen = docs.select(F.explode(words(F.col("text"))).alias("w"))
    vocabulary_is_small = small(vocabulary, "w")
    side = F.broadcast(vocabulary) if vocabulary_is_small else vocabulary
    counts = seen.join(side, "w").groupBy("w").agg(F.count("*").alias("n"))
    placed = windows.select("win").distinct().select("win", F.posexplode("win").alias("o", "w"))
    placed = placed.join(F.broadcast(counts) if vocabulary_is_small else counts, "w", "left").fillna(0, ["n"])
    least = placed.groupBy("win").agg(F.min(F.struct("n", "w", "o")).alias("m"))
    return least.select("win", F.col("m.w").alias("w"), F.col("m.o").alias("o"), F.size("win").alias("len"))


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, share: int = 20, keep: tuple[str, ...] = ("doc_id",), key: str | None = None) -> DataFrame:
    """The kept columns, n_words, n_hit, n_items, items_sha256, contaminated and the row number ``row`` of each document.

    Only words that begin a match leave the row as candidates, with the words around them, so the texts are never
    exchanged; one row number brings a document's hits together again: the column ``key``, or one made in the scan, which
    is right for this one result but not to be compared with that of another scan.
    """
    spark = docs.sparkSession
    windows = item_windows(benchmark, width)
    # bounded by the benchmark, not by the corpus; beyond the limit the joins are ordinary ones
    fits = small(windows.select(F.array_join("win", " ").alias("t")), "t")
    prefix = rarest_words(docs, windows)
    items = windows.where(F.col("item_id").isNotNull()).groupBy("win").agg(F.collect_set("item_id").alias("items"))
    prefix = prefix.join(items, "win", "left").select("w", F.struct("win", "o", "len", F.coalesce("items", F.array().cast(f"array<{dict(benchmark.dtypes)['item_id']}>")).alias("items")).alias("p")).groupBy("w").agg(F.collect_list("p").alias("ps"))
    prefix, _ = written(prefix, "windows")
    wanted, _ = sketch(prefix.select(F.xxhash64("w").alias("h")), MARK_BITS, F.lit(1))
    listed = docs.select(*keep, (F.col(key) if key else F.monotonically_increasing_id()).alias("row"), words(F.col("text")).alias("ws"))
    at = F.array_compact(F.transform("ws", lambda w, i: F.when(F.get(wanted, bucket(F.xxhash64(w), MARK_BITS)) > 0, i)))
    # places first, the words around them after: a text of many candidates is never a row of all their words
    each = listed.select(*keep, "row", "ws", F.explode_outer(at).alias("i"))
    near = F.struct(F.col("i").alias("at"), F.greatest(F.col("i") - width + 1, F.lit(0)).alias("from"), F.slice("ws", F.greatest(F.col("i") - width + 2, F.lit(1)), 2 * width).alias("near"))
    one = each.select(*keep, "row", F.size("ws").cast("long").alias("n_words"), F.when(F.col("i").isNotNull(), near).alias("c"))
    one = one.withColumn("w", F.get("c.near", F.col("c.at") - F.col("c.from")))
    joined = one.join(F.broadcast(prefix) if fits else prefix, "w", "left")
    start = lambda p: F.col("c.at") - p["o"]
    holds = F.filter("ps", lambda p: (start(p) >= 0) & (start(p) + p["len"] <= F.col("n_words")) & (F.slice(F.col("c.near"), F.greatest(start(p) - F.col("c.from") + 1, F.lit(1)), p["len"]) == p["win"]))
    hit = joined.withColumn("hs", holds)
    hit = hit.select(*keep, "row", "n_words", F.transform("hs", lambda p: F.struct(start(p).alias("s"), p["len"].alias("l"), p["items"].alias("i"))).alias("hs"))
    grouped = hit.groupBy(*keep, "row", "n_words").agg(F.flatten(F.collect_list("hs")).alias("hs"))
    covered = F.size(F.array_distinct(F.flatten(F.transform("hs", lambda h: F.sequence(h["s"], h["s"] + h["l"] - 1))))).cast("long")
    names = F.array_sort(F.array_distinct(F.flatten(F.transform("hs", lambda h: h["i"].cast("array<string>")))))
    out = grouped.select(*keep, "row", "n_words", covered.alias("n_hit"), names.alias("ids"))
    return out.select(*keep, "row", "n_words", "n_hit", F.size("ids").cast("long").alias("n_items"), F.sha2(F.array_join("ids", ","), 256).alias("items_sha256"), ((F.col("n_hit") > 0) & (F.col("n_hit") * share >= F.col("n_words"))).alias("contaminated"))



def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).drop("row")


def _words_sql(name: str, key: str) -> str:
    text = f"translate(coalesce(text, ''), '{UPPER}', '{LOWER}')"
    return f"SELECT {key}, list_filter(regexp_split_to_array({text}, '{SEPARATORS}'), lambda x: x <> '') AS ws FROM {name}"


#: Brute force: each window against every run of as many document words.
OP10_SQL = f"""
WITH d AS ({_words_sql("documents", "doc_id")}), b AS ({_words_sql("benchmark", "item_id")}),
win AS (SELECT DISTINCT item_id, least({WIDTH}, len(ws)) AS l, array_to_string(list_slice(ws, s, s + least({WIDTH}, len(ws)) - 1), ' ') AS g
        FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - {WIDTH}, 0) + 2)) AS s FROM b WHERE len(ws) > 0)),
runs AS (SELECT doc_id, l, s, array_to_string(list_slice(ws, s, s + l - 1), ' ') AS g
         FROM (SELECT doc_id, ws, l, unnest(range(1, greatest(len(ws) - l + 2, 1))) AS s FROM d, (SELECT DISTINCT l FROM win))),
occ AS (SELECT doc_id, s, l, item_id FROM runs JOIN win USING (l, g)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + l)) AS p FROM occ) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM occ) GROUP BY doc_id)
SELECT d.doc_id, len(d.ws) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(d.ws) AS contaminated
FROM d LEFT JOIN hit ON d.doc_id = hit.doc_id LEFT JOIN its ON d.doc_id = its.doc_id
"""
