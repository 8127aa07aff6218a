"""Operator 2: line dedup by an exact set-similarity join over whole lines (DataFrame functions only).

A line is the set of its space-separated words; a line without words is never removed. A line goes if an earlier line
(by id, line number, text digest) has a Jaccard similarity of at least 0.8 with it. Equal sets are first collapsed into
classes, which settles every exact copy however often it occurs. The classes' words are ordered by rarity; classes that
share a word of their prefixes, at places that still allow the overlap, with lengths that do too, are candidates, and the
real words of their lines decide. Short lines of frequent words take two of them as the key, so that no frequent word
alone forms a group of short lines.

Every key is counted once, as a bare row. Keys of few holders are joined with themselves: a row each, with nothing but
what the bounds need; which end of a pair is the earlier is read with their words, since few pairs come so far. A key of
more than MOST holders may stand for a group of near copies, whose pairs grow with its square. There a class first meets
the few that come just before it among the holders, which settles nearly all of such a group in linear work; only the
others meet all earlier holders.

Rows with equal id and text are one document and get the same result; null texts stay null, null ids come first. Empty
tables give empty results; the columns of ``docs`` other than text (and n_chars, which is counted anew) are untouched.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import remove, table, written
from .rarity import bucket, sketch

#: Jaccard >= 4/5 means that 9 * overlap >= 4 * (both sizes).
NUMERATOR, DENOMINATOR = 4, 9
#: Bits of the rarity sketch; steps of the rank for each doubling of the count, so that 127 stands for 2 ** 42 or more.
SKETCH_BITS, RANK_STEPS = 18, 3
#: Bits of a word's hash in its code, below the rank.
HASH_BITS = 56
#: A word is frequent if its bucket's count is so many times that of the mean bucket.
FREQUENT = 8
#: A prefix is longer by one word for each WIDER of it; sets that share only one of so many words are then told apart.
WIDER = 10
#: Smallest set that can resemble another one: 4 of 5 words.
LEAST = 4
#: Sets of up to SHORT words use pairs of frequent words, sets above LONG single words, those between both; no set of up
#: to SHORT resembles one above LONG.
SHORT, LONG = 12, 15
#: Holders of a key up to which all of them meet at once; holders of a busier one that are put in order together.
MOST, TOGETHER = 256, 1 << 16
#: What lines are ordered by: document, line number, digest of the text.
ORDER = ("doc", "ln", "th")
#: Earlier holders of a busy key that a class meets before all of them.
LAGS = 4
#: Lines up to which those that are left for the second fetch of words are broadcast, a few MB, so that the texts need no
#: exchange. The first fetch grows with the input and is one exchange of the texts at every size.
FEW = 1 << 16


def _codes(line: Column, ranks: Column) -> Column:
    """Sorted codes of a line's distinct words, the rarest first: the rarity rank above the word's hash."""
    rank = lambda h: F.shiftleft(F.coalesce(F.get(ranks, bucket(h, SKETCH_BITS)), F.lit(0)).cast("long"), HASH_BITS)
    words = F.array_distinct(F.transform(F.split(line, " "), lambda w: F.xxhash64(w)))
    return F.sort_array(F.transform(F.array_remove(words, F.xxhash64(F.lit(""))), lambda h: rank(h).bitwiseOR(F.shiftrightunsigned(h, 64 - HASH_BITS))))


def _parity(codes: Column) -> Column:
    """64 parities of the codes by their low bits; two sets differ in as many elements at least as these do."""
    return F.aggregate(codes, F.lit(0).cast("long"), lambda a, c: a.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), c.bitwiseAND(63).cast("int"))))


def _prefix(n: Column) -> Column:
    """Words of a set of n of which any similar set must hold one."""
    return n - F.ceil(n * 0.8 - 1e-9).cast("int") + 1


def _shared(n: Column) -> Column:
    """Words that similar sets of n and more must share within their longer prefixes."""
    return F.floor(_prefix(n) / WIDER).cast("int") + 1


def keyed_lines(docs: DataFrame) -> DataFrame:
    """A row for each line with words: document key, line number, set digests, size and parities, and the join keys.

    ``single`` holds a key for each word of the prefix, longer by the words that must be shared less one; ``paired`` the
    (key, place) of pairs of frequent words, the first of them in the prefix.
    """
    words = docs.select(F.explode(F.split(F.replace("text", F.lit("\n"), F.lit(" ")), " ")).alias("w"))
    hashes = words.select(F.xxhash64("w").alias("h"))
    rank = lambda n: F.least(F.floor(F.log2(n + 1.0) * RANK_STEPS), F.lit(127))
    ranks, total = sketch(hashes, SKETCH_BITS, rank(F.col("n")))
    frequent = F.lit(min(127, int(math.log2(FREQUENT * total / (1 << SKETCH_BITS) + 1) * RANK_STEPS)) << HASH_BITS)
    lines = docs.select("doc", "th", F.posexplode(F.split("text", "\n")).alias("ln", "line")).where(F.trim("line") != "")
    coded = lines.select("doc", "th", "ln", _codes(F.col("line"), ranks).alias("codes"))
    n = F.size("codes")
    cut = coded.select("doc", "th", "ln", F.xxhash64("codes").alias("d1"), F.hash("codes").alias("d2"), n.alias("n"), _parity(F.col("codes")).alias("sig"), F.slice("codes", 1, _prefix(n) + F.greatest(_shared(n) - 1, F.lit(1))).alias("head"))
    cut = cut.withColumn("r", F.when(F.col("n") <= LONG, F.size(F.filter("head", lambda c: c < frequent))))
    taken = F.when(F.col("n") <= SHORT, F.least("r", _prefix(F.col("n")))).otherwise(_prefix(F.col("n")) + _shared(F.col("n")) - 1)
    single = F.transform(F.slice("head", 1, taken), lambda c: F.hash(c))
    places = F.sequence(F.col("r"), F.size("head") - 1)
    pair = lambda x, y: F.struct(F.hash(F.get("head", x), F.get("head", y)).alias("k"), x.alias("i"))
    paired = F.flatten(F.transform(places, lambda x: F.transform(F.filter(places, lambda y: (y > x) & (x < _prefix(F.col("n")))), lambda y: pair(x, y))))
    some = (F.col("n") <= LONG) & (F.col("r") < _prefix(F.col("n")))
    wide = F.col("n") >= LEAST
    return cut.select("doc", "th", "ln", "d1", "d2", "n", "sig", F.when(wide, single).alias("single"), F.when(wide & some, paired).alias("paired"))


def _possible(n: Column, i: Column, sig: Column, m: Column, j: Column, other: Column) -> Column:
    """Length, place and parity bounds for two classes that meet at places i and j of their codes."""
    both = n + m
    # the word at hand is one of the first that must be shared, of which that many less one may lie before it
    room = F.least(n - i, m - j) + _shared(F.least(n, m)) - 1
    length = DENOMINATOR * F.least(n, m) >= NUMERATOR * both
    return length & (DENOMINATOR * F.bit_count(sig.bitwiseXOR(other)) <= both) & (DENOMINATOR * room >= NUMERATOR * both)


def _keys(classes: DataFrame, ordered: bool = False) -> DataFrame:
    """A row for each key of a class: k, the place i, the class c, what the bounds need and, on demand, its first line."""
    own = [F.col("d1").alias("c"), "n", "sig", *(F.col(f"first.{o}").alias(o) for o in ORDER if ordered)]
    alone = classes.select(F.posexplode("single").alias("i", "k"), *own)
    two = classes.select(F.explode("paired").alias("t"), *own)
    return alone.select("k", "i", *alone.columns[2:]).unionByName(two.select("t.k", "t.i", *two.columns[1:]))


def _busy(keys: DataFrame) -> DataFrame | None:
    """(k, holders) of the keys with more than MOST holders; None if there are none."""
    busy, _ = written(keys.groupBy("k").agg(F.count("*").alias("holders")).where(F.col("holders") > MOST), "line-busy")
    return None if busy.isEmpty() else busy


def _pair(c: Column, sig: Column, n: Column, d: Column, other: Column, m: Column) -> list[Column]:
    """Two classes, the greater digest first, the lesser size, and how far apart the parities are."""
    return [F.greatest(c, d).alias("x"), F.least(c, d).alias("y"), F.least(n, m).alias("n"), (F.bit_count(sig.bitwiseXOR(other)) / (n + m)).alias("far")]


def _met(rows: DataFrame, unsettled: bool = False) -> DataFrame:
    """(x, y, n, far) of every two holders of a key that the bounds allow; or of those whose later one is not ``settled``.

    Both sides are one exchange: what tells them apart stands in the join's condition, over columns of both.
    """
    a, b = rows.alias("a"), rows.alias("b")
    x, y = ({c: F.col(f"{side}.{c}") for c in rows.columns} for side in ("a", "b"))
    which = [x["k"] == y["k"], x["c"] > y["c"], _possible(x["n"], x["i"], x["sig"], y["n"], y["i"], y["sig"])]
    if unsettled:
        later = F.struct(*(x[o] for o in ORDER)) > F.struct(*(y[o] for o in ORDER))
        which[2:] = [~(x["settled"] & y["settled"]), which[2], ~F.when(later, x["settled"]).otherwise(y["settled"])]
    joined = a.join(b, reduce(Column.__and__, which))
    return joined.select(*_pair(x["c"], x["sig"], x["n"], y["c"], y["sig"], y["n"]))


def _neighbours(rows: DataFrame) -> DataFrame:
    """A class and each of the LAGS holders before it under a key, of those put in order together, if the bounds allow."""
    w = Window.partitionBy("k", F.pmod("c", F.ceil(F.col("holders") / F.lit(TOGETHER)))).orderBy(*ORDER)
    own = [F.col(c) for c in ("c", "sig", "n")]
    rows = rows.select("n", "i", "sig", "c", *(F.lag(F.struct("c", "n", "i", "sig"), j).over(w).alias(f"p{j}") for j in range(1, LAGS + 1)))
    before = lambda j, *names: [F.col(f"p{j}.{c}") for c in names]
    met = [F.when(_possible(F.col("n"), F.col("i"), F.col("sig"), *before(j, "n", "i", "sig")), F.struct(*_pair(*own, *before(j, "c", "sig", "n")))) for j in range(1, LAGS + 1)]
    return rows.select(F.explode(F.array_compact(F.array(*met))).alias("m")).select("m.*")


def _counted(met: DataFrame) -> DataFrame:
    """(x, y, c, n, far): pairs of classes with the number of keys under which they meet."""
    return met.groupBy("x", "y").agg(F.count("*").alias("c"), F.min("n").alias("n"), F.min("far").alias("far"))


def _enough(counted: DataFrame) -> DataFrame:
    """(x, y, far) of the pairs that share as many words of their longer prefixes as similar sets must."""
    whole = counted.groupBy("x", "y").agg(F.sum("c").alias("c"), F.min("n").alias("n"), F.min("far").alias("far"))
    return whole.where(F.col("c") >= _shared(F.col("n"))).select("x", "y", "far")


def _fetched(pairs: DataFrame, classes: DataFrame, docs: DataFrame, left: bool = False) -> DataFrame:
    """(d1, first, line) of the classes of the pairs; ``left``: those left for the second fetch, which may be few."""
    wanted = pairs.select(F.col("x").alias("d1")).unionByName(pairs.select(F.col("y").alias("d1"))).distinct()
    found = classes.join(wanted, "d1").groupBy(F.col("first.doc").alias("doc"), F.col("first.th").alias("th")).agg(F.collect_list(F.struct("d1", "first.ln")).alias("wanted"))
    few = False
    if left:
        found, _ = written(found, "line-wanted")
        few = (found.agg(F.sum(F.size("wanted"))).first()[0] or 0) <= FEW
    # whole texts are exchanged, and only those with wanted lines are split
    held = docs.select("doc", "th", "text").join(found.hint("broadcast" if few else "shuffle_hash"), ["doc", "th"])
    each = held.select("doc", "th", F.split("text", "\n").alias("lines"), "wanted").select("doc", "th", "lines", F.explode("wanted").alias("c"))
    return each.select("c.d1", F.struct("doc", "c.ln", "th").alias("first"), F.get("lines", "c.ln").alias("line"))


def _verified(pairs: DataFrame, classes: DataFrame, docs: DataFrame, left: bool = False) -> DataFrame:
    """late: the classes that resemble an earlier one of the pairs (written ones) by the words of their first lines.

    The words are fetched from their documents. Every class meets the nearest of its pairs first, by the parities, so
    that a group of near copies is settled by as many comparisons as it has classes; the others meet all of theirs.
    """
    each = _fetched(pairs, classes, docs, left)
    sets, sets_at = written(each.dropDuplicates(["d1"]).select("d1", "first", F.array_distinct(F.array_remove(F.split("line", " "), "")).alias("w")), "line-words")
    place = lambda end: sets.select(F.col("d1").alias(end), F.col("first").alias(f"{end}_first"))
    earlier = F.col("x_first") < F.col("y_first")
    ends = [F.when(earlier, F.col(a)).otherwise(F.col(b)).alias(end) for a, b, end in (("y", "x", "late"), ("x", "y", "early"))]
    directed, directed_at = written(pairs.join(place("x"), "x").join(place("y"), "y").select(*ends, "far"), "line-pairs")

    def alike(some: DataFrame) -> DataFrame:
        side = lambda end: sets.select(F.col("d1").alias(end), F.col("w").alias(f"{end}_w"))
        both = some.join(side("early"), "early").join(side("late"), "late")
        same = DENOMINATOR * F.size(F.array_intersect("late_w", "early_w")) >= NUMERATOR * (F.size("late_w") + F.size("early_w"))
        return written(both.where(same).select("late").distinct(), "line-later")[0]

    nearest = directed.groupBy("late").agg(F.min(F.struct("far", "early")).alias("m")).select("late", "m.early")
    sure = alike(nearest)
    rest = directed.select("late", "early").join(sure, "late", "left_anti").join(nearest, ["late", "early"], "left_anti")
    both = sure.unionByName(alike(rest))
    for path in (sets_at, directed_at):
        remove(docs.sparkSession, path)
    return both


def similar_earlier(lines: DataFrame, docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The classes with their first line, and those of them (d1) that an earlier class resembles."""
    first = F.min(F.struct(*ORDER)).alias("first")
    fat, _ = written(lines.groupBy("d1", "d2").agg(first, F.count("*").alias("copies"), *(F.first(c).alias(c) for c in ("n", "sig", "single", "paired"))), "line-classes")
    classes, keys = fat.select("d1", "d2", "first", "copies"), _keys(fat)
    busy = _busy(keys)
    if busy is None:
        met, met_at = written(_enough(_counted(_met(keys))), "line-met")
        found = _verified(met, classes, docs)
        remove(docs.sparkSession, met_at)
        return classes, found
    quiet, quiet_at = written(_counted(_met(keys.join(busy, "k", "left_anti"))), "line-met")
    ordered = _keys(fat, ordered=True).join(busy, "k")
    tried, tried_at = written(_enough(quiet.unionByName(_counted(_neighbours(ordered)))), "line-tried")
    sure = _verified(tried, classes, docs)
    settled = sure.select(F.col("late").alias("c"), F.lit(True).alias("settled"))
    holders = ordered.drop("holders").join(settled, "c", "left").withColumn("settled", F.coalesce("settled", F.lit(False)))
    far = _counted(_met(holders, unsettled=True))
    rest, rest_at = written(_enough(quiet.unionByName(far)).join(tried, ["x", "y"], "left_anti"), "line-rest")
    found = sure.unionByName(_verified(rest, classes, docs, left=True)).distinct()
    for path in (quiet_at, tried_at, rest_at):
        remove(docs.sparkSession, path)
    return classes, found


def dedup_lines(docs: DataFrame) -> DataFrame:
    """``docs`` with the later matches taken out of text, n_chars counted anew, and n_lines and n_removed added."""
    names = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    rest = F.struct(F.lit(0).alias("0"), *(F.col(f"`{c}`") for c in names if c != "text")).alias("rest")  # out of the way of our own names
    keyed = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("doc"), F.xxhash64("text").alias("th"), "text", rest)
    lines, _ = written(keyed_lines(keyed.select("doc", "th", "text")), "lines")
    classes, near = similar_earlier(lines, keyed)
    slim = lines.select("doc", "th", "ln", "d1", "d2")
    # a class that resembles an earlier one goes as a whole, of any other all lines but the first; most have one line
    copied = classes.where("copies > 1").select("d1", F.struct("d2", "first").alias("kept"))
    judged = slim.join(copied.unionByName(near.select(F.col("late").alias("d1")), allowMissingColumns=True), "d1")
    gone = judged.where(F.col("kept").isNull() | (F.col("d2") == F.col("kept.d2")) & (F.struct(*ORDER) != F.col("kept.first")))
    gone = gone.groupBy("doc", "th").agg(F.collect_set("ln").alias("gone"))
    joined = keyed.join(gone.hint("shuffle_hash"), ["doc", "th"], "left")
    listed = F.split("text", "\n")
    # the text is split once, into the only element that the outer function sees
    stay = lambda found: F.transform(F.array_except(F.sequence(F.lit(0), F.size(found) - 1), "gone"), lambda i: F.get(found, i))
    kept = F.when(F.col("gone").isNull(), F.col("text")).otherwise(F.get(F.transform(F.array(listed), lambda found: F.array_join(stay(found), "\n")), F.lit(0)))
    made = {"text": kept, "n_chars": F.char_length(kept).cast("long")}
    n_lines = F.when(F.col("text").isNull(), 0).otherwise(F.size(listed)).cast("long")
    return joined.select(*(made.get(c, F.col(f"rest.`{c}`")).alias(c) for c in names), n_lines.alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_removed"))


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", "text")
