"""Near copies of the pipeline: documents whose sets of word shingles have a Jaccard similarity of at least 0.8.

Candidates come from the tiled comparison of SimHash fingerprints, at a radius that holds nearly all pairs of that
similarity (RADIUS); a longer sketch of the same shingles and the sizes of the sets drop the chance meetings inside the
tile pair, and the real shingles of both texts decide. Equal sets are one class from the start. Here a shingle counts
once, since sets are compared; otherwise words and shingles are those of ``simhash``.

A tile pair first gives a forest of its nearest candidates only, which links nearly all of a group of near copies by a
linear number of texts read; a second run over the classes that met a candidate gives every candidate between different
components of what was verified. So no candidate goes unjudged unless its ends are already connected.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_mapped, blocks, written
from .components import components
from .simhash import _LOWER, BLOCK, SEED

#: Jaccard similarity of near copies.
NUMERATOR, DENOMINATOR = 4, 5
#: Differing bits of 64, and of those together with the longer sketch's, up to which a pair is a candidate.
RADIUS, FAR = 18, 76
#: Words of 64 bits of the longer sketch, and the odd factors that make them from a shingle's digest.
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB)
SKETCH = [f"s{k}" for k in range(len(MIX))]
#: Most classes of a tile; candidates whose sketches are compared at once.
TILE, SOME = 1 << 16, 1 << 17
_PAIR = ("p", "i", "q", "j")


def shingles(raw: bytes, size: int) -> set[bytes]:
    """The distinct shingles of UTF-8 text; fewer words make one, no words none."""
    words = raw.translate(_LOWER).split()
    return {b" ".join(words[k : k + size]) for k in range(max(1, len(words) - size + 1))} if words else set()


def _majority(h: np.ndarray) -> int:
    ones = np.zeros(64, np.int64)
    for at in range(0, len(h), 1 << 16):
        part = np.ascontiguousarray(h[at : at + (1 << 16)]).astype("<u8").view(np.uint8).reshape(-1, 8)
        ones += np.unpackbits(part, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def sketch(raw: bytes, size: int) -> tuple[int, int, list[int]]:
    """Of a text's shingle set: its digest, its size, and the fingerprint before the words of the longer sketch."""
    from xxhash import xxh64_intdigest as digest

    h = np.array(sorted({digest(s, SEED) for s in shingles(raw, size)}), np.uint64)
    if not len(h):
        return 0, 0, [0] * (1 + len(MIX))
    mixed = [h]
    for factor in MIX:
        x = (h ^ (h >> np.uint64(29))) * np.uint64(factor)
        x = (x ^ (x >> np.uint64(32))) * np.uint64(MIX[0])
        mixed.append(x ^ (x >> np.uint64(31)))
    return digest(h.astype("<u8").tobytes(), SEED), len(h), [_majority(x) for x in mixed]


def sketches(docs: DataFrame, size: int, key: str) -> DataFrame:
    """The key column; c, the digest of the shingle set; n, its size; fp and the longer sketch."""
    names = [key, "c", "n", "fp", *SKETCH]
    fields = f"`{key}` long, c long, n int, fp long, " + ", ".join(f"{s} long" for s in SKETCH)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in blocks(batches):
            made = [sketch((t or "").encode("utf-8", "surrogatepass"), size) for t in b.column("text").to_pylist()]
            c, n = np.array([m[0] for m in made], np.uint64), np.array([m[1] for m in made], np.int32)
            bits = np.array([m[2] for m in made], np.uint64).reshape(len(made), -1)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(c.view(np.int64)), pa.array(n), *(pa.array(np.ascontiguousarray(x).view(np.int64)) for x in bits.T)], names)

    return arrow_mapped(docs.select(key, "text"), run, fields)


def meetings(a: dict[str, np.ndarray], b: dict[str, np.ndarray] | None, radius: int, far: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(x, y, bits apart) of the candidates between two tiles, or within one (x < y) if ``b`` is None, block by block.

    Only pairs of different components ``g`` count, where the tiles have them.
    """
    own, b = b is None, a if b is None else b
    step = max(1, BLOCK // max(1, len(b["fp"])))
    for at in range(0, len(a["fp"]), step):
        x, y = np.nonzero(np.bitwise_count(a["fp"][at : at + step, None] ^ b["fp"][None, :]) <= radius)
        x += at
        if own:
            x, y = x[x < y], y[x < y]
        for s in range(0, len(x), SOME):
            u, v = x[s : s + SOME], y[s : s + SOME]
            near = DENOMINATOR * np.minimum(a["n"][u], b["n"][v]) >= NUMERATOR * np.maximum(a["n"][u], b["n"][v])
            if "g" in a:
                near &= a["g"][u] != b["g"][v]
            u, v = u[near], v[near]
            apart = sum(np.bitwise_count(a[k][u] ^ b[k][v]).astype(np.int64) for k in ("fp", *SKETCH))
            yield u[apart <= far], v[apart <= far], apart[apart <= far]


def nearest(found: Iterator[tuple[np.ndarray, ...]], left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ends of a forest that connects what the candidates do, by the nearest of them; ``left``, ``right``: their classes."""
    ids = np.unique(np.concatenate([left, right]))
    kept: tuple[np.ndarray, ...] = tuple(np.zeros(0, np.int64) for _ in range(3))

    def spanning(u: np.ndarray, v: np.ndarray, d: np.ndarray) -> tuple[np.ndarray, ...]:
        order = np.argsort(d, kind="stable")
        u, v, d = u[order], v[order], d[order]
        root: dict[int, int] = {}

        def find(k: int) -> int:
            while (r := root.get(k, k)) != k:
                root[k] = k = root.get(r, r)
            return k

        take = []
        for k, (s, t) in enumerate(zip(u.tolist(), v.tolist(), strict=True)):
            s, t = find(s), find(t)
            if s != t:
                root[max(s, t)] = min(s, t)
                take.append(k)
        return u[take], v[take], d[take]

    for u, v, d in found:
        if len(u):
            # the forest of a union is that of the forests: no more than the classes of a tile are held
            more = (np.searchsorted(ids, left[u]), np.searchsorted(ids, right[v]), d)
            kept = spanning(*(np.concatenate([k, m]) for k, m in zip(kept, more, strict=True)))
    return ids[kept[0]], ids[kept[1]]


def candidates(classes: DataFrame, radius: int, far: int, forest: bool, tile: int = TILE) -> DataFrame:
    """(v, m) candidates among the classes, all or a forest a tile pair; with ``g``, between different components only.

    Classes are tiled by bands of their sets' sizes, each 1 / 0.8 times as wide as the one before, so that only neighbouring
    bands hold sets of which one may be 0.8 of the other.
    """
    counted = classes.withColumn("pc", F.floor(F.log(F.greatest(F.col("n"), F.lit(1))) / math.log(DENOMINATOR / NUMERATOR)).cast("int"))
    sizes = counted.groupBy("pc").agg(F.ceil(F.count("*") / F.lit(tile)).cast("int").alias("k"))  # 100 rows at most
    tiles = sizes.select("pc", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("t"))
    reach = tiles.select(F.col("pc").alias("p"), F.col("t").alias("i"), F.explode(F.sequence("pc", F.col("pc") + 1)).alias("q"))
    pairs = reach.join(tiles.select(F.col("pc").alias("q"), F.col("t").alias("j")), "q").where("p < q OR i <= j")
    left = pairs.select(F.col("p").alias("pc"), F.col("i").alias("t"), F.lit(0).alias("side"), *_PAIR)
    right = pairs.where("p <> q OR i <> j").select(F.col("q").alias("pc"), F.col("j").alias("t"), F.lit(1).alias("side"), *_PAIR)
    placed = counted.join(F.broadcast(sizes), "pc").withColumn("t", F.pmod(F.xxhash64("c"), F.col("k")).cast("int"))
    bits = ["fp", *SKETCH]
    rows = placed.join(left.unionByName(right), ["pc", "t"]).select(*_PAIR, "side", *classes.columns)

    def run(group: pa.Table) -> pa.Table:
        side = group.column("side").to_numpy()
        whole = {k: group.column(k).to_numpy() for k in group.column_names if k not in (*_PAIR, "side")}
        whole |= {k: whole[k].view(np.uint64) for k in bits}
        a, b = ({k: x[side == s] for k, x in whole.items()} for s in (0, 1))
        own = group.column("p")[0] == group.column("q")[0] and group.column("i")[0] == group.column("j")[0]
        other = a if own else b
        found = meetings(a, None if own else b, radius, far)
        if forest:
            v, m = nearest(found, a["c"], other["c"])
        else:
            parts = [(a["c"][u], other["c"][w]) for u, w, _ in found]
            v, m = (np.concatenate([np.zeros(0, np.int64), *(p[k] for p in parts)]) for k in (0, 1))
        return pa.table({"v": pa.array(v, pa.int64()), "m": pa.array(m, pa.int64())})

    return rows.groupBy(*_PAIR).applyInArrow(run, "v long, m long")


def verified(pairs: DataFrame, reps: DataFrame, docs: DataFrame, size: int, key: str) -> DataFrame:
    """The pairs (v, m) whose texts, those of the classes' first rows, have similar shingle sets."""
    at = lambda end: reps.select(F.col("c").alias(end), F.col("rep").alias(f"{end}_rep"))
    text = lambda end: docs.select(F.col(key).alias(f"{end}_rep"), F.col("text").alias(f"{end}_text"))
    ends = pairs.join(at("v"), "v").join(at("m"), "m").join(text("v"), "v_rep").join(text("m"), "m_rep").select("v", "m", "v_text", "m_text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for b in blocks([batch], "v_text"):
                a, o = ([shingles((t or "").encode("utf-8", "surrogatepass"), size) for t in b.column(c).to_pylist()] for c in ("v_text", "m_text"))
                like = [DENOMINATOR * len(x & y) >= NUMERATOR * len(x | y) for x, y in zip(a, o, strict=True)]
                yield b.select(["v", "m"]).filter(pa.array(like, pa.bool_()))

    return arrow_mapped(ends, run, "v long, m long")


def near_copies(docs: DataFrame, key: str, size: int = 5, radius: int = RADIUS, far: int = FAR) -> DataFrame:
    """key and component (a digest, no id) of each row of ``docs``, whose long column ``key`` names its rows."""
    prints, _ = written(sketches(docs, size, key), "sketches")
    bits = ["n", "fp", *SKETCH]
    classes, _ = written(prints.groupBy("c").agg(F.min(key).alias("rep"), *(F.min(x).alias(x) for x in bits)), "near-classes")
    reps = classes.select("c", "rep")
    likely, _ = written(candidates(classes.select("c", *bits), radius, far, True), "near-likely")
    sure, _ = written(verified(likely, reps, docs, size, key), "near-sure")
    linked = components(sure)
    met = likely.select(F.col("v").alias("c")).unionByName(likely.select(F.col("m").alias("c"))).distinct()
    grouped = classes.join(met, "c").join(linked.withColumnRenamed("node", "c"), "c", "left").select("c", *bits, F.coalesce("component", "c").alias("g"))
    again, _ = written(grouped, "near-met")
    rest, _ = written(candidates(again, radius, far, False).join(likely, ["v", "m"], "left_anti"), "near-rest")
    more, _ = written(verified(rest, reps, docs, size, key), "near-sure")
    found = components(sure.unionByName(more))
    return prints.select(key, "c").join(found.withColumnRenamed("node", "c"), "c", "left").select(key, F.coalesce("component", "c").alias("component"))
