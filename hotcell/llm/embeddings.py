"""Operator 4: embedding near-dedup by int8 tile products with rigorous bounds.

Each vector, as a unit vector v, is s * q + e, q of int8, s its largest component over 127. The cosine of two vectors
differs from s * s' * (q . q') by |s q||e'| + |e||s' q'| + |e||e'| at most. Only q, s and the two norms go to the tile
pairs: pairs that the bound puts above the threshold are links, those it puts below are none, and the vectors of a tile
pair that have partners in between are fetched in double precision and recomputed, for that tile pair alone.

Equal vectors of a label are one class with a multiplicity, told apart by two digests; classes of a label are dealt to
tiles by hash, and every pair of a label's tiles is one group, which yields link counts and a forest of its links.

Vectors that are null, empty, zero, or hold null or non-finite components, and rows with a null label, link with nothing;
vectors of different lengths are not compared. Very large and very small components are scaled by a power of two first.
Repeated rows are vectors of their own that link with their copies. A null id is never a component's id unless all of
its ids are null. Extra columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_mapped, table, written
from .components import components
from .forest import Forest

#: Vectors of a tile at most (on average; tiles are dealt by hash) and elements of a block of products.
TILE, BLOCK = 1 << 12, 1 << 21
#: Room for the rounding of single-precision sums.
SLACK = 1e-5


def scaled(x: np.ndarray) -> np.ndarray:
    """Rows times a power of two that brings the largest component near one, so that no square over- or underflows."""
    return np.ldexp(x, -np.frexp(np.abs(x).max(axis=1))[1][:, None])


def quantise(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Unit rows to (q as int8, s, |s q|, |e|); the norms are rounded up."""
    s = np.abs(x).max(axis=1) / 127.0
    q = np.rint(x / s[:, None]).astype(np.int8)
    kept = q * s[:, None]
    up = 1 + 1e-12
    return q, s, np.linalg.norm(kept, axis=1) * up, np.linalg.norm(x - kept, axis=1) * up + 1e-15


Quantised = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]


def compared(a: Quantised, b: Quantised | None, threshold: float):
    """Yields (i, j, sure) for the pairs that may reach the threshold, block by block; i < j within one tile if ``b`` is None.

    ``sure`` marks those that reach it whatever the rounding.
    """
    (qx, sx, rx, ex), (qy, sy, ry, ey) = a, a if b is None else b
    # products of int8 values add up exactly in the wider type
    wide = np.float32 if qx.shape[1] * 127 * 127 < 1 << 24 else np.float64
    right = qy.astype(wide).T
    step = max(1, BLOCK // max(1, len(qy)))
    for at in range(0, len(qx), step):
        rows = slice(at, min(len(qx), at + step))
        product = qx[rows].astype(wide) @ right
        product *= (sx[rows].astype(wide))[:, None]
        product *= sy.astype(wide)[None, :]
        error = (rx[rows, None] * ey[None, :] + ex[rows, None] * (ry + ey)[None, :]).astype(wide) + wide(SLACK)
        i, j = np.nonzero(product + error >= threshold)
        sure = (product - error)[i, j] >= threshold
        i += at
        if b is None:
            i, j, sure = i[i < j], j[i < j], sure[i < j]
        yield i, j, sure


def cosines(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Of rows with rows, in double precision."""
    return np.einsum("ij,ij->i", x, y) / (np.sqrt(np.einsum("ij,ij->i", x, x)) * np.sqrt(np.einsum("ij,ij->i", y, y)))


def _quantised_classes(classes: DataFrame) -> DataFrame:
    """The classes with q, s, r = |s q| and u = |e| of their unit vectors."""
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in classes.schema), "q binary, s double, r double, u double"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            made: list[tuple] = []
            for v in b.column("e"):
                x = scaled(np.asarray(v.values, float)[None, :])
                q, s, r, u = quantise(x / np.linalg.norm(x, axis=1)[:, None])
                made.append((q.tobytes(), s[0], r[0], u[0]))
            q, s, r, u = zip(*made, strict=True) if made else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(q, pa.binary()), *(pa.array(x, pa.float64()) for x in (s, r, u))], [*b.schema.names, "q", "s", "r", "u"])

    return arrow_mapped(classes, run, schema)


def _tile_pair(group: pa.Table):
    """The two sides of a tile pair as (rows of the group, quantised); the second is None for a tile with itself."""
    dim, same = group.column("dim")[0].as_py(), group.column("a")[0] == group.column("b")[0]
    q = np.frombuffer(b"".join(group.column("q").to_pylist()), np.int8).reshape(-1, dim)
    s, r, u, second = (group.column(c).to_numpy() for c in ("s", "r", "u", "second"))
    part = lambda rows: (rows, (q[rows], s[rows], r[rows], u[rows]))
    return part(np.arange(len(q))) if same else part(np.flatnonzero(~second)), None if same else part(np.flatnonzero(second))


class _Links:
    """Degrees, a forest and the rows with undecided partners of one tile pair."""

    def __init__(self, group: pa.Table):
        # the forest's roots are the least rows, so that a component's edges meet whatever the order of the rows
        self.order = np.argsort(group.column("node").to_numpy(), kind="stable")
        self.group = group.take(pa.array(self.order))
        self.node, self.copies = self.group.column("node").to_numpy(), self.group.column("copies").to_numpy()
        self.forest, self.degree, self.open = Forest(len(self.node)), np.zeros(len(self.node), np.int64), np.zeros(len(self.node), bool)

    def add(self, i: np.ndarray, j: np.ndarray) -> None:
        np.add.at(self.degree, i, self.copies[j])
        np.add.at(self.degree, j, self.copies[i])
        self.forest.link(i, j)

    def table(self, rows: np.ndarray, more: dict[str, pa.Array]) -> pa.Table:
        return pa.table({"node": self.node[rows], "degree": self.degree[rows], "root": self.node[self.forest.root[rows]]} | more)


def near_vectors(vectors: DataFrame, threshold: float, tile: int = TILE) -> DataFrame:
    """vec_id, n_links, component_id, kept for each row of ``vectors`` (vec_id, embedding, label)."""
    e = F.col("embedding").cast("array<double>")
    finite = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))
    fit = F.col("label").isNotNull() & F.coalesce(F.forall(e, finite) & F.exists(e, lambda v: v != 0.0), F.lit(False))
    rows = vectors.select("vec_id", F.when(fit, F.xxhash64("label", e)).alias("node"), F.when(fit, F.hash(F.lit(1), e)).alias("other"), F.when(fit, F.col("label")).alias("label"), F.when(fit, e).alias("e"))
    rows, _ = written(rows, "vectors")
    fits = rows.where(F.col("node").isNotNull())
    classes = fits.groupBy("node", "other").agg(F.first("label").alias("label"), F.first("e").alias("e"), F.count("*").alias("copies"), F.min("vec_id").alias("rep"))
    # both digests name a class; one number does from here on
    classes = classes.withColumn("class", F.xxhash64("node", "other")).withColumn("dim", F.size("e"))
    classes, _ = written(_quantised_classes(classes.select(F.col("class").alias("node"), F.col("node").alias("first"), "other", "label", "dim", "e", "copies", "rep")), "vector-classes")
    tiles = classes.groupBy("label", "dim").agg(F.ceil(F.count("*") / F.lit(tile)).cast("int").alias("k"))
    carried = ["node", "copies", "q", "s", "r", "u"]
    placed = classes.drop("e").join(tiles, ["label", "dim"]).withColumn("t", F.pmod("node", F.col("k")).cast("int"))
    dealt = placed.select("label", "dim", *carried, "t", F.explode(F.sequence(F.lit(0), F.col("k") - 1)).alias("o"))
    dealt = dealt.select("label", "dim", F.least("t", "o").alias("a"), F.greatest("t", "o").alias("b"), (F.col("t") > F.col("o")).alias("second"), *carried)

    def bounded(group: pa.Table) -> pa.Table:
        own = _Links(group)
        (left, x), second = _tile_pair(own.group)
        right, y = (left, None) if second is None else second
        if len(left) and len(right):
            for i, j, sure in compared(x, y, threshold):
                own.add(left[i[sure]], right[j[sure]])
                own.open[left[i[~sure]]] = own.open[right[j[~sure]]] = True
        out = np.flatnonzero((own.degree > 0) | own.open)
        back = {c: own.group.column(c).take(pa.array(out)) for c in ("label", "dim", "a", "b", "second")}
        return own.table(out, {"open": pa.array(own.open[out])} | back)

    def exact(group: pa.Table) -> pa.Table:
        own = _Links(group)
        dim = own.group.column("dim")[0].as_py()
        v = scaled(own.group.column("e").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, dim))
        (left, x), second = _tile_pair(own.group)
        right, y = (left, None) if second is None else second
        if len(left) and len(right):
            for i, j, sure in compared(x, y, threshold):
                i, j = left[i[~sure]], right[j[~sure]]
                for at in range(0, len(i), 1 << 16):
                    p, r = i[at : at + (1 << 16)], j[at : at + (1 << 16)]
                    yes = cosines(v[p], v[r]) >= threshold
                    own.add(p[yes], r[yes])
        return own.table(np.flatnonzero(own.degree), {})

    label = dict(classes.dtypes)["label"]
    sure, _ = written(dealt.groupBy("label", "dim", "a", "b").applyInArrow(bounded, f"node long, degree long, root long, open boolean, label {label}, dim int, a int, b int, second boolean"), "vector-bounds")
    asked = sure.where("open").select("label", "dim", "a", "b", "second", "node").join(classes.select("node", "copies", "q", "s", "r", "u", "e"), "node")
    more, _ = written(asked.groupBy("label", "dim", "a", "b").applyInArrow(exact, "node long, degree long, root long"), "vector-links")
    partial = sure.select("node", "degree", "root").unionByName(more)
    degree = partial.groupBy("node").agg(F.sum("degree").alias("degree"))
    found = components(partial.select(F.col("node").alias("v"), F.col("root").alias("m")))
    grouped = classes.select("node", "first", "other", "copies", "rep").join(degree, "node", "left").join(found, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = grouped.groupBy("component").agg(F.min("rep").alias("component_id"))
    named = grouped.join(least, "component").select(F.col("first").alias("node"), "other", (F.col("copies") - 1 + F.coalesce("degree", F.lit(0))).alias("n_links"), "component_id")
    named, _ = written(named, "vector-groups")
    out = rows.select("vec_id", "node", "other").join(named, ["node", "other"], "left")
    component = F.when(F.col("node").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept"))


def op4_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"), threshold=0.98)
