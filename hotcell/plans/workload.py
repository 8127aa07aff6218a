"""Query workloads: where boxes lie and which datasets go together, from low-discrepancy sequences.

Every stream has its own irrational multiplier, so that places and combinations are not correlated; u_i = frac(i * m) is
the same double in Spark, DuckDB and Python.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import Box, Universe
from ..functions.masks import all_combinations, members

#: Multipliers of the streams: fractional parts of square roots.
STREAMS = {name: math.sqrt(p) % 1 for name, p in zip(("combo", "cluster", "gauss", "angle", "x0", "x1", "x2", "x3", "x4", "x5", "y0", "y1", "y2", "y3", "y4", "y5"), (2, 3, 5, 7, 11, 13, 17, 19, 23, 29, 31, 37, 41, 43, 47, 53), strict=True)}
DISTRIBUTIONS = ("zipf", "heavy_hitter", "self_similar", "uniform")


@dataclass(frozen=True)
class RangeQuery:
    seq: int
    box: Box
    datasets: tuple[int, ...]


def stream(name: str, i: int) -> float:
    v = i * STREAMS[name]
    return v - math.floor(v)


def uniform_centres(n: int, dims: int) -> list[tuple[float, ...]]:
    return [tuple(stream(f"x{a}", i) for a in range(dims)) for i in range(1, n + 1)]


def clustered_centres(n: int, dims: int, clusters: int, sigma: float, margin: float) -> list[tuple[float, ...]]:
    """Gaussian offsets (Box-Muller) around cluster centres at least ``margin`` from the border; relative coordinates."""
    centres = [tuple(margin + (1 - 2 * margin) * stream(f"y{a}", k + 1) for a in range(dims)) for k in range(clusters)]
    out = []
    for i in range(1, n + 1):
        own = centres[math.floor(stream("cluster", i) * clusters)]
        point = []
        for a in range(dims):
            r = math.sqrt(-2 * math.log(1 - stream(f"x{a}", i)))
            point.append(own[a] + sigma * r * math.cos(2 * math.pi * stream("angle", i * dims + a)))
        out.append(tuple(min(max(p, 0.0), 1.0) for p in point))
    return out


def zipf_shares(n: int, exponent: float = 2.0) -> list[float]:
    total = math.fsum(k**-exponent for k in range(1, n + 1))
    return [k**-exponent / total for k in range(1, n + 1)]


def rank_of(distribution: str, u: float, n: int) -> int:
    """0-based popularity rank of a draw among n combinations."""
    if n == 1:
        return 0
    if distribution == "uniform":
        return min(n - 1, math.floor(u * n))
    if distribution == "heavy_hitter":
        return 0 if u < 0.5 else min(n - 1, 1 + math.floor((u - 0.5) * 2 * (n - 1)))
    if distribution == "self_similar":
        return min(n - 1, math.floor(n * u ** (math.log(0.2) / math.log(0.8))))
    if distribution == "zipf":
        below = 0.0
        for k, share in enumerate(zipf_shares(n)):
            below += share
            if u < below:
                return k
        return n - 1
    raise ValueError(f"no distribution {distribution}")


def ranked_combinations(n: int, m: int, seed: int = 1) -> list[int]:
    """Masks by popularity rank: a seeded permutation r -> (r * a + seed) mod N, a coprime to N."""
    masks = all_combinations(n, m)
    size = len(masks)
    a = next(x for x in range(max(1, size * 5 // 8), 2 * size + 2) if math.gcd(x, size) == 1)
    return [masks[(r * a + seed) % size] for r in range(size)]


def workload(universe: Universe, n: int, datasets: int, m: int, distribution: str, volume: float, centres: str = "clustered", clusters: int = 10, sigma_mode: str = "side", seed: int = 1) -> list[RangeQuery]:
    """n queries of m of the datasets; sigma is ten query sides, or ten times the volume with ``literal``."""
    side = volume ** (1 / universe.dims)
    sigma = 10 * (side if sigma_mode == "side" else volume)
    at = uniform_centres(n, universe.dims) if centres == "uniform" else clustered_centres(n, universe.dims, clusters, sigma, min(0.5, side / 2))
    ranked = ranked_combinations(datasets, m, seed)
    return [RangeQuery(i, universe.box(c, volume), tuple(members(ranked[rank_of(distribution, stream("combo", i), len(ranked))]))) for i, c in enumerate(at, 1)]


#: The evaluation's workloads: distribution of combinations, of centres, and the number of cluster centres.
PRESETS = {
    "X1": ("zipf", "clustered", 10), "X2": ("heavy_hitter", "clustered", 10), "X3": ("self_similar", "clustered", 10), "X4": ("uniform", "uniform", 10),
    "X5": ("self_similar", "clustered", 10), "X6": ("uniform", "uniform", 10), "X7": ("zipf", "clustered", 5),
}


def preset(universe: Universe, name: str, datasets: int, m: int = 5, n: int = 1000, volume: float = 1e-6) -> list[RangeQuery]:
    """A named workload; the total-cost ones (X1 to X4) are run for every m."""
    distribution, centres, clusters = PRESETS[name]
    return workload(universe, n, datasets, m, distribution, volume, centres, clusters)


def to_frame(spark: SparkSession, queries: list[RangeQuery]) -> DataFrame:
    """seq, lo0.., hi0.., mask and combo of a query list."""
    dims = len(queries[0].box.lo) if queries else 3
    schema = ", ".join(["seq long", *(f"lo{a} double" for a in range(dims)), *(f"hi{a} double" for a in range(dims)), "mask long", "combo array<int>"])
    return spark.createDataFrame([(q.seq, *q.box.lo, *q.box.hi, sum(1 << d for d in q.datasets), list(q.datasets)) for q in queries], schema)


def to_values(queries: list[RangeQuery]) -> str:
    """The same as SQL: (seq, ds, lo0.., hi0..), one row a query and dataset; doubles are written so that they read back."""
    dims = len(queries[0].box.lo)
    rows = [f"(CAST({q.seq} AS BIGINT), {d}, {', '.join(_literal(x) for x in (*q.box.lo, *q.box.hi))})" for q in queries for d in q.datasets]
    names = ["seq", "ds", *(f"lo{a}" for a in range(dims)), *(f"hi{a}" for a in range(dims))]
    return f"(SELECT * FROM (VALUES {', '.join(rows)}) AS v({', '.join(names)}))"


def _literal(x: float) -> str:
    text = repr(float(x))
    return text if "e" in text or "inf" in text else f"{text}e0"


# --- the closed forms as columns over a sequence ----------------------------------------------------------------------


def draws(spark: SparkSession, n: int, name: str) -> DataFrame:
    return draws_of(spark.range(1, n + 1).select(F.col("id").alias("i")), name)


def draws_of(numbers: DataFrame, name: str) -> DataFrame:
    """The draws of given numbers ``i``."""
    v = F.col("i") * F.lit(STREAMS[name])
    return numbers.withColumn("u", v - F.floor(v))


def rank_column(distribution: str, u: Column, n: int) -> Column:
    if distribution == "uniform":
        return F.least(F.lit(n - 1), F.floor(u * n)).cast("long")
    if distribution == "heavy_hitter":
        return F.when(u < 0.5, 0).otherwise(F.least(F.lit(n - 1), 1 + F.floor((u - 0.5) * 2.0 * float(n - 1)))).cast("long")
    if distribution == "self_similar":
        return F.least(F.lit(n - 1), F.floor(float(n) * F.pow(u, F.lit(math.log(0.2) / math.log(0.8))))).cast("long")
    if distribution == "zipf":
        edges, below = [], 0.0
        for share in zipf_shares(n):
            below += share
            edges.append(below)
        found = F.size(F.filter(F.array(*map(F.lit, edges)), lambda e: e <= u))
        return F.least(F.lit(n - 1), found).cast("long")
    raise ValueError(f"no distribution {distribution}")
