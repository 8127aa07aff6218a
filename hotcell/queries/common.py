"""Shared parts of the registered queries: brute-force SQL and the standard workloads."""

from __future__ import annotations

from functools import cache

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geometry import Box, Scheme
from ..plans.workload import RangeQuery, _literal, to_values, workload
from ..sources.mapping import LINE, Mapping

#: The central box of the line mapping at a thousandth of the universe.
CENTRAL = Box((1152.0, 47250.0, 23.4), (1408.0, 57750.0, 28.6))
ALL = list(range(10))
TREE = Scheme(LINE.universe, 4)
BINARY = Scheme(LINE.universe, 2)


def meets_sql(box: Box, mode: str = "intersects") -> str:
    lo, hi = ("c{a} - h{a} <= {hi}", "c{a} + h{a} >= {lo}") if mode == "intersects" else ("c{a} - h{a} >= {lo}", "c{a} + h{a} <= {hi}")
    return " AND ".join(p.format(a=a, lo=_literal(x), hi=_literal(y)) for a, (x, y) in enumerate(zip(box.lo, box.hi, strict=True)) for p in (lo, hi))


def answer_sql(mapping: Mapping, box: Box, datasets: list[int], mode: str = "intersects") -> str:
    own = ", ".join(map(str, datasets))
    return f"SELECT ds, {', '.join(mapping.key)} FROM ({mapping.duckdb()}) WHERE ds IN ({own}) AND {meets_sql(box, mode)}"


def answers(frame: DataFrame, mapping: Mapping, *more: str) -> DataFrame:
    return frame.select(*more, "ds", *mapping.key)


def batch_sql(mapping: Mapping, queries: list[RangeQuery], select: str | None = None) -> str:
    """Every query's answers by the plain overlap condition."""
    test = " AND ".join(f"c{a} - h{a} <= hi{a} AND c{a} + h{a} >= lo{a}" for a in range(mapping.dims))
    return f"SELECT {select or 'q.seq, o.ds, ' + ', '.join('o.' + k for k in mapping.key)} FROM ({mapping.duckdb()}) o JOIN {to_values(queries)} q ON o.ds = q.ds AND {test}"


@cache
def standard(distribution: str, n: int, m: int = 5, volume: float = 1e-3, centres: str = "clustered", clusters: int = 10) -> tuple[RangeQuery, ...]:
    return tuple(workload(LINE.universe, n, 10, m, distribution, volume, centres, clusters))


def place_sql(scheme: Scheme, x: str, a: int) -> str:
    side, u = scheme.splits**scheme.depth, scheme.universe
    return f"CAST(greatest(0, least({side - 1}, floor(({x} - {_literal(u.lo[a])}) / {_literal(u.hi[a] - u.lo[a])} * {_literal(side)}))) AS BIGINT)"


def cell_sql(scheme: Scheme, level: int) -> str:
    step, side, out = scheme.splits ** (scheme.depth - level), scheme.splits**level, "0"
    for a in range(scheme.dims):
        out = f"({out}) * {side} + {place_sql(scheme, f'c{a}', a)} // {step}"
    return f"CAST({out} AS BIGINT)"


def values_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def values_sql(rows: list[tuple], names: str) -> str:
    lit = lambda x: "NULL" if x is None else f"'{x}'" if isinstance(x, str) else _literal(x) if isinstance(x, float) else f"CAST({x} AS BIGINT)"
    return f"(SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS v({names}))"


def count_by(frame: DataFrame, *by: str) -> DataFrame:
    return frame.groupBy(*by).agg(F.count("*").alias("n"))
