"""How a table becomes spatial objects: dataset id, centre, half-extent and key, declared once for both SQL dialects."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.geometry import Universe

#: Datasets of one mapping at most; their names are listed on the driver.
MOST_DATASETS = 1000


@dataclass(frozen=True)
class Mapping:
    name: str
    table: str
    #: Expression of the dataset: an integer, or with ``named`` a string whose sorted distinct values are numbered.
    dataset: str
    centre: tuple[str, ...]
    half: tuple[str, ...]
    key: tuple[str, ...]
    universe: Universe
    named: bool = False
    #: DuckDB's words for ``centre`` where they differ.
    other: tuple[str, ...] = ()

    @property
    def dims(self) -> int:
        return len(self.centre)

    def columns(self, centre: tuple[str, ...]) -> str:
        axes = [f"CAST({e} AS DOUBLE) AS c{a}" for a, e in enumerate(centre)] + [f"CAST({e} AS DOUBLE) AS h{a}" for a, e in enumerate(self.half)]
        return ", ".join([*axes, *self.key])

    def duckdb(self) -> str:
        """The objects as DuckDB SQL."""
        ds = f"CAST(dense_rank() OVER (ORDER BY {self.dataset}) - 1 AS INTEGER)" if self.named else f"CAST({self.dataset} AS INTEGER)"
        return f"SELECT {ds} AS ds, {self.columns(self.other or self.centre)} FROM {self.table}"

    def names(self, frame: DataFrame) -> list[str]:
        found = sorted(r[0] for r in frame.select(F.expr(self.dataset).alias("n")).where("n IS NOT NULL").distinct().limit(MOST_DATASETS + 1).collect())
        if len(found) > MOST_DATASETS:
            raise ValueError(f"{self.name}: more than {MOST_DATASETS} datasets")
        return found

    def objects(self, frame: DataFrame) -> DataFrame:
        """ds, c0.., h0.. and the key of each row; rows without a whole, finite geometry are left to ``rejects``."""
        made = self._all(frame)
        return made.where(self._whole())

    def rejects(self, frame: DataFrame) -> DataFrame:
        return self._all(frame).where(~self._whole())

    def _whole(self):
        ok = F.col("ds").isNotNull()
        for a in range(self.dims):
            for c in (F.col(f"c{a}"), F.col(f"h{a}")):
                ok = ok & c.isNotNull() & ~F.isnan(c)
        return ok

    def _all(self, frame: DataFrame) -> DataFrame:
        missing = [k for k in self.key if k not in frame.columns]
        if missing:
            raise ValueError(f"{self.name}: no column {missing[0]}")
        ds = F.expr(f"CAST({self.dataset} AS INT)")
        if self.named:
            listed = F.array(*map(F.lit, self.names(frame)))
            ds = (F.array_position(listed, F.expr(self.dataset)) - 1).cast("int")
        axes = [F.expr(f"CAST({e} AS DOUBLE)").alias(f"c{a}") for a, e in enumerate(self.centre)] + [F.expr(f"CAST({e} AS DOUBLE)").alias(f"h{a}") for a, e in enumerate(self.half)]
        return frame.select(ds.alias("ds"), *axes, *self.key)

    def load(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.objects(spark.read.parquet(f"{sf_dir}/{self.table}.parquet"))


def load_any(spark: SparkSession, mapping: Mapping, path: str, format: str = "parquet", schema: StructType | str | None = None, **options) -> DataFrame:
    """Objects from any of Spark's file formats; those without types need a schema."""
    reader = spark.read.format(format).options(**options)
    return mapping.objects((reader.schema(schema) if schema else reader).load(path))


_DAYS = "CAST(CAST({0} AS DATE) - DATE '1995-01-01' AS INT)"
_ZERO = "0"

LINE = Mapping(
    "line", "lineitem", "l_suppkey % 10",
    (_DAYS.format("l_shipdate"), "l_extendedprice", "l_quantity"),
    ("CAST(1 AS DOUBLE) + l_linenumber", "CAST(10000 AS DOUBLE) * l_discount", "CAST(10 AS DOUBLE) * l_tax"),
    ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate"),
    Universe((0.0, 0.0, 0.0), (2560.0, 105000.0, 52.0)),
)
EVENT = Mapping(
    "event", "events", "event_type || '-' || CAST(user_id % 2 AS STRING)",
    ("(unix_micros(CAST(ts AS TIMESTAMP)) - 1704067200000000) / CAST(1000000 AS DOUBLE)", "user_id", "value"),
    (_ZERO,) * 3, ("event_id",), Universe((0.0, 0.0, 0.0), (2592000.0, 1500.0, 600.0)), named=True,
    other=("CAST(epoch_us(ts) - 1704067200000000 AS DOUBLE) / CAST(1000000 AS DOUBLE)", "user_id", "value"),
)
ORDER = Mapping(
    "order", "orders", "o_orderpriority || ' ' || o_orderstatus",
    (_DAYS.format("o_orderdate"), "o_totalprice"), (_ZERO,) * 2, ("o_orderkey",), Universe((0.0, 0.0), (2560.0, 500000.0)), named=True,
)
CUST = Mapping("cust", "customer", "c_mktsegment", ("c_acctbal",), ("50",), ("c_custkey",), Universe((-1000.0,), (10000.0,)), named=True)
DOC = Mapping("doc", "documents", "lang", ("n_chars",), (_ZERO,), ("doc_id",), Universe((0.0,), (262144.0,)), named=True)
SUPP = Mapping("supp", "supplier", "s_nationkey % 5", ("s_acctbal",), (_ZERO,), ("s_suppkey",), Universe((-1000.0,), (10000.0,)))
PART = Mapping("part", "part", "p_type", ("p_size", "p_retailprice"), (_ZERO,) * 2, ("p_partkey",), Universe((0.0, 900.0), (51.0, 1000.0)), named=True)


def vectors(d: int) -> Mapping:
    """The first d components of the embeddings, by label."""
    spark = tuple(f"element_at(embedding, {k + 1})" for k in range(d))
    duck = tuple(f"embedding[{k + 1}]" for k in range(d))
    return Mapping(f"vec{d}", "embeddings", "label", spark, (_ZERO,) * d, ("vec_id",), Universe((-0.5,) * d, (0.5,) * d), other=duck)


MAPPINGS = {m.name: m for m in (LINE, EVENT, ORDER, CUST, DOC, SUPP, PART, vectors(2), vectors(4))}
