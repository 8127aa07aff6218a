"""Operator 8: token counts through a digest cache.

The cache is a Parquet table of (content digest, tokenizer digest, tokens). Texts are normalised only in that a null is
the empty text, since any other change could change the count; the content digest is the SHA-256 of the UTF-8 bytes.
Stored counts are joined in, only distinct texts without one are encoded, and their counts are appended to the cache.

Repeated rows and repeated or null ids give one result row each; an empty table gives an empty result. Two appends of
the same digest are harmless: the cache is read with one row a key.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import read_vocabulary
from .common import arrow_mapped, blocks, fresh_path, remove, table, texts_of, _left

VOCABULARY = "byte_bpe_50k.json"
CACHE_SCHEMA = "content string, tokenizer string, n_tokens long"
#: Bytes of text given to the library at once; tasks that the copies of one text are dealt to.
BLOCK, DEALS = 1 << 20, 8

_tokenizers: dict[str, object] = {}


def tokenizer(kind: str, data: bytes, version: str):
    """The library object for a vocabulary; counts with its defaults, but without truncation, padding or added tokens."""
    if version not in _tokenizers:
        if kind == "json":
            os.environ["TOKENIZERS_PARALLELISM"] = "false"
            from tokenizers import Tokenizer

            t = Tokenizer.from_str(data.decode())
            t.no_truncation()
            t.no_padding()
            _tokenizers[version] = lambda texts: [len(e) for e in t.encode_batch_fast(texts, add_special_tokens=False)]
        elif kind == "model":
            import sentencepiece

            s = sentencepiece.SentencePieceProcessor(model_proto=data)
            _tokenizers[version] = lambda texts: [len(e) for e in s.encode(texts, num_threads=1)]
        else:
            raise ValueError(f"no library for a vocabulary of kind {kind}")
    return _tokenizers[version]


def stored_counts(spark: SparkSession, cache: str, version: str) -> DataFrame | None:
    """Counts in the cache for this tokenizer, one row a content digest; None if there is no cache yet."""
    try:
        found = spark.read.schema(CACHE_SCHEMA).parquet(cache)
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise
    return found.where(F.col("tokenizer") == version).groupBy("content").agg(F.max("n_tokens").alias("n_tokens"))


def count_tokens(docs: DataFrame, path: str, cache: str, limit: int = 1024, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The kept columns, n_bytes, n_tokens and over_limit (n_tokens > limit) for each row; the cache grows by the misses."""
    spark = docs.sparkSession
    data, kind = read_vocabulary(path), path.rsplit(".", 1)[-1]
    version = hashlib.sha256(data).hexdigest()
    sent = spark.sparkContext.broadcast(data)
    text = F.coalesce(F.col("text"), F.lit(""))
    keyed = docs.select(*(F.col(f"`{c}`") for c in keep), F.octet_length(text).cast("long").alias("n_bytes"), F.sha2(text, 256).alias("content"))
    wanted = docs.select(F.sha2(text, 256).alias("content"), text.alias("text"))
    stored = stored_counts(spark, cache, version)
    if stored is not None:
        wanted = wanted.join(stored, "content", "left_anti")
    # one text a digest; copies meet in the partial aggregate before the exchange
    misses = wanted.groupBy("content").agg(F.first("text").alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = tokenizer(kind, sent.value, version)
        for b in blocks(batches, most=BLOCK):
            n = count(texts_of(b))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([version] * len(n), pa.string()), pa.array(n, pa.int64())], ["content", "tokenizer", "n_tokens"])

    arrow_mapped(misses, run, CACHE_SCHEMA).write.mode("append").parquet(cache)
    # a text of very many copies meets its count in several tasks
    counts = stored_counts(spark, cache, version).withColumn("deal", F.explode(F.sequence(F.lit(0), F.lit(DEALS - 1))))
    keyed = keyed.withColumn("deal", F.pmod(F.monotonically_increasing_id(), F.lit(DEALS)).cast("int"))
    return keyed.join(counts, ["content", "deal"]).select(*keep, "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def forget(spark: SparkSession, cache: str) -> None:
    remove(spark, cache)


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts over an empty cache of its own, so that every distinct text of the table is encoded in this run."""
    from hotcell import _tokenizer_assets as P

    cache = fresh_path(spark, "token-cache")
    _left.append((spark, cache))
    return count_tokens(table(spark, sf_dir, "documents"), P.path(VOCABULARY), cache)
