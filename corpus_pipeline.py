"""A corpus pipeline of five training-data operators; each stage's result is written and read again as the next input.

Toxic documents go; lines that resemble an earlier line go; of each group of near copies the document with the least id
stays; contaminated documents go; what is left is encoded, and decoded again for a check. Rows with null ids are kept by
each stage that does not reject them for their text: near copies among them are grouped with the others, and the first
of a group by (id, row) stays, null ids last. Rows are told apart by numbers written once with them.
Each stage first removes what the stages before it had written for their own use.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hotcell.llm import bpe, decontaminate, line_dedup, near_copies, toxicity
from hotcell.llm.common import begin_stage, numbered, table, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from the labelled rows of the input that may be learnt from; keeps what scores below the threshold."""
    begin_stage(docs)
    machine = toxicity.learn(docs, table(spark, sf_dir, "labels"))
    return toxicity.score(docs, machine, docs.columns, keep_below=toxicity.THRESHOLD).select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    begin_stage(docs)
    return line_dedup.dedup_lines(docs).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component stays; linked are those whose sets of five-word shingles are 0.8 similar or more."""
    begin_stage(docs)
    rows, number = numbered(docs, "near-rows")
    found = rows.select("doc_id", number).join(near_copies.near_copies(rows, number, size=5), number)
    kept = found.groupBy("component").agg(F.min_by(number, F.struct(F.col("doc_id").isNull(), "doc_id", number)).alias(number))
    return rows.join(kept.select(number), number, "left_semi").select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The contract's rule decides; rows go by the number that was written with them."""
    begin_stage(docs)
    rows, number = numbered(docs, "checked-rows")
    bad = decontaminate.contamination(rows, table(spark, sf_dir, "benchmark"), keep=(), key=number).where("contaminated").select(F.col("row").alias(number))
    return rows.join(bad, number, "left_anti").select(*docs.columns)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, the digests of ids and decoded bytes, and the ids themselves."""
    from hotcell import _tokenizer_assets as P

    begin_stage(docs)
    return bpe.encode(docs, bpe.read_vocabulary(P.path(bpe.VOCABULARY)), P.PATTERN, with_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", drop_repeated_lines),
    ("near copies", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("encoding", encode),
]

#: The string-kernel machine cannot be expressed in SQL; tests/llm compares the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs, _ = written(stage(spark, docs, sf_dir), f"stage-{name.replace(' ', '-')}")
    begin_stage(docs)
    return docs
