"""A corpus from documents to token ids: toxic documents go, one of each group of near duplicates stays, documents with
benchmark items go, sources are mixed to target weights, and what is left is written as bit-packed token ids."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopmatch.llm import decontaminate, mixing, near_dedup, token_output, toxicity
from hopmatch.llm.common import discard, materialise, small_batches, table, word_count, written
from hopmatch.packaging import ship

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _own(docs: DataFrame) -> DataFrame:
    """The columns of documents; Arrow batches are kept small, as workers and the JVM hold whole texts in them."""
    ship(docs.sparkSession)
    small_batches(docs.sparkSession)
    return docs.select(*COLUMNS)


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that score 0.3 or more go."""
    return toxicity.drop_toxic(_own(docs), table(spark, sf_dir, "labels"))


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the least id stays."""
    return near_dedup.keep_one_of_each(_own(docs))


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain an item of the benchmark go."""
    return decontaminate.drop_contaminated(_own(docs), table(spark, sf_dir, "benchmark"))


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it: not at all, or up to three times."""
    docs = _own(docs)
    carried = docs.withColumn("mix_source", F.col("source"))
    mixed = mixing.mix_sources(carried, "mix_source", word_count(F.col("text")), "doc_id", carry=COLUMNS[1:])
    # an empty document takes nothing from any target: it stays once
    copies = F.when(F.col("size") == 0, 1).otherwise(F.col("copies"))
    return mixed.filter(copies > 0).withColumn("copy", F.explode(F.sequence(F.lit(1), copies))).select(*COLUMNS)


def token_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids in bit-packed blocks; returns what is read back: one row for each document."""
    return token_output.encode_documents(spark, _own(docs))


STAGES = [
    ("toxicity", toxicity_stage),
    ("near_dedup", near_dedup_stage),
    ("decontamination", decontamination_stage),
    ("mixing", mixing_stage),
    ("token_output", token_stage),
]

#: The stages train a model, hash and tokenize: SQL cannot express them. tests/llm/test_stages.py holds each of them, and
#: the whole, against plain Python on small tables.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each stage's result is written, and what it needed is deleted then: at most two stages' tables stand at a time."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        since = written()
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
        discard(spark, since, written() - 1)
        if name != STAGES[0][0]:
            discard(spark, since - 1, since)
    return docs
