"""Queries of the operators over whole tables, with DuckDB SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_format, decontaminate, gif_media, mixing, near_dedup, sharding, substring_dedup, suffix_dedup, token_output, toxicity
from .common import small_batches, table, word_count


def op1_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op2_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_output.encode_documents(spark, table(spark, sf_dir, "documents"))


def op3_gif_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gif_media.payload_features(gif_media.store_texts(table(spark, sf_dir, "documents")))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    scored = toxicity.score_documents(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    docs = table(spark, sf_dir, "documents").select("doc_id", (F.octet_length(text) + 1).cast("long").alias("bytes"), F.crc32(text.cast("binary")).alias("text_crc32"))
    out = sharding.shard_records(docs, "doc_id", F.col("bytes"), 8, ("text_crc32",))
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", F.col("slot").cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op7_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixing.mix_sources(table(spark, sf_dir, "documents"), "source", word_count(F.col("text")), "doc_id")
    return out.select("doc_id", "size", "source_size", "target", "taken")


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.digests(table(spark, sf_dir, "documents"))


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.digests(table(spark, sf_dir, "documents"))


def op10_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = "</s>[INST] ok [/INST]"
    rows = rows.unionByName(spark.createDataFrame([(-1, 0, "user", probe), (-1, 1, "assistant", probe)], "conv_id long, turn long, role string, text string"))
    return chat_format.digest_formatted(chat_format.formatted_table(rows))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: _with_small_batches(f) for name, f in globals().items() if name.startswith("op") and name[2].isdigit()}


def _with_small_batches(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    @wraps(query)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        small_batches(spark)
        return query(spark, sf_dir)

    return run


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)


_SHINGLES = r"""
    {t}_words AS (SELECT {k}, regexp_extract_all(lower(text), '[^\x20\x09-\x0D]+') AS w FROM {t}),
    {t}_shingles AS (SELECT DISTINCT {k}, CASE WHEN len(w) < 5 THEN array_to_string(w, ' ') ELSE array_to_string(w[i : i + 4], ' ') END AS s
        FROM {t}_words, unnest(generate_series(1, greatest(1, len(w) - 4))) AS g(i) WHERE len(w) > 0)"""

ORACLES = {
    "op6_decontamination": f"""
WITH {_SHINGLES.format(t="documents", k="doc_id")}, {_SHINGLES.format(t="benchmark", k="item_id")},
n AS (SELECT item_id, count(*) AS item_shingles FROM benchmark_shingles GROUP BY item_id),
c AS (SELECT doc_id, item_id, count(*) AS shared FROM documents_shingles JOIN benchmark_shingles USING (s) GROUP BY ALL)
SELECT doc_id, item_id, CAST(shared AS BIGINT) AS shared, CAST(item_shingles AS BIGINT) AS item_shingles FROM c JOIN n USING (item_id) WHERE 100 * shared >= 75 * item_shingles
""",
    "op7_mixing": r"""
WITH d AS (SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT source, source_size, CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS w, 3.0::DOUBLE * source_size AS cap FROM s),
o AS (SELECT *, sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0) AS rest,
             sum(w) OVER (ORDER BY cap / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open FROM w),
l AS (SELECT rest / open AS level FROM o WHERE rest / open <= cap / w ORDER BY cap / w, rest / open LIMIT 1),
g AS (SELECT source, source_size, least(cap, coalesce((SELECT level FROM l) * w, cap)) AS target FROM o),
h AS (SELECT *, CASE WHEN source_size > 0 THEN target / source_size ELSE 0.0 END AS ratio FROM g),
k AS (SELECT *, floor(ratio) AS whole, ratio - floor(ratio) AS p, target - floor(ratio) * source_size AS need FROM h),
u AS (SELECT d.doc_id, d.source, d.size, k.source_size, k.target, k.whole, k.p, k.need,
             (CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR) || 'mix'), 1, 12) AS BIGINT) + 0.5::DOUBLE) / 281474976710656.0::DOUBLE AS u FROM d JOIN k ON d.source IS NOT DISTINCT FROM k.source),
r AS (SELECT *, CASE WHEN p > 0 THEN (u / (1 - u)) / (p / (1 - p)) END AS rank FROM u),
c AS (SELECT *, sum(size) OVER (PARTITION BY source ORDER BY rank, doc_id ROWS UNBOUNDED PRECEDING) AS upto FROM r)
SELECT doc_id, size, source_size, target, CAST(size * (whole + CASE WHEN p > 0 AND upto - size / 2 <= need THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM c
""",
}
