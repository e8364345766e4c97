"""The queries opN_<name> over the given tables, and SQL for those that SQL can express."""

from __future__ import annotations

from upkeep import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from upkeep.llm import bpe_codec, host_quality, line_dedup, lm_scoring, mixing, oracle, passages, pivot_index, setsketch, token_counts, toxicity
from upkeep.llm.common import table


def op1_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = bpe_codec.encode(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return done.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op2_host_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return host_quality.judge(table(spark, sf_dir, "documents")).drop("host", "n_lines").withColumn("host_rate", F.round("host_rate", 6))


def op3_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = mixing.plan_mix(table(spark, sf_dir, "documents"))
    return plan.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"))


def op4_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    models = lm_scoring.matched_models(docs, labels.filter("quality = 1"))
    return lm_scoring.score(docs, models)


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = line_dedup.report(table(spark, sf_dir, "documents"))
    return found.withColumn("gone", F.array_join(F.col("gone").cast("array<string>"), ","))


def op6_pivot_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pivot_index.near_vectors(table(spark, sf_dir, "embeddings"), 0.95)


def op7_setsketch_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return setsketch.near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def op8_toxicity_grammar(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    held_out = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    model = toxicity.learn(docs, labels.filter(~held_out))
    return toxicity.score(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


def op9_repeated_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = passages.without_repeats(table(spark, sf_dir, "documents"))
    return done.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def op10_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


QUERIES = {f.__name__: f for f in (op1_bpe_codec, op2_host_quality, op3_source_mix, op4_lm_scoring, op5_line_dedup, op6_pivot_near_dedup, op7_setsketch_near_dedup, op8_toxicity_grammar, op9_repeated_passages, op10_token_counts)}
ORACLE_SQL = {
    "op2_host_quality": oracle.HOST_QUALITY,
    "op3_source_mix": oracle.SOURCE_MIX,
    "op5_line_dedup": oracle.LINE_DEDUP,
    "op6_pivot_near_dedup": oracle.PIVOT_NEAR_DEDUP,
    "op7_setsketch_near_dedup": oracle.SETSKETCH_NEAR_DEDUP,
}
