"""The registered queries of the corpus operators: each applies its operator, with production parameters, to the whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from hotregion.llm import lm_score, media, mixing, near_dedup, packing, quality_rules, substring_dedup, token_file, tool_links, toxicity
from hotregion.llm.shared import Staged, documents


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judged(documents(spark, sf_dir))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir), with_ids=False)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    scored = toxicity.score(docs, toxicity.train_split(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return scored.select("doc_id", toxicity.held_out().alias("held_out"), "score", "predicted")


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return mixing.mix(documents(spark, sf_dir), labels, mixing.quality(), mixing.WEIGHTS)


def op5_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.score(documents(spark, sf_dir))


def op6_tool_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = tool_links.from_conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    return tool_links.link(calls, results, tool_links.TOOLS)


def op7_token_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    blocks, table = token_file.write(documents(spark, sf_dir), Staged(spark, "tokens"))
    return token_file.read(blocks, table)


def op8_telephony_audio(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.round_trip(documents(spark, sf_dir), rate=media.WIDE_RATE)


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.dedupe(documents(spark, sf_dir))


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(documents(spark, sf_dir))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_quality_rules": op1_quality_rules,
    "op2_packing": op2_packing,
    "op3_toxicity": op3_toxicity,
    "op4_source_mixing": op4_source_mixing,
    "op5_lm_score": op5_lm_score,
    "op6_tool_links": op6_tool_links,
    "op7_token_file": op7_token_file,
    "op8_telephony_audio": op8_telephony_audio,
    "op9_substring_dedup": op9_substring_dedup,
    "op10_minhash_near_dedup": op10_minhash_near_dedup,
}
ORACLES: dict[str, str] = {
    "op1_quality_rules": quality_rules.ORACLE,
    "op6_tool_links": tool_links.ORACLE,
}
