"""The operators as queries over whole tables: (spark, sf_dir) to a DataFrame."""

from __future__ import annotations

from collections.abc import Callable

from tagscope import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagscope.llm import byte_bpe, chat_format, decontaminate, html_extract, line_dedup, lm_score, near_dedup, oracles, pii, quality_rules, url_rules

#: The rules of the op6 contract.
URL_RULES = [("net", "/", "block"), ("example.net", "/en/", "allow"), ("example.com", "/de/", "block"), ("org", "/fr/", "allow")]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_table(spark, sf_dir, "documents"), near_dedup.NearDedup(shingle=2))


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    rules = quality_rules.learn_from_labels(docs, _table(spark, sf_dir, "labels"))
    told = quality_rules.judge(docs.select("doc_id", "text"), rules)
    return told.select(F.col("_row.doc_id").alias("doc_id"), *quality_rules.BASE, "base_failed", "kept", "rule")


def op3_byte_bpe(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    pieces = byte_bpe.read_ranks(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return byte_bpe.round_trip_digests(_table(spark, sf_dir, "documents"), pieces, _tokenizer_assets.PATTERN)


def op4_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.main_text(_table(spark, sf_dir, "pages"))


def op5_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score.score(_table(spark, sf_dir, "documents"))


def op6_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge_urls(_table(spark, sf_dir, "pages"), url_rules.rule_table(spark, URL_RULES))


def op7_chat_format(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    own = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    turns = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").union(own)
    with open(path or _tokenizer_assets.path("byte_bpe_50k.json"), "rb") as file:
        digests = chat_format.conversation_digests(turns, file.read())
    return digests.drop("n_tokens", "loss_tokens")


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.judged(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    told = line_dedup.cut_lines(_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return told.select(F.col("_row.doc_id").alias("doc_id"), F.col("_removed").alias("n_removed"), F.col("_cut").alias("text"))


def op10_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find_personal_data(_table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"] < pii.BASE_KINDS)
    counts = [f"n_{k.name}" for k in pii.KINDS[: pii.BASE_KINDS]]
    more = [f"n_{k.name}" for k in pii.KINDS[pii.BASE_KINDS :]]
    spans = pii.spelled(F.col("spans"))
    return found.select("doc_id", *counts, F.sha2(pii.spelled(base), 256).alias("base_sha256"), spans.alias("spans"), *more, (F.size("spans") > 0).alias("flagged"))


def base_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base columns of the quality rules, which SQL can express."""
    told = quality_rules.judge(_table(spark, sf_dir, "documents").select("doc_id", "text"), [])
    return told.select(F.col("_row.doc_id").alias("doc_id"), *quality_rules.BASE, "base_failed")


def base_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base columns of the language-model scores, which SQL can express."""
    return op5_lm_score(spark, sf_dir).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", F.round("base_score", 4).alias("base_score"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_near_duplicates, op2_quality_rules, op3_byte_bpe, op4_html_extract, op5_lm_score, op6_url_rules, op7_chat_format, op8_decontaminate, op9_line_dedup, op10_personal_data, base_statistics, base_lm_score)
}

ORACLES: dict[str, str] = {
    "op1_near_duplicates": oracles.NEAR_DUPLICATES,
    "op6_url_rules": oracles.URL_RULES,
    "op7_chat_format": oracles.CHAT_FORMAT,
    "op9_line_dedup": oracles.LINE_DEDUP,
    "op10_personal_data": oracles.PERSONAL_DATA,
    "base_statistics": oracles.BASE_STATISTICS,
    "base_lm_score": oracles.BASE_LM_SCORE,
}
