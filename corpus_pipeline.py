"""A training corpus from ``documents``: each stage works on what the one before kept.

Quality rules drop rejected documents, line dedup cuts repeated passages,
near-dedup keeps one document of each class, decontamination drops documents with
benchmark content, and the last stage encodes what is left.

Defined cases are those of the operators: a null or short text fails the quality
rules; rows that repeat an id are judged by their own text and, if they stay, are one
document for the later stages; a null id is kept by near-dedup; empty tables give
empty results; without labels the base rules alone decide, without items nothing is
contaminated. Further columns of ``documents`` pass through all stages but the last.
"""

from __future__ import annotations

from tagscope import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from tagscope.llm import byte_bpe, decontaminate, line_dedup, near_dedup, quality_rules
from tagscope.llm.scratch import Scratch


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    rules = quality_rules.learn_from_labels(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality_rules.keep_good(docs, rules)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.line_dedup(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return near_dedup.drop_near_duplicates(docs)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    pieces = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return byte_bpe.round_trip_digests(docs, pieces, _tokenizer_assets.PATTERN)


STAGES = [("quality rules", quality), ("line dedup", lines), ("near-dedup", near_duplicates), ("benchmark decontamination", benchmark), ("byte-level BPE", tokens)]

#: A learned decision list and a byte-level BPE have no SQL; tests compare each stage with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = scratch.cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
