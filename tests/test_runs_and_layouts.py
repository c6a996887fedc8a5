"""Merges of many runs, sizes of lists of many blocks, and dictionaries of words that share a hash."""

import os

import pytest
from pyspark.sql import functions as F

from tagscope.operators import dictionary, index
from tagscope.sources import store


def rows(frame):
    return sorted(map(tuple, frame.collect()))


@pytest.fixture(scope="module")
def made(spark):
    """Words of 40 documents: one in all of them and often, others in some."""
    at = [(d, w, "/a", p) for d in range(40) for p, w in enumerate(["every"] * 5 + [f"w{d % 7}", f"only{d}"])]
    return spark.createDataFrame(at, "doc_id long, word string, path string, pos int").cache()


def runs_of(spark, made, size):
    base = store.new_path(spark, "some-runs")
    index.build_runs(made, index.numbered_runs(made, size)).write.partitionBy("run").parquet(base)
    return [f"{base}/run={r['run']}" for r in spark.read.parquet(base).select("run").distinct().collect()]


def test_a_level_of_merges_is_one_table(spark, made):
    paths, out = runs_of(spark, made, 14), store.new_path(spark, "merged")
    assert len(paths) == 20
    last = spark.read.parquet(index.tiered_merge(spark, paths, out, 3, 16))
    whole = index.blocked(made, 16)
    assert rows(last.select("word", "path", "block", "n", "postings")) == rows(whole.select("word", "path", "block", "n", "postings"))
    assert sorted(os.listdir(out.removeprefix("file://"))) == ["level-0", "level-1", "level-2"]
    level = spark.read.parquet(f"{out}/level-0")
    assert level.agg(F.max(F.size("postings"))).head()[0] <= 16 and level.agg(F.max("run")).head()[0] == 6


def test_one_run_becomes_an_index(spark, made):
    paths = runs_of(spark, made, 10_000)
    assert len(paths) == 1
    last = spark.read.parquet(index.tiered_merge(spark, paths, store.new_path(spark, "merged"), 3, 16))
    assert rows(last.select("word", "block", "n")) == rows(index.blocked(made, 16).select("word", "block", "n"))


#: Their MD5 agree in the leading 40 bits, all that layouts use.
SAME_HASH = ["w866638", "w1574272"]


@pytest.fixture(scope="module")
def colliding(spark):
    return spark.createDataFrame([(w,) for w in [*SAME_HASH, "w1", "w1"]], "word string")


def test_full_rehash_counts_words_that_share_a_hash(colliding):
    assert [(r["load"], r["buckets"]) for r in dictionary.full_rehash(colliding).collect()] == [(3, 1)]


def test_linear_hashing_counts_words_that_share_a_hash(colliding):
    assert rows(dictionary.linear_hashing(colliding, 2, 0.5).groupBy("buckets").agg(F.sum("load"), F.max("load") >= 2)) == [(3, 3, True)]


def test_extendible_hashing_counts_words_that_share_a_hash(colliding):
    assert [(r["prefix"], r["load"]) for r in dictionary.extendible_hashing(colliding).collect()] == [("", 3)]


def test_differences_run_on_through_blocks(spark):
    """A list of 60 documents, each 2 after the one before, with one byte for a difference or a position, two for an id."""
    table = spark.createDataFrame([(1000 + 2 * d, "w", "/a", 1) for d in range(60)], "doc_id long, word string, path string, pos int")
    for block in (7, 4096):
        assert rows(index.encoding_sizes(index.blocked(table, block))) == [("delta", 60, 60 * 2 + 1), ("plain", 60, 60 * 3)]
