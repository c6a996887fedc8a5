"""Sizes, costs and distributions by which the methods are judged."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagscope.operators import structural
from tagscope.operators.index import AugmentedIndex, numbered_runs
from tagscope.operators.search import Result
from tagscope.sources.corpora import Corpus


#: Ranks that one row stands for until they are dealt out.
RANKS = 8192


def _long(row: DataFrame) -> DataFrame:
    """One row of numbers as (metric, value)."""
    return row.select(F.inline(F.array(*[F.struct(F.lit(c).alias("metric"), F.round(F.col(c).cast("double"), 6).alias("value")) for c in row.columns])))


def sizes(result: Result) -> DataFrame:
    return _long(result.sizes())


def inflation(result: Result) -> DataFrame:
    """Context-document pairs against the documents that a plain inverted file would list."""
    return _long(result.pairs.agg(F.count("*").alias("pairs"), F.countDistinct("doc_id").alias("docs")).withColumn("pairs_per_doc", F.col("pairs") / F.col("docs")))


def term_skew(result: Result) -> DataFrame:
    """(term_no, instances, share): how the instances divide among the terms."""
    counts = result.interesting.groupBy("term_no").agg(F.count("*").alias("instances"))
    return counts.withColumn("share", F.round(F.col("instances") / F.sum("instances").over(Window.partitionBy()), 6))


def context_statistics(corpus: Corpus) -> DataFrame:
    """Depth and length in bytes over distinct contexts."""
    c = corpus.contexts
    return _long(c.agg(F.avg("depth").alias("depth_avg"), F.max("depth").alias("depth_max"), F.avg(F.octet_length("path")).alias("bytes_avg"), F.max(F.octet_length("path")).alias("bytes_max")))


def word_table_statistics(words: DataFrame) -> DataFrame:
    """Contexts, instances and documents for each word: mean and most; ``words`` is a dictionary."""
    return _long(words.agg(*[f(c).alias(f"{c}_{n}") for c in ("n_ctx", "n_inst", "n_docs") for n, f in (("avg", F.avg), ("max", F.max))]))


def totals(corpus: Corpus) -> DataFrame:
    one = lambda t, n: t.agg(F.count("*").alias("value")).select(F.lit(n).alias("metric"), F.col("value").cast("double"))
    parts = [one(corpus.instances.select("word").distinct(), "words"), one(corpus.instances.select("path").distinct(), "contexts"), one(corpus.docs.select("doc_id").distinct(), "documents")]
    return reduce(lambda a, b: a.union(b), parts)


def zipf(corpus: Corpus, kind: str, skip_head: int = 0) -> DataFrame:
    """(n, exponent, scale): a power law fitted to rank and frequency in logarithms.

    ``contexts_per_word``, ``contexts_per_document`` or ``instances_per_word``. Ranks
    come from how often each frequency occurs, so what is sorted in one place is one
    row for each frequency, and the sums over a run of equal frequencies are added
    without listing their ranks one by one in one place.
    """
    key, value = {"contexts_per_word": ("word", "path"), "contexts_per_document": ("doc_id", "path"), "instances_per_word": ("word", None)}[kind]
    counts = corpus.instances.groupBy(key).agg((F.countDistinct(value) if value else F.count("*")).alias("f"))
    times = counts.groupBy("f").agg(F.count("*").alias("c"))
    ranked = times.withColumn("before", F.coalesce(F.sum("c").over(Window.orderBy(F.desc("f")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    # first the chunks of ranks, which are dealt out, then the ranks of each
    chunks = ranked.select("f", "before", "c", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("c") - 1) / RANKS))).alias("k")).repartition("f", "k")
    first, last = F.col("before") + F.col("k") * RANKS + 1, F.col("before") + F.least(F.col("c"), (F.col("k") + 1) * RANKS)
    ranks = chunks.select("f", F.explode(F.sequence(first, last)).alias("rank")).where(F.col("rank") > skip_head)
    x, y = F.ln("rank"), F.ln("f")
    return ranks.agg(F.count("*").alias("n"), F.round(-F.regr_slope(y, x), 4).alias("exponent"), F.round(F.exp(F.regr_intercept(y, x)), 2).alias("scale"))


def depth_histogram(corpus: Corpus) -> DataFrame:
    return corpus.instances.groupBy("depth").agg(F.count("*").alias("n_instances"))


def contexts_below_depth(corpus: Corpus) -> DataFrame:
    """(depth, n_contexts, cumulative)."""
    per = corpus.contexts.groupBy("depth").agg(F.count("*").alias("n_contexts"))
    return per.withColumn("cumulative", F.sum("n_contexts").over(Window.orderBy("depth").rowsBetween(Window.unboundedPreceding, Window.currentRow)))


def depth_cap_sizes(corpus: Corpus, caps: list[int]) -> DataFrame:
    """(cap, contexts, lists): contexts and (word, context) lists of an index whose contexts are cut; 0 is no cap."""
    lists = corpus.instances.select("word", "path").distinct()
    rows = lists.select("word", "path", F.explode(F.array(*[F.lit(c) for c in caps])).alias("cap"))
    tags = F.slice(F.filter(F.split("path", "/"), lambda t: t != ""), F.lit(1), F.when(F.col("cap") == 0, 1 << 20).otherwise(F.col("cap")))
    return rows.select("cap", "word", F.array_join(tags, "/").alias("path")).distinct().groupBy("cap").agg(F.countDistinct("path").alias("contexts"), F.count("*").alias("lists"))


def linearity(spark: SparkSession, points: list[tuple[float, float]]) -> DataFrame:
    """(slope, r2) of seconds against sizes."""
    points = [(float(x), float(y)) for x, y in points]
    return spark.createDataFrame(points, "x double, y double").agg(F.regr_slope("y", "x").alias("slope"), F.regr_r2("y", "x").alias("r2"))


def run_sizes(corpus: Corpus, run_size: int) -> DataFrame:
    """(run_size, runs, lists): how many runs a size makes, and how many (word, context) lists they hold together."""
    lists = corpus.instances.join(numbered_runs(corpus.instances, run_size), "doc_id").select("run", "word", "path").distinct()
    return lists.agg(F.lit(run_size).alias("run_size"), F.countDistinct("run").alias("runs"), F.count("*").alias("lists"))


def pattern_work(index: AugmentedIndex, pattern: str, kinds: tuple[str, ...] = ("augmented", "tag_depth", "tag")) -> DataFrame:
    """(kind, lists, edges, rows): what a pattern costs on each index that can evaluate it."""
    parts = []
    for kind in kinds:
        matcher = structural.Matcher(index, kind)
        try:
            matcher.match(pattern)
        except structural.UnsupportedEdge:
            continue
        work = matcher.work
        parts.append(work.rows_merged().select(F.lit(kind).alias("kind"), F.lit(work.lists).alias("lists"), F.lit(work.edges).alias("edges"), "rows"))
    return reduce(lambda a, b: a.union(b), parts)


def timed(frame: DataFrame) -> float:
    """Seconds to compute a table without keeping it."""
    began = time.perf_counter()
    frame.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
