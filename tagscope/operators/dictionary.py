"""Layouts of a hash dictionary of fixed-slot buckets, and the cost to load it."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagscope.sources.store import prefix_sums

#: Hash bits that layouts use.
BITS = 40


def _hash(word: Column) -> Column:
    """A hash that Spark and SQL engines share: leading bits of MD5."""
    return F.conv(F.substring(F.md5(word), 1, BITS // 4), 16, 10).cast("long")


def _hashed(words: DataFrame) -> DataFrame:
    """(h): a row for each word, also where two words share a hash."""
    return words.select("word").distinct().select(_hash(F.col("word")).alias("h"))


def full_rehash(words: DataFrame, slots: int = 100, start: int = 1) -> DataFrame:
    """(bucket, load, buckets, splits): all buckets split in two whenever one is over ``slots``.

    The number of buckets is the least doubling that fits; loads at each doubling come
    from one pass, as bits of the same hash.
    """
    hashed = _hashed(words)
    levels = hashed.select("h", F.explode(F.sequence(F.lit(0), F.lit(BITS - 8))).alias("level"))
    count = F.lit(start).cast("long") * F.expr("shiftleft(1L, level)")
    loads = levels.groupBy("level", (F.col("h") % count).alias("bucket")).agg(F.count("*").alias("load"))
    fits = loads.groupBy("level").agg(F.max("load").alias("most")).where(F.col("most") <= slots).agg(F.min("level").alias("level"))
    return loads.join(fits, "level").select("bucket", "load", count.alias("buckets"), F.col("level").alias("splits"))


def linear_hashing(words: DataFrame, slots: int = 100, load: float = 0.8) -> DataFrame:
    """(bucket, load, buckets, overflow): one bucket splits each time the mean load passes ``load``."""
    hashed = _hashed(words)
    total = hashed.agg(F.count("*").alias("n")).select(F.greatest(F.lit(1), F.ceil(F.col("n") / (slots * load))).cast("long").alias("buckets"))
    level = F.expr("shiftleft(1L, cast(length(bin(buckets)) - 1 as int))")
    low = F.col("h") % (level * 2)
    placed = hashed.join(F.broadcast(total)).select("buckets", F.when(low < F.col("buckets"), low).otherwise(F.col("h") % level).alias("bucket"))
    return placed.groupBy("bucket", "buckets").agg(F.count("*").alias("load")).select("bucket", "load", "buckets", F.greatest(F.lit(0).cast("long"), F.col("load") - slots).alias("overflow"))


def extendible_hashing(words: DataFrame, slots: int = 100) -> DataFrame:
    """(prefix, bits, load, directory): a bucket splits by itself, on one more leading bit; the directory doubles with the deepest."""
    hashed = _hashed(words).select(F.lpad(F.bin("h"), BITS, "0").alias("h"))
    levels = hashed.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(BITS - 8)), lambda n: F.substring(F.col("h"), F.lit(1), n))).alias("prefix"))
    loads = levels.groupBy("prefix").agg(F.count("*").alias("load"))
    fits = loads.where(F.col("load") <= slots).withColumn("up", F.expr("substring(prefix, 1, length(prefix) - 1)"))
    over = loads.where(F.col("load") > slots).select(F.col("prefix").alias("up"))
    leaves = fits.where("prefix = ''").unionByName(fits.where("prefix <> ''").join(over, "up", "left_semi").select(*fits.columns))
    deepest = leaves.agg(F.expr("shiftleft(1L, max(length(prefix)))").alias("directory"))
    return leaves.join(F.broadcast(deepest)).select("prefix", F.length("prefix").alias("bits"), "load", "directory")


def bulk_load_cost(words: DataFrame, buckets: int, batches: list[int], by: str = "word") -> DataFrame:
    """(batch, n_batches, page_writes, share): pages written when words come in batches that are sorted by bucket.

    A page is written once for each batch that touches it; words come in the order of
    a hash, as strings come in no order. ``batches`` are sizes; 0 stands for all at once.
    """
    hashed = words.select(_hash(F.col(by)).alias("h"), F.md5(F.concat(F.lit("order"), F.col(by))).alias("o")).distinct()
    placed = prefix_sums(hashed, [], ["o", "h"], F.lit(1)).select((F.col("h") % buckets).alias("bucket"), (F.col("before") + 1).alias("rn")).join(F.broadcast(hashed.agg(F.count("*").alias("n"))))
    sizes = F.explode(F.array(*[F.lit(b) for b in batches])).alias("batch")
    dealt = placed.select("bucket", "rn", "n", sizes).withColumn("size", F.when(F.col("batch") == 0, F.col("n")).otherwise(F.col("batch")))
    pages = dealt.select("batch", "n", F.floor((F.col("rn") - 1) / F.col("size")).alias("b"), "bucket").distinct()
    return pages.groupBy("batch").agg(F.countDistinct("b").alias("n_batches"), F.count("*").alias("page_writes"), F.round(F.count("*") / F.max("n"), 6).alias("share"))
