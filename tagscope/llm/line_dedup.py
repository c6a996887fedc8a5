"""Line dedup by overlapping windows of three lines.

A text's lines that hold a word are hashed; each three in a row make a window. A
window found at several places of the whole corpus stays at the first of them (by
doc_id, then position); the later places are covered, covered positions are
merged to spans, and the lines in them are removed. Blank lines belong to no
window; those inside a removed span go with it.

Defined cases: a null text stays null; a text of under three lines with words is
never changed; rows that agree in doc_id and text are one document and get one
result, rows that only repeat a doc_id are ordered by a hash of their text; a
null doc_id sorts last; other columns pass through whatever their names; what is
left of a text that is all copies is the empty string.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH = 3
_WORD = r"[^\x20\x09-\x0D]"


def _key() -> Column:
    """What orders and names a row: null ids last, then the id, then the text."""
    return F.struct(F.col("doc_id").isNull().alias("last"), F.col("doc_id").cast("long").alias("id"), F.xxhash64(F.col("text").cast("string")).alias("t")).alias("_key")


def _windows(lines: Column) -> Column:
    """(h, lo, hi) of each window: its hash and the lines [lo, hi) that it spans."""
    numbered = F.filter(F.transform(lines, lambda x, i: F.when(x.rlike(_WORD), F.struct(F.xxhash64(x).alias("h"), i.alias("at")))), lambda x: x.isNotNull())

    def slide(own: Column) -> Column:
        window = lambda i: F.struct(F.xxhash64(*[F.get(own, i + j)["h"] for j in range(WIDTH)]).alias("h"), F.get(own, i)["at"].alias("lo"), (F.get(own, i + WIDTH - 1)["at"] + 1).alias("hi"))
        return F.when(F.size(own) >= WIDTH, F.transform(F.sequence(F.lit(0), F.size(own) - WIDTH), window))

    return F.transform(F.array(numbered), slide)[0]


def _merged(spans: Column) -> Column:
    """Spans to disjoint ones, in order; a window that begins later ends later, so neighbours tell where a run begins and ends."""

    def runs(s: Column) -> Column:
        begins = F.filter(s, lambda x, i: (i == 0) | (F.get(s, i - 1)["hi"] < x["lo"]))
        ends = F.filter(s, lambda x, i: (i == F.size(s) - 1) | (F.get(s, i + 1)["lo"] > x["hi"]))
        return F.zip_with(begins, ends, lambda x, y: F.struct(x["lo"].alias("lo"), y["hi"].alias("hi")))

    return F.transform(F.array(F.sort_array(spans)), runs)[0]


def repeated_spans(docs: DataFrame) -> DataFrame:
    """(_key, spans): the merged spans of lines that are later copies, for documents that have any."""
    keyed = docs.select(_key(), F.split(F.col("text").cast("string"), "\n").alias("_lines"))
    places = keyed.select("_key", F.explode(_windows(F.col("_lines"))).alias("w")).select("_key", "w.h", "w.lo", "w.hi")
    firsts = places.groupBy("h").agg(F.count("*").alias("n"), F.min(F.struct("_key", "lo")).alias("first")).where("n > 1").select("h", "first")
    later = places.join(firsts, "h").where(F.struct("_key", "lo") != F.col("first"))
    return later.groupBy("_key").agg(_merged(F.collect_set(F.struct("lo", "hi"))).alias("spans"))


def line_dedup(docs: DataFrame) -> DataFrame:
    """``docs`` with later copies of three-line windows cut from ``text``; all rows and columns stay."""
    out = cut_lines(docs)
    return out.select(*[(F.col("_cut") if c == "text" else F.col("_row")[c]).alias(c) for c in docs.columns])


def cut_lines(docs: DataFrame) -> DataFrame:
    """Each row in ``_row``, its new text in ``_cut``, how many lines went in ``_removed``."""
    boxed = docs.select(_key(), F.struct("*").alias("_row"))
    joined = boxed.join(repeated_spans(docs).hint("shuffle_hash"), "_key", "left").withColumn("_lines", F.split(F.col("_row")["text"].cast("string"), "\n"))
    # what stands before each span, and behind the last
    after = lambda i: F.coalesce(F.get("spans", i - 1)["hi"], F.lit(0))
    piece = lambda i: F.slice("_lines", after(i) + 1, F.coalesce(F.get("spans", i)["lo"], F.size("_lines")) - after(i))
    outside = F.flatten(F.transform(F.sequence(F.lit(0), F.size("spans")), piece))
    told = joined.withColumn("_cut", F.when(F.col("spans").isNull(), F.col("_row")["text"].cast("string")).otherwise(F.array_join(outside, "\n")))
    gone = F.aggregate("spans", F.lit(0), lambda acc, s: acc + s["hi"] - s["lo"])
    return told.select("_row", "_cut", F.coalesce(gone, F.lit(0)).cast("long").alias("_removed"))
