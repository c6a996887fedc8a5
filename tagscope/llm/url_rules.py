"""URL rules by a sort-merge range join.

A rule (host, path) fits its host, all subdomains, and paths that start with its
path. A URL's host is reversed label by label; each host suffix followed by the
path is one canonical key, and a rule's key is a prefix of exactly the keys that
it fits, so a rule is an interval of sorted keys. Distinct keys and rule starts
are range-partitioned and swept in order; the sweep carries the stack of nested
rules that are open at the last rule start, and the deepest one that still covers
the key is the answer. The longest rule over a URL's suffixes wins.

Defined cases: a null URL, or one without ``://``, has an empty host and path and
no rule; equal rules count once, block before allow where they disagree; rows
with repeated or null page_id are judged by their own URL; an empty rule table
leaves the default verdict; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagscope.llm.scratch import Scratch

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Parts of a key: labels end with one, the host with the other; neither occurs in a URL's host.
_LABEL, _END = "\x01", "\x02"


def rule_table(spark: SparkSession, rules: Iterable[tuple[str, str, str]]) -> DataFrame:
    """Rules (host, path, verdict) as a table of literals."""
    rows = [F.struct(*[F.lit(x).alias(c) for c, x in zip(("host", "path", "verdict"), rule, strict=True)]) for rule in rules]
    return spark.range(1).select(F.inline(F.array(*rows))) if rows else spark.range(0).selectExpr("'' as host", "'' as path", "'' as verdict")


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host with A-Z lower-cased, and path, both empty where there is no ``://``."""
    url = F.coalesce(url.cast("string"), F.lit(""))
    rest = F.when(F.instr(url, "://") > 0, F.expr("substring(_u, instr(_u, '://') + 3)"))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def _reversed_labels(host: Column) -> Column:
    return F.reverse(F.split(host, r"\."))


def _key(labels: Column, path: Column) -> Column:
    return F.concat(F.array_join(labels, _LABEL), F.lit(_END), path)


def _nested(rules: DataFrame) -> DataFrame:
    """Each rule's key with the stack of the rules that enclose it and itself, outermost first.

    A rule's enclosing rules are those whose key is a shorter prefix of its own: an
    equi-join of the prefixes of its path (as many as it has characters) with the keys.
    """
    keyed = rules.select(_key(_reversed_labels(F.translate("host", _UPPER, _LOWER)), F.col("path")).alias("key"), F.concat("host", "path").alias("name"), "verdict")
    once = keyed.groupBy("key").agg(F.max(F.struct("verdict", "name")).alias("r")).select("key", F.struct("key", "r.name", "r.verdict").alias("own"))
    head = F.instr("key", _END)
    prefixes = once.select(F.col("key").alias("inner"), F.explode(F.transform(F.sequence(head, F.char_length("key")), lambda n: F.substring(F.col("key"), F.lit(1), n))).alias("key"))
    stacks = prefixes.join(once, "key").groupBy("inner").agg(F.sort_array(F.collect_list("own")).alias("stack"))
    return stacks.select(F.col("inner").alias("key"), "stack")


def sweep(points: DataFrame, rules: DataFrame) -> DataFrame:
    """(key, rule, verdict): for each key of ``points``, the deepest rule that covers it, if any."""
    starts = _nested(rules)
    kind = "array<struct<key:string,name:string,verdict:string>>"
    events = points.select("key", F.lit(None).cast(kind).alias("stack")).union(starts)
    dealt = Scratch(points.sparkSession, "url-rules").cut(events.repartitionByRange(F.col("key")).withColumn("part", F.spark_partition_id()))
    inside = Window.partitionBy("part").orderBy("key", F.col("stack").isNull()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    opened = dealt.withColumn("open", F.last("stack", ignorenulls=True).over(inside)).where("stack is null")
    # what is open where a partition begins: the last rule start of those before it (this table has a row for each partition)
    ends = dealt.groupBy("part").agg(F.max(F.when(F.col("stack").isNotNull(), F.struct("key", "stack"))).alias("end"))
    carried = ends.select("part", F.last("end.stack", ignorenulls=True).over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)).alias("carry"))
    full = opened.join(carried, "part").select("key", F.coalesce("open", "carry").alias("stack"))
    covers = F.filter("stack", lambda r: F.startswith(F.col("key"), r["key"]))
    return full.select("key", F.try_element_at(covers, F.lit(-1)).alias("hit")).where("hit is not null").select("key", F.col("hit.name").alias("rule"), F.col("hit.verdict").alias("verdict"))


def judge_urls(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """(page_id, host, path, rule, verdict) for every row."""
    host, path = host_and_path(F.col("_u"))
    read = pages.select("page_id", F.col("url").cast("string").alias("_u")).select("page_id", host.alias("host"), path.alias("path"))
    # distinct before anything is dealt out: a URL on a third of the rows is one key
    distinct = read.where("host <> ''").select("host", "path").distinct()
    labels = _reversed_labels(F.col("host"))
    suffixes = distinct.select("host", "path", F.explode(F.transform(F.sequence(F.lit(1), F.size(labels)), lambda n: F.slice(labels, F.lit(1), n))).alias("suffix"))
    keyed = suffixes.select("host", "path", _key(F.col("suffix"), F.col("path")).alias("key"))
    hits = sweep(keyed.select("key").distinct(), rules)
    best = keyed.join(hits, "key").groupBy("host", "path").agg(F.max(F.struct(F.char_length("rule").alias("n"), "rule", "verdict")).alias("b"))
    told = read.join(best, ["host", "path"], "left")
    return told.select("page_id", "host", "path", F.col("b.rule").alias("rule"), F.coalesce("b.verdict", F.lit(default)).alias("verdict"))
