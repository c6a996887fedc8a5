"""Corpora of tagged documents made from tables, and their element and word tables."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property, reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagscope.functions import markup
from tagscope.functions.contexts import capped, context_id, tags_of, words_of
from tagscope.sources.store import cut

_ELEMENT = "elem_id int, parent_id int, path string, tag string, depth int, start int, end int, is_attr boolean, chain array<int>"
_WORD = "word string, elem_id int, pos int"
PARSED = f"doc_id long, elements array<struct<{', '.join(x.replace(' ', ':', 1) for x in _ELEMENT.split(', '))}>>, words array<struct<{', '.join(x.replace(' ', ':', 1) for x in _WORD.split(', '))}>>, n_pos int, reject string, repairs map<string,int>"


@dataclass(frozen=True)
class Corpus:
    """Lazy tables of one corpus.

    instances: doc_id, word, path, pos, depth, elem_id, chain; elements: doc_id,
    elem_id, parent_id, path, tag, depth, start, end, is_attr, chain. A chain holds
    the ids of the elements from the root to the element itself. A context's id is a
    hash of its path; contexts are rows, never columns.
    """

    instances: DataFrame
    elements: DataFrame
    docs: DataFrame
    rejects: DataFrame | None = None
    repairs: DataFrame | None = None

    @cached_property
    def contexts(self) -> DataFrame:
        """Contexts that hold text: ctx_id, path, tags, depth."""
        return described(self.instances.select("path").distinct())

    @cached_property
    def element_contexts(self) -> DataFrame:
        return described(self.elements.select("path").distinct())

    def depth_capped(self, depth: int) -> Corpus:
        """Contexts cut to their first tags; positions stay."""
        cut = capped(F.col("path"), depth)
        return Corpus(self.instances.withColumn("path", cut).withColumn("depth", F.least("depth", F.lit(depth))), self.elements.withColumn("path", cut), self.docs, self.rejects)


def described(paths: DataFrame) -> DataFrame:
    tags = tags_of(F.col("path"))
    return paths.select(context_id(F.col("path")).alias("ctx_id"), "path", tags.alias("tags"), F.size(tags).alias("depth"))


def _parser(options: dict):
    strict = options["repair"] == "strict"
    schema = pa.schema([
        ("doc_id", pa.int64()),
        ("elements", pa.list_(pa.struct([("elem_id", pa.int32()), ("parent_id", pa.int32()), ("path", pa.string()),
            ("tag", pa.string()), ("depth", pa.int32()), ("start", pa.int32()), ("end", pa.int32()), ("is_attr",
            pa.bool_()), ("chain", pa.list_(pa.int32()))]))),
        ("words", pa.list_(pa.struct([("word", pa.string()), ("elem_id", pa.int32()), ("pos", pa.int32())]))),
        ("n_pos", pa.int32()), ("reject", pa.string()), ("repairs", pa.map_(pa.string(), pa.int32())),
    ])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin in range(0, batch.num_rows, 64):
                part = batch.slice(begin, 64)
                rows = []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    found = markup.parse(text or "", **options)
                    reject = ", ".join(f"{k}: {v}" for k, v in sorted(found.repairs.items())) if strict and found.broken else None
                    elements = [] if reject else [dict(zip(("elem_id", "parent_id", "path", "tag", "depth", "start",
                        "end", "is_attr", "chain"), (i, *e), strict=True)) for i, e in enumerate(found.elements)]
                    words = [] if reject else [dict(zip(("word", "elem_id", "pos"), w, strict=True)) for w in found.words]
                    rows.append({"doc_id": doc, "elements": elements, "words": words, "n_pos": found.positions, "reject": reject, "repairs": sorted(found.repairs.items())})
                yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return run


def parse_documents(table: DataFrame, id_column: str, text_column: str, *, repair: str = "none", attributes: bool = True,
    max_depth: int | None = None, raw_text: bool = False, keep: str | None = None) -> Corpus:
    """Parse a column of tagged text in one pass, without a shuffle.

    A null text has no elements; rows that repeat an id are parsed each. With
    ``repair="strict"`` documents that are not well-formed go to ``rejects``; what a
    parse mended is in ``repairs`` (doc_id, repair, n). The parse is written to ``keep``,
    if given, and all tables are read from there; else each table parses for itself.
    """
    if repair not in ("none", "tidy", "strict"):
        raise ValueError(f"repair {repair!r}: none, tidy or strict")
    options = {"repair": repair, "attributes": attributes, "max_depth": max_depth, "raw_text": raw_text}
    source = table.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))
    parsed = source.mapInArrow(_parser(options), PARSED)
    if keep is not None:
        parsed.write.mode("overwrite").parquet(keep)
        parsed = table.sparkSession.read.schema(parsed.schema).parquet(keep)
    elements = parsed.select("doc_id", F.inline("elements"))

    def placed(w: Column) -> Column:
        own = F.get(F.col("elements"), w["elem_id"])
        return F.struct(w["word"].alias("word"), own["path"].alias("path"), w["pos"].alias("pos"), own["depth"].alias("depth"), w["elem_id"].alias("elem_id"), own["chain"].alias("chain"))

    # a word meets its element before the words are dealt out, so no row carries a document's elements
    instances = parsed.select("doc_id", F.inline(F.transform("words", placed)))
    docs = parsed.where("reject is null").select("doc_id", "n_pos")
    rejects = parsed.where("reject is not null").select("doc_id", F.lit("not well-formed").alias("reason"), F.col("reject").alias("detail"))
    return Corpus(instances, elements, docs, rejects, parsed.select("doc_id", F.explode("repairs").alias("repair", "n")))


def cleaned_documents(table: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """(doc_id, text, repairs): documents made well-formed, and what was mended in each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("doc_id", pa.int64()), ("text", pa.string()), ("repairs", pa.map_(pa.string(), pa.int32()))])
        for batch in batches:
            for begin in range(0, batch.num_rows, 64):
                part = batch.slice(begin, 64)
                rows = [(doc, *markup.cleaned(text or "")) for doc, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(([r[0] for r in rows], [r[1] for r in rows],
                    [sorted(r[2].items()) for r in rows]), schema, strict=True)], schema=schema)

    source = table.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))
    return source.mapInArrow(run, "doc_id long, text string, repairs map<string,int>")


def page_links(pages: DataFrame) -> DataFrame:
    """(src, dst): the links of pages (url, html), relative ones made whole."""
    href = F.explode(F.regexp_extract_all("html", F.lit("<a\\s[^>]*?href=\"([^\"]*)\""), 1)).alias("href")
    rows = pages.select("url", href)
    site, folder = F.regexp_extract("url", "^([a-z]+://[^/?#]*)", 1), F.regexp_replace("url", "(://[^/?#]*)?[^/]*$", "$1/")
    whole = F.when(F.col("href").rlike("^[a-z]+://"), F.col("href")).when(F.col("href").startswith("/"), F.concat(site, "href")).otherwise(F.concat(folder, "href"))
    return rows.select(F.col("url").alias("src"), whole.alias("dst")).distinct()


def crawl_frontier(links: DataFrame, seeds: DataFrame, max_depth: int = 40) -> DataFrame:
    """(uri, depth): what is reached from ``seeds`` (uri) in fewer than ``max_depth`` links (src, dst), and in how many at least.

    A round joins the newest pages with the links and keeps what is new; each is written,
    so a plan never grows with the rounds. Rounds end when nothing is new.
    """
    reached = cut(seeds.select("uri").distinct().withColumn("depth", F.lit(0)), "frontier")
    parts, newest = [reached], reached
    for depth in range(1, max_depth):
        known = reduce(lambda a, b: a.unionAll(b), parts)
        step = newest.join(links, F.col("uri") == F.col("src")).select(F.col("dst").alias("uri")).distinct()
        newest = cut(step.join(known, "uri", "left_anti").withColumn("depth", F.lit(depth)), "frontier")
        if newest.isEmpty():
            break
        parts.append(newest)
    return reduce(lambda a, b: a.unionAll(b), parts)


def pages_corpus(spark: SparkSession, sf_dir: str, **options) -> Corpus:
    return parse_documents(spark.read.parquet(f"{sf_dir}/pages.parquet"), "page_id", "html", **({"attributes": False} | options))


def xml_corpus(spark: SparkSession, path: str, row_tag: str, **options) -> Corpus:
    """Files of XML as a corpus: each element of ``row_tag`` is a document, whose id is a hash of its file and place.

    A file is one value while it is cut, so files should be of a size that a task can hold.
    """
    files = spark.read.format("text").option("wholetext", True).load(path).select(F.input_file_name().alias("file"), "value")
    rows = files.select("file", F.posexplode(F.regexp_extract_all("value", F.lit(rf"(?s)<{row_tag}(?:\s[^>]*)?>.*?</{row_tag}\s*>"), 0)).alias("place", "text"))
    return parse_documents(rows.select(F.xxhash64("file", "place").alias("id"), "text"), "id", "text", **options)


def from_leaves(leaves: DataFrame, docs: DataFrame) -> Corpus:
    """A corpus from leaf elements (doc_id, ord, path, text), ``ord`` giving their order in the document.

    Positions run over the leaves alone: each takes two and one for each word.
    """
    depth = F.size(tags_of(F.col("path")))
    sized = leaves.withColumn("words", words_of(F.coalesce(F.col("text"), F.lit(""))))
    order = Window.partitionBy("doc_id").orderBy("ord").rowsBetween(Window.unboundedPreceding, -1)
    placed = sized.select("doc_id", "path", "words", (F.coalesce(F.sum(F.size("words") + 2).over(order), F.lit(0)) + 1).cast("int").alias("start"),
        (F.row_number().over(Window.partitionBy("doc_id").orderBy("ord")) - 1).alias("elem_id"))
    instances = placed.select("doc_id", "path", "elem_id", "start", F.posexplode("words").alias("k", "word")).select("doc_id",
        "word", "path", (F.col("start") + F.col("k") + 1).alias("pos"), depth.alias("depth"), "elem_id", F.array("elem_id").alias("chain"))
    elements = placed.select("doc_id", "elem_id", F.lit(None).cast("int").alias("parent_id"), "path", F.element_at(tags_of(F.col("path")),
        -1).alias("tag"), depth.alias("depth"), "start", (F.col("start") + F.size("words") + 1).alias("end"), F.lit(False).alias("is_attr"),
        F.array("elem_id").alias("chain"))
    return Corpus(instances, elements, docs)


def _leaf(path: Column | str, text: Column | str) -> Column:
    return F.struct((F.lit(path) if isinstance(path, str) else path).alias("path"), (F.col(text) if isinstance(text, str) else text).cast("string").alias("text"))


def star_corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    """Orders with their customer and line items as documents; returned items stand one element deeper."""
    t = {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in ("orders", "customer", "nation", "region", "lineitem", "part", "supplier")}
    place = t["nation"].join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    heads = t["orders"].join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(place, F.col("c_nationkey") == F.col("n_nationkey"))
    c = "/order/customer"
    head = heads.select(F.col("o_orderkey").alias("doc_id"), F.lit(None).cast("string").alias("sort"), F.posexplode(F.array(
        _leaf("/order/status", "o_orderstatus"), _leaf("/order/priority", "o_orderpriority"), _leaf(f"{c}/name", "c_name"), _leaf(f"{c}/segment", "c_mktsegment"),
        _leaf(f"{c}/nation/name", "n_name"), _leaf(f"{c}/nation/region/name", "r_name"))).alias("k", "leaf"))
    own = t["nation"].select(F.col("n_nationkey").alias("_nk"), F.col("n_name").alias("_nn"))
    items = t["lineitem"].join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey")).join(own, F.col("s_nationkey") == F.col("_nk"))
    items = items.join(t["orders"].select("o_orderkey"), F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    root = F.when(F.col("l_returnflag") == "R", "/order/returned/lineitem").otherwise("/order/lineitem")
    leaf = lambda tail, text: _leaf(F.concat(root, F.lit(tail)), text)
    # (l_orderkey, l_linenumber) repeats, so all columns order the items
    sort = F.concat_ws("|", F.lpad(F.col("l_linenumber").cast("string"), 6, "0"), *[F.col(x).cast("string") for x in sorted(t["lineitem"].columns)])
    line = items.select(F.col("l_orderkey").alias("doc_id"), sort.alias("sort"), F.posexplode(F.array(leaf("/part/name",
        "p_name"), leaf("/part/brand", "p_brand"), leaf("/part/type", "p_type"), leaf("/supplier/name", "s_name"),
        leaf("/supplier/nation/name", "_nn"))).alias("k", "leaf"))
    leaves = head.union(line).select("doc_id", F.struct("sort", "k").alias("ord"), "leaf.path", "leaf.text")
    return from_leaves(leaves, t["orders"].select(F.col("o_orderkey").alias("doc_id")))


def _lines(text: Column) -> Column:
    return F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[\p{L}\p{N}]"))


def threads_corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    """Conversations as documents; the role of a turn is the context of its lines."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    rows = turns.select(F.col("conv_id").alias("doc_id"), "turn", F.concat(F.lit("/conversation/"), "role", F.lit("/line")).alias("path"), F.posexplode(_lines(F.col("text"))).alias("k", "text"))
    return from_leaves(rows.select("doc_id", F.struct("turn", "path", "k", "text").alias("ord"), "path", "text"), turns.select(F.col("conv_id").alias("doc_id")).distinct())


def notes_corpus(spark: SparkSession, sf_dir: str) -> Corpus:
    """Plain documents under their language and source, with labels as attributes."""
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    text = docs.select("doc_id", F.concat(F.lit("/doc/"), "lang", F.lit("/"), "source", F.lit("/line")).alias("path"), F.posexplode(_lines(F.col("text"))).alias("k", "text"))
    marks = docs.select("doc_id").join(labels, "doc_id").select("doc_id", F.explode(F.array(_leaf("/doc/quality", "quality"), _leaf("/doc/toxic", "toxic"))).alias("l"))
    leaves = text.select("doc_id", F.struct(F.lit(1).alias("g"), "k", "path").alias("ord"), "path", "text").union(marks.select("doc_id",
        F.struct(F.lit(0).alias("g"), F.lit(0).alias("k"), F.col("l.path").alias("path")).alias("ord"), "l.path",
        "l.text"))
    return from_leaves(leaves, docs.select("doc_id"))


def events_corpus(events: DataFrame) -> Corpus:
    """Events as documents: their type, value and properties."""
    props = F.transform(F.map_entries(F.from_json("props", "map<string,string>")), lambda e: F.struct(F.concat(F.lit("/event/props/"), e["key"]).alias("path"), e["value"].alias("text")))
    leaves = events.select(F.col("event_id").alias("doc_id"), F.posexplode(F.concat(F.array(_leaf("/event/type",
        "event_type"), _leaf("/event/value", F.col("value").cast("decimal(18,2)"))), F.coalesce(props, F.array().cast("array<struct<path:string,text:string>>")))).alias("ord",
        "l"))
    return from_leaves(leaves.select("doc_id", "ord", "l.path", "l.text"), events.select(F.col("event_id").alias("doc_id")))
