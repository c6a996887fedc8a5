"""Registered queries of the engine, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagscope.functions import native, sqlfront
from tagscope.functions.contexts import ContextExpr, tags_of
from tagscope.operators import baselines, dictionary, explore, index, measures, structural, tree
from tagscope.operators.search import Result, refine, resolve, search
from tagscope.plans.pages_sql import PAGES, SIZES, STAR, TREE, answer_sql
from tagscope.sources import corpora
from tagscope.sources.corpora import Corpus, pages_corpus, star_corpus
from tagscope.sources.store import new_path
from tagscope.streaming import streams

#: The 22 queries: shapes and order of the reference's, words of the given pages.
W = ["spam", "released", "license", "eserin", "anonsh OR heed", "enat", '"of the" OR berver', "edha OR rr", "thsh",
    'zu OR "de la"', "die", "un OR es", "to", '"the and" OR with', "ha OR thor", "that", "thth OR des", "in OR die",
    "of", "a", "and", "the"]
WORKLOADS = {f"W{n:02}": text for n, text in enumerate(W)}

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(function: Query) -> Query:
        QUERIES[name] = function
        if sql:
            ORACLES[name] = sql
        return function

    return add


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Stored:
    """The pages of a folder, parsed once for each session, and the indexes made of them, each written on first use."""

    _held: dict[tuple[str, str], Stored] = {}

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.base = spark, new_path(spark, "pages")
        self.parsed = pages_corpus(spark, sf_dir, keep=f"{self.base}/parsed")

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> Stored:
        key = (spark.sparkContext.applicationId, sf_dir)
        if key not in cls._held:
            cls._held[key] = cls(spark, sf_dir)
        return cls._held[key]

    @cached_property
    def indexed(self) -> Corpus:
        """The corpus whose instances come from the context index."""
        index.write_index(index.blocked(self.parsed.instances), f"{self.base}/index")
        return index.indexed_corpus(self.spark, f"{self.base}/index", self.parsed)

    @cached_property
    def augmented(self) -> index.AugmentedIndex:
        index.AugmentedIndex.of(self.parsed).write(f"{self.base}/augmented")
        return index.AugmentedIndex.read(self.spark, f"{self.base}/augmented")


def on_pages(name: str, sql: str | None, function: Callable[[Corpus], DataFrame], **options) -> None:
    """A query that parses the pages, as ``options`` say."""
    register(name, None if sql is None else PAGES + sql)(lambda spark, d: function(pages_corpus(spark, d, **options)))


def on_parsed(name: str, sql: str | None, function: Callable[[Corpus], DataFrame]) -> None:
    """A query on all instances and elements of the pages, parsed before."""
    register(name, None if sql is None else PAGES + sql)(lambda spark, d: function(Stored.of(spark, d).parsed))


def on_index(name: str, sql: str | None, function: Callable[[Corpus], DataFrame]) -> None:
    """A query that looks words up in the written context index."""
    register(name, None if sql is None else PAGES + sql)(lambda spark, d: function(Stored.of(spark, d).indexed))


def on_augmented(name: str, sql: str | None, function: Callable[[index.AugmentedIndex, Corpus], DataFrame]) -> None:
    """A query on the written augmented index."""
    register(name, None if sql is None else PAGES + sql)(lambda spark, d: function(Stored.of(spark, d).augmented, Stored.of(spark, d).parsed))


def _terms(text: str) -> list[tuple[list[str], str | None]]:
    from tagscope.plans.query import parse_query, terms_of

    return [(list(t.words), t.limits[0][1].pattern(t.limits[0][0]) if t.limits else None) for t in terms_of(parse_query(text))]


def asked(name: str, text: str, having: str, tail: str, function: Callable[[Result], DataFrame], sql: bool = True) -> None:
    on_index(name, answer_sql(_terms(text), having) + tail if sql else None, lambda c: function(search(c, text)))


def _either(n: int) -> str:
    return " or ".join(f"t{k}" for k in range(1, n + 1))


# --- documents, elements, contexts

on_pages("parse_instances", "select doc_id, word, path, pos, depth from inst", lambda c: c.instances.select("doc_id", "word", "path", "pos", "depth"))
on_pages("parse_elements", 'select doc_id, path, tag, depth, start, "end" from elem', lambda c: c.elements.select("doc_id", "path", "tag", "depth", "start", "end"))
on_pages("parse_attributes", r"""select case kind when 'o' then path else coalesce(above, '') || '/' || tag end || '/' || a as path, count(*) as n from (select s.*, regexp_extract(k.body, '\s([a-z]+)=', 1) as a from step s join tok k using (doc_id, i) where not regexp_matches(k.body, '^<(script|style)')) where a <> '' group by 1""",
         lambda c: c.elements.where("is_attr").groupBy("path").agg(F.count("*").alias("n")), attributes=True)
on_pages("contexts_dictionary", "select path, len(string_split(path, '/')) - 1 as depth from ctx", lambda c: c.contexts.select("path", "depth"))
on_pages("element_contexts", "select path, count(*) as n from elem group by 1", lambda c: c.elements.groupBy("path").agg(F.count("*").alias("n")))
on_pages("depth_capped_contexts", r"select regexp_extract(path, '^(?:/[^/]+){1,5}') as path, count(*) as n from inst group by 1",
    lambda c: c.depth_capped(5).instances.groupBy("path").agg(F.count("*").alias("n")))
on_pages("cleaned_contexts", None, lambda c: c.instances.groupBy("path").agg(F.count("*").alias("n")), repair="tidy")
on_pages("strict_rejects", None, lambda c: c.rejects, repair="strict")
on_pages("repair_report", None, lambda c: c.repairs.groupBy("repair").agg(F.sum("n").alias("n"), F.countDistinct("doc_id").alias("n_docs")), repair="tidy")
register("cleaned_documents")(lambda s, d: corpora.cleaned_documents(_table(s, d, "pages"), "page_id", "html").select("doc_id",
    F.length("text").alias("n_chars"), F.aggregate(F.map_values("repairs"), F.lit(0), lambda a, x: a + x).alias("n_repairs")))
register("parse_native", PAGES + "select doc_id, word, path, pos, depth from inst")(lambda s, d: native.parse_words(_table(s, d, "pages"), "page_id", "html"))
_LINKS = """links as (select distinct url as src, case when regexp_matches(h, '^[a-z]+://') then h when starts_with(h, '/') then regexp_extract(url, '^([a-z]+://[^/?#]*)', 1) || h
  else regexp_replace(url, '(://[^/?#]*)?[^/]*$', '\\1/') || h end as dst from (select url, unnest(regexp_extract_all(html, '<a\\s[^>]*?href="([^"]*)"', 1)) as h from pages))"""
register("page_links", f"with {_LINKS} select src, dst from links")(lambda s, d: corpora.page_links(_table(s, d, "pages")))
register("crawl_frontier", f"with recursive {_LINKS}, r(uri, depth) as (select distinct url, 0 from pages where page_id % 10 = 0 union select dst, depth + 1 from r join links on src = uri where depth < 39) select uri, min(depth) as depth from r group by 1")(
    lambda s, d: corpora.crawl_frontier(corpora.page_links(_table(s, d, "pages")), _table(s, d, "pages").where("page_id % 10 = 0").select(F.col("url").alias("uri"))))
register("sql_ctx_search", PAGES + answer_sql(_terms("(the IN //article) AND NOT de"), "t1 and not t2") + "select doc_id, path from pairs")(
    lambda s, d: _from_sql(s, d, "select * from ctx_search(table(select doc_id, word, path, pos from instances where word in ('the', 'de')) "
        "partition by (doc_id), '(the IN //article) AND NOT de')"))  # fmt: skip
register("sql_ctx_matches", PAGES + "select path from ctx where regexp_matches(path, '" + ContextExpr.parse("//article//b").pattern("IN") + "')")(lambda s,
    d: _from_sql(s, d, "select path from contexts where ctx_matches(path, '//article//b', 'IN')"))
register("sql_parse_html", PAGES + "select doc_id, word, path, pos, depth from inst")(lambda s, d: _from_sql(s,
    d, f"select page_id as doc_id, p.* from parquet.`{d}/pages.parquet`, lateral parse_html(html) p"))
register("merged_spans", PAGES + "select word, string_agg(path, ' ' order by path) as span from (select distinct word, path from inst where word in ('the', 'of', 'die')) group by word")(
    lambda s, d: Stored.of(s, d).parsed.instances.where("word in ('the', 'of', 'die')").groupBy("word").agg(sqlfront.merge_spans("path").alias("span")).select("word",
        F.array_join("span", " ").alias("span")))


def _from_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    sqlfront.register_sql(spark, Stored.of(spark, sf_dir).indexed)
    return spark.sql(text)


_BY_PATH = "select path, count(*) as n, count(distinct doc_id) as n_docs from inst group by 1"


def _by_path(c: Corpus) -> DataFrame:
    return c.instances.groupBy("path").agg(F.count("*").alias("n"), F.countDistinct("doc_id").alias("n_docs"))


_PLAIN = r"with inst as (select doc_id, path, unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) as word from (%s)) "
register("star_instances", STAR + _BY_PATH)(lambda s, d: _by_path(star_corpus(s, d)))
register("threads_instances", _PLAIN % "select conv_id as doc_id, '/conversation/' || role || '/line' as path, text from conversations" + _BY_PATH)(lambda s, d: _by_path(corpora.threads_corpus(s, d)))
register("notes_instances", _PLAIN % "select doc_id, '/doc/' || lang || '/' || source || '/line' as path, text from documents union all select "
    "doc_id, '/doc/quality', quality::varchar from labels union all select doc_id, '/doc/toxic', toxic::varchar from labels" + _BY_PATH)(lambda s,
    d: _by_path(corpora.notes_corpus(s, d)))
register("events_instances", _PLAIN % "select event_id as doc_id, '/event/type' as path, event_type as text from events union all select event_id, "
    "'/event/value', cast(value as decimal(18,2))::varchar from events union all select event_id, '/event/props/k', "
    "json_extract_string(props, '$.k') from events" + _BY_PATH)(lambda s, d: _by_path(corpora.events_corpus(_table(s,
    d, "events"))))
for _mode in ("DIN", "IN"):
    on_pages(f"expr_match_{_mode.lower()}", f"select path from ctx where regexp_matches(path, '{ContextExpr.parse('//article//b').pattern(_mode)}')",
        lambda c, m=_mode: resolve(c.contexts, ContextExpr.parse("//article//b"), m).select("path"))

# --- boolean queries

_PAIRS = "select doc_id, path from pairs"
for _name, _text, _having in (
    ("q_word", "released", "t1"),
    ("q_word_din", "the DIN //b", "t1"),
    ("q_word_in", "the IN //article//b", "t1"),
    ("q_phrase", '"of the"', "t1"),
    ("q_phrase_in", '"of the" IN //article//p', "t1"),
    ("q_phrase_din", '"of the" DIN //b/p', "t1"),
    ("q_phrase_stop_words", '"the and"', "t1"),
    ("q_and", "(the IN //title) AND (the IN //article//b)", "t1 and t2"),
    ("q_or", "die OR un", "t1 or t2"),
    ("q_not", "the NOT de", "t1 and not t2"),
    ("q_nested", "the AND NOT (de OR (die AND zu))", "t1 and not (t2 or (t3 and t4))"),
):
    asked(_name, _text, _having, _PAIRS, lambda r: r.pairs)
asked("q_span", "the", "t1", "select distinct path from pairs", lambda r: r.span)
asked("q_docs", "the NOT de", "t1 and not t2", "select doc_id from kept", lambda r: r.docs)
asked("q_by_term", "in OR die", "t1 or t2", "select term as term_no, path, count(distinct doc_id) as n_docs, count(*) as n_instances from hits group by 1, 2", lambda r: r.by_term())
on_index("q_lone_not", "select page_id as doc_id from pages where page_id not in (select doc_id from inst where word = 'the')", lambda c: search(c, "NOT the").docs)
for _id, _text in WORKLOADS.items():
    asked(f"q_sizes_{_id.lower()}", _text, _either(len(_terms(_text))), SIZES, lambda r: r.sizes())
for _plan in ("setops", "joins"):
    on_index(f"plan_{_plan}", answer_sql(_terms("in OR die"), "t1 or t2") + SIZES, lambda c, p=_plan: search(c, "in OR die", plan=p).sizes())
    on_index(f"plan_{_plan}_not", answer_sql(_terms("the NOT de"), "t1 and not t2") + _PAIRS, lambda c, p=_plan: search(c, "the NOT de", plan=p).pairs)


def on_star(name: str, text: str, having: str, patterns: list[tuple[str, str | None]]) -> None:
    flags = ", ".join(f"bool_or(word = '{w}'" + (f" and regexp_matches(path, '{p}')" if p else "") + f") as t{n}" for n, (w, p) in enumerate(patterns, 1))
    hit = " or ".join(f"(word = '{w}'" + (f" and regexp_matches(path, '{p}')" if p else "") + ")" for w, p in patterns)
    sql = STAR + f", kept as (select doc_id from (select doc_id, {flags} from inst group by doc_id) where {having}), hits as (select * from inst where ({hit}) and doc_id in (select doc_id from kept)), pairs as (select distinct doc_id, path from hits) " + SIZES
    register(name, sql)(lambda s, d: search(star_corpus(s, d), text).sizes())


_IN_RETURNED, _SEGMENT = ContextExpr.parse("//returned").pattern("IN"), ContextExpr.parse("/order/customer/segment").pattern()
on_star("star_word", "ring", "t1", [("ring", None)])
on_star("star_word_in", "ring IN //returned", "t1", [("ring", _IN_RETURNED)])
on_star("star_and", "(ring IN //returned) AND (building DIN /order/customer/segment)", "t1 and t2", [("ring", _IN_RETURNED), ("building", _SEGMENT)])
on_star("star_many_senses", "7", "t1", [("7", None)])

# --- trees

_THE = answer_sql(_terms("the"), "t1")
asked("tree_compressed", "the", "t1", TREE + "select * from told", lambda r: tree.shown(tree.context_tree(r.span, r.pairs)))
asked("tree_layout", "the", "t1", TREE + "select preorder as row, depth as col, label from told", lambda r: tree.layout(tree.context_tree(r.span, r.pairs)))
asked("tree_nodes", "the", "t1", TREE + "select '/' || array_to_string(prefix, '/') as prefix, count(*) as n_contexts, max(len(prefix) = len(tags)) as "
    "is_context, count(distinct tags[len(prefix) + 1]) as n_children from pre group by 1", lambda r: tree.shown(tree.trie(r.span)))
asked("tree_uncompressed", "the", "t1", TREE + "select '/' || array_to_string(prefix, '/') as prefix, count(*) as n_contexts, len(prefix) as depth from pre "
    "where len(prefix) > 0 group by pre.prefix", lambda r: tree.shown(tree.context_tree(r.span, None, compress=False)).select("prefix",
    "n_contexts", "depth"))
asked("tree_truncated", "the", "t1", TREE + "select preorder, label, n_docs, exists(select 1 from told b where starts_with(b.prefix || '/', a.prefix || '/') "
    "and b.preorder not in (select preorder from told where depth <= 4)) as truncated from told a where depth <= 4",
    lambda r: tree.truncate(tree.context_tree(r.span, r.pairs), cols=4).select("preorder", "label", "n_docs", "truncated"))
asked("tree_top_rows", "the", "t1", TREE + "select preorder, label, n_docs from (select *, row_number() over (order by n_docs desc, n_contexts desc, depth, "
    "string_split(prefix, '/')) as k from told) where k <= 8", lambda r: tree.truncate(tree.context_tree(r.span,
    r.pairs), rows=8).select("preorder", "label", "n_docs"))
asked("tree_expand", "the", "t1", TREE + "select preorder, label from told where starts_with(prefix || '/', '/html/body/article/p/b/') or "
    "starts_with('/html/body/article/p/b/', prefix || '/')", lambda r: tree.expand(tree.context_tree(r.span, r.pairs),
    "/html/body/article/p/b").select("preorder", "label"))
asked("tree_toggle", "the", "t1", TREE + "select preorder, label from told where not (starts_with(prefix, '/html/body/article/p/b/'))",
    lambda r: tree.toggle(tree.context_tree(r.span, r.pairs), ["/html/body/article/p/b"]).select("preorder", "label"))
asked("node_path_set", "the", "t1", "select distinct path from pairs where starts_with(path || '/', '/html/body/article/p/b/')", lambda r: tree.path_set(r.span, "/html/body/article/p/b"))
asked("node_documents", "the", "t1", "select distinct doc_id from pairs where starts_with(path || '/', '/html/body/article/p/b/')", lambda r: tree.node_documents(r.pairs, "/html/body/article/p/b"))
asked("tree_compactness", "the", "t1", TREE + ", a as (select sum(len(list_filter(string_split(label, '/'), lambda x: x <> ''))) as t from told), b as (select "
    "sum(len(tags)) as l from spans) select t::bigint as tree_tags, l::bigint as list_tags, round(t / l, 6) as share "
    "from a, b", lambda r: tree.compactness(r.span))
register("tree_star", STAR + ", pairs as (select distinct doc_id, path from inst where word = 'ring')" + TREE + "select * from told")(lambda s,
    d: (lambda r: tree.shown(tree.context_tree(r.span, r.pairs)))(search(star_corpus(s, d), "ring")))

# --- exploration

_B = ContextExpr.parse("//b")
for _mode in ("IN", "DIN"):
    on_index(f"refine_{_mode.lower()}", answer_sql([(["the"], _B.pattern(_mode))], "t1") + SIZES, lambda c, m=_mode: refine(search(c, "the"), {1: "//b"}, m).sizes())
on_index("refine_multi", answer_sql([(["the"], _B.pattern("IN")), (["of"], ContextExpr.parse("//article").pattern("IN"))],
    "t1 and t2") + _PAIRS, lambda c: refine(search(c, "the AND of"), {1: "//b", 2: "//article"}).pairs)
on_index("refine_not", answer_sql([(["the"], None), (["de"], _B.pattern("IN"))], "t1 and not t2") + _PAIRS, lambda c: refine(search(c, "the NOT de"), {2: "//b"}).pairs)
on_index("refine_nested_not", answer_sql([(["the"], None), (["de"], ContextExpr.parse("//title").pattern("IN")),
    (["die"], None), (["zu"], _B.pattern("IN"))], "t1 and not (t2 or (t3 and t4))") + SIZES, lambda c: refine(refine(search(c,
    "the AND NOT (de OR (die AND zu))"), {2: "//title"}), {4: "//b"}).sizes())
_AT = r"""
, held as (select path, unnest(list_filter(range(1, len(tags) + 1), lambda i: tags[i] = 'b')) as k, tags from (select distinct path, list_filter(string_split(path, '/'), lambda x: x <> '') as tags from pairs)),
split as (select path, k, '/' || array_to_string(tags[1:k], '/') as outside, case when k < len(tags) then '/' || array_to_string(tags[k + 1:], '/') else '' end as inside from held %s)
"""
for _occurrence, _pick in (("first", "qualify row_number() over (partition by path order by k) = 1"), ("last", "qualify row_number() over (partition by path order by k desc) = 1"), ("each", "")):
    asked(f"anchor_{_occurrence}", "the", "t1", _AT % _pick + 'select path, k as "at", outside as "outer", inside as "inner" from split', lambda r, o=_occurrence: explore.anchor(r.span, "b", o))
_FIRST = _AT % "qualify row_number() over (partition by path order by k) = 1"
asked("anchor_inner_tree", "the", "t1", _FIRST.replace("pairs", "pairs") + ", pairs2 as (select distinct doc_id, inside as path from pairs join split using (path) where inside <> '')" + TREE.replace("from pairs",
    "from pairs2").replace("join pairs", "join pairs2") + "select preorder, depth, label, n_contexts, n_docs from told",
    lambda r: explore.inner_tree(explore.anchor(r.span, "b"), r.pairs).select("preorder", "depth", "label", "n_contexts",
    "n_docs"))
asked("anchor_outer_tree", "the", "t1", _FIRST + ", pairs2 as (select distinct doc_id, '/' || array_to_string(list_reverse(list_filter(string_split(outside, "
    "'/'), lambda x: x <> '')), '/') as path from pairs join split using (path))" + TREE.replace("from pairs", "from pairs2") +
    "select preorder, depth, case when label = '' then '' else '/' || "
    "array_to_string(list_reverse(list_filter(string_split(label, '/'), lambda x: x <> '')), '/') end as label, "
    "n_contexts, n_docs from told", lambda r: explore.outer_tree(explore.anchor(r.span, "b"), r.pairs).select("preorder",
    "depth", "label", "n_contexts", "n_docs"))
_SIDE = "(with pairs2 as ({pairs})" + TREE.replace("from pairs", "from pairs2").replace("join pairs", "join pairs2") + "select '{side}' as side, preorder, depth, {label} as label, n_contexts, n_docs from told)"
_TURNED = "'/' || array_to_string(list_reverse(list_filter(string_split({0}, '/'), lambda x: x <> '')), '/')"
_OUTER = _SIDE.format(side="outer", pairs=f"select distinct doc_id, {_TURNED.format('outside')} as path from pairs join split using (path)",
    label=f"case when label = '' then '' else {_TURNED.format('label')} end")
_INNER = _SIDE.format(side="inner", pairs="select distinct doc_id, inside as path from pairs join split using (path) where inside <> ''", label="label")
_ROOT = "select 'root', 0, 0, '/b', count(distinct path), count(distinct doc_id) from pairs join split using (path)"
asked("anchored_tree", "the", "t1", f"{_FIRST} select * from {_OUTER} union all {_ROOT} union all select * from {_INNER}", lambda r: explore.anchored_tree(r.span, "b", "first", r.pairs))
for _tag in ("a", "p", "article"):
    asked(f"anchor_by_{_tag}", "the", "t1", f"select count(distinct path) as n from pairs where contains(path || '/', '/{_tag}/')",
        lambda r, t=_tag: explore.anchor(r.span, t).agg(F.count("*").alias("n")))




def _sweep(name: str, sql: Callable[[str], str], function: Callable[[Result], DataFrame], first: str | None = None) -> None:
    """One row of measures for each of the 22 queries; with ``first``, their first terms are refined by it."""

    def asked_sql(text: str) -> str:
        terms = _terms(text)
        if first:
            terms[0] = (terms[0][0], ContextExpr.parse(first).pattern("IN"))
        return "(with " + answer_sql(terms, _either(len(terms)))[2:] + sql("") + ")"

    parts = " union all ".join(f"select '{qid}' as query, * from {asked_sql(text)}" for qid, text in WORKLOADS.items())

    def one(c: Corpus, qid: str, text: str) -> DataFrame:
        found = search(c, text)
        return function(refine(found, {1: first}) if first else found).select(F.lit(qid).alias("query"), "*")

    on_index(name, parts, lambda c: reduce(lambda a, b: a.unionAll(b), [one(c, qid, text) for qid, text in WORKLOADS.items()]))


for _tag in ("a", "b", "p", "article"):
    _sweep(f"sweep_anchor_{_tag}", lambda _, t=_tag: f"select count(*) as contexts, count(*) filter (where contains(path || '/', '/{t}/')) as held from (select distinct path from pairs)",
        lambda r, t=_tag: r.span.agg(F.count("*").alias("contexts"), F.count_if(F.array_contains(tags_of(F.col("path")),
        t)).alias("held")))
for _tag in ("a", "b"):
    _sweep(f"sweep_refine_{_tag}", lambda _: SIZES, lambda r: r.sizes(), f"//{_tag}")
_sweep("sweep_tree", lambda _: TREE.split(",\ntree as")[0] + " select (select count(*) from spans) as contexts, (select count(*) from node) as nodes",
    lambda r: tree.context_tree(r.span).agg(F.count_if("is_context").alias("contexts"), F.count("*").alias("nodes")))


@register("session_chain", PAGES + answer_sql([(["the"], ContextExpr.parse("//article").pattern("IN"))], "t1") +
    "select distinct doc_id from pairs where contains(path || '/', '/b/') and starts_with(path || '/', "
    "'/html/body/article/p/b/p/')")
def session_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    session = explore.Session(spark, Stored.of(spark, sf_dir).indexed, new_path(spark, "session"))
    session.query("the")
    session.refine({1: "//article"})
    session.anchor("b")
    return session.documents("/html/body/article/p/b/p")


@register("session_resumed", PAGES + answer_sql([(["the"], ContextExpr.parse("//article").pattern("IN")), (["de"], _B.pattern("IN"))], "t1 and not t2") + "select distinct doc_id from kept")
def session_resumed(spark: SparkSession, sf_dir: str) -> DataFrame:
    corpus, state = Stored.of(spark, sf_dir).indexed, new_path(spark, "session")
    begun = explore.Session(spark, corpus, state)
    begun.query("the NOT de")
    begun.refine({1: "//article"})
    resumed = explore.Session.resume(spark, corpus, state)
    resumed.refine({2: "//b"})
    return resumed.result.docs


_CHAINED = PAGES + answer_sql([(["the"], _B.pattern("IN")), (["of"], None)], "t1 and t2")


@register("session_pipelined", _CHAINED + "select path, count(distinct doc_id) as n_docs from hits where contains(path || '/', '/p/') and contains(path || '/', '/b/') group by 1")
def session_pipelined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Refinement after an anchor, and a second anchor after that."""
    session = explore.Session(spark, Stored.of(spark, sf_dir).indexed, new_path(spark, "session"))
    session.query("the AND of")
    session.anchor("p")
    session.refine({1: "//b"})
    session.anchor("b", "last")
    return session.result.pairs.groupBy("path").agg(F.count("*").alias("n_docs"))


# --- index and dictionary

_INDEX = "select word, path, count(*) as n, min(doc_id) as lo_doc, max(doc_id) as hi_doc from inst group by 1, 2"


def _lists(blocks: DataFrame) -> DataFrame:
    return blocks.groupBy("word", "path").agg(F.sum("n").alias("n"), F.min("lo_doc").alias("lo_doc"), F.max("hi_doc").alias("hi_doc"))


on_parsed("context_index", _INDEX, lambda c: _lists(index.blocked(c.instances, 256)))
on_parsed("merged_runs", _INDEX, lambda c: _lists(index.merge_runs(index.build_runs(c.instances, index.numbered_runs(c.instances, 10_000)), 256)))
on_parsed("index_postings", "select word, path, doc_id, pos from inst", lambda c: index.delta_decoded(index.delta_encoded(index.blocked(c.instances,
    256))).select("word", "path", F.inline("postings")))
_BYTES = "greatest(1, ceil(length(bin({0})) / 7.0))::bigint"
on_parsed("posting_bytes", ", p as (select *, lag(doc_id) over w as d0, lag(pos) over w as p0 from inst window w as (partition by word, "
    "path order by doc_id, pos)), b as (select *, sum(1) over (partition by word, path) as n from p) select 'plain' "
    "as encoding, count(*) as postings, sum(" + _BYTES.format("doc_id") + " + " + _BYTES.format("pos") + ")::bigint as bytes from p union all select 'delta', count(*), sum(" + _BYTES.format("case when d0 is null then doc_id else doc_id - d0 end") + " + " + _BYTES.format("case when doc_id = d0 then pos - p0 else pos end") + ")::bigint from p",
    lambda c: index.encoding_sizes(index.blocked(c.instances)))
_RUNS = (
    ", sized as (select doc_id, count(*) as n from inst group by 1), runs as (select doc_id, floor(coalesce(sum(n) "
    "over (order by doc_id rows between unbounded preceding and 1 preceding), 0) / 10000)::bigint as run from sized) "
)
on_parsed("runs", _RUNS + "select doc_id, run from runs", lambda c: index.numbered_runs(c.instances, 10_000))
on_parsed("run_layout", _RUNS + ", own as (select run, word, path, count(*) as n from inst join runs using (doc_id) group by 1, 2, 3) select "
    "run, word, path, n, coalesce(sum(n) over (partition by run, word order by path rows between unbounded preceding "
    "and 1 preceding), 0)::bigint as rel_offset from own", lambda c: index.run_layout(c.instances, index.numbered_runs(c.instances,
    10_000)))
_DICTIONARY = "select word, count(distinct path) as n_ctx, count(distinct doc_id) as n_docs, count(*) as n_inst from inst group by 1"
on_parsed("dictionary", _DICTIONARY, lambda c: index.dictionary(index.blocked(c.instances)))
on_parsed("word_statistics", _DICTIONARY, lambda c: index.word_statistics(c.instances))
on_parsed("lookup_word", _DICTIONARY + " having word = 'license'", lambda c: index.lookup(index.word_statistics(c.instances), "license"))
on_parsed("lookup_prefix", _DICTIONARY + " having starts_with(word, 'thin')", lambda c: index.lookup_prefix(index.word_statistics(c.instances), "thin"))
on_parsed("lookup_range", _DICTIONARY + " having word between 'ba' and 'be'", lambda c: index.lookup_range(index.word_statistics(c.instances), "ba", "be"))
_HASHED = ", words as (select distinct word, ('0x' || substring(md5(word), 1, 10))::bigint as h from inst)"
on_parsed("dict_full_rehash", _HASHED + ", loads as (select level, h % (1::bigint << level) as bucket, count(*) as load from words, (select "
    "unnest(range(0, 33)) as level) group by 1, 2), fits as (select min(level) as level from (select level, "
    "max(load) as m from loads group by 1) where m <= 100) select bucket, load, 1::bigint << level as buckets, level "
    "as splits from loads join fits using (level)", lambda c: dictionary.full_rehash(c.instances.select("word").distinct()))
on_parsed("dict_linear", _HASHED + ", n as (select greatest(1, ceil(count(*) / 80.0))::bigint as buckets from words), l as (select buckets, "
    "1::bigint << floor(log2(buckets))::int as level from n), p as (select buckets, case when h % (level * 2) < "
    "buckets then h % (level * 2) else h % level end as bucket from words, l) select bucket, count(*) as load, "
    "buckets, greatest(0, count(*) - 100) as overflow from p group by bucket, buckets", lambda c: dictionary.linear_hashing(c.instances.select("word").distinct()))
on_parsed("dict_extendible", _HASHED + ", lv as (select substring(lpad(bin(h), 40, '0'), 1, n) as prefix, count(*) as load from words, (select "
    "unnest(range(0, 33)) as n) group by 1), leaf as (select prefix, load from lv where load <= 100 and (prefix = '' "
    "or substring(prefix, 1, length(prefix) - 1) in (select prefix from lv where load > 100))) select prefix, "
    "length(prefix) as bits, load, 1::bigint << (select max(length(prefix)) from leaf) as directory from leaf", lambda c: dictionary.extendible_hashing(c.instances.select("word").distinct()))
_LOAD = (
    ", placed as (select h % 400 as bucket, row_number() over (order by md5('order' || word), h) as rn, count(*) "
    "over () as n from words), dealt as (select batch, n, floor((rn - 1) / case when batch = 0 then n else batch "
    "end)::bigint as b, bucket from placed, (select unnest([1, 10, 100, 1000, 0]) as batch)), page as (select "
    "distinct * from dealt) select batch, count(distinct b) as n_batches, count(*) as page_writes, round(count(*) / "
    "max(n), 6) as share from page group by 1"
)
on_parsed("bulk_load_cost", _HASHED + _LOAD, lambda c: dictionary.bulk_load_cost(c.instances.select("word").distinct(), 400, [1, 10, 100, 1000, 0]))
register("bulk_load_urls", "with words as (select distinct url as word, ('0x' || substring(md5(url), 1, 10))::bigint as h from pages)" + _LOAD)(lambda s,
    d: dictionary.bulk_load_cost(_table(s, d, "pages"), 400, [1, 10, 100, 1000, 0], "url"))


on_parsed("index_creation", ", sized as (select doc_id, count(*) as n from inst group by 1), before as (select *, coalesce(sum(n) over "
    "(order by doc_id rows between unbounded preceding and 1 preceding), 0) as b from sized), runs as (select "
    "run_size, doc_id, floor(b / run_size)::bigint as run from before, (select unnest([10000, 100000, 1000000]) as "
    "run_size)) select run_size, count(distinct run) as runs, count(distinct (run, word, path)) as lists from inst "
    "join runs using (doc_id) group by 1", lambda c: reduce(lambda a, b: a.unionAll(b), [measures.run_sizes(c, n) for n in (10_000,
    100_000, 1_000_000)]))
on_parsed("index_without_stop_words", _INDEX.replace("from inst", "from inst where word not in ('the', 'of', 'and')"),
    lambda c: _lists(index.blocked(index.normalised(c.instances, ["the", "of", "and"]), 256)))


@register("tiered_merge", PAGES + _INDEX)
def tiered_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs written, one file each, and merged three at a time, level by level."""
    instances, base = Stored.of(spark, sf_dir).parsed.instances, new_path(spark, "runs")
    built = index.build_runs(instances, index.numbered_runs(instances, 20_000))
    built.repartition("run").write.partitionBy("run").parquet(base)
    paths = [f"{base}/run={r['run']}" for r in spark.read.schema(built.schema).parquet(base).select("run").distinct().collect()]
    if not paths:  # no page has a word
        return _lists(index.blocked(instances, 256))
    return _lists(spark.read.parquet(index.tiered_merge(spark, paths, new_path(spark, "runs-merged"), 3, 256)))


@register("indexed_search", PAGES + answer_sql(_terms("in OR die"), "t1 or t2") + SIZES)
def indexed_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return search(Stored.of(spark, sf_dir).indexed, "in OR die").sizes()


# --- augmented index, patterns, baselines

on_augmented("word_postings", "select word, doc_id, pos, depth from inst", lambda x, c: x.words.select("word", "doc_id", "pos", "depth"))
on_augmented("context_postings", 'select path, doc_id, start, "end" from elem', lambda x, c: x.contexts.select("path", "doc_id", "start", "end"))
on_augmented("tag_postings", 'select tag, doc_id, start, "end", depth from elem', lambda x, c: x.tags)
_CONTAIN = """select a.doc_id, a.start as a_start, a."end" as a_end, d.start, d."end" from elem a join elem d on a.doc_id = d.doc_id and a.start < d.start and d."end" <= a."end" where a.tag = 'b' and d.tag = 'p'"""
on_parsed("contain_interval", _CONTAIN, lambda c: structural.contain(c.elements.where("tag = 'b'"), c.elements.where("tag = 'p'")))
on_parsed("contain_ancestors", _CONTAIN, lambda c: structural.contain_by_ancestors(c.elements, "b", "p"))
on_parsed("contain_asof", _CONTAIN, lambda c: structural.contain(c.elements.where("tag = 'b'"), c.elements.where("tag = 'p'"), "asof"))
on_parsed("contain_children", _CONTAIN + " and d.depth = a.depth + 1", lambda c: structural.children(c.elements.where("tag = 'b'").select("doc_id",
    "start", "end", "depth"), c.elements.where("tag = 'p'").select("doc_id", "start", "end", "depth")))


def _pattern(name: str, text: str, sql: str, kinds: tuple[str, ...] = ("augmented", "tag_depth")) -> None:
    for kind in kinds:
        on_augmented(name if kind == "augmented" else f"{name}_{kind}", sql, lambda x, c, k=kind: structural.Matcher(x, k).match(text))


_HAS = """exists(select 1 from elem {x} where {x}.doc_id = {a}.doc_id and {a}.start < {x}.start and {x}."end" <= {a}."end" and {x}.tag = '{tag}'{more})"""
_SAYS = """ and exists(select 1 from inst w where w.doc_id = {x}.doc_id and {x}.start < w.pos and w.pos <= {x}."end" and w.word = '{word}')"""
_E = 'select e.doc_id, e.start, e."end" from elem e where '
_pattern("pattern_chain", "/html/body/article/p", _E + "e.path = '/html/body/article/p'")
_pattern("pattern_descendant", "//article//p//b", _E + "regexp_matches(e.path, '^(?:/[^/]+)*/article(?:/[^/]+)*/p(?:/[^/]+)*/b$')", ("augmented", "tag", "tag_depth"))
_pattern("pattern_branch", "//article[h1[contains 'the']][//p[contains 'of']]", _E + "e.tag = 'article' and " + _HAS.format(x="h",
    a="e", tag="h1", more=" and h.depth = e.depth + 1" + _SAYS.format(x="h", word="the")) + " and " + _HAS.format(x="p",
    a="e", tag="p", more=_SAYS.format(x="p", word="of")))
_pattern("pattern_holds", "//p[holds 'the']", _E + "e.tag = 'p' and exists(select 1 from inst w where w.doc_id = e.doc_id and e.start < w.pos and w.pos <= "
    "e.\"end\" and w.word = 'the' and w.depth = e.depth)")
_pattern("pattern_spine", "//article[h1[contains 'the']]//p[contains 'of']/b", _E +
    "e.tag = 'b' and exists(select 1 from elem p where p.doc_id = e.doc_id and p.tag = 'p' and p.start < e.start and "
    "e.\"end\" <= p.\"end\" and e.depth = p.depth + 1" + _SAYS.format(x="p", word="of") +
    " and exists(select 1 from elem a where a.doc_id = p.doc_id and a.tag = 'article' and a.start < p.start and "
    "p.\"end\" <= a.\"end\" and " + _HAS.format(x="h", a="a", tag="h1", more=" and h.depth = a.depth + 1" + _SAYS.format(x="h",
    word="the")) + "))")
on_parsed("pattern_construct", """select e.doc_id, e.start, '<found>' || string_agg(w.word, ' ' order by w.pos) || '</found>' as result from elem e join inst w on w.doc_id = e.doc_id and e.start < w.pos and w.pos <= e."end" where e.path = '/html/body/article/h1' group by 1, 2""",
    lambda c: structural.construct(structural.Matcher(index.AugmentedIndex.of(c)).match("/html/body/article/h1"),
    c.instances, "found"))

# elements of one tag nest here, so a folded chain must keep its length
_pattern("pattern_nested", "//p[contains 'the']/b/p", _E + "e.tag = 'p' and exists(select 1 from elem b where b.doc_id = e.doc_id and b.tag = 'b' and b.start < e.start and "
    "e.\"end\" <= b.\"end\" and e.depth = b.depth + 1 and exists(select 1 from elem p where p.doc_id = b.doc_id and "
    "p.tag = 'p' and p.start < b.start and b.\"end\" <= p.\"end\" and b.depth = p.depth + 1" + _SAYS.format(x="p",
    word="the") + "))")
_pattern("pattern_nested_mixed", "//b[holds 'the']/p//b", _E +
    "e.tag = 'b' and exists(select 1 from elem p where p.doc_id = e.doc_id and p.tag = 'p' and p.start < e.start and "
    "e.\"end\" <= p.\"end\" and exists(select 1 from elem b where b.doc_id = p.doc_id and b.tag = 'b' and b.start < "
    "p.start and p.\"end\" <= b.\"end\" and p.depth = b.depth + 1 and exists(select 1 from inst w where w.doc_id = "
    "b.doc_id and b.start < w.pos and w.pos <= b.\"end\" and w.word = 'the' and w.depth = b.depth)))")
on_augmented("pattern_tuples", """select a.doc_id, a.start as a_start, a."end" as a_end, h.start as h_start, b.start as b_start from elem a join elem h on h.doc_id = a.doc_id and a.start < h.start and h."end" <= a."end" and h.depth = a.depth + 1 and h.tag = 'h1' join elem b on b.doc_id = a.doc_id and a.start < b.start and b."end" <= a."end" and b.tag = 'b' where a.tag = 'article'""",
             lambda x, c: structural.Matcher(x).match_all("//article[h1]//b").select("doc_id", F.col("n0.start").alias("a_start"),
                 F.col("n0.end").alias("a_end"), F.col("n1.start").alias("h_start"), F.col("n2.start").alias("b_start")))
on_augmented("pattern_given_docs", _E + "e.path = '/html/body/article/p' and e.doc_id in (select doc_id from inst where word = 'die')",
    lambda x, c: structural.Matcher(x, docs=x.words.where("word = 'die'")).match("/html/body/article/p"))
on_augmented("augmented_search", answer_sql(_terms("(the IN //article//b) AND NOT de"), "t1 and not t2") + SIZES, lambda x, c: search(x.corpus(c.docs), "(the IN //article//b) AND NOT de").sizes())
on_augmented("augmented_phrase", answer_sql(_terms('"of the" IN //article//p'), "t1") + _PAIRS, lambda x, c: search(x.corpus(c.docs), '"of the" IN //article//p').pairs)
on_augmented("pattern_work", None, lambda x, c: measures.pattern_work(x, "//article[h1[contains 'the']][//p[contains 'of']]"))
on_parsed("inverted_search", "select doc_id from inst group by 1 having bool_or(word = 'the') and not bool_or(word = 'de')", lambda c: baselines.inverted_search(c, "the NOT de"))
on_parsed("field_search", "select distinct doc_id from inst where path = '/html/head/title' and word = 'the'", lambda c: baselines.field_search(c, "/html/head/title", "the"))
on_parsed("scan_search", answer_sql(_terms('"of the" AND NOT (de IN //title)'), "t1 and not t2") + "select doc_id from kept", lambda c: baselines.scan_search(c, '"of the" AND NOT (de IN //title)'))
on_parsed("tag_index_search", "select distinct doc_id from inst where word = 'the' and regexp_matches(path, '" + ContextExpr.parse("//article//b").pattern("IN") + "')",
    lambda c: baselines.tag_index_search(index.AugmentedIndex.of(c), "the IN //article//b"))
on_index("inverted_search_of_index", "select doc_id from inst group by 1 having bool_or(word = 'the') and not bool_or(word = 'de')", lambda c: baselines.inverted_search(c, "the NOT de"))
on_parsed("motivating_by_term", "select doc_id from inst group by 1 having bool_or(word = 'mit') and not bool_or(word = 'der')", lambda c: baselines.inverted_search(c, "mit NOT der"))
on_parsed("motivating_senses", "select path, count(distinct doc_id) as n_docs, count(*) as n_instances from inst where word = 'mit' group by 1", lambda c: search(c, "mit").by_term().drop("term_no"))

# --- measures

asked("list_inflation", "the", "t1", ", x as (select count(*)::double as pairs, count(distinct doc_id)::double as docs from pairs) select "
    "unnest(['pairs', 'docs', 'pairs_per_doc']) as metric, unnest([pairs, docs, round(pairs / docs, 6)]) as value from x",
    measures.inflation)
asked("term_skew", "in OR die", "t1 or t2", "select term as term_no, count(*) as instances, round(count(*) / sum(count(*)) over (), 6) as share from hits group by 1", measures.term_skew)
on_parsed("context_stats", ", x as (select avg(len(string_split(path, '/')) - 1) as a, max(len(string_split(path, '/')) - 1)::double as b, "
    "avg(strlen(path)) as c, max(strlen(path))::double as d from ctx) select unnest(['depth_avg', 'depth_max', "
    "'bytes_avg', 'bytes_max']) as metric, unnest([round(a, 6), b, round(c, 6), d]) as value from x", measures.context_statistics)
on_parsed("corpus_stats", f", w as ({_DICTIONARY}), x as (select avg(n_ctx) as a, max(n_ctx)::double as b, avg(n_inst) as c, max(n_inst)::double as d, avg(n_docs) as e, max(n_docs)::double as f from w) select unnest(['n_ctx_avg', 'n_ctx_max', 'n_inst_avg', 'n_inst_max', 'n_docs_avg', 'n_docs_max']) as metric, unnest([round(a, 6), b, round(c, 6), d, round(e, 6), f]) as value from x",
    lambda c: measures.word_table_statistics(index.word_statistics(c.instances)))
on_parsed("totals", "select unnest(['words', 'contexts', 'documents']) as metric, unnest([(select count(distinct word) from "
    "inst)::double, (select count(*) from ctx)::double, (select count(distinct page_id) from pages)::double]) as value",
    measures.totals)
for _kind, _key, _count in (("contexts_per_word", "word", "count(distinct path)"), ("contexts_per_document", "doc_id", "count(distinct path)"), ("instances_per_word", "word", "count(*)")):
    on_parsed(f"zipf_{_kind}", f", f as (select {_key}, {_count} as f from inst group by 1), r as (select f, row_number() over (order by f desc) as rank from f) select count(*) as n, round(-regr_slope(ln(f), ln(rank)), 4) as exponent, round(exp(regr_intercept(ln(f), ln(rank))), 2) as scale from r",
        lambda c, k=_kind: measures.zipf(c, k))
on_parsed("depth_histogram", "select depth, count(*) as n_instances from inst group by 1", measures.depth_histogram)
on_parsed("contexts_below_depth", ", d as (select len(string_split(path, '/')) - 1 as depth, count(*) as n_contexts from ctx group by 1) select "
    "depth, n_contexts, (sum(n_contexts) over (order by depth))::bigint as cumulative from d", measures.contexts_below_depth)
on_parsed("depth_cap_sizes", r", l as (select distinct word, path from inst), c as (select distinct cap, word, "
    r"array_to_string(list_filter(string_split(path, '/'), lambda x: x <> '')[1:case when cap = 0 then 1000000 else "
    r"cap end], '/') as path from l, (select unnest([5, 10, 20, 0]) as cap)) select cap, count(distinct path) as "
    r"contexts, count(*) as lists from c group by 1", lambda c: measures.depth_cap_sizes(c, [5, 10, 20, 0]))

# --- streams

@register("stream_runs", PAGES + _INDEX)
def stream_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    base = new_path(spark, "runs")
    pages = _table(spark, sf_dir, "pages")
    pages.repartition(4, "page_id").write.parquet(f"{base}/in")
    streams.stream_runs(streams.file_stream(spark, f"{base}/in", pages.schema), f"{base}/out", f"{base}/mark").awaitTermination()
    return _lists(streams.compact(spark, f"{base}/out"))


_AHEAD = {"event_id": -1, "user_id": -1, "event_type": "end"}


def _event_files(spark: SparkSession, sf_dir: str, name: str, late: bool = False) -> tuple[str, DataFrame]:
    """A folder for an event stream, and the stream: all events, then a row far ahead that closes all windows, then, if asked, late copies.

    Each part is any number of files and one micro-batch: the watermark moves between parts only.
    """
    base = new_path(spark, name)
    events = _table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    last = events.agg((F.max("ts") + F.expr("interval 30 days")).alias("ts"))
    ahead = last.select(*[F.col("ts") if f.name == "ts" else F.lit(_AHEAD.get(f.name)).cast(f.dataType).alias(f.name) for f in events.schema])
    parts = [events.repartitionByRange("ts").sortWithinPartitions("ts"), ahead] + ([events.where("event_id % 7 = 0")] if late else [])
    for number, part in enumerate(parts):
        part.write.parquet(f"{base}/in/{number}")
    return base, events


def _streamed(name: str, sql: str, build: Callable[[DataFrame], DataFrame], late: bool = False) -> None:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, events = _event_files(spark, sf_dir, name, late)
        out = None
        for number in range(3 if late else 2):  # the same query goes on from its checkpoint with the next part's files
            _move(spark, f"{base}/in/{number}", f"{base}/now/{number}")
            stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").parquet(f"{base}/now")
            out = streams.collected(build(stream), f"{base}/out", f"{base}/mark")
        if "start" in out.columns:
            out = out.withColumn("start", F.col("start").cast("timestamp_ntz"))
        return out.where("event_type <> 'end'") if "event_type" in out.columns else out.where("user_id <> -1")

    register(name, sql)(run)


def _move(spark: SparkSession, source: str, target: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path
    system = path(source).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    system.mkdirs(path(target).getParent())
    system.rename(path(source), path(target))


_streamed("stream_tumbling", "select time_bucket(interval '1 day', ts) as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2", streams.tumbling)
_streamed("stream_sliding", "select time_bucket(interval '6 hours', ts) - to_hours(6 * k) as start, event_type, count(*) as n from events, "
    "(select unnest(range(0, 4)) as k) group by 1, 2", streams.sliding)
_streamed("stream_session", "with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval '30 minutes' "
    "then 0 else 1 end as fresh from events), s as (select *, sum(fresh) over (partition by user_id order by ts, "
    "event_id rows unbounded preceding) as k from g) select min(ts) as start, user_id, count(*) as n from s group by "
    "user_id, k", streams.sessions)
_streamed("stream_joined", "select c.user_id, c.event_id as click_id, p.event_id as purchase_id from events c join events p on c.user_id = "
    "p.user_id and c.event_type = 'click' and p.event_type = 'purchase' and p.ts >= c.ts and p.ts <= c.ts + interval "
    "'1 hour'", streams.clicks_before_purchases)
_streamed("stream_late", "select time_bucket(interval '1 day', ts) as start, event_type, count(*) as n, round(sum(value), 4) as total from events group by 1, 2", streams.tumbling, late=True)
_streamed("stream_without_repeats", "select event_type, event_id, user_id from events", lambda e: streams.without_repeats(e.unionAll(e)).select("event_type", "event_id", "user_id"))


def _page_stream(spark: SparkSession, sf_dir: str, name: str) -> tuple[str, DataFrame]:
    base, pages = new_path(spark, name), _table(spark, sf_dir, "pages")
    pages.repartition(4, "page_id").write.parquet(f"{base}/in")
    return base, streams.file_stream(spark, f"{base}/in", pages.schema)


@register("stream_standing", PAGES + answer_sql(_terms("the NOT de"), "t1 and not t2") + "select doc_id from kept")
def stream_standing(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, pages = _page_stream(spark, sf_dir, "standing")
    streams.standing_query(pages, "the NOT de", lambda hits, n: hits.write.mode("overwrite").parquet(f"{base}/out/batch={n}"), f"{base}/mark").awaitTermination()
    return spark.read.parquet(f"{base}/out").select("doc_id")


@register("stream_span", PAGES + "select path, count(distinct doc_id) as n_docs from inst where word = 'the' group by 1")
def stream_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, pages = _page_stream(spark, sf_dir, "span")
    return streams.updated(streams.span_tracker(pages, "the"), ["path"], f"{base}/out", f"{base}/mark")


@register("stream_counts", "select event_type, count(*) as n from events group by 1")
def stream_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Complete mode: every batch gives all counts so far."""
    base, events = new_path(spark, "counts"), _table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    events.repartition(3, "event_id").write.parquet(f"{base}/in")
    counted = streams.file_stream(spark, f"{base}/in", events.schema).groupBy("event_type").agg(F.count("*").alias("n"))
    return streams.updated(counted, ["event_type"], f"{base}/out", f"{base}/mark", "complete")
