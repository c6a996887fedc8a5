"""What the context methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tagscope.functions.contexts import ContextExpr
from tagscope.operators.index import AugmentedIndex
from tagscope.operators.structural import UnsupportedEdge
from tagscope.plans.query import Query, Term, normalized, parse_query, predicate, terms_of
from tagscope.sources.corpora import Corpus


def inverted_search(corpus: Corpus, query: str) -> DataFrame:
    """(doc_id) by a plain inverted file of words to documents: no contexts, so no qualifiers and no phrases."""
    parsed = normalized(parse_query(query))
    terms = terms_of(parsed)
    if any(t.limits or len(t.words) > 1 for t in terms):
        raise ValueError("an inverted file of documents knows neither contexts nor positions")
    file = corpus.instances.select("word", "doc_id").distinct()
    has = {t: F.max(F.when(F.col("word") == t.words[0], True).otherwise(False)) for t in terms}
    flagged = file.where(F.col("word").isin([t.words[0] for t in terms])).groupBy("doc_id").agg(*[c.alias(f"t{n}") for n, c in enumerate(has.values())])
    number = {t: n for n, t in enumerate(terms)}
    return flagged.where(predicate(parsed, lambda t: F.col(f"t{number[t]}"))).select("doc_id")


def field_search(corpus: Corpus, field: str, word: str) -> DataFrame:
    """(doc_id) with the word in one fixed field, such as a title."""
    return corpus.instances.where((F.col("path") == field) & (F.col("word") == word)).select("doc_id").distinct()


def scan_search(corpus: Corpus, query: str) -> DataFrame:
    """(doc_id) by collecting each document's text runs: no index, no shared plan with ``search``."""
    parsed = normalized(parse_query(query))
    terms = terms_of(parsed)
    order = Window.partitionBy("doc_id").orderBy("pos")
    longest = max(len(t.words) for t in terms)
    rows = corpus.instances.select("doc_id", "path", "word", "pos", *[F.lead(F.struct("word", "pos"), k).over(order).alias(f"next{k}") for k in range(1, longest)])

    def holds(t: Term):
        test = F.col("word") == t.words[0]
        for k, w in enumerate(t.words[1:], 1):
            test = test & (F.col(f"next{k}.word") == w) & (F.col(f"next{k}.pos") == F.col("pos") + k)
        for mode, expr in t.limits:
            test = test & expr.matches(F.col("path"), mode)
        return F.max(F.coalesce(test, F.lit(False)))

    flagged = rows.groupBy("doc_id").agg(*[holds(t).alias(f"t{n}") for n, t in enumerate(terms)])
    number = {t: n for n, t in enumerate(terms)}
    full = corpus.docs.select("doc_id").distinct().join(flagged, "doc_id", "left").fillna(False)
    return full.where(predicate(parsed, lambda t: F.col(f"t{number[t]}"))).select("doc_id")


def tag_index_search(index: AugmentedIndex, query: Query | str) -> DataFrame:
    """(doc_id) by words and tags joined along every step of each expression; only ``//`` steps can be told."""
    parsed = normalized(parse_query(query) if isinstance(query, str) else query)
    terms = terms_of(parsed)
    found = None
    for n, term in enumerate(terms):
        if len(term.words) > 1:
            raise ValueError("phrases need contexts or positions of runs")
        rows = index.words.where(F.col("word") == term.words[0]).select("doc_id", F.col("pos").alias("start"), F.col("pos").alias("end"))
        for mode, expr in term.limits:
            if mode != "IN" or any(axis == "/" for axis, _ in expr.steps):
                raise UnsupportedEdge("a tag index without depths tells only IN and //")
            rows = _within_chain(index, rows, expr)
        own = rows.select("doc_id").distinct().withColumn("t", F.lit(n))
        found = own if found is None else found.union(own)
    flagged = found.groupBy("doc_id").agg(*[F.max(F.col("t") == n).alias(f"t{n}") for n in range(len(terms))])
    number = {t: n for n, t in enumerate(terms)}
    return flagged.where(predicate(parsed, lambda t: F.col(f"t{number[t]}"))).select("doc_id")


def _within_chain(index: AugmentedIndex, rows: DataFrame, expr: ContextExpr) -> DataFrame:
    outer = None
    for _, tag in expr.steps:
        own = index.tags.where(F.col("tag") == tag).select("doc_id", "start", "end")
        outer = own if outer is None else _inside(own, outer)
    return _inside(rows, outer)


def _inside(inner: DataFrame, outer: DataFrame) -> DataFrame:
    o = outer.select(F.col("doc_id").alias("a_doc"), F.col("start").alias("a_start"), F.col("end").alias("a_end"))
    return inner.join(o, (F.col("doc_id") == F.col("a_doc")) & (F.col("a_start") < F.col("start")) & (F.col("end") <= F.col("a_end")), "left_semi")
