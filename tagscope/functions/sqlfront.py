"""Search from SQL: views of a corpus, functions on contexts, and table functions.

    select * from ctx_search(table(select * from instances where word in ('the', 'de')) partition by (doc_id), 'the NOT de')
    select p.* from pages, lateral parse_html(html) p
"""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.functions import PandasUDFType

from tagscope.functions.contexts import ContextExpr
from tagscope.functions.markup import parse
from tagscope.plans.query import holds, normalized, parse_query, terms_of
from tagscope.sources.corpora import Corpus


class ParseHtml:
    """(word, path, pos, depth) of each word instance of a text."""

    def eval(self, text: str):
        found = parse(text or "", attributes=False)
        for word, element, pos in found.words:
            _, path, _, depth, *_ = found.elements[element]
            yield word, path, pos, depth


class CtxSearch:
    """(doc_id, path): contexts of the terms of a boolean query, for each document (a partition of instances) that answers it.

    A document of which no instance is passed in is not seen, so a query that holds of
    documents without any term needs all instances.
    """

    def __init__(self):
        self.doc, self.query, self.at = None, None, {}

    def eval(self, row, query: str):
        if self.query is None:
            self.doc, self.query = row["doc_id"], normalized(parse_query(query))
            self.words = {w for t in terms_of(self.query) for w in t.words}
        if row["word"] in self.words:
            self.at.setdefault((row["path"], row["pos"]), row["word"])

    def terminate(self):
        if self.query is None:
            return
        hits: dict = {}
        for term in terms_of(self.query):
            patterns = [expr.pattern(mode) for mode, expr in term.limits]
            for path, pos in self.at:
                if all(self.at.get((path, pos + k)) == w for k, w in enumerate(term.words)) and all(re.match(p, path) for p in patterns):
                    hits.setdefault(term, set()).add(path)
        if holds(self.query, set(hits)):
            for path in sorted({p for paths in hits.values() for p in paths}):
                yield self.doc, path


def register_sql(spark: SparkSession, corpus: Corpus, index: DataFrame | None = None) -> None:
    """Views docs, elements, instances, contexts (and context_index), functions ctx_matches, parse_html and ctx_search."""
    views = {"docs": corpus.docs, "elements": corpus.elements, "instances": corpus.instances, "contexts": corpus.contexts}
    for name, frame in views.items() if index is None else (views | {"context_index": index}).items():
        frame.createOrReplaceTempView(name)
    step = r"regexp_replace(regexp_replace(regexp_replace(expr, '[.]', '[.]'), '//', '\u0001'), '\u0001', '(?:/[^/]+)*/')"
    spark.sql(f"create or replace temporary function ctx_matches(path string, expr string, mode string) returns boolean return path rlike concat('^', {step}, case mode when 'IN' then '(?:/[^/]+)*' else '' end, '$')")
    spark.udtf.register("parse_html", F.udtf(ParseHtml, returnType="word string, path string, pos int, depth int"))
    spark.udtf.register("ctx_search", F.udtf(CtxSearch, returnType="doc_id long, path string"))


def _merged(paths: pd.Series) -> list[str]:
    found: set[str] = set()
    for value in paths.dropna():
        found.update([value] if isinstance(value, str) else value)
    return sorted(found)


def merge_spans(paths: str) -> Column:
    """The distinct contexts of a group, sorted: an aggregate over a column of contexts or of spans."""
    return F.pandas_udf(_merged, "array<string>", PandasUDFType.GROUPED_AGG)(paths)


def context_matches(path, expr: str, mode: str = "DIN"):
    """Whether a context is admitted by an expression, as a column."""
    return ContextExpr.parse(expr).matches(path, mode)
