"""Evaluation of boolean context queries.

One pruned scan finds the instances of all words; the contexts of each term are
matched on the dictionary of contexts and joined by id; a bit mask of the terms
present, taken over each document, decides the query for documents and carries
their contexts along with a single exchange.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tagscope.functions.contexts import ContextExpr
from tagscope.plans.query import And, Not, Or, Query, Term, holds, normalized, parse_query, predicate, refined, terms_of
from tagscope.sources.corpora import Corpus

#: Terms in one mask column.
BITS = 62


def resolve(contexts: DataFrame, expr: ContextExpr, mode: str = "DIN") -> DataFrame:
    """The contexts that an expression admits."""
    return contexts.where(expr.matches(F.col("path"), mode))


def _admits(term: Term) -> Column:
    return reduce(lambda a, b: a & b, [expr.matches(F.col("path"), mode) for mode, expr in term.limits], F.lit(True))


def interesting(instances: DataFrame, terms: list[Term]) -> DataFrame:
    """(term_no, doc_id, path, pos) of each instance of a term; a phrase stands at its first word."""
    words = sorted({w for t in terms for w in t.words})
    if not words:
        return instances.select(F.lit(0).alias("term_no"), "doc_id", "path", "pos").where("false")
    found = instances.where(F.col("word").isin(words)).select("doc_id", "word", "path", "pos")
    if any(t.limits for t in terms):
        # expressions meet each context once, not each instance
        flags = [F.struct(_admits(t).alias("ok")).alias(f"ok{n}") for n, t in enumerate(terms, 1) if t.limits]
        admitted = found.select("path").distinct().select(F.col("path").alias("_path"), *flags)
        found = found.join(admitted, F.col("path") == F.col("_path"))
    slots = []
    for n, term in enumerate(terms, 1):
        for k, word in enumerate(term.words):
            test = F.col("word") == word
            slots.append(F.when(test & F.col(f"ok{n}.ok") if term.limits else test, F.struct(F.lit(n).alias("term_no"), F.lit(k).alias("slot"))))
    hits = found.select("doc_id", "path", "pos", F.explode(F.filter(F.array(*slots), lambda s: s.isNotNull())).alias("s"))
    placed = hits.select("s.term_no", "doc_id", "path", (F.col("pos") - F.col("s.slot")).alias("pos"), "s.slot")
    lengths = {n: len(t.words) for n, t in enumerate(terms, 1)}
    long = [n for n, size in lengths.items() if size > 1]
    if not long:
        return placed.drop("slot")
    single = placed.where(~F.col("term_no").isin(long)).drop("slot")
    size = F.coalesce(*[F.when(F.col("term_no") == n, lengths[n]) for n in long])
    phrases = placed.where(F.col("term_no").isin(long)).groupBy("term_no", "doc_id", "path", "pos").agg(F.count("*").alias("n")).where(F.col("n") == size).drop("n")
    return single.unionByName(phrases)


def with_masks(found: DataFrame, terms: list[Term]) -> tuple[DataFrame, list[str]]:
    """Adds, for each document, bit masks of the terms that it has."""
    over = Window.partitionBy("doc_id")
    columns = {}
    for k in range(0, max(1, len(terms)), BITS):
        bit = F.when((F.col("term_no") > k) & (F.col("term_no") <= k + BITS), F.expr(f"shiftleft(1L, term_no - {k + 1})")).otherwise(F.lit(0).cast("long"))
        columns[f"_m{k // BITS}"] = F.bit_or(bit).over(over)
    return found.withColumns(columns), list(columns)


def _has(terms: list[Term]):
    number = {t: n for n, t in enumerate(terms)}
    return lambda t: F.col(f"_m{number[t] // BITS}").bitwiseAND(F.lit(1 << number[t] % BITS).cast("long")) != 0


@dataclass(frozen=True)
class Result:
    """A query's answer as lazy tables.

    ``found`` has every interesting instance of every term (term_no, doc_id, path, pos),
    also of documents that the query rejects, whose rows are not ``kept``: a refinement
    may let them in. Rows that an anchor takes out of the span are not ``shown``.
    """

    corpus: Corpus
    query: Query
    terms: list[Term]
    found: DataFrame
    without_terms: DataFrame | None = None

    @cached_property
    def interesting(self) -> DataFrame:
        """(term_no, doc_id, path, pos) in the documents of the answer."""
        return self.found.where("kept and shown").drop("kept", "shown")

    @cached_property
    def pairs(self) -> DataFrame:
        """(doc_id, path): contexts of the query's terms in the documents of the answer."""
        return self.interesting.select("doc_id", "path").distinct()

    @cached_property
    def docs(self) -> DataFrame:
        own = self.interesting.select("doc_id").distinct()
        return own if self.without_terms is None else own.union(self.without_terms)

    @cached_property
    def span(self) -> DataFrame:
        return self.pairs.select("path").distinct()

    def by_term(self) -> DataFrame:
        """(term_no, path, n_docs, n_instances)."""
        return self.interesting.groupBy("term_no", "path").agg(F.countDistinct("doc_id").alias("n_docs"), F.count("*").alias("n_instances"))

    def sizes(self) -> DataFrame:
        """One row: span, pairs, docs, instances; counted over pairs, which are far fewer than instances."""
        pairs = self.interesting.groupBy("doc_id", "path").agg(F.count("*").alias("n"))
        counted = pairs.agg(F.countDistinct("path").alias("span"), F.count("*").alias("pairs"), F.countDistinct("doc_id").alias("docs"), F.coalesce(F.sum("n"), F.lit(0)).alias("instances"))
        if self.without_terms is None:
            return counted
        more = self.without_terms.agg(F.count("*").alias("more"))
        return counted.join(more).select("span", "pairs", (F.col("docs") + F.col("more")).alias("docs"), "instances")


def answer(corpus: Corpus, query: Query, found: DataFrame, terms: list[Term]) -> Result:
    """Combine interesting instances by the query's boolean structure: the mask plan."""
    if "shown" not in found.columns:
        found = found.withColumn("shown", F.lit(True))
    masked, columns = with_masks(found, terms)
    told = masked.withColumn("kept", predicate(query, _has(terms))).drop(*columns)
    outside = corpus.docs.select("doc_id").distinct().join(found, "doc_id", "left_anti") if holds(query, set()) else None
    return Result(corpus, query, terms, told.select("term_no", "doc_id", "path", "pos", "shown", "kept"), outside)


def search(corpus: Corpus, query: Query | str, plan: str = "mask") -> Result:
    """Evaluate a query; plans ``setops`` and ``joins`` give the same answer by other means."""
    query = normalized(parse_query(query) if isinstance(query, str) else query)
    terms = terms_of(query)
    found = interesting(corpus.instances, terms)
    if plan == "mask":
        return answer(corpus, query, found, terms)
    number = {t: n for n, t in enumerate(terms, 1)}
    everything = corpus.docs.select("doc_id").distinct()

    def doc_set(q: Query) -> DataFrame:
        if isinstance(q, Term):
            return found.where(F.col("term_no") == number[q]).select("doc_id").distinct()
        if isinstance(q, Not):
            whole, own = everything, doc_set(q.part)
            return whole.subtract(own) if plan == "setops" else whole.join(own, "doc_id", "left_anti")
        if isinstance(q, Or):
            return reduce(lambda a, b: a.union(b), map(doc_set, q.parts)).distinct()
        plus, minus = [p for p in q.parts if not isinstance(p, Not)], [p.part for p in q.parts if isinstance(p, Not)]
        out = reduce(lambda a, b: a.intersect(b) if plan == "setops" else a.join(b, "doc_id", "left_semi"), map(doc_set, plus)) if plus else everything
        for p in minus:
            out = out.subtract(doc_set(p)) if plan == "setops" else out.join(doc_set(p), "doc_id", "left_anti")
        return out

    if plan not in ("setops", "joins"):
        raise ValueError(f"plan {plan!r}: mask, setops or joins")
    docs = doc_set(query)
    told = found.join(docs.withColumn("_in", F.lit(True)), "doc_id", "left").select("term_no", "doc_id", "path", "pos", F.lit(True).alias("shown"), F.col("_in").isNotNull().alias("kept"))
    return Result(corpus, query, terms, told, docs.join(found, "doc_id", "left_anti") if holds(query, set()) else None)


def refine(result: Result, which: dict[int, ContextExpr | str], mode: str = "IN") -> Result:
    """Limit terms, counted from 1, to contexts, which equals asking the limited query anew.

    Works on the instances found before, not on the index: those of the limited terms are
    filtered, in all documents that have a term, and the documents are decided again.
    """
    limits = {n: ContextExpr.parse(e) if isinstance(e, str) else e for n, e in which.items()}
    admit = F.lit(True)
    for n, expr in limits.items():
        admit = admit & ((F.col("term_no") != n) | expr.matches(F.col("path"), mode))
    contexts = result.found.select("term_no", "path").distinct().where(admit)
    found = result.found.drop("kept").join(contexts, ["term_no", "path"], "left_semi")
    query = refined(result.query, limits, mode)
    return answer(result.corpus, query, found.select("term_no", "doc_id", "path", "pos", "shown"), terms_of(query))


def anchored(result: Result, paths: DataFrame) -> Result:
    """The answer with its span limited to ``paths`` (path); its documents are those that have a context left."""
    inside = paths.select(F.col("path").alias("_path"), F.lit(True).alias("_in"))
    held = result.found.join(inside, F.col("path") == F.col("_path"), "left").withColumn("shown", F.col("shown") & F.col("_in").isNotNull())
    return Result(result.corpus, result.query, result.terms, held.select("term_no", "doc_id", "path", "pos", "shown", "kept"))


__all__ = ["And", "Not", "Or", "Result", "anchored", "answer", "interesting", "refine", "resolve", "search"]
