"""Anchoring a span at a tag, and sessions of exploration."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tagscope.functions.contexts import ContextExpr, anchor_places, path_of, tags_of
from tagscope.operators import search, tree
from tagscope.plans.query import Query, normalized, parse_query, spelled, terms_of
from tagscope.sources.corpora import Corpus


def anchor(span: DataFrame, tag: str, occurrence: str = "first") -> DataFrame:
    """(path, at, outer, inner) of the contexts that hold the tag, split there.

    ``outer`` ends in the tag, ``inner`` begins below it and may be empty. A tag that
    occurs more than once splits at its first or last place, or at each (a row each).
    """
    tags = tags_of(F.col("path"))
    rows = span.select("path", tags.alias("tags"), F.explode(anchor_places(tags, tag, occurrence)).alias("at"))
    inner = F.when(F.col("at") < F.size("tags"), path_of(F.slice("tags", F.col("at") + 1, F.size("tags")))).otherwise("")
    return rows.select("path", "at", path_of(F.slice("tags", F.lit(1), F.col("at"))).alias("outer"), inner.alias("inner"))


def outer_tree(anchored: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """The tree above the anchor: contexts read from the anchor to the root, labels put right again."""
    turned = anchored.select("path", path_of(F.reverse(tags_of(F.col("outer")))).alias("turned"))
    own = None if pairs is None else pairs.join(turned, "path").select("doc_id", F.col("turned").alias("path")).distinct()
    made = tree.context_tree(turned.select(F.col("turned").alias("path")).distinct(), own)
    return made.withColumn("label", F.when(F.col("label") == "", "").otherwise(path_of(F.reverse(tags_of(F.col("label"))))))


def inner_tree(anchored: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """The tree below the anchor."""
    inside = anchored.where("inner <> ''").select("path", F.col("inner").alias("below"))
    own = None if pairs is None else pairs.join(inside, "path").select("doc_id", F.col("below").alias("path")).distinct()
    return tree.context_tree(inside.select(F.col("below").alias("path")).distinct(), own)


def anchored_tree(span: DataFrame, tag: str, occurrence: str = "first", pairs: DataFrame | None = None) -> DataFrame:
    """Both trees and the anchor between them: side is outer, root or inner."""
    split = anchor(span, tag, occurrence)
    columns = ["side", "preorder", "depth", "label", "n_contexts"] + (["n_docs"] if pairs is not None else [])
    root = split.agg(F.countDistinct("path").alias("n_contexts")).select(F.lit("root").alias("side"), F.lit(0).alias("preorder"), F.lit(0).alias("depth"), F.lit(f"/{tag}").alias("label"), "n_contexts")
    if pairs is not None:
        root = root.join(pairs.join(split.select("path").distinct(), "path", "left_semi").agg(F.countDistinct("doc_id").alias("n_docs")))
    sides = [t.withColumn("side", F.lit(s)).select(columns) for s, t in (("outer", outer_tree(split, pairs)), ("inner", inner_tree(split, pairs)))]
    return sides[0].unionByName(root.select(columns)).unionByName(sides[1])


class Session:
    """A query and the steps after it; each step's instances are kept as Parquet under ``state``.

    An anchor's filtered span is what later steps work on. ``resume`` goes on from what
    an earlier session left under ``state``.
    """

    def __init__(self, spark: SparkSession, corpus: Corpus, state: str):
        self.spark, self.corpus, self.state = spark, corpus, state.rstrip("/")
        self.history: list[str] = []
        self._steps: list[search.Result] = []

    @classmethod
    def resume(cls, spark: SparkSession, corpus: Corpus, state: str) -> Session:
        session = cls(spark, corpus, state)
        # a row for each step
        for step in sorted(spark.read.schema("step int, what string, query string, without boolean").json(f"{session.state}/steps").collect()):
            session._place(step["what"], parse_query(step["query"]), step["step"], step["without"])
        return session

    def _place(self, what: str, query: Query, number: int, without: bool) -> search.Result:
        path = f"{self.state}/{number}"
        outside = self.spark.read.parquet(f"{path}/without") if without else None
        query = normalized(query)
        kept = search.Result(self.corpus, query, terms_of(query), self.spark.read.parquet(f"{path}/found"), outside)
        self._steps.append(kept)
        self.history.append(what)
        return kept

    def _keep(self, what: str, result: search.Result) -> search.Result:
        number = len(self._steps)
        result.found.write.mode("overwrite").parquet(f"{self.state}/{number}/found")
        if result.without_terms is not None:
            result.without_terms.write.mode("overwrite").parquet(f"{self.state}/{number}/without")
        kept = self._place(what, result.query, number, result.without_terms is not None)
        self._note()
        return kept

    def _note(self) -> None:
        """Say which steps there are; the list is replaced whole."""
        rows = [(n, what, spelled(step.query), step.without_terms is not None) for n, (what, step) in enumerate(zip(self.history, self._steps, strict=True))]
        self.spark.createDataFrame(rows, "step int, what string, query string, without boolean").coalesce(1).write.mode("overwrite").json(f"{self.state}/steps")

    @property
    def result(self) -> search.Result:
        return self._steps[-1]

    def query(self, text: str) -> search.Result:
        return self._keep(f"query {text}", search.search(self.corpus, text))

    def refine(self, which: dict[int, ContextExpr | str], mode: str = "IN") -> search.Result:
        return self._keep(f"refine {({n: str(e) for n, e in which.items()})}", search.refine(self.result, which, mode))

    def anchor(self, tag: str, occurrence: str = "first") -> DataFrame:
        spans = anchor(self.result.span, tag, occurrence).select("path").distinct()
        kept = self._keep(f"anchor {tag}", search.anchored(self.result, spans))
        return anchored_tree(kept.span, tag, occurrence, kept.pairs)

    def tree(self) -> DataFrame:
        return tree.context_tree(self.result.span, self.result.pairs)

    def expand(self, prefix: str) -> DataFrame:
        return tree.expand(self.tree(), prefix)

    def documents(self, prefix: str) -> DataFrame:
        return tree.node_documents(self.result.pairs, prefix)

    def undo(self) -> search.Result:
        if len(self._steps) > 1:
            self._steps.pop()
            self.history.pop()
            self._note()
        return self.result
