"""Structural joins on element intervals, and tree patterns over three indexes.

An ancestor holds a descendant when ``a.start < d.start and d.end <= a.end`` in one
document; the tag index joins so along every edge, and can tell children only if
it stores depths. The augmented index knows contexts: an element's context and its
chain of ancestors name the elements that can stand above it, so an edge is an
equi-join on (doc_id, elem_id), and direct chains from the root need no join.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tagscope.functions.contexts import ContextExpr, path_of, tags_of
from tagscope.operators.index import AugmentedIndex
from tagscope.plans.pattern import PatternNode, has_direct_edges, parse_pattern


class UnsupportedEdge(ValueError):
    """A tag index without depths cannot tell a child from a descendant."""


def contain(outer: DataFrame, inner: DataFrame, method: str = "interval") -> DataFrame:
    """(doc_id, a_start, a_end, start, end): pairs of an outer and an inner interval that it holds.

    ``interval`` compares within documents. ``asof`` takes the last outer start before
    each inner one; it is right only where outer elements never nest, as those of one
    context, so outer rows must have a ``path`` and each context is swept by itself.
    """
    a = outer.select("doc_id", F.col("start").alias("a_start"), F.col("end").alias("a_end"), *(["path"] if method == "asof" else [])).distinct()
    d = inner.select("doc_id", "start", "end").distinct()
    if method == "interval":
        return a.join(d, "doc_id").where("a_start < start and end <= a_end").select("doc_id", "a_start", "a_end", "start", "end")
    if method != "asof":
        raise ValueError(f"method {method!r}: interval or asof")
    paths = a.select("doc_id", "path").distinct()
    own = F.struct("a_start", "a_end").alias("own")
    events = a.select("doc_id", "path", F.col("a_start").alias("at"), own, F.lit(None).cast("int").alias("end")).unionByName(
        d.join(paths, "doc_id").select("doc_id", "path", F.col("start").alias("at"), F.lit(None).cast("struct<a_start:int,a_end:int>").alias("own"), "end"))
    inside = Window.partitionBy("doc_id", "path").orderBy("at", F.col("own").isNotNull()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = events.withColumn("last", F.last("own", ignorenulls=True).over(inside)).where("own is null and last is not null and end <= last.a_end")
    return swept.select("doc_id", "last.a_start", "last.a_end", F.col("at").alias("start"), "end")


def contain_by_ancestors(elements: DataFrame, tag: str, inner: str) -> DataFrame:
    """The pairs of ``contain`` for two tags, by one equi-join on the ancestors' ids; the context tells which of them can have the tag."""
    tags = tags_of(F.col("path"))
    depths = F.filter(F.sequence(F.lit(1), F.size("chain") - 1), lambda k: F.get(tags, k - 1) == tag)
    below = elements.where((F.col("tag") == inner) & (F.size("chain") > 1)).select("doc_id", "start", "end", F.explode(F.transform(depths, lambda k: F.get("chain", k - 1))).alias("up"))
    above = elements.where(F.col("tag") == tag).select("doc_id", F.col("elem_id").alias("up"), F.col("start").alias("a_start"), F.col("end").alias("a_end"))
    return below.join(above, ["doc_id", "up"]).select("doc_id", "a_start", "a_end", "start", "end")


def children(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """``contain`` for direct edges, told by depth."""
    a = outer.select("doc_id", F.col("start").alias("a_start"), F.col("end").alias("a_end"), F.col("depth").alias("a_depth"))
    return a.join(inner, "doc_id").where("a_start < start and end <= a_end and depth = a_depth + 1").select("doc_id", "a_start", "a_end", "start", "end")


@dataclass
class Work:
    """What an evaluation asks for: lists read, edges joined, and the joins' inputs, whose rows ``rows_merged`` counts."""

    lists: int = 0
    edges: int = 0
    inputs: list[DataFrame] = field(default_factory=list)

    def merge(self, *sides: DataFrame) -> None:
        self.edges += 1
        self.inputs += [s.select("doc_id") for s in sides]

    def rows_merged(self) -> DataFrame:
        """One row: rows; none are merged where a look-up of contexts answers all."""
        if not self.inputs:
            return SparkSession.getActiveSession().range(1).select(F.lit(0).cast("long").alias("rows"))
        return reduce(lambda a, b: a.unionAll(b), self.inputs).agg(F.count("*").alias("rows"))


def _regex(steps: list[tuple[str, str]]) -> str:
    return ContextExpr(tuple(steps)).pattern("DIN")


def _depths_of(path: str, above: list[PatternNode], steps: list[tuple[str, str]] | None, direct: bool) -> tuple[int, ...]:
    """What ``Matcher._depths`` tells of one context."""
    tags = path.split("/")[1:]
    head, tail = re.compile(_regex(_steps(above))), re.compile(_regex(steps)) if steps else None
    last = len(tags)
    places = [last] if steps is None and direct else range(1, last + 1 if steps is None else last)
    at = lambda low, high: "/" + "/".join(tags[low:high])
    return tuple(k for k in places if tags[k - 1] == above[-1].tag and head.match(at(0, k)) and (tail is None or tail.match(at(k, last))))


def _steps(nodes: list[PatternNode]) -> list[tuple[str, str]]:
    return [(n.axis, n.tag) for n in nodes]


class Matcher:
    """Evaluates a pattern on one kind of index: augmented, tag or tag_depth; ``docs`` (doc_id) limits it to given documents."""

    def __init__(self, index: AugmentedIndex, kind: str = "augmented", docs: DataFrame | None = None):
        if kind not in ("augmented", "tag", "tag_depth"):
            raise ValueError(f"index {kind!r}: augmented, tag or tag_depth")
        self.index, self.kind, self.docs, self.work = index, kind, docs, Work()

    def _chosen(self, rows: DataFrame) -> DataFrame:
        self.work.lists += 1
        return rows if self.docs is None else rows.join(self.docs.select("doc_id").distinct(), "doc_id", "left_semi")

    # --- the augmented index: edges by ancestors' ids

    def _listed(self, chain: list[PatternNode]) -> DataFrame:
        """Elements whose context a chain from the root admits; a chain of children only is one context."""
        expr = ContextExpr(tuple(_steps(chain)))
        rows = self.index.contexts
        if expr.direct:
            rows = rows.where(F.col("path") == str(expr))
        elif self.index.listing is not None:  # the chain is matched once for each context
            rows = rows.where(F.col("path").isin([p for p in self.index.listing if re.match(expr.pattern("DIN"), p)]))
        elif self.index.stored:
            rows = rows.where(F.col("path").endswith(f"/{chain[-1].tag}")).join(self.index.paths.where(expr.matches(F.col("path"))), "path", "left_semi")
        else:
            rows = rows.where(expr.matches(F.col("path")))
        return self._chosen(rows.select("doc_id", "elem_id", "start", "end", "path", "chain"))

    def _depths(self, above: list[PatternNode], steps: list[tuple[str, str]] | None, direct: bool = False) -> Column:
        """Depths of the ancestors, in a row's context, that the chain ``above`` admits and from which ``steps`` lead to it.

        Without steps the row is a word: its own element (if direct) or any above it counts.
        """
        tags, head = tags_of(F.col("path")), _regex(_steps(above))
        last = F.size(tags)
        depths = F.sequence(F.lit(1), last) if steps is None else F.when(last > 1, F.sequence(F.lit(1), last - 1))

        def admits(k: Column) -> Column:
            ok = (F.get(tags, k - 1) == above[-1].tag) & path_of(F.slice(tags, F.lit(1), k)).rlike(head)
            if steps is None:
                return ok & (k == last) if direct else ok
            return ok & path_of(F.slice(tags, k + 1, last)).rlike(_regex(steps))

        return F.filter(depths, admits)

    def _ups(self, rows: DataFrame, above: list[PatternNode], steps: list[tuple[str, str]] | None, direct: bool = False) -> DataFrame:
        """``rows`` with the id of each ancestor of ``_depths`` in d_up, a row each."""
        depths = self._depths(above, steps, direct).alias("d_at")
        if self.index.listing is not None:  # told once for each context
            at: dict[tuple[int, ...], list[str]] = {}
            for path in self.index.listing:
                if own := _depths_of(path, above, steps, direct):
                    at.setdefault(own, []).append(path)
            cases = [F.when(F.col("path").isin(paths), F.array(*map(F.lit, own))) for own, paths in at.items()]
            told = rows.where(F.col("path").isin([p for paths in at.values() for p in paths])).select("*", F.coalesce(*cases, F.array().cast("array<int>")).alias("d_at"))
        elif self.index.stored:
            told = rows.join(self.index.paths.select("path", depths), "path")
        else:
            told = rows.select("*", depths)
        return told.select(*rows.columns, F.explode(F.transform("d_at", lambda k: F.get("chain", k - 1))).alias("d_up"))

    def _word(self, word: str) -> DataFrame:
        words = self.index.words.where(F.col("word") == word)
        if self.kind == "augmented":
            return self._chosen(words.select("doc_id", "path", "chain"))
        return self._chosen(words.select("doc_id", F.col("pos").alias("start"), F.col("pos").alias("end"), (F.col("depth") + 1).alias("depth")))

    def _having(self, outer: DataFrame, inner: DataFrame, *place) -> DataFrame:
        """The outer elements that an inner row names; ``place`` is what ``_ups`` asks for."""
        self.work.merge(outer, inner)
        named = self._ups(inner, *place).select(F.col("doc_id").alias("d_doc"), "d_up")
        return outer.join(named, (F.col("doc_id") == F.col("d_doc")) & (F.col("elem_id") == F.col("d_up")), "left_semi")

    def _under(self, inner: DataFrame, outer: DataFrame, *place) -> DataFrame:
        """The inner elements that stand under an outer one."""
        self.work.merge(outer, inner)
        named = self._ups(inner, *place)
        held = outer.select(F.col("doc_id").alias("a_doc"), F.col("elem_id").alias("a_id"))
        return named.join(held, (F.col("doc_id") == F.col("a_doc")) & (F.col("d_up") == F.col("a_id")), "left_semi").drop("d_up").dropDuplicates(["doc_id", "elem_id"])

    def _tested(self, chain: list[PatternNode], out: DataFrame | None = None, but: PatternNode | None = None) -> DataFrame:
        """Elements of the chain's last node that have what its words and branches ask for, those of the branch ``but`` apart."""
        node = chain[-1]
        out = self._listed(chain) if out is None else out
        for word, direct in node.words:
            out = self._having(out, self._word(word), chain, None, direct)
        for child in node.children:
            if child is not but:
                run = [child]
                while not run[-1].words and len(run[-1].children) == 1:  # a chain without branches is one list
                    run.append(run[-1].children[0])
                out = self._having(out, self._tested([*chain, *run]), chain, _steps(run))
        return out

    def _match_augmented(self, spine: list[PatternNode]) -> DataFrame:
        held, at = None, 0
        for k, node in enumerate(spine):
            towards = spine[k + 1] if k + 1 < len(spine) else None
            branching = bool(node.words) or any(c is not towards for c in node.children)
            if not (node.bound or branching):
                continue
            own = self._listed(spine[: k + 1])
            if held is not None:
                own = self._under(own, held, spine[: at + 1], _steps(spine[at + 1 : k + 1]))
            held, at = self._tested(spine[: k + 1], own, towards), k
        return held

    # --- the tag index: edges by intervals

    def _depth_told(self, axis: str) -> bool:
        """Whether an edge is told by depth besides the interval."""
        if axis != "/":
            return False
        if self.kind == "tag":
            raise UnsupportedEdge("a tag index without depths cannot evaluate a direct edge")
        return True

    def _holding(self, outer: DataFrame, inner: DataFrame, direct: bool) -> DataFrame:
        self.work.merge(outer, inner)
        i = inner.select(F.col("doc_id").alias("d_doc"), F.col("start").alias("d_start"), F.col("end").alias("d_end"), *([F.col("depth").alias("d_depth")] if direct else []))
        test = (F.col("doc_id") == F.col("d_doc")) & (F.col("start") < F.col("d_start")) & (F.col("d_end") <= F.col("end"))
        return outer.join(i, test & (F.col("d_depth") == F.col("depth") + 1) if direct else test, "left_semi")

    def _inside(self, inner: DataFrame, outer: DataFrame, direct: bool) -> DataFrame:
        self.work.merge(outer, inner)
        o = outer.select(F.col("doc_id").alias("a_doc"), F.col("start").alias("a_start"), F.col("end").alias("a_end"), *([F.col("depth").alias("a_depth")] if direct else []))
        test = (F.col("doc_id") == F.col("a_doc")) & (F.col("a_start") < F.col("start")) & (F.col("end") <= F.col("a_end"))
        return inner.join(o, test & (F.col("depth") == F.col("a_depth") + 1) if direct else test, "left_semi")

    def _tagged(self, node: PatternNode, but: PatternNode | None = None) -> DataFrame:
        out = self._chosen(self.index.tags.where(F.col("tag") == node.tag).select("doc_id", "start", "end", "depth"))
        for word, direct in node.words:
            out = self._holding(out, self._word(word), self._depth_told("/" if direct else "//"))
        for child in node.children:
            if child is not but:
                out = self._holding(out, self._tagged(child), self._depth_told(child.axis))
        return out

    def _match_tags(self, spine: list[PatternNode]) -> DataFrame:
        out = None
        for k, node in enumerate(spine):
            own = self._tagged(node, spine[k + 1] if k + 1 < len(spine) else None)
            if k == 0 and node.axis == "/":
                if self.kind == "tag":
                    raise UnsupportedEdge("a tag index without depths cannot tell the root's child")
                own = own.where("depth = 1")
            out = own if out is None else self._inside(own, out, self._depth_told(node.axis))
        return out

    def match(self, pattern: PatternNode | str) -> DataFrame:
        """(doc_id, start, end) of the bound elements."""
        root = parse_pattern(pattern) if isinstance(pattern, str) else pattern
        if self.kind == "tag" and has_direct_edges(root):
            raise UnsupportedEdge("a tag index without depths cannot evaluate a direct edge")
        spine = [root]
        while not spine[-1].bound:
            spine.append(next(c for c in spine[-1].children if any(n.bound for n in c.walk())))
        found = self._match_augmented(spine) if self.kind == "augmented" else self._match_tags(spine)
        return found.select("doc_id", "start", "end").distinct()

    def match_all(self, pattern: PatternNode | str) -> DataFrame:
        """(doc_id, n0, n1, ...): every way to place the pattern's nodes, in preorder, as (start, end); on the augmented index."""
        if self.kind != "augmented":
            raise ValueError("tuples are read from the augmented index")
        root = parse_pattern(pattern) if isinstance(pattern, str) else pattern
        names = {id(n): f"n{k}" for k, n in enumerate(root.walk())}

        def rows(chain: list[PatternNode]) -> DataFrame:
            node = chain[-1]
            out = self._listed(chain).withColumn(names[id(node)], F.struct("start", "end"))
            for word, direct in node.words:
                out = self._having(out, self._word(word), chain, None, direct)
            for child in node.children:
                inner = rows([*chain, child])
                self.work.merge(out, inner)
                kept = [c for c in inner.columns if c.startswith("n")]
                named = self._ups(inner, chain, _steps([child])).select(F.col("doc_id").alias("d_doc"), *kept, "d_up")
                out = out.join(named, (F.col("doc_id") == F.col("d_doc")) & (F.col("elem_id") == F.col("d_up"))).drop("d_doc", "d_up")
            return out

        found = rows([root])
        return found.select("doc_id", *sorted((c for c in found.columns if c.startswith("n")), key=lambda c: int(c[1:])))


def construct(matches: DataFrame, instances: DataFrame, tag: str = "result") -> DataFrame:
    """(doc_id, start, result): the words of each bound element, in order, inside a new element."""
    inside = matches.join(instances.select("doc_id", "word", "pos"), "doc_id").where("start < pos and pos <= end")
    made = inside.groupBy("doc_id", "start").agg(F.sort_array(F.collect_list(F.struct("pos", "word"))).alias("w"))
    return made.select("doc_id", "start", F.concat(F.lit(f"<{tag}>"), F.array_join(F.transform("w", lambda x: x["word"]), " "), F.lit(f"</{tag}>")).alias("result"))
