"""Context trees: a compressed trie over the tags of contexts, as a table.

A node is a prefix of tags. Kept are prefixes that are contexts themselves and
those where paths part; an empty prefix with several first tags under it is the
root with an empty label. Preorder is the order of tag arrays.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tagscope.functions.contexts import tags_of


def prefixes(span: DataFrame) -> DataFrame:
    """(path, tags, prefix) for each prefix of each context, the empty one included."""
    tags = tags_of(F.col("path"))
    return span.select("path", tags.alias("tags")).select("path", "tags", F.explode(F.transform(F.sequence(F.lit(0), F.size("tags")), lambda n: F.slice("tags", F.lit(1), n))).alias("prefix"))


def trie(span: DataFrame) -> DataFrame:
    """(prefix, n_contexts, is_context, n_children) of every node before compression."""
    rows = prefixes(span)
    child = F.get(F.col("tags"), F.size("prefix"))
    return rows.groupBy("prefix").agg(F.count("*").alias("n_contexts"), F.max(F.size("prefix") == F.size("tags")).alias("is_context"), F.countDistinct(child).alias("n_children"))


def context_tree(span: DataFrame, pairs: DataFrame | None = None, compress: bool = True) -> DataFrame:
    """(preorder, depth, label, prefix, is_context, n_contexts, n_docs) of each node.

    ``span`` holds distinct contexts (path); ``pairs`` (doc_id, path) gives the
    documents below each node: a count of distinct documents where several contexts
    meet, the context's own count elsewhere.
    """
    nodes = trie(span).where((F.col("is_context") | (F.col("n_children") > 1)) if compress else F.size("prefix") > 0)
    above = nodes.select("prefix", F.explode(F.transform(F.sequence(F.lit(0), F.greatest(F.size("prefix") - 1, F.lit(0))), lambda n: F.slice("prefix", F.lit(1), n))).alias("up")).where("up <> prefix")
    ancestors = above.join(nodes.select(F.col("prefix").alias("up")), "up").groupBy("prefix").agg(F.max(F.size("up")).alias("above"), F.count("*").alias("level"))
    named = nodes.join(ancestors, "prefix", "left").select(
        "prefix", "is_context", "n_contexts", (F.coalesce("level", F.lit(0)) + 1).alias("depth"),
        F.when(F.size("prefix") == 0, "").otherwise(F.concat(F.lit("/"), F.array_join(F.expr("slice(prefix, coalesce(above, 0) + 1, size(prefix))"), "/"))).alias("label"))
    if pairs is not None:
        inside = prefixes(span).join(named.select("prefix"), "prefix").select("path", "prefix")
        docs = pairs.join(inside, "path").groupBy("prefix").agg(F.countDistinct("doc_id").alias("n_docs"))
        named = named.join(docs, "prefix", "left")
    # the tree is far smaller than the pairs; its order is total
    return named.withColumn("preorder", F.row_number().over(Window.orderBy("prefix")))


def shown(tree: DataFrame) -> DataFrame:
    """The tree with prefixes as paths."""
    return tree.withColumn("prefix", F.concat(F.lit("/"), F.array_join("prefix", "/")))


def layout(tree: DataFrame) -> DataFrame:
    """Rows and columns of a display: (row, col, label)."""
    return tree.select(F.col("preorder").alias("row"), F.col("depth").alias("col"), "label")


def path_set(span: DataFrame, prefix: str) -> DataFrame:
    """The contexts at or below a node."""
    return span.where(_below(F.col("path"), prefix))


def _below(path: Column, prefix: str) -> Column:
    prefix = prefix.rstrip("/")
    return (path == prefix) | path.startswith(f"{prefix}/")


def node_documents(pairs: DataFrame, prefix: str) -> DataFrame:
    """The documents that have a context at or below a node."""
    return pairs.where(_below(F.col("path"), prefix)).select("doc_id").distinct()


def truncate(tree: DataFrame, rows: int | None = None, cols: int | None = None, min_contexts: int = 0, min_docs: int = 0) -> DataFrame:
    """A screenful: the nodes with most documents and their ancestors, within ``cols`` levels; ``truncated`` marks nodes with something cut below."""
    ok = (F.col("n_contexts") >= min_contexts) & (F.coalesce("n_docs", F.lit(0)) >= min_docs) & (F.col("depth") <= (cols or 1 << 30))
    held = tree.where(ok)
    if rows is not None:
        # a node's counts are at most its ancestors', so the first rows in this order hold every ancestor
        held = held.orderBy(F.desc("n_docs"), F.desc("n_contexts"), "depth", "prefix").limit(rows)
    kept = held.select("prefix")
    lost = tree.join(kept, "prefix", "left_anti").select(F.explode(F.transform(F.sequence(F.lit(0), F.size("prefix")), lambda n: F.slice("prefix", F.lit(1), n))).alias("prefix")).distinct().withColumn("cut", F.lit(True))
    return held.join(lost, "prefix", "left").withColumn("truncated", F.coalesce("cut", F.lit(False))).drop("cut")


def expand(tree: DataFrame, prefix: str) -> DataFrame:
    """A node's subtree and the way to the root."""
    tags = F.array(*[F.lit(t) for t in prefix.split("/") if t])
    own = F.slice("prefix", F.lit(1), F.size(tags)) == tags
    up = F.slice(tags, F.lit(1), F.size("prefix")) == F.col("prefix")
    return tree.where(own | up)


def toggle(tree: DataFrame, hidden: list[str]) -> DataFrame:
    """The tree without what lies below hidden nodes."""
    out = tree
    for prefix in hidden:
        tags = F.array(*[F.lit(t) for t in prefix.split("/") if t])
        out = out.where(~((F.slice("prefix", F.lit(1), F.size(tags)) == tags) & (F.size("prefix") > F.size(tags))))
    return out


def compactness(span: DataFrame) -> DataFrame:
    """(tree_tags, list_tags, share): tags in the labels of the tree against tags in the list of contexts."""
    tree = context_tree(span)
    listed = span.agg(F.coalesce(F.sum(F.size(tags_of(F.col("path")))), F.lit(0)).alias("list_tags"))
    labels = tree.agg(F.coalesce(F.sum(F.size(tags_of(F.col("label")))), F.lit(0)).alias("tree_tags"))
    return labels.join(listed).withColumn("share", F.round(F.col("tree_tags") / F.col("list_tags"), 6))
