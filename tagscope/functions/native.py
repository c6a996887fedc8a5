"""A parser of tagged text in column expressions alone: a fold over tokens that carries the open tags.

It reads what the stack machine of ``markup`` reads with no repair and no attributes, and
serves to check it; the fold copies its stack for each token, so long documents are better
parsed there.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagscope.functions.contexts import path_of, words_of
from tagscope.functions.markup import VOID

_TOKEN = r"(?is)<!--.*?-->|<[!?][^>]*>|<(?:script|style)[^>]*>.*?</(?:script|style)\s*>|</?[a-z][^>]*>|[^<]+|<"
_ENTITY = r"(?i)&(?:#[0-9]+|#x[0-9a-f]+|amp|lt|gt|quot|apos|nbsp|copy|middot);?"
_STATE = "struct<stack:array<string>,pos:int,runs:array<struct<path:string,depth:int,pos:int,words:array<string>>>>"


def parse_words(table: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """(doc_id, word, path, pos, depth) of each word inside an element."""
    tokens = F.regexp_extract_all(F.coalesce(F.col(text_column), F.lit("")), F.lit(_TOKEN), 0)
    start = F.struct(F.array().cast("array<string>").alias("stack"), F.lit(0).alias("pos"), F.array().cast("array<struct<path:string,depth:int,pos:int,words:array<string>>>").alias("runs"))

    def state(stack: Column, pos: Column, runs: Column) -> Column:
        return F.struct(stack.alias("stack"), pos.cast("int").alias("pos"), runs.alias("runs")).cast(_STATE)

    def step(acc: Column, token: Column) -> Column:
        stack, pos, runs = acc["stack"], acc["pos"], acc["runs"]
        tag = F.lower(F.regexp_extract(token, r"^</?([a-zA-Z][^\s/>]*)", 1))
        ends, markup = token.startswith("</"), tag != ""
        # two positions and nothing to keep open: void elements, raw ones, those that close themselves
        empty = tag.isin(*sorted(VOID), "script", "style") | token.endswith("/>")
        place = F.size(stack) - F.array_position(F.reverse(stack), tag).cast("int")
        words = words_of(F.regexp_replace(token, _ENTITY, " "))
        run = F.struct(path_of(stack).alias("path"), F.size(stack).alias("depth"), pos.alias("pos"), words.alias("words"))
        said = F.when((F.size(stack) > 0) & (F.size(words) > 0), F.concat(runs, F.array(run))).otherwise(runs)
        return (
            F.when(markup & ends, F.when(F.array_contains(stack, tag), state(F.slice(stack, F.lit(1), place), pos + 1, runs)).otherwise(acc.cast(_STATE)))
            .when(markup & empty, state(stack, pos + 2, runs))
            .when(markup, state(F.concat(stack, F.array(tag)), pos + 1, runs))
            .when(token.startswith("<!") | token.startswith("<?"), acc.cast(_STATE))
            .otherwise(state(stack, pos + F.size(words), said))
        )

    folded = table.select(F.col(id_column).cast("long").alias("doc_id"), F.aggregate(tokens, start.cast(_STATE), step, lambda acc: acc["runs"]).alias("runs"))
    runs = folded.select("doc_id", F.explode("runs").alias("r"))
    return runs.select("doc_id", "r.path", "r.depth", F.col("r.pos").alias("before"), F.posexplode("r.words").alias("k", "word")).select("doc_id", "word", "path", (F.col("before") + F.col("k") + 1).alias("pos"), "depth")
