"""Streams: incremental runs of the context index, windows over events, standing queries."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState

from tagscope.operators.index import blocked
from tagscope.operators.search import search
from tagscope.sources.corpora import parse_documents


def file_stream(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def stream_runs(pages: DataFrame, runs: str, checkpoint: str, id_column: str = "page_id", text_column: str = "html") -> StreamingQuery:
    """Write each micro-batch of documents as one run; a batch that is repeated overwrites its own run."""

    def write(batch: DataFrame, number: int) -> None:
        corpus = parse_documents(batch, id_column, text_column, attributes=False)
        corpus.instances.select("doc_id", "word", "path", "pos", "depth").write.mode("overwrite").parquet(f"{runs}/batch={number}")

    return pages.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def compact(spark: SparkSession, runs: str, block: int = 4096) -> DataFrame:
    """The index of all runs written so far; a document that came twice counts once."""
    rows = spark.read.parquet(runs)
    latest = rows.groupBy("doc_id").agg(F.max("batch").alias("batch"))
    return blocked(rows.join(latest, ["doc_id", "batch"], "left_semi").drop("batch"), block)


def standing_query(pages: DataFrame, query: str, on_hits: Callable[[DataFrame, int], None], checkpoint: str) -> StreamingQuery:
    """Report the documents of each micro-batch that answer a query: terms are decided inside a document."""

    def look(batch: DataFrame, number: int) -> None:
        on_hits(search(parse_documents(batch, "page_id", "html", attributes=False), query).docs, number)

    return pages.writeStream.foreachBatch(look).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def tumbling(events: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(start, event_type, n, total) by windows of event time."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select("window.start", "event_type", "n", F.round("total", 4).alias("total"))


def sliding(events: DataFrame, width: str = "1 day", step: str = "6 hours", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step), "event_type").agg(F.count("*").alias("n")).select("window.start", "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("session_window.start", "user_id", "n")


def without_repeats(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def clicks_before_purchases(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Click and purchase of one user in that order within a time: a join of two watermarked streams."""
    click = events.where("event_type = 'click'").select(F.col("user_id"), F.col("ts").alias("click_ts"), F.col("event_id").alias("click_id")).withWatermark("click_ts", within)
    bought = events.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("ts").alias("ts"), F.col("event_id").alias("purchase_id")).withWatermark("ts", within)
    return click.join(bought, (F.col("user_id") == F.col("buyer")) & (F.col("ts") >= F.col("click_ts")) & (F.col("ts") <= F.col("click_ts") + F.expr(f"interval {within}"))).select("user_id", "click_id", "purchase_id")


def collected(stream: DataFrame, out: str, checkpoint: str) -> DataFrame:
    """Run a stream over what is there, in append mode into files, and give its output as a table."""
    stream.writeStream.format("parquet").option("path", out).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out)


def updated(stream: DataFrame, keys: list[str], out: str, checkpoint: str, mode: str = "update") -> DataFrame:
    """Run a stream in update or complete mode and give the last row of each key: a batch's rows are written under its number."""

    def write(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{out}/{number}")

    stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    rows = stream.sparkSession.read.option("recursiveFileLookup", "true").schema(f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in stream.schema)}, batch int").parquet(out)
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*stream.columns), "batch").alias("r"))
    return last.select("r.*")


def span_tracker(pages: DataFrame, word: str) -> DataFrame:
    """(path, n_docs): the span of a standing word query so far, as a state for each context; give it to ``updated``.

    Each document comes in one batch, so a context's new documents are added to those it
    had. A context's rows of a batch come in parts, over which a document can spread: the
    ids of the batch are held together for each context.
    """

    def grow(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        new: set[int] = set()
        for part in parts:
            new.update(part["doc_id"].dropna().unique())
        seen = (state.get[0] if state.exists else 0) + len(new)
        state.update((seen,))
        yield pd.DataFrame({"path": [key[0]], "n_docs": [seen]})

    hits = parse_documents(pages, "page_id", "html", attributes=False).instances.where(F.col("word") == word).select("doc_id", "path")
    return hits.groupBy("path").applyInPandasWithState(grow, "path string, n_docs long", "n long", "update", "NoTimeout")
