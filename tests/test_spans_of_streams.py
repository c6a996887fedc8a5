"""Documents whose rows come in several parts."""

from tagscope.sources import store
from tagscope.streaming import streams


def test_a_document_in_two_parts_counts_once(spark):
    base = store.new_path(spark, "span-parts")
    pages = spark.createDataFrame([(i, f"<a>{'the ' * 10}<b>the</b></a>") for i in range(12)], "page_id long, html string")
    pages.repartition(2, "page_id").write.parquet(f"{base}/in")
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    held = spark.conf.get(name)
    spark.conf.set(name, 7)
    try:
        found = streams.updated(streams.span_tracker(streams.file_stream(spark, f"{base}/in", pages.schema), "the"), ["path"], f"{base}/out", f"{base}/mark").collect()
    finally:
        spark.conf.set(name, held)
    assert sorted(map(tuple, found)) == [("/a", 12), ("/a/b", 12)]
