"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one line of JSON."""

from __future__ import annotations

import json
import os
import shutil
import time
import uuid

from pyspark.sql import SparkSession

from tagscope import workloads
from tagscope.operators import baselines, dictionary, explore, index, measures, structural, tree
from tagscope.operators.search import refine, search
from tagscope.sources.corpora import pages_corpus
from tagscope.sources.store import shared_folder

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")


def main() -> None:
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    base = f"{shared_folder(spark)}/bench-{uuid.uuid4().hex}"
    seconds: dict[str, float] = {}

    def run(name: str, action) -> object:
        began = time.perf_counter()
        out = action()
        seconds[name] = round(time.perf_counter() - began, 3)
        return out

    def noop(frame) -> None:
        frame.write.format("noop").mode("overwrite").save()

    try:
        noop(pages_corpus(spark, "/root/testdata/sf0.001" if os.path.isdir("/root/testdata/sf0.001") else SF).instances)  # workers and code are warm
        corpus = run("parse", lambda: pages_corpus(spark, SF, keep=f"{base}/parsed"))
        for size in (10_000, 100_000, 1_000_000):
            runs = f"{base}/runs-{size}"
            run(f"runs_of_{size}", lambda n=size, at=runs: index.build_runs(corpus.instances, index.numbered_runs(corpus.instances, n)).write.parquet(at))
            run(f"merge_runs_of_{size}", lambda at=runs: noop(index.merge_runs(spark.read.parquet(at))))
        run("index_build", lambda: index.write_index(index.blocked(corpus.instances), f"{base}/index"))
        run("dictionary", lambda: noop(index.dictionary(spark.read.parquet(f"{base}/index"))))
        found = index.indexed_corpus(spark, f"{base}/index", corpus)
        run("query_all_22", lambda: [search(found, text).sizes().collect() for text in workloads.WORKLOADS.values()])
        for name in ("W10", "W13", "W17", "W21"):
            run(f"query_{name}", lambda n=name: search(found, workloads.WORKLOADS[n]).sizes().collect())
        run("query_W21_inverted", lambda: baselines.inverted_search(found, "the").count())
        saved = {}
        for name, text in workloads.WORKLOADS.items():
            result = search(found, text)
            result.found.write.parquet(f"{base}/state/{name}")
            saved[name] = result.__class__(result.corpus, result.query, result.terms, spark.read.parquet(f"{base}/state/{name}"))
        run("tree_W21", lambda: tree.context_tree(saved["W21"].span, saved["W21"].pairs).collect())
        run("anchor_W21", lambda: explore.anchor(saved["W21"].span, "b").collect())
        run("refine_W21", lambda: refine(saved["W21"], {1: "//b"}).sizes().collect())
        run("anchor_a_all_22", lambda: [explore.anchor(r.span, "a").collect() for r in saved.values()])
        run("refine_a_all_22", lambda: [refine(r, {1: "//a"}).by_term().collect() for r in saved.values()])
        # made spans, copies of a common word's contexts under other roots: tree time against contexts
        points = []
        for copies in (1, 50, 200, 400):
            span = saved["W21"].span.crossJoin(spark.range(copies)).selectExpr("concat('/r', id, path) as path").cache()
            contexts = span.count()
            run(f"tree_of_{contexts}", lambda s=span: noop(tree.context_tree(s)))
            points.append((contexts, seconds[f"tree_of_{contexts}"]))
            span.unpersist()
        tree_fit = measures.linearity(spark, points).first()
        words = spark.read.parquet(f"{base}/index").select("word").distinct().cache()
        run("bulk_load", lambda: noop(dictionary.bulk_load_cost(words, 1200, [1, 100, 10_000, 0])))
        run("augmented_build", lambda: index.AugmentedIndex.of(corpus).write(f"{base}/augmented"))
        made = index.AugmentedIndex.read(spark, f"{base}/augmented")
        pattern = "//article[h1[contains 'the']][//p[contains 'of']]"
        run("pattern_augmented", lambda: structural.Matcher(made).match(pattern).count())
        run("pattern_tag_depth", lambda: structural.Matcher(made, "tag_depth").match(pattern).count())
        chain = "/html/body/article/p[contains 'the']"
        run("chain_augmented", lambda: structural.Matcher(made).match(chain).count())
        run("chain_tag_depth", lambda: structural.Matcher(made, "tag_depth").match(chain).count())
        words = corpus.instances.count()
        build = seconds["parse"] + seconds["index_build"] + seconds["dictionary"]
        print(json.dumps({"metric": "context index build and queries", "value": round(sum(seconds.values()), 3),
            "unit": "sec", "queries": seconds, "instances_per_second_built": round(words / build), "instances": words,
            "tree_seconds_per_context": tree_fit["slope"], "tree_r2": tree_fit["r2"], "sf": SF}))
    finally:
        spark.stop()
        shutil.rmtree(base.removeprefix("file://"), ignore_errors=True)


if __name__ == "__main__":
    main()
