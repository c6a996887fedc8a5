"""Each stage of the pipeline against a plain version, on what the stage before kept."""

import base64
import hashlib

from tagscope import _tokenizer_assets
import tiktoken

import corpus_pipeline
from tagscope.llm.quality_rules import judge, learn_from_labels
from tagscope.llm.scratch import Scratch
from tests.llm.test_pairs_and_lines import brute_classes, brute_lines, plain_statistics

SF = "/root/testdata/sf0.001"


def texts(frame):
    return {r["doc_id"]: r["text"] for r in frame.collect()}


def test_stages(spark):
    scratch = Scratch(spark, "test")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [name for name, _ in corpus_pipeline.STAGES] == ["quality rules", "line dedup", "near-dedup", "benchmark decontamination", "byte-level BPE"]
    before, kept = docs, []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        after = scratch.cut(stage(spark, before, SF))
        assert after.columns == docs.columns
        kept.append(texts(after))
        before = after
    given = texts(docs)

    rules = learn_from_labels(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    verdict = {r["doc_id"]: r["kept"] for r in judge(docs, rules).select("_row.doc_id", "kept").collect()}
    assert set(kept[0]) == {d for d, ok in verdict.items() if ok}
    for doc, text in given.items():
        n, _, _, _, repeated = plain_statistics(text)
        assert not (doc in kept[0] and (n < 10 or 100 * repeated > 20 * n))

    assert kept[1] == brute_lines(sorted(kept[0].items()))
    classes = brute_classes(sorted(kept[1].items()), 5, 80)
    assert set(kept[2]) == {d for d, (_, root) in classes.items() if d == root}
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert set(kept[3]) == {d for d, t in kept[2].items() if not any(i in t for i in items)}

    with open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as file:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, file)}
    coder = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    last = corpus_pipeline.STAGES[-1][1](spark, before, SF).collect()
    assert len(last) == len(kept[3])
    for r in last:
        ids = coder.encode_ordinary(kept[3][r["doc_id"]])
        assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()


def test_stages_on_odd_rows(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long, text_ string, kept string"
    good = "plain words of a good text " + " ".join(f"word{i}" for i in range(60))
    rows = [(1, good, None, None, None, "a", "b"), (1, good, None, None, None, "a", "b"), (None, good, "en", "s",
        1, "a", "b"), (2, None, "en", "s", 1, None, None), (3, "", "en", "s", 1, "a", "b"), (4, "short", "en",
        "s", 1, "a", "b"), (5, good.replace("word", "term"), "en", "s", 1, "a", "b")]
    sf = f"file://{tmp_path}"
    spark.createDataFrame(rows, schema).write.parquet(f"{sf}/documents.parquet")
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    spark.createDataFrame([], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, sf)
        assert docs.columns == [c.split(" ")[0] for c in schema.split(", ")]
    assert sorted((r["doc_id"] for r in docs.collect()), key=repr) == [1, 1, 5, None]
    assert corpus_pipeline.run(spark, sf).count() == 4
    empty = spark.read.parquet(f"{sf}/documents.parquet").where("false")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, sf).count() == 0


def test_texts_stay_where_they_are(spark):
    """The filters of near-dedup and decontamination send no text through an exchange while few rows go."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for stage in (corpus_pipeline.near_duplicates, corpus_pipeline.benchmark):
        plan = stage(spark, docs, SF)._jdf.queryExecution().executedPlan().toString()
        assert "BroadcastHashJoin" in plan and "hashpartitioning" not in plan
