import random

import pytest

import __spark_entry__ as entry
from tagscope.operators import baselines, dictionary, index, structural, tree
from tagscope.operators.search import refine, search
from tagscope.sources.corpora import pages_corpus, parse_documents
from tagscope.streaming import streams

SF = "/root/testdata/sf0.001"


def rows(frame):
    return sorted(map(tuple, frame.collect()), key=repr)


@pytest.fixture(scope="module")
def corpus(spark):
    made = pages_corpus(spark, SF)
    return made.__class__(made.instances.cache(), made.elements.cache(), made.docs.cache())


def test_entry_and_registry(spark):
    assert entry.entry(spark).count() > 0
    names = entry.queries()
    assert set(entry.oracle_sql()) <= set(names) and len(names) > 100


def test_index_does_not_depend_on_runs(corpus):
    whole = rows(index.blocked(corpus.instances, 64).select("word", "path", "block", "n"))
    for size in (500, 5000):
        runs = index.numbered_runs(corpus.instances, size)
        assert rows(index.merge_runs(index.build_runs(corpus.instances, runs), 64).select("word", "path", "block", "n")) == whole


def test_written_index_prunes_and_answers(spark, corpus, tmp_path):
    path = f"file://{tmp_path}/index"
    index.write_index(index.blocked(corpus.instances), path)
    again = index.indexed_corpus(spark, path, corpus)
    assert rows(search(again, "the OR die").pairs) == rows(search(corpus, "the OR die").pairs)
    plan = search(again, "the").pairs._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(word, [the])" in plan or "EqualTo(word,the)" in plan
    assert "Python" not in plan and "CartesianProduct" not in plan


def test_a_boolean_query_needs_one_exchange(spark, corpus, tmp_path):
    path = f"file://{tmp_path}/index"
    index.write_index(index.blocked(corpus.instances), path)
    result = search(index.indexed_corpus(spark, path, corpus), "the NOT de")
    plan = result.pairs._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


def test_structural_methods_agree(corpus):
    b, p = corpus.elements.where("tag = 'b'"), corpus.elements.where("tag = 'p'")
    interval = rows(structural.contain(b, p))
    assert interval == rows(structural.contain_by_ancestors(corpus.elements, "b", "p")) == rows(structural.contain(b, p, "asof"))


def test_indexes_agree_on_patterns(corpus):
    made = index.AugmentedIndex.of(corpus)
    for text in ("//article//p[contains 'the']", "//article//b//p", "/html/body/article/p/b", "//p[holds 'the']/b"):
        own = rows(structural.Matcher(made).match(text))
        assert own == rows(structural.Matcher(made, "tag_depth").match(text))
        if "/" not in text.replace("//", ""):
            assert own == rows(structural.Matcher(made, "tag").match(text))


def test_tree_counts(corpus):
    result = search(corpus, "the")
    nodes = tree.context_tree(result.span, result.pairs).collect()
    root = min(nodes, key=lambda r: r["preorder"])
    assert root["n_docs"] == result.docs.count()
    assert sum(r["is_context"] for r in nodes) == result.span.count() == root["n_contexts"]
    by = {tuple(r["prefix"]): r for r in nodes}
    for prefix, r in by.items():
        above = [by[prefix[:k]] for k in range(len(prefix)) if prefix[:k] in by]
        assert all(r["n_docs"] <= a["n_docs"] and r["n_contexts"] <= a["n_contexts"] for a in above)
        assert r["depth"] == len(above) + 1
    held = tree.truncate(tree.context_tree(result.span, result.pairs), rows=5).collect()
    kept = {tuple(r["prefix"]) for r in held}
    assert all(p[:k] in kept for p in kept for k in range(len(p)) if p[:k] in by)


def test_tree_with_parted_roots_and_dashes(spark):
    span = spark.createDataFrame([("/a-b/c",), ("/a/b",), ("/a/b/c",)], "path string")
    made = [(r["label"], r["is_context"]) for r in tree.context_tree(span).orderBy("preorder").collect()]
    assert made == [("", False), ("/a/b", True), ("/c", True), ("/a-b/c", True)]


def test_baselines_agree(corpus):
    for text in ("the NOT de", "die OR un"):
        assert rows(baselines.inverted_search(corpus, text)) == rows(search(corpus, text).docs) == rows(baselines.scan_search(corpus, text))
    text = "(the IN //article//b) OR (de IN //title)"
    assert rows(baselines.tag_index_search(index.AugmentedIndex.of(corpus), text)) == rows(search(corpus, text).docs)
    with pytest.raises(structural.UnsupportedEdge):
        baselines.tag_index_search(index.AugmentedIndex.of(corpus), "the DIN //b")


def test_refining_equals_asking_anew(corpus):
    random.seed(1)
    for which, mode in (({1: "//b"}, "IN"), ({1: "//article", 2: "//p"}, "IN"), ({2: "//title"}, "DIN")):
        limited = "({} {m} {})".format
        texts = [limited(w, which[n], m=mode) if n in which else w for n, w in enumerate(("the", "of"), 1)]
        assert rows(refine(search(corpus, "the AND of"), which, mode).pairs) == rows(search(corpus, " AND ".join(texts)).pairs)


def test_dictionary_layouts(spark):
    words = spark.createDataFrame([(f"w{i}",) for i in range(3000)], "word string")
    full = dictionary.full_rehash(words, 50).collect()
    assert sum(r["load"] for r in full) == 3000 and max(r["load"] for r in full) <= 50
    linear = dictionary.linear_hashing(words, 50).collect()
    assert sum(r["load"] for r in linear) == 3000 and len(linear) <= linear[0]["buckets"] == 75
    ext = dictionary.extendible_hashing(words, 50).collect()
    assert sum(r["load"] for r in ext) == 3000 and max(r["load"] for r in ext) <= 50
    cost = {r["batch"]: r["page_writes"] for r in dictionary.bulk_load_cost(words, 64, [1, 30, 1500, 0]).collect()}
    assert cost[1] == 3000 > cost[30] > cost[1500] > cost[0] == 64


def test_streamed_index_equals_batch(spark, corpus, tmp_path):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    pages.repartition(3).write.parquet(f"file://{tmp_path}/in")
    streams.stream_runs(streams.file_stream(spark, f"file://{tmp_path}/in", pages.schema), f"file://{tmp_path}/out", f"file://{tmp_path}/mark").awaitTermination()
    assert rows(streams.compact(spark, f"file://{tmp_path}/out", 64).select("word", "path", "block", "n")) == rows(index.blocked(corpus.instances, 64).select("word", "path", "block", "n"))


def test_odd_documents(spark):
    table = spark.createDataFrame([(1, None), (2, ""), (3, "<a>x"), (3, "<a>x"), (None, "<b>y</b>")], "id long, text string")
    made = parse_documents(table, "id", "text")
    assert rows(made.instances.select("doc_id", "word", "path")) == sorted([(3, "x", "/a"), (3, "x", "/a"), (None, "y", "/b")], key=repr)
    assert parse_documents(table, "id", "text", repair="strict").rejects.count() == 2
