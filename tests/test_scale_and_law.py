"""Laws on made documents, and plans that must hold at any size."""

import random
import re
import time

import pytest

from tagscope.functions import native, sqlfront
from tagscope.functions.markup import parse
from tagscope.operators import explore, index, measures, structural
from tagscope.operators.search import refine, search
from tagscope.plans.query import normalized, parse_query, spelled
from tagscope.sources import corpora, store
from tagscope.sources.corpora import parse_documents
from tagscope.workloads import Stored
from tests.test_units import plain_match

SF = "/root/testdata/sf0.001"


def rows(frame):
    return sorted(map(tuple, frame.collect()), key=repr)


def made_document(rng, depth=0):
    inner = "".join(rng.choice(["de ", "the ", "die ", "zu ", "x "]) if rng.random() < 0.5 or depth > 4 else made_document(rng, depth + 1) for _ in range(rng.randint(1, 4)))
    tag = rng.choice("abp")
    return f"<{tag}>{inner}</{tag}>"


@pytest.fixture(scope="module")
def made(spark):
    rng = random.Random(12)
    texts = ["<r><a><x>fox</x><a><b><c>y</c></b></a></a></r>"] + [f"<r>{made_document(rng)}{made_document(rng)}</r>" for _ in range(60)]
    table = spark.createDataFrame(list(enumerate(texts)), "id long, text string")
    return parse_documents(table, "id", "text", keep=store.new_path(spark, "made"))


def test_folded_chains_keep_their_length(made):
    for text in ("//a[x]/b/c", "//a[p]/b/a", "//a[contains 'de']/b//p", "/r//a[b[holds 'the']]/p/b", "//p[a/b/p]/a", "//b[a[p[contains 'zu']]//b]", "//a[//b/p]//a/a", "//b[holds 'die']/p//b[a]"):
        own = rows(structural.Matcher(index.AugmentedIndex.of(made)).match(text))
        assert own == rows(structural.Matcher(index.AugmentedIndex.of(made), "tag_depth").match(text)), text


def brute_tuples(corpus, pattern):
    """Placements by trying all elements of a document for all nodes."""
    elements = {}
    for r in corpus.elements.collect():
        elements.setdefault(r["doc_id"], []).append(r)
    root = structural.parse_pattern(pattern)
    found = []

    def place(node, above, own):
        for e in own:
            if e["tag"] == node.tag and (above is None or (above["start"] < e["start"] and e["end"] <= above["end"])):
                depth = above["depth"] if above else 0
                if node.axis == "/" and e["depth"] != depth + 1:
                    continue
                parts = [[((e["start"], e["end"]),)]]
                for child in node.children:
                    parts.append(list(place(child, e, own)))
                out = [()]
                for part in parts:
                    out = [x + y for x in out for y in part]
                yield from out

    for doc, own in elements.items():
        found += [(doc, *map(tuple, t)) for t in place(root, None, own)]
    return sorted(found, key=repr)


def test_all_placements(made):
    for text in ("//a[p]/b", "//a//b", "/r/a[b][p]", "//b[p/a]//a"):
        got = [(r[0], *[tuple(x) for x in r[1:]]) for r in structural.Matcher(index.AugmentedIndex.of(made)).match_all(text).collect()]
        assert sorted(got, key=repr) == brute_tuples(made, text)
    some = made.docs.where("doc_id % 3 = 0")
    all_of, few = (rows(structural.Matcher(index.AugmentedIndex.of(made), docs=d).match("//a//b")) for d in (None, some))
    assert few == [r for r in all_of if r[0] % 3 == 0] and few


def test_refining_any_query_equals_asking_anew(made):
    for text, which, mode in (("the NOT de", {2: "//a"}, "IN"), ("the NOT de", {1: "//b", 2: "//p"}, "DIN"), ("the AND NOT (de OR (die AND zu))",
        {2: "//a", 4: "//b"}, "IN"), ("NOT (de AND the)", {1: "//a"}, "IN"), ('"de the" OR NOT zu', {2: "//b"},
        "IN")):
        query = parse_query(text)
        refined = refine(search(made, query), which, mode)
        anew = search(made, refined.query)
        assert rows(refined.pairs) == rows(anew.pairs) and rows(refined.docs) == rows(anew.docs), text


def test_the_refined_not_lets_documents_in(spark):
    table = spark.createDataFrame([(1, "<r><a>de the</a></r>"), (2, "<r><b>de</b><a>the</a></r>")], "id long, text string")
    found = search(parse_documents(table, "id", "text"), "the NOT de")
    assert rows(found.docs) == [] and rows(refine(found, {2: "//a"}).docs) == [(2,)]


def test_sessions_go_on_from_their_state(spark, made):
    state = store.new_path(spark, "session")
    begun = explore.Session(spark, made, state)
    begun.query("NOT (the AND de)")
    begun.refine({1: "//a"})
    begun.anchor("b")
    begun.undo()
    again = explore.Session.resume(spark, made, state)
    assert again.history == begun.history and rows(again.result.docs) == rows(begun.result.docs)
    asked = search(made, "NOT ((the IN //a) AND de)")
    assert rows(again.result.docs) == rows(asked.docs)
    again.anchor("p")
    assert all("/p" in r[0] + "/" for r in rows(again.result.span))


def test_queries_are_spelled_to_parse_again():
    for text in ("a", '"a b" IN //x DIN /y/z', "a AND NOT (b OR (c AND d))", "NOT a"):
        query = normalized(parse_query(text))
        assert normalized(parse_query(spelled(query))) == query


def plan_of(frame):
    return frame._jdf.queryExecution().executedPlan().toString()


def test_queries_read_the_index_and_do_not_parse(spark):
    stored = Stored.of(spark, SF)
    for frame in (search(stored.indexed, "the NOT de").pairs, search(stored.indexed, "the IN //article//b").sizes(), refine(search(stored.indexed, "the"), {1: "//b"}).pairs):
        plan = plan_of(frame)
        assert "MapInArrow" not in plan and "PushedFilters: [In" in plan or "EqualTo(word" in plan
    plan = plan_of(structural.Matcher(stored.augmented).match("//article[h1[contains 'the']][//p[contains 'of']]"))
    assert "MapInArrow" not in plan and "EqualTo(word,the)" in plan
    assert "BroadcastNestedLoop" not in plan and "Cartesian" not in plan


def test_no_key_is_sorted_in_one_task(spark, made):
    """Windows over data go by ranges; what has no range in its key is a row for each range."""
    plan = plan_of(index.blocked(made.instances, 8))
    assert "windowspecdefinition(word" not in plan.replace("windowspecdefinition(_part", "") or "_sum" in plan
    for key in re.findall(r"hashpartitioning\(([^)]*)\)", plan):
        assert not re.fullmatch(r"word#\d+, path#\d+, \d+", key) or "_sum" in plan
    assert "SinglePartition" not in plan_of(index.blocked(made.instances, 8))
    chunks = plan_of(measures.zipf(made, "instances_per_word"))
    assert "hashpartitioning(f" in chunks and "RoundRobin" not in chunks


def test_sums_before_rows(spark):
    rng = random.Random(3)
    values = [(rng.choice("ab"), i, rng.randint(0, 9)) for i in range(500)]
    table = spark.createDataFrame(values, "k string, i int, n int").repartition(7)
    from pyspark.sql import functions as F

    got = {(r["k"], r["i"]): r["before"] for r in store.prefix_sums(table, ["k"], ["i"], F.col("n")).collect()}
    assert got == {(k, i): sum(n for a, j, n in values if a == k and j < i) for k, i, _ in values}
    assert store.prefix_sums(table.where("false"), ["k"], ["i"], F.col("n")).count() == 0


def test_blocks_of_a_common_word(spark):
    table = spark.createDataFrame([(d, "w", "/a", p) for d in range(200) for p in range(1 + d % 3)] + [(5, "v", "/a", 1)], "doc_id long, word string, path string, pos int")
    found = {(r["word"], r["block"]): r for r in index.blocked(table, 16).collect()}
    assert sorted(b for w, b in found if w == "w") == sorted({sum(1 + e % 3 for e in range(d)) // 16 for d in range(200)})
    whole = [tuple(p) for b in sorted(b for w, b in found if w == "w") for p in found["w", b]["postings"]]
    assert whole == sorted((r["doc_id"], r["pos"]) for r in table.where("word = 'w'").collect())
    assert all(len(r["postings"]) == r["n"] <= 18 for r in found.values())


def test_tiers_give_the_whole_index(spark, made):
    base = store.new_path(spark, "tiers")
    built = index.build_runs(made.instances, index.numbered_runs(made.instances, 150))
    built.write.partitionBy("run").parquet(base)
    paths = [f"{base}/run={r['run']}" for r in built.select("run").distinct().collect()]
    assert len(paths) > 3
    last = spark.read.parquet(index.tiered_merge(spark, paths, f"{base}-merged", 2, 32))
    assert rows(last.select("word", "path", "block", "n")) == rows(index.blocked(made.instances, 32).select("word", "path", "block", "n"))


def test_native_parser_agrees(spark):
    texts = ["", "<a>x<b>y</a>z</b>", "<P>one<br/>two<script>var t='</p>';</script>three</P>", "<a><!-- <b>q</b> -->&amp;w &copy x</c></a>", "words only", "<ul><li>1<li>2</ul>", "a < b <i>c</i>"]
    table = spark.createDataFrame([*enumerate(texts), (99, None)], "id long, text string")
    parsed = parse_documents(table, "id", "text", attributes=False)
    assert rows(native.parse_words(table, "id", "text")) == rows(parsed.instances.select("doc_id", "word", "path", "pos", "depth"))


def test_built_in_xpath_agrees(spark):
    from tests.figures import GUIDES

    table = spark.createDataFrame(list(GUIDES.items()), "id long, text string")
    found = parse_documents(table, "id", "text")
    for path in ("/guide/theater/show/name", "/guide/broadway/theater/address", "/guide/city"):
        said = {r["id"]: " ".join(r["t"]).lower().split() for r in table.selectExpr("id", f"xpath(text, '{path}/text()') as t").collect()}
        own = {i: [] for i in said}
        for r in found.instances.where(f"path = '{path}'").orderBy("doc_id", "pos").collect():
            own[r["doc_id"]].append(r["word"])
        assert own == said


def test_frontier_of_a_made_graph(spark):
    links = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a"), ("c", "d"), ("x", "y"), ("d", "e"), ("a", "a")], "src string, dst string")
    seeds = spark.createDataFrame([("a",), ("a",)], "uri string")
    assert rows(corpora.crawl_frontier(links, seeds)) == [("a", 0), ("b", 1), ("c", 2), ("d", 3), ("e", 4)]
    assert rows(corpora.crawl_frontier(links, seeds, 3)) == [("a", 0), ("b", 1), ("c", 2)]
    assert rows(corpora.crawl_frontier(links.where("false"), seeds)) == [("a", 0)]


def test_search_from_sql(spark, made):
    sqlfront.register_sql(spark, made)
    for text in ("the NOT de", '"de the" OR (zu IN //a)', "die DIN //b/a"):
        got = rows(spark.sql("select * from ctx_search(table(select doc_id, word, path, pos from instances) partition by (doc_id), '%s')" % text))
        assert got == rows(search(made, text).pairs)
    paths = [r[0] for r in rows(made.contexts.select("path"))]
    for expr, mode in (("//a//b", "IN"), ("/r/a", "DIN"), ("//a/b", "DIN")):
        steps = [(a, t) for a, t in re.findall(r"(//|/)(\w+)", expr)]
        want = [p for p in paths if plain_match(p.split("/")[1:], steps, mode == "IN")]
        assert [r[0] for r in rows(spark.sql(f"select path from contexts where ctx_matches(path, '{expr}', '{mode}')"))] == want


def test_parsing_takes_linear_time():
    for odd in ('<a "x ', "<a 'x> ", '<a ">" ', "<!-- ", "<a><b></c>", '<a x="1" ', "</z>", "<a b='"):
        seconds = []
        for n in (4000, 32000):
            began = time.perf_counter()
            parse(odd * n, max_depth=20) if "<a><b>" not in odd else parse("<a>" * 300 + "</c>" * n)
            seconds.append(time.perf_counter() - began)
        assert seconds[1] < 40 * max(seconds[0], 0.005), odd


def test_unclosed_quotes_end_their_tag():
    words = lambda text: [w for w, _, _ in parse(text, attributes=False).words]
    assert words('<p class="x>foo bar</p>') == ["foo", "bar"]
    assert words('<p class="x>foo</p><p class="y>bar</p>') == ["bar"]
    assert words("<p>a</p><p x='1") == ["a"]


def test_stop_words_and_stems(made):
    from pyspark.sql import functions as F

    plain = index.normalised(made.instances, ["the"], lambda w: F.substring(w, 1, 1))
    assert {r["word"] for r in plain.select("word").distinct().collect()} == {"d", "z", "x", "f", "y"}


def test_time_against_size(spark):
    fit = measures.linearity(spark, [(1, 2.0), (2, 4.1), (3, 5.9), (4, 8.0)]).first()
    assert 1.9 < fit["slope"] < 2.1 and fit["r2"] > 0.99
    assert measures.timed(spark.range(10)) > 0
