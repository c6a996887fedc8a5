import pytest

from tagscope.functions.contexts import ContextExpr
from tagscope.operators import explore, index, structural, tree
from tagscope.operators.search import refine, search
from tagscope.sources.corpora import parse_documents
from tests.figures import GUIDES


@pytest.fixture(scope="module")
def guides(spark):
    table = spark.createDataFrame(list(GUIDES.items()), "id long, text string").cache()
    return parse_documents(table, "id", "text")


def docs(result):
    return sorted(r["doc_id"] for r in result.docs.collect())


def paths(span):
    return sorted(r["path"] for r in span.collect())


def test_corpus_sizes(guides):
    assert {r["doc_id"]: r["n_pos"] for r in guides.docs.collect()} == {1: 66, 2: 71}
    assert sorted(map(tuple, guides.elements.groupBy("doc_id").count().collect())) == [(1, 18), (2, 20)]
    assert sorted(map(tuple, guides.instances.groupBy("doc_id").count().collect())) == [(1, 30), (2, 31)]
    assert guides.instances.select("word").distinct().count() == 41
    assert guides.element_contexts.count() == 21
    assert guides.contexts.count() == 13


def test_positions(guides):
    rows = guides.instances.where("word in ('fosse', '42nd', 'street')").select("word", "doc_id", "pos").collect()
    found = {}
    for r in rows:
        found.setdefault(r["word"], set()).add((r["doc_id"], r["pos"]))
    assert found == {"fosse": {(1, 58), (2, 38)}, "42nd": {(1, 20), (1, 26), (2, 51)}, "street": {(1, 21), (1, 53), (1, 27), (2, 20), (2, 52)}}


def test_expressions_match_directly_or_by_containment(guides):
    assert docs(search(guides, "fosse DIN /guide//show/director")) == [2]
    assert docs(search(guides, "fosse IN /guide//show")) == [1, 2]


def test_boolean_query_and_its_span(guides):
    result = search(guides, "(42nd IN //theater//address) AND fosse")
    assert docs(result) == [1, 2]
    assert paths(result.span) == ["/guide/broadway/theater/address", "/guide/broadway/theater/show/director", "/guide/theater/address/street", "/guide/theater/show/name"]
    made = tree.context_tree(result.span, result.pairs).orderBy("preorder").collect()
    assert [r["label"] for r in made] == ["/guide", "/broadway/theater", "/address", "/show/director", "/theater", "/address/street", "/show/name"]
    assert [r["n_docs"] for r in made] == [2, 1, 1, 1, 1, 1, 1]
    narrowed = refine(result, {2: "//director"})
    assert docs(narrowed) == [2]
    assert "/guide/theater/show/name" not in paths(narrowed.span)
    asked = search(guides, "(42nd IN //theater//address) AND (fosse IN //director)")
    assert sorted(map(tuple, narrowed.pairs.collect())) == sorted(map(tuple, asked.pairs.collect()))


def test_anchoring(guides):
    result = search(guides, "(42nd IN //theater//address) AND fosse")
    split = explore.anchor(result.span, "theater")
    assert {r["outer"] for r in split.collect()} == {"/guide/theater", "/guide/broadway/theater"}
    labels = [r["label"] for r in explore.outer_tree(split).orderBy("preorder").collect()]
    assert labels == ["/theater", "/broadway", "/guide"] or labels == ["/theater", "/guide/broadway", "/guide"]
    whole = {(r["path"], r["outer"] + r["inner"]) for r in split.collect()}
    assert all(a == b for a, b in whole)


def test_tag_only_words_are_not_in_the_dictionary(guides):
    words = {r["word"] for r in index.dictionary(index.blocked(guides.instances)).collect()}
    assert "theatre" in words and "theater" not in words


def test_tree_pattern(guides):
    made = index.AugmentedIndex.of(guides)
    text = "/guide/broadway/theater[address][show[contains 'fosse']]"
    assert [tuple(r) for r in structural.Matcher(made).match(text).collect()] == [(2, 11, 41)]
    assert [tuple(r) for r in structural.Matcher(made, "tag_depth").match(text).collect()] == [(2, 11, 41)]
    with pytest.raises(structural.UnsupportedEdge):
        structural.Matcher(made, "tag").match(text)
    lists = made.contexts.where("path = '/guide/broadway/theater/show'").select("doc_id", "start", "end").collect()
    assert sorted(map(tuple, lists)) == [(2, 22, 40), (2, 54, 68)]


def test_a_lone_not_and_plans_agree(guides):
    assert docs(search(guides, "NOT chicago")) == [1]
    for text in ("new NOT chicago", "fosse OR (chicago AND 42nd)", "NOT (new AND chicago)"):
        assert docs(search(guides, text)) == docs(search(guides, text, "setops")) == docs(search(guides, text, "joins"))


def test_session(guides, spark, tmp_path):
    session = explore.Session(spark, guides, f"file://{tmp_path}/state")
    session.query("street")
    session.refine({1: ContextExpr.parse("//address")})
    assert docs(session.result) == [1, 2]
    session.anchor("address")
    assert sorted(r["doc_id"] for r in session.documents("/guide/broadway").collect()) == [2]
    assert len(session.history) == 3
    session.undo()
    assert len(session.history) == 2
