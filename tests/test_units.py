import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from tagscope.functions.contexts import ContextExpr
from tagscope.functions.markup import cleaned, parse
from tagscope.plans.pattern import parse_pattern
from tagscope.plans.query import And, Not, Or, QueryError, Term, holds, normalized, parse_query, terms_of


def plain_match(tags, steps, below):
    """Expression matching by dynamic programming, without patterns."""
    states = {0}
    for k, tag in enumerate(tags):
        following = set()
        for s in states:
            if s < len(steps):
                axis, want = steps[s]
                if want == tag:
                    following.add(s + 1)
                if axis == "//":
                    following.add(s)
            elif below:
                following.add(s)
        states = following
    return len(steps) in states


@settings(max_examples=300, deadline=None)
@given(st.lists(st.sampled_from("abc"), min_size=1, max_size=6), st.lists(st.tuples(st.sampled_from(["/", "//"]), st.sampled_from("abc")), min_size=1, max_size=4))
def test_expressions(tags, steps):
    expr = ContextExpr(tuple(steps))
    path = "/" + "/".join(tags)
    assert bool(re.match(expr.pattern("DIN"), path)) == plain_match(tags, steps, False)
    assert bool(re.match(expr.pattern("IN"), path)) == plain_match(tags, steps, True)


@pytest.mark.parametrize("text", ["", "a//", "///b", "a", "/a/"])
def test_bad_expressions(text):
    with pytest.raises(ValueError):
        ContextExpr.parse(text)


def test_grammar():
    a, b, c = (Term((x,)) for x in "abc")
    assert parse_query("a AND b OR c") == Or((And((a, b)), c))
    assert parse_query("a NOT b") == And((a, Not(b)))
    assert parse_query('"de la" IN //p').words == ("de", "la")
    assert normalized(parse_query("NOT (a AND NOT b)")) == Or((Not(a), b))
    assert len(terms_of(parse_query(" OR ".join(f"w{i}" for i in range(65))))) == 65
    for bad in ("(a", "a AND", '"a', "a IN", "a IN x//", "AND b"):
        with pytest.raises(QueryError):
            parse_query(bad)


@settings(max_examples=100, deadline=None)
@given(st.recursive(st.sampled_from([Term(("a",)), Term(("b",)), Term(("c",))]), lambda q: st.one_of(q.map(Not),
    st.lists(q, min_size=2, max_size=3).map(lambda x: And(tuple(x))), st.lists(q, min_size=2, max_size=3).map(lambda x: Or(tuple(x)))),
    max_leaves=8), st.sets(st.sampled_from([Term(("a",)), Term(("b",)), Term(("c",))])))
def test_normal_form_means_the_same(query, present):
    assert holds(query, present) == holds(normalized(query), present)


def spans(text, **options):
    return [(e[1], e[4], e[5]) for e in parse(text, **options).elements]


def test_malformed_markup():
    assert parse("").elements == [] and parse("only words").words == []
    assert spans("<a><b></a></b>") == [("/a", 1, 3), ("/a/b", 2, 3)]
    assert spans("<a></c><b>x") == [("/a", 1, 4), ("/a/b", 2, 4)]
    assert [w for w, _, _ in parse("<P>x<script>var t='</p>';</script>y<!-- <b>z</b> --></P>").words] == ["x", "y"]
    assert spans('<a t="x > y">z</a>', attributes=False) == [("/a", 1, 3)]
    assert spans('<a t="u v">z</a>') == [("/a", 1, 7), ("/a/t", 2, 5)]
    assert [w for w, _, _ in parse("<p>a&amp;b&ampc &am &#233;</p>").words] == ["a", "b", "c", "am", "é"]
    assert spans("<p>a<p>b", repair="none")[1][0] == "/p/p" and spans("<p>a<p>b", repair="tidy")[1][0] == "/p"
    deep = parse("<x>" * 300 + "w", max_depth=5)
    assert deep.elements[-1][3] == 300 and deep.elements[-1][1] == "/x" * 5
    assert parse("<a-b><c:d>x</c:d></a-b>").elements[1][1] == "/a-b/c:d"
    text, mended = cleaned("<p><b>x<br><p>y")
    assert mended and parse(text, "strict").broken == 0


def test_patterns():
    root = parse_pattern("//article[h1[contains 'the']][//p[contains 'of']]/x")
    assert root.tag == "article" and [c.axis + c.tag for c in root.children] == ["/h1", "//p", "/x"] and root.children[2].bound
    for bad in ("", "a", "//a[", "//a[b", "//a]"):
        with pytest.raises(ValueError):
            parse_pattern(bad)
