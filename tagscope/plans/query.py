"""Boolean word and phrase queries whose terms may be qualified by contexts.

    (the IN //title) AND NOT ("de la" DIN /html//p)

NOT binds closest, then AND, then OR; ``a NOT b`` is ``a AND NOT b``.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column

from tagscope.functions.contexts import ContextExpr

_TOKEN = re.compile(r'\s*(?:(\()|(\))|"([^"]*)"|((?://|/)[^\s()"]*)|([^\s()"]+))')
_WORD = re.compile(r"[^\W_]+")


class QueryError(ValueError):
    """What is wrong with a query, and at which column."""

    def __init__(self, what: str, column: int):
        super().__init__(f"{what} at column {column + 1}")
        self.column = column + 1


@dataclass(frozen=True)
class Term:
    """A word or phrase, and the (mode, expression) pairs that its contexts must all meet."""

    words: tuple[str, ...]
    limits: tuple[tuple[str, ContextExpr], ...] = ()

    def within(self, expr: ContextExpr, mode: str = "IN") -> Term:
        return Term(self.words, (*self.limits, (mode, expr)))


@dataclass(frozen=True)
class And:
    parts: tuple


@dataclass(frozen=True)
class Or:
    parts: tuple


@dataclass(frozen=True)
class Not:
    part: object


Query = Term | And | Or | Not


def parse_query(text: str) -> Query:
    tokens, at = [], 0
    while at < len(text.rstrip()):
        found = _TOKEN.match(text, at)
        if not found:
            raise QueryError("unbalanced quote", at)
        kind = ("(", ")", "phrase", "expr", "word")[found.lastindex - 1]
        if kind == "word" and found[5] in ("AND", "OR", "NOT", "IN", "DIN"):
            kind = found[5]
        tokens.append((kind, found[found.lastindex], found.start(found.lastindex)))
        at = found.end()
    tokens.append(("end", "", len(text)))
    place = 0

    def peek() -> str:
        return tokens[place][0]

    def take(*kinds: str) -> tuple:
        nonlocal place
        if peek() not in kinds:
            raise QueryError(f"expected {' or '.join(kinds)}, found {tokens[place][1] or 'the end'}", tokens[place][2])
        place += 1
        return tokens[place - 1]

    def either() -> Query:
        parts = [both()]
        while peek() == "OR":
            take("OR")
            parts.append(both())
        return parts[0] if len(parts) == 1 else Or(tuple(parts))

    def both() -> Query:
        parts = [single()]
        while peek() in ("AND", "NOT"):
            if peek() == "AND":
                take("AND")
            parts.append(single())
        return parts[0] if len(parts) == 1 else And(tuple(parts))

    def single() -> Query:
        if peek() == "NOT":
            take("NOT")
            return Not(single())
        if peek() == "(":
            take("(")
            inner = either()
            take(")")
            return inner
        _, said, column = take("word", "phrase")
        words = tuple(_WORD.findall(said.lower()))
        if not words:
            raise QueryError("a term without a word", column)
        term = Term(words)
        while peek() in ("IN", "DIN"):
            mode = take("IN", "DIN")[0]
            _, expr, column = take("expr")
            try:
                term = term.within(ContextExpr.parse(expr), mode)
            except ValueError as wrong:
                raise QueryError(str(wrong), column) from wrong
        return term

    out = either()
    take("end")
    return out


def normalized(query: Query) -> Query:
    """NOT pushed to the terms, double NOT removed, nested AND and OR flattened."""

    def walk(q: Query, negated: bool) -> Query:
        if isinstance(q, Term):
            return Not(q) if negated else q
        if isinstance(q, Not):
            return walk(q.part, not negated)
        kind = (Or if isinstance(q, And) else And) if negated else type(q)
        parts: list = []
        for p in q.parts:
            inner = walk(p, negated)
            parts += inner.parts if isinstance(inner, kind) else [inner]
        return kind(tuple(parts))

    return walk(query, False)


def terms_of(query: Query) -> list[Term]:
    """The distinct terms, in the order of their first use."""
    if isinstance(query, Term):
        return [query]
    parts = (query.part,) if isinstance(query, Not) else query.parts
    return list(dict.fromkeys(t for p in parts for t in terms_of(p)))


def predicate(query: Query, has: Callable[[Term], Column]) -> Column:
    """The query as a column, given a column that tells whether a document has a term."""
    if isinstance(query, Term):
        return has(query)
    if isinstance(query, Not):
        return ~predicate(query.part, has)
    out = None
    for p in query.parts:
        c = predicate(p, has)
        out = c if out is None else out & c if isinstance(query, And) else out | c
    return out


def spelled(query: Query) -> str:
    """Text that parses to the query."""
    if isinstance(query, Term):
        return '"' + " ".join(query.words) + '"' + "".join(f" {mode} {expr}" for mode, expr in query.limits)
    if isinstance(query, Not):
        return f"NOT ({spelled(query.part)})"
    return (" AND " if isinstance(query, And) else " OR ").join(f"({spelled(p)})" for p in query.parts)


def holds(query: Query, present: set[Term]) -> bool:
    """The query for one document, given the terms that it has."""
    if isinstance(query, Term):
        return query in present
    if isinstance(query, Not):
        return not holds(query.part, present)
    return (all if isinstance(query, And) else any)(holds(p, present) for p in query.parts)


def refined(query: Query, which: dict[int, ContextExpr], mode: str = "IN") -> Query:
    """The query with terms, counted from 1 in order of first use, limited further."""
    terms = terms_of(query)
    swap = {terms[n - 1]: terms[n - 1].within(expr, mode) for n, expr in which.items()}

    def walk(q: Query) -> Query:
        if isinstance(q, Term):
            return swap.get(q, q)
        return Not(walk(q.part)) if isinstance(q, Not) else type(q)(tuple(map(walk, q.parts)))

    return walk(query)
