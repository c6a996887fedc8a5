"""Context expressions and column functions on contexts.

A context is the path of tags from the root to an element, written ``/a/b``. An
expression such as ``/guide//show`` asks for children (``/``) and descendants
(``//``, none or more tags between). DIN matches the whole context; IN also what
lies below it.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

_STEP = re.compile(r"(//|/)([\w:.-]+)")
#: Runs of letters and digits.
WORD = r"[\p{L}\p{N}]+"


@dataclass(frozen=True)
class ContextExpr:
    """Steps of (axis, tag)."""

    steps: tuple[tuple[str, str], ...]

    @classmethod
    def parse(cls, text: str) -> ContextExpr:
        steps, at = [], 0
        for found in _STEP.finditer(text):
            if found.start() != at:
                break
            steps.append((found[1], found[2]))
            at = found.end()
        if not steps or at != len(text):
            raise ValueError(f"context expression {text!r}: no step at column {at + 1}")
        return cls(tuple(steps))

    def __str__(self) -> str:
        return "".join(axis + tag for axis, tag in self.steps)

    @property
    def direct(self) -> bool:
        """Whether every step is a child step."""
        return all(axis == "/" for axis, _ in self.steps)

    def pattern(self, mode: str = "DIN") -> str:
        """A pattern that Java, RE2 and DuckDB read alike."""
        body = "".join(("(?:/[^/]+)*/" if axis == "//" else "/") + tag.replace(".", "[.]") for axis, tag in self.steps)
        return f"^{body}{'(?:/[^/]+)*' if mode == 'IN' else ''}$"

    def matches(self, path: Column, mode: str = "DIN") -> Column:
        return path.rlike(self.pattern(mode))


def words_of(text: Column) -> Column:
    """The words of a text, lower-cased, in order."""
    return F.regexp_extract_all(F.lower(text), F.lit(WORD), 0)


def tags_of(path: Column) -> Column:
    return F.filter(F.split(path, "/"), lambda t: t != "")


def path_of(tags: Column) -> Column:
    return F.concat(F.lit("/"), F.array_join(tags, "/"))


def context_id(path: Column) -> Column:
    return F.xxhash64(path)


def capped(path: Column, depth: int) -> Column:
    """The context cut to its first tags."""
    return path_of(F.slice(tags_of(path), 1, depth))


def anchor_places(tags: Column, tag: str, occurrence: str = "first") -> Column:
    """Positions, from 1, of an anchor tag in a context: the first, the last or each."""
    places = F.filter(F.transform(tags, lambda t, i: F.when(t == tag, i + 1)), lambda i: i.isNotNull())
    if occurrence == "each":
        return places
    if occurrence not in ("first", "last"):
        raise ValueError(f"occurrence {occurrence!r}: first, last or each")
    return F.slice(places, 1 if occurrence == "first" else -1, 1) if occurrence == "first" else F.when(F.size(places) > 0, F.slice(places, -1, 1)).otherwise(places)
