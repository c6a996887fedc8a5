"""Tree patterns over tags and words.

    /guide/broadway/theater[address][show[contains 'fosse']]
    //article[h1[contains 'the']][//p[contains 'of']]

A step is ``/tag`` (child) or ``//tag`` (descendant); brackets hold branches whose
first step is a child if no slash stands before it; ``contains`` asks for a word
anywhere below, ``holds`` for one directly inside. The last step outside of
brackets is the one whose elements are bound.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

_PART = re.compile(r"\s*(?:(//|/)?([\w:.-]+)|(\[)|(\])|(contains|holds)\s+'([^']+)')")


@dataclass
class PatternNode:
    axis: str
    tag: str
    children: list[PatternNode] = field(default_factory=list)
    words: list[tuple[str, bool]] = field(default_factory=list)
    bound: bool = False

    def walk(self):
        yield self
        for c in self.children:
            yield from c.walk()


def parse_pattern(text: str) -> PatternNode:
    """The root of a pattern; the element that answers is marked ``bound``."""
    at = 0

    def fail(what: str):
        raise ValueError(f"{what} at column {at + 1} of pattern {text!r}")

    def chain(inside: bool) -> PatternNode:
        nonlocal at
        top = last = None
        while at < len(text):
            rest = text[at:]
            if not rest.strip() or (inside and rest.lstrip().startswith("]")):
                break
            word = re.match(r"\s*(contains|holds)\s+'([^']+)'", rest)
            step = re.match(r"\s*(//|/)?([\w:.-]+)", rest)
            if rest.lstrip().startswith("["):
                if last is None:
                    fail("a branch without a step")
                at += rest.index("[") + 1
                inner = re.match(r"\s*(contains|holds)\s+'([^']+)'\s*\]", text[at:])
                if inner:
                    last.words.append((inner[2].lower(), inner[1] == "holds"))
                    at += inner.end()
                    continue
                last.children.append(chain(True))
                if not text[at:].lstrip().startswith("]"):
                    fail("expected ]")
                at += text[at:].index("]") + 1
                continue
            if word or not step:
                fail("expected a step")
            if last is not None and not step[1]:
                fail("expected / or //")
            if top is None and not inside and not step[1]:
                fail("expected / or //")
            node = PatternNode(step[1] or "/", step[2])
            if last is None:
                top = node
            else:
                last.children.append(node)
            last = node
            at += step.end()
        if top is None:
            fail("an empty pattern")
        if not inside:
            last.bound = True
        return top

    root = chain(False)
    if at < len(text.rstrip()):
        fail("something is left")
    return root


def has_direct_edges(node: PatternNode) -> bool:
    """Whether a pattern asks for children or for words directly inside (the root step apart)."""
    return any(c.axis == "/" for n in node.walk() for c in n.children) or any(direct for n in node.walk() for _, direct in n.words)
