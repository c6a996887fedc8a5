"""A stack machine from tagged text to elements and words.

Start tags, end tags and words take one position each, from 1; an element ends
where the tag that closes it stands, also if that tag only implies its end; at the
end of the text it ends one further. Comments and declarations take none.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

# Fixed values of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = ("script", "style")
INLINE = frozenset("a abbr b big cite code em font i kbd s small span strike strong sub sup tt u".split())
#: For the tidy repair: a start tag ends open elements of these tags, up to one of the scope.
IMPLIED = {"p": ("p",), "li": ("li",), "td": ("td", "th"), "th": ("td", "th"), "tr": ("tr", "td", "th"), "option": ("option",
    ), "div": ("p",), "ul": ("p",), "ol": ("p",), "table": ("p",), "h1": ("p",), "h2": ("p",), "h3": ("p",)}
SCOPE = frozenset("ul ol table select article body html div td th".split())

# never gives a character back and holds whatever follows a tag's name, so a text is read once
_MARK = re.compile(r"<(?:!--.*?(?:-->|\Z)|[!?][^>]*+>?|(/?)([A-Za-z][^\s/>]*+)((?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)(>?))", re.S)
_ATTRIBUTE = re.compile(r"([^\s=/\"'>]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")
_RAW_END = {tag: re.compile(rf"</{tag}\s*>", re.I) for tag in RAW}
ENTITY = re.compile(r"&(?:#[0-9]+|#[xX][0-9a-fA-F]+|amp|lt|gt|quot|apos|nbsp|copy|middot);?")
_WORD = re.compile(r"[^\W_]+")


def decode(text: str) -> str:
    return ENTITY.sub(lambda m: html.unescape(m[0] if m[0].endswith(";") else m[0] + ";"), text) if "&" in text else text


def marks(text: str) -> Iterator[tuple[int, int, str, bool, str]]:
    """(start, end, name, whether it is an end tag, what stands behind the name) of each mark; comments and declarations have no name.

    A tag that the text's end cuts off ends there. A quote that is never closed ends its tag at the next ``>``.
    """
    at = 0
    while (found := _MARK.search(text, at)) is not None:
        at, name, body = found.end(), found[2] or "", found[3] or ""
        if name and not found[4] and at < len(text):
            shut = text.find(">", at)
            body, at = (body + text[at:shut], shut + 1) if shut >= 0 else (body + text[at:], len(text))
        # send(place) goes on from there
        to = yield found.start(), at, name.lower(), bool(found[1]), body
        if to is not None:
            at = to
            yield  # what send gives back


@dataclass
class Parsed:
    """elements: [parent, path, tag, depth, start, end, is_attr, chain]; words: (word, element, position).

    A chain is the elements from the root to the element itself, cut like its path; without
    ``max_depth`` both take space by the square of the depth.
    """

    elements: list[list] = field(default_factory=list)
    words: list[tuple[str, int, int]] = field(default_factory=list)
    repairs: dict[str, int] = field(default_factory=dict)
    positions: int = 0

    @property
    def broken(self) -> int:
        return sum(self.repairs.values())


def parse(text: str, repair: str = "none", attributes: bool = True, max_depth: int | None = None, raw_text: bool = False) -> Parsed:
    """Parse one document; ``repair`` is none, tidy or strict (the caller rejects what is broken)."""
    out = Parsed()
    stack: list[int] = []
    opened: dict[str, int] = {}  # open elements by tag, without attributes
    at = 0

    def note(what: str) -> None:
        out.repairs[what] = out.repairs.get(what, 0) + 1

    def begin(tag: str, is_attr: bool = False) -> int:
        nonlocal at
        at += 1
        parent = stack[-1] if stack else -1
        above = out.elements[parent] if stack else None
        depth = above[3] + 1 if above else 1
        cut = above and max_depth and depth > max_depth
        path = above[1] if cut else f"{above[1] if above else ''}/{tag}"
        chain = above[7] if cut else [*(above[7] if above else ()), len(out.elements)]
        out.elements.append([parent, path, tag, depth, at, None, is_attr, chain])
        stack.append(len(out.elements) - 1)
        if not is_attr:
            opened[tag] = opened.get(tag, 0) + 1
        return stack[-1]

    def say(words: str) -> None:
        nonlocal at
        for word in _WORD.findall(decode(words).lower()):
            at += 1
            if stack:
                out.words.append((word, stack[-1], at))

    def finish(keep: int, end: int) -> None:
        while len(stack) > keep:
            own = out.elements[stack.pop()]
            own[5] = end
            if not own[6]:
                opened[own[2]] -= 1

    told = 0
    reader = marks(text)
    for start, after, tag, ending, rest in reader:
        say(text[told:start])
        told = after
        if not tag:
            continue
        if ending:
            for k in range(len(stack) - 1 if opened.get(tag) else -1, -1, -1):
                if out.elements[stack[k]][2] == tag and not out.elements[stack[k]][6]:
                    at += 1
                    if k < len(stack) - 1:
                        note("implied end")
                    finish(k, at)
                    break
            else:
                note("stray end")
            continue
        if repair == "tidy" and any(opened.get(t) for t in IMPLIED.get(tag, ())):
            for k in range(len(stack) - 1, -1, -1):
                name = out.elements[stack[k]][2]
                if name in IMPLIED[tag]:
                    note("implied end")
                    finish(k, at + 1)
                    break
                if name in SCOPE:
                    break
        begin(tag)
        body = rest.rstrip("/")
        if attributes and body.strip():
            for a in _ATTRIBUTE.finditer(body):
                begin(a[1].lower(), True)
                say(a[2] or a[3] or a[4] or "")
                at += 1
                finish(len(stack) - 1, at)
        if tag in RAW:
            shut = _RAW_END[tag].search(text, after)
            if raw_text:
                say(text[after : shut.start() if shut else len(text)])
            at += 1
            finish(len(stack) - 1, at)
            told = shut.end() if shut else len(text)
            reader.send(told)
        elif tag in VOID or rest.endswith("/"):
            at += 1
            finish(len(stack) - 1, at)
    say(text[told:])
    if stack:
        note("open at end")
    finish(0, at + 1)
    out.positions = at
    return out


def cleaned(text: str) -> tuple[str, dict[str, int]]:
    """Well-formed text of a tidy parse, and what was mended."""
    parsed = parse(text, "tidy", attributes=False)
    numbered = list(enumerate(parsed.elements))
    events = sorted([(e[4], 1, i, f"<{e[2]}/>" if e[2] in VOID else f"<{e[2]}>") for i, e in numbered] + [(e[5],
        0, -i, f"</{e[2]}>") for i, e in numbered if e[2] not in VOID] + [(p, 2, 0, html.escape(w)) for w, _, p in parsed.words],
        key=lambda x: (x[0], x[1], x[2]))
    return " ".join(e[3] for e in events), parsed.repairs
