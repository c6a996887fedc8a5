"""Main text of web pages by boosted trees over DOM nodes.

A page is parsed to block elements with the text runs between them. Each block
has features: its tag, tokens of its attributes, depth, text and link density of
its subtree, and how it stands among its siblings. Boosted trees give the odds
that the block belongs to the article or holds it; decoding then chooses keep or
drop for all blocks at once, with the greatest likelihood among choices in which
nothing below a dropped block is kept. The text runs of kept blocks are the text.

The trees are fitted on pages made here by ``example_page`` from random layouts
(``EXAMPLES`` of them), whose blocks are known; no given page is used.

Defined cases: a null page is an empty one and its text the empty string; text
outside of tags counts as body text; scripts, styles, templates, titles, text
areas and inner frames are skipped, the last four only where they end; unclosed and stray tags are mended as
browsers do for paragraphs, items and cells; repeated and null page_ids are
extracted each; columns other than page_id, url and html are not looked at.
"""

from __future__ import annotations

import html as references
import random
import re
import zlib
from collections.abc import Iterator
from functools import cache, lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagscope.functions.markup import marks
from tagscope.llm.batches import by_bytes
from tagscope.llm.boosting import Forest, fit

#: Pages that the trees are fitted on.
EXAMPLES = 400
#: Made pages besides, where many siblings stand under one parent, and how many at most.
LONG_EXAMPLES, MANY = 36, 400
#: What there are many of.
LONG = ("parts", "flat", "list", "table", "menu", "comments")

# Fixed values of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style template textarea title iframe".split())
TO_THE_END = frozenset(("script", "style"))  # raw to the page's end where their end tag is missing
FOREIGN = frozenset(("svg", "math"))  # what is in them stands in the block around
INLINE = frozenset("a abbr acronym b bdi bdo big button cite code data del dfn em font i ins kbd label mark q s samp small span strike strong sub sup time tt u var".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
LEAVES = CLOSES_P | frozenset(SAME) | frozenset("html head body noscript object select iframe textarea tbody thead tfoot caption".split())  # tags that end what is foreign
SCOPE = frozenset("ul ol dl table html body".split())

_ATTRIBUTE = re.compile(r"\b(?:class|id|role|itemprop|aria-label)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_RAW_END = {tag: re.compile(rf"</{tag}\s*>", re.I) for tag in RAW}
_SELF_CLOSED = re.compile(r"(?:^|[\s\"'])/\s*$")
#: White space of HTML, and the no-break space that pages use for it.
_SPACE = re.compile(r"[ \t\n\r\f\xa0]+")

TAGS = ("html", "body", "main", "article", "section", "div", "p", "h1", "h2", "h3", "ul", "ol", "li", "blockquote", "pre", "table", "nav", "header", "footer", "aside", "form", "figure")
AGAINST = re.compile(r"(?:^|[^a-z])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|nav\w*|menu\w*|breadcrumbs?|foot\w*|head(?:er)?|masthead|side\w*|widget|related|recommend\w*|share|social|comment\w*|disqus|repl(?:y|ies)|cookie\w*|consent|notice|alert|popup|modal|subscribe|newsletter|login|signup|search|copyright|pager?|pagination|tags?|meta)(?:$|[^a-z])")
FOR = re.compile(r"(?:^|[^a-z])(?:article\w*|content|post|entry|story|main|body|text|page-content)(?:$|[^a-z])")


#: Columns for the tokens of attributes, which are dealt to them by hash.
TOKEN_COLUMNS = 96
_ATTRIBUTE_WORD = re.compile(r"[a-z]+")


@lru_cache(maxsize=65536)
def attribute_columns(attributes: str) -> tuple[bool, bool, tuple[int, ...]]:
    """Whether words of the two lists are in a block's attributes, and the columns of its tokens (runs of letters)."""
    tokens = {zlib.crc32(w.encode()) % TOKEN_COLUMNS for w in _ATTRIBUTE_WORD.findall(attributes)}
    return bool(AGAINST.search(attributes)), bool(FOR.search(attributes)), tuple(sorted(tokens))


class Block:
    """A block element: what stands in it directly, and what features need of its subtree."""

    __slots__ = ("alike", "attributes", "depth", "index", "kids", "links", "parent", "position", "runs", "tag", "text", "words")

    def __init__(self, tag: str, attributes: str, parent: Block | None, index: int):
        self.tag, self.attributes, self.parent, self.index = tag, attributes, parent, index
        self.depth = parent.depth + 1 if parent else 0
        self.kids: list[Block] = []
        self.alike: dict[str, int] = {}  # kids by tag
        self.runs = self.text = self.links = self.words = self.position = 0
        if parent:
            self.position = len(parent.kids)
            parent.kids.append(self)
            parent.alike[tag] = parent.alike.get(tag, 0) + 1


def parse(page: str) -> tuple[list[Block], list[tuple[int, str]]]:
    """Blocks in page order, and the text runs with the number of the block that each stands in."""
    root = Block("html", "", None, 0)
    blocks, runs, stack, buffer = [root], [], [("html", root)], []
    linked = foreign = 0
    opened: dict[str, list[int]] = {"html": [0]}  # places in the stack by tag

    def push(tag: str, block: Block) -> None:
        opened.setdefault(tag, []).append(len(stack))
        stack.append((tag, block))

    def top(*names: str) -> int:
        """The topmost place of an open element of these names; 0 (the root) if there is none."""
        return max((opened[name][-1] for name in names if opened.get(name)), default=0)

    def flush() -> None:
        if buffer:
            run = _SPACE.sub(" ", "".join(buffer)).strip()
            buffer.clear()
            if run:
                block = stack[-1][1]
                block.runs += 1
                runs.append((block.index, run))

    def pop_to(depth: int) -> None:
        nonlocal linked, foreign
        while len(stack) > depth:
            tag, _ = stack.pop()
            if tag:
                opened[tag].pop()
            linked -= tag == "a"
            foreign -= tag in FOREIGN

    def close(names: tuple[str, ...], stop: frozenset[str]) -> None:
        """Close the topmost of these names, unless one of ``stop`` stands above it."""
        k = top(*names)
        if k and k > top(*stop.difference(names)):
            flush()
            pop_to(k)

    def say(raw: str) -> None:
        if raw:
            text = references.unescape(raw) if "&" in raw else raw
            buffer.append(text)
            n = len(text.strip())
            block = stack[-1][1]
            block.text += n
            block.words += text.count(" ") + 1 if n else 0
            block.links += n if linked else 0

    unended: set[str] = set()

    def raw_end(tag: str, at: int) -> int:
        shut = None if tag in unended else _RAW_END[tag].search(page, at)
        if not shut:
            unended.add(tag)
        return shut.end() if shut else -1

    at, reader = 0, marks(page)
    for start, after, tag, ending, rest in reader:
        say(page[at:start])
        at = after
        if not tag:
            continue
        if ending:
            depth = top(tag) if foreign or tag in FOREIGN else 0
            if depth and stack[depth][1] is stack[depth - 1][1] and (tag in FOREIGN or 0 < min(opened[t][0] for t in FOREIGN if opened.get(t)) < depth):
                pop_to(depth)
            elif tag in INLINE or tag in VOID:
                # an inline element ends without those opened inside it; below them it stays in the stack without a name
                k = top(tag)
                if k and stack[k][1] is stack[-1][1] and stack[k][1] is stack[k - 1][1]:
                    opened[tag].pop()
                    stack[k] = ("", stack[k][1])
                    linked -= tag == "a"
                    while not stack[-1][0]:
                        stack.pop()
            else:
                close((tag,), frozenset())
            continue
        if tag in VOID:
            if tag in ("br", "hr"):
                buffer.append(" ")
            continue
        closed = bool(_SELF_CLOSED.search(rest))
        if tag in RAW:
            if not closed or (tag in TO_THE_END and not foreign):
                shut = raw_end(tag, at)
                at = shut if shut >= 0 else len(page) if tag in TO_THE_END else at
                reader.send(at)
            continue
        if foreign and tag in LEAVES:
            pop_to(min(opened[t][0] for t in FOREIGN if opened.get(t)))
        if tag in INLINE or tag in FOREIGN or foreign:
            if foreign and tag == "text":
                buffer.append(" ")
            if not closed or tag in INLINE - {"button"} and not foreign:
                push(tag, stack[-1][1])
                linked += tag == "a"
                foreign += tag in FOREIGN
            continue
        if tag in ("html", "body") and opened.get(tag):
            continue
        if tag in CLOSES_P:
            close(("p",), SCOPE)
        if tag in SAME:
            close(SAME[tag], SCOPE - frozenset(SAME[tag]))
        flush()
        attributes = " ".join("".join(g) for g in _ATTRIBUTE.findall(rest)).lower() if rest else ""
        block = Block(tag, attributes, stack[-1][1], len(blocks))
        blocks.append(block)
        if not closed or tag not in ("object", "select", "noscript"):
            push(tag, block)
    say(page[at:])
    flush()
    return blocks, runs


def features(blocks: list[Block]) -> np.ndarray:
    """A row of numbers for each block."""
    size = len(blocks)
    text, links, words, below, paragraphs = ([0] * size for _ in range(5))
    for b in reversed(blocks):
        i = b.index
        text[i] += b.text
        links[i] += b.links
        words[i] += b.words
        paragraphs[i] += b.tag == "p" and b.text > 40
        below[i] += 1
        if b.parent:
            j = b.parent.index
            text[j] += text[i]
            links[j] += links[i]
            words[j] += words[i]
            below[j] += below[i]
            paragraphs[j] += paragraphs[i]
    whole, inside = max(1, text[0]), [0] * size
    own = len(TAGS) + TOKEN_COLUMNS
    out = np.zeros((size, own + 16))
    for b in blocks:
        i, row = b.index, out[b.index]
        parent = b.parent
        up = parent.index if parent else 0
        if b.tag in TAGS:
            row[TAGS.index(b.tag)] = 1
        against, for_, tokens = attribute_columns(b.attributes)
        for k in tokens:
            row[len(TAGS) + k] = 1
        bad = against or b.tag in ("nav", "footer", "aside", "form", "header")
        inside[i] = inside[up] if parent else 0
        position = b.position
        before = parent.kids[position - 1] if parent and position else None
        row[own:] = (
            b.depth, against, for_, inside[i], np.log1p(text[i]), links[i] / max(1, text[i]), text[i] / below[i], paragraphs[i],
            text[i] / max(1, text[up]), text[i] / whole, b.text / max(1, text[i]), text[i] / max(1, words[i]),
            len(parent.kids) if parent else 0, position / max(1, len(parent.kids) - 1) if parent else 0,
            text[before.index] / whole if before else -1, parent.alike[b.tag] if parent else 0,
        )
        if bad:
            inside[i] = 1
    return out


def decode(blocks: list[Block], odds: np.ndarray) -> list[bool]:
    """Keep or drop for each block, likeliest with nothing kept below a dropped one; the root is kept."""
    keep, drop = -np.logaddexp(0, -odds), -np.logaddexp(0, odds)
    dropped = drop.tolist()  # of a subtree that is dropped as a whole
    best = keep.tolist()  # of a subtree whose top is kept, then the better of both
    for b in reversed(blocks):
        i = b.index
        if b.parent:
            dropped[b.parent.index] += dropped[i]
            best[b.parent.index] += max(best[i], dropped[i])
    kept = [True] * len(blocks)
    for b in blocks[1:]:
        kept[b.index] = kept[b.parent.index] and best[b.index] >= dropped[b.index]
    return kept


def _words(rng: random.Random, low: int, high: int) -> str:
    made = ["".join(rng.choice(("ta", "re", "mo", "lin", "es", "th", "an", "do", "ka", "si")) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(low, high))]
    return " ".join(made).capitalize() + rng.choice(("", ".", ".", "!"))


def example_page(rng: random.Random, long: str = "") -> tuple[str, dict[str, bool]]:
    """A page of random layout whose blocks carry ``data-n`` numbers; which numbers are kept. long: one of ``LONG``."""
    truth: dict[str, bool] = {}

    def size(kind: str, low: int, high: int) -> int:
        return rng.randint(50, MANY) if long == kind else rng.randint(low, high)

    def el(tag: str, keep: bool, inner: str, attributes: str = "") -> str:
        name = str(len(truth))
        truth[name] = keep
        if tag in ("nav", "header", "footer", "aside", "form") and rng.random() < 0.5:
            attributes = ""  # the tag alone tells
        return f'<{tag} data-n="{name}"{" " + attributes if attributes else ""}>{inner}</{tag}>'

    def label(*names: str) -> str:
        # beside the name that tells, others that do not
        noise = " " + _words(rng, 1, 2).lower().strip(".!") if rng.random() < 0.5 else ""
        return f'{rng.choice(("class", "id"))}="{rng.choice(names)}{noise}"' if rng.random() < 0.75 else ""

    def link_list(count: int) -> str:
        return el("ul", False, "".join(el("li", False, f'<a href="#">{_words(rng, 1, 3)}</a>') for _ in range(count)))

    def junk(kind: str) -> str:
        if kind == "menu":
            return el(rng.choice(("nav", "nav", "div", "header")), False, link_list(size("menu", 3, 12)), label("nav", "menu", "navbar", "top-menu", "breadcrumbs"))
        if kind == "header":
            return el(rng.choice(("header", "div")), False, el(rng.choice(("h1", "div", "p")), False, _words(rng,
                1, 4)) + (link_list(4) if rng.random() < 0.5 else ""), 'class="site-header"' if rng.random() < 0.7 else 'id="masthead"')
        if kind == "footer":
            return el(rng.choice(("footer", "footer", "div")), False, f"&copy; {_words(rng, 2, 14)}" if rng.random() < 0.6 else el("p",
                False, _words(rng, 3, 20)) + link_list(3), label("footer", "site-footer", "copyright") or 'class="footer"')
        if kind == "ad":
            return el(rng.choice(("div", "div", "aside", "section")), False, _words(rng, 3, 30) if rng.random() < 0.7 else el("p",
                False, _words(rng, 3, 30)), f'class="{rng.choice(("ad", "ads", "advert", "banner", "sponsored", "promo"))}"')
        if kind == "side":
            return el(rng.choice(("aside", "div")), False, el("h3", False, _words(rng, 1, 4)) + link_list(rng.randint(2,
                8)) + (el("p", False, _words(rng, 5, 40)) if rng.random() < 0.5 else ""), label("sidebar", "side-bar",
                "related", "widget") or 'class="sidebar"')
        if kind == "form":
            return el("form", False, el("p", False, _words(rng, 2, 15)) + '<label>x</label><input name="q">', label("search", "subscribe", "newsletter", "login"))
        if kind == "notice":
            return el(rng.choice(("div", "section")), False, el("p", False, _words(rng, 5, 45)), f'class="{rng.choice(("cookie-notice", "notice", "consent", "alert", "cookie-banner"))}"')
        comments = "".join(el(rng.choice(("div", "li", "article")), False, el("p", False, _words(rng, 5, 60)), label("comment", "reply") or 'class="comment"') for _ in range(size("comments", 1, 6)))
        return el(rng.choice(("section", "div", "ol")), False, el("h2", False, _words(rng, 1, 3)) + comments, f'{rng.choice(("class", "id"))}="{rng.choice(("comments", "comment-list", "disqus", "reader-comments"))}"')

    def part() -> str:
        dice = rng.random()
        if dice < 0.7:
            return el("p", True, _words(rng, 1, 6) if rng.random() < 0.25 else _words(rng, 5, 160), f'class="{_words(rng, 1, 2).lower().strip(".!")}"' if rng.random() < 0.15 else "")
        if dice < 0.8:
            return el(rng.choice(("h2", "h3")), True, _words(rng, 1, 8))
        if dice < 0.87:
            return el(rng.choice(("ul", "ol")), True, "".join(el("li", True, _words(rng, 2, 25)) for _ in range(rng.randint(2, 6))))
        if dice < 0.92:
            return el("blockquote", True, el("p", True, _words(rng, 5, 50)))
        if dice < 0.95:
            return el("pre", True, _words(rng, 4, 40))
        return el("table", True, "".join(el("tr", True, "".join(el("td", True, _words(rng, 1, 4)) for _ in range(3))) for _ in range(3)))

    inner = el("h1", True, _words(rng, 1, 20)) if rng.random() < 0.9 else ""
    if long == "list":
        inner += el(rng.choice(("ul", "ol")), True, "".join(el("li", True, _words(rng, 2, 25)) for _ in range(rng.randint(50, MANY))))
    if long == "table":
        inner += el("table", True, "".join(el("tr", True, "".join(el("td", True, _words(rng, 1, 4)) for _ in range(3))) for _ in range(rng.randint(50, MANY))))
    for _ in range(rng.randint(50, MANY) if long in ("parts", "flat") else rng.choice((0, 1, 1, 2, 3, 5, 8, 13, 20)) or rng.randint(0, 1)):
        inner += part()
        if rng.random() < (0.01 if long else 0.04):
            inner += junk(rng.choice(("ad", "side")))
    if rng.random() < 0.15:
        inner += junk("comments")
    body = inner if long == "flat" else el("article", True, inner, label("post", "entry", "article")) if rng.random() < 0.7 else el(rng.choice(("div",
        "section", "main")), True, inner, label("content", "post", "article-body", "entry-content", "story") or 'class="content"')
    above = [junk(k) for k in ("menu", "header", "notice", "ad", "form") if rng.random() < 0.45]
    under = [junk(k) for k in ("side", "comments", "ad", "form", "footer", "footer", "notice") if rng.random() < 0.4]
    above += [junk("menu")] * (long == "menu")
    under += [junk("comments")] * (long == "comments")
    rng.shuffle(above)
    if long != "flat" and rng.random() < 0.3:
        body = el(rng.choice(("div", "main", "section")), True, (junk("side") if rng.random() < 0.3 else "") + body, label("wrapper", "container", "page", "main"))
    return f"<html><body>{''.join(above)}{body}{''.join(under)}</body></html>", truth


@cache
def trained(examples: int = EXAMPLES, seed: int = 7) -> Forest:
    """The trees, fitted on made pages; the same for the same arguments."""
    rng = random.Random(seed)
    rows, labels = [], []
    for k in range(examples + LONG_EXAMPLES):
        page, truth = example_page(rng, LONG[k % len(LONG)] if k >= examples else "")
        numbers = re.findall(r'<[a-z0-9]+ data-n="(\d+)"', page)
        blocks, _ = parse(page)
        own = [b for b in blocks if b.tag not in ("html", "body")]
        if len(own) != len(numbers):
            raise AssertionError("a made page did not parse to its blocks")
        x = features(blocks)
        rows += [x[0], *(x[b.index] for b in blocks[1:] if b.tag == "body")]
        labels += [True] * (len(blocks) - len(own))
        rows += [x[b.index] for b in own]
        labels += [truth[n] for n in numbers]
    y = np.array(labels, float)
    return fit(np.array(rows), y, np.ones(len(y)))


def extract(pages: list[str], forest: Forest) -> list[str]:
    """The main text of each page."""
    parsed = [parse(page) for page in pages]
    odds = forest.log_odds(np.concatenate([features(blocks) for blocks, _ in parsed])) if parsed else np.empty(0)
    out, at = [], 0
    for blocks, runs in parsed:
        kept = decode(blocks, odds[at : at + len(blocks)])
        at += len(blocks)
        out.append("\n\n".join(run for block, run in runs if kept[block]))
    return out


def _extractor(forest: Forest):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in by_bytes(batch, 2):
                texts = extract([page or "" for page in part.column(2).to_pylist()], forest)
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), part.column(1).cast(pa.string()),
                    pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id",
                    "url", "text", "n_chars"])

    return run


def main_text(pages: DataFrame, forest: Forest | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    return own.mapInArrow(_extractor(forest or trained()), "page_id long, url string, text string, n_chars long")
