"""Benchmark decontamination by template windows.

Texts become lower-cased words without marks at their edges. In an item numbers,
units after numbers and names are typed slots. A capitalised word inside a
sentence is a name; one at a sentence or line start may be, unless the item has it
in lower case too. Windows of ``WIDTH`` words of the benchmark are hashed with
their slots by type, once for each reading of the capitals (``READINGS``), and all
windows of the documents under each slot mask that the benchmark has; every window
is also hashed by its own values, without slots. So a
question with other numbers or names still meets its source, however the document
is capitalised or wrapped. Joined windows of an item and a document count together
only if their slots are consistent: each value of the item stands for one value of
the document in all of them; two values of the item may stand for the same one. A
document is contaminated by an item when consistent windows cover half of the
item's windows, or ``ENOUGH`` of them.

Bit sets of fixed size over the benchmark's window hashes, one for all and one for
each mask, keep most windows of the documents out of the join; they can only let
too many through, never too few.

Defined cases: null texts have no windows and are clean; items of under WIDTH
words are one window of their own length, and items without a word or number
have none; windows with under ``LITERALS`` words that are no slot meet only their
own values; rows that agree in doc_id and text share a verdict, so repeated and
null ids are judged by their own text; repeated items are judged each; an empty
benchmark leaves all clean; other columns pass through.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tagscope.llm.batches import by_bytes
from tagscope.llm.near_dedup import _mixed
from tagscope.llm.scratch import Scratch

WIDTH, LITERALS, ENOUGH = 8, 4, 6
BITS, SHIFTS, SHAPE_BITS = 1 << 22, (0, 21), 16
#: Which kinds of words are slots: numbers, units, names, and perhaps names.
READINGS = ("nu", "nup", "nups")
#: Words for units that follow numbers.
UNITS = frozenset(
    "mm cm m km in ft yd mi inch inches foot feet yard yards mile miles meter meters metre metres kilometer kilometers kilometre kilometres"
    " mg g kg oz lb lbs gram grams kilogram kilograms ounce ounces pound pounds ton tons ml l liter liters litre litres gallon gallons"
    " s sec second seconds min minute minutes h hr hour hours day days week weeks month months year years"
    " cent cents dollar dollars euro euros usd eur percent degree degrees".split()
)
_NUMBER = re.compile(r"[$€£]?[+-]?\d[\d.,:/]*%?$")
_GLUED = re.compile(r"([$€£]?[+-]?\d[\d.,]*)([a-zA-Z]+)$")
_EDGE = "\"'`.,;:!?()[]{}<>«»“”‘’…*#&%$|-–—"
_ENDS = ".!?"
#: Words remembered by a task with their marks.
KNOWN_WORDS = 500_000
_NONE, _NUMERIC, _UNIT, _SEVERAL = 0, 1, 2, 3  # low bits of a mark; no word has the first as a whole or the last


def _parts(raw: str) -> list[str]:
    """The words of a run without spaces: none, one, or a number and the unit glued to it."""
    word = raw.strip(_EDGE).lower()
    if word and (word[0].isdigit() or word[0] in "+€£"):
        glued = _GLUED.match(word)
        if glued and glued[2] in UNITS:
            return [glued[1], glued[2]]
    return [word] if word else []


def words(text: str) -> list[str]:
    return [word for raw in text.split() for word in _parts(raw)]


def _mark(word: str) -> int:
    """Hash of a word, whose low bits tell numbers and units."""
    kind = _NUMERIC if _NUMBER.match(word) else _UNIT if word in UNITS else 0
    return (xxhash.xxh3_64_intdigest(word) & ~3) | 4 | kind


class _Marks(dict):
    """Marks of runs without spaces, remembered."""

    def __missing__(self, raw: str) -> int:
        if len(self) >= KNOWN_WORDS:
            self.clear()
        parts = _parts(raw)
        mark = self[raw] = _NONE if not parts else _mark(parts[0]) if len(parts) == 1 else _SEVERAL
        return mark

    def of(self, text: str) -> np.ndarray:
        runs = text.split()
        marks = np.fromiter(map(self.__getitem__, runs), np.uint64, len(runs))
        if (marks == _SEVERAL).any():
            return np.array([_mark(word) for word in words(text)], np.uint64)
        return marks[marks != _NONE]

    def near(self, text: str) -> Callable[[int, int], list[str]]:
        """The words of a text from a place on, by the runs at that place where each is one word or none."""
        runs = text.split()
        marks = np.fromiter(map(self.__getitem__, runs), np.uint64, len(runs))
        if (marks == _SEVERAL).any():
            own = words(text)
            return lambda at, width: own[at : at + width]
        places = np.flatnonzero(marks != _NONE)
        return lambda at, width: [_parts(runs[i])[0] for i in places[at : at + width].tolist()]


def read(text: str) -> tuple[list[str], str]:
    """Words of an item, and of each its kind: n number, u unit after a number, p name, s perhaps a name, or a blank."""
    found, kinds = [], []
    for line in text.split("\n"):
        fresh = True
        for raw in line.split():
            ends = raw.rstrip("\"'”’)]")[-1:] in _ENDS
            parts = _parts(raw)
            for word in parts:
                if _NUMBER.match(word):
                    kinds.append("n")
                elif kinds and kinds[-1] == "n" and word in UNITS:
                    kinds.append("u")
                else:
                    kinds.append(("s" if fresh else "p") if raw.strip(_EDGE)[0].isupper() else " ")
                found.append(word)
            fresh = ends or (fresh and not parts)
    names = {word for word, kind in zip(found, kinds, strict=True) if kind == "p"}
    plain = {word for word, kind in zip(found, kinds, strict=True) if kind == " "}
    for i, word in enumerate(found):
        if kinds[i] == "s":
            kinds[i] = "p" if word in names else " " if word in plain else "s"
    return found, "".join(kinds)


def pattern(values: list[str]) -> str:
    """Which slots hold the same value: for each the place of its first like."""
    first: dict[str, int] = {}
    return ",".join(str(first.setdefault(v, i)) for i, v in enumerate(values))


class Windows:
    """Hashes of the windows over texts laid end to end; a slot is hashed by its type."""

    def __init__(self, marks: list[np.ndarray]):
        sizes = np.array([len(m) for m in marks], np.int64)
        self.ends = np.cumsum(sizes)
        self.starts = self.ends - sizes
        self.row = np.concatenate([*marks, np.empty(0, np.uint64)])
        low = self.row & np.uint64(3)
        after = np.zeros(len(low), bool)
        after[1:] = low[:-1] == _NUMERIC
        after[self.starts[sizes > 0]] = False
        self.kind = np.where(low == _NUMERIC, 1, np.where((low == _UNIT) & after, 2, 3))

    def hashes(self, shapes: list[int], step: int = 1 << 14) -> Iterator[tuple[int, int, np.ndarray]]:
        """(shape, at, hashes) for ``step`` starts from ``at`` on, with those of windows across two texts."""
        types = _mixed(np.arange(1, 4 * WIDTH + 1, dtype=np.uint64)).reshape(WIDTH, 4)
        slots = sorted((s >> 8, [j for j in range(WIDTH) if s >> j & 1], s) for s in shapes)  # neighbours share sums
        for at in range(0, len(self.row), step):
            row, kind = self.row[at : at + step + WIDTH - 1], self.kind[at : at + step + WIDTH - 1]
            sums, turns = [], []  # by width; by place: what making it a slot adds
            for j in range(min(WIDTH, len(row))):
                own = _mixed(row[j:] ^ types[j, 0])
                turns.append(types[j][kind[j:]] - own)
                sums.append(own if j == 0 else sums[-1][: len(own)] + own)
            chain: list[tuple[int, int, np.ndarray]] = []  # width, slot, and the sum up to it
            for width, places, shape in slots:
                if width > len(sums):
                    continue
                same = 0
                while same < min(len(chain), len(places)) and chain[same][:2] == (width, places[same]):
                    same += 1
                del chain[same:]
                for j in places[same:]:
                    before = chain[-1][2] if chain else sums[width - 1][:step]
                    chain.append((width, j, before + turns[j][: len(before)]))
                yield shape, at, chain[-1][2] if chain else sums[width - 1][:step]

    def places(self, at: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """The text of each start, and whether the window lies within it."""
        text = np.searchsorted(self.ends, at, "right")
        return text, at + width <= self.ends[text]


def _bits(hashes: np.ndarray, shift: int) -> np.ndarray:
    """Places in the bit set; a hash has one for each of ``SHIFTS``."""
    return (hashes >> np.uint64(shift) & np.uint64(BITS - 1)).view(np.int64)


_ITEMS = "key binary, text long, at int, width int, mask int, h long, slots array<int>, said array<string>, of int"


def _item_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    marks = _Marks()
    for batch in batches:
        rows = []
        for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            own, kinds = read(text or "")
            width = min(WIDTH, len(own))
            windows, masks, likes = Windows([marks.of(text or "")]), {}, [int(x) for x in pattern(own).split(",") if x]
            name = xxhash.xxh3_64_intdigest(text or "") >> 1
            for at in range(len(own) - width + 1 if own else 0):
                for slots in READINGS:
                    mask = sum(1 << j for j in range(width) if kinds[at + j] in slots)
                    if width - mask.bit_count() >= LITERALS:
                        masks.setdefault(mask, {})[at] = None
                masks.setdefault(0, {})[at] = None
            of = len(own) - width + 1
            for shape, start, hashes in windows.hashes([width << 8 | mask for mask in masks]):
                mask, signed = shape & 255, hashes.view(np.int64).tolist()
                for at in masks[mask]:
                    if start <= at < start + len(signed):
                        places = [j for j in range(width) if kinds[at + j] != " "]
                        said = [None if mask >> j & 1 else own[at + j] for j in places]
                        rows.append((key, name, at, width, mask, signed[at - start], [likes[at + j] for j in places], said, of))
        types = (pa.binary(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int32()), pa.list_(pa.string()), pa.int32())
        yield _batch(rows, types, ("key", "text", "at", "width", "mask", "h", "slots", "said", "of"))


def _batch(rows: list[tuple], types: tuple, names: tuple[str, ...]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True)) or [()] * len(types)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=list(names))


def _summary(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The bit set of a partition's hashes (shape -1), and a small one for each shape (width and mask)."""
    held, small = np.zeros(BITS, bool), {}
    for batch in batches:
        hashes = batch.column(0).to_numpy().view(np.uint64)
        shapes = batch.column(1).to_numpy() << 8 | batch.column(2).to_numpy()
        for shift in SHIFTS:
            held[_bits(hashes, shift)] = True
        for shape in np.unique(shapes).tolist():
            small.setdefault(shape, np.zeros(1 << SHAPE_BITS, bool))[hashes[shapes == shape] >> np.uint64(64 - SHAPE_BITS)] = True
    if small:
        rows = [(-1, np.packbits(held).tobytes()), *((shape, np.packbits(s).tobytes()) for shape, s in small.items())]
        yield _batch(rows, (pa.int32(), pa.binary()), ("shape", "bits"))


def _document_windows(bits: dict[int, bytes]):
    """(key, place, h, values): windows of the documents that may be the benchmark's, with what stands in their slots."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        small, marks = {shape: np.unpackbits(np.frombuffer(b, np.uint8)).view(bool) for shape, b in bits.items()}, _Marks()
        held = small.pop(-1, None)
        for batch in batches:
            for part in by_bytes(batch, 1):
                keys, texts = part.column(0).to_pylist(), [text or "" for text in part.column(1).to_pylist()]
                windows, near, rows = Windows([marks.of(text) for text in texts]), {}, {}
                for shape, start, hashes in windows.hashes(list(small)):
                    width = shape >> 8
                    at = np.flatnonzero(small[shape].take((hashes >> np.uint64(64 - SHAPE_BITS)).view(np.int64)))
                    for shift in SHIFTS:
                        at = at[held[_bits(hashes[at], shift)]]
                    if not len(at):
                        continue
                    text, inside = windows.places(at + start, width)
                    for i, t, h in zip((at[inside] + start).tolist(), text[inside].tolist(), hashes[at[inside]].view(np.int64).tolist(), strict=True):
                        if t not in near:
                            near[t] = marks.near(texts[t])
                        place = i - int(windows.starts[t])
                        own = near[t](place, width)
                        rows.setdefault((keys[t], h, tuple(own[j] for j in range(width) if shape >> j & 1)), place)
                types = (pa.binary(), pa.int32(), pa.int64(), pa.list_(pa.string()))
                yield _batch([(key, place, h, list(values)) for (key, h, values), place in rows.items()], types, ("key", "place", "h", "values"))

    return run


def _key(id_column: str) -> Column:
    return F.unhex(F.md5(F.concat_ws("\x01", F.coalesce(F.col(id_column).cast("string"), F.lit("")), F.coalesce(F.col("text").cast("string"), F.lit("\x02"))).cast("binary")))


def _needed(of: int) -> int:
    return min((of + 1) // 2, ENOUGH)


def consistent(found: list[dict], needed: int) -> int:
    """How many of an item's windows the first sufficient reading of a document covers; 0 if there is none.

    A reading starts from a window and adds the others, those at the same distance from
    their places in the item first, where they bind no value of the item twice."""
    windows: dict[tuple, int] = {}
    for w in found:
        values, bound = iter(w["values"]), {}
        if all([bound.setdefault(slot, value) == value for slot, value in ((slot, next(values) if said is None else said) for slot, said in zip(w["slots"], w["said"], strict=True))]):
            name = (w["at"], tuple(sorted(bound.items())))
            windows[name] = min(w["place"], windows.get(name, w["place"]))
    if len({at for at, _ in windows}) < needed:
        return 0
    rows = sorted((place, at, bound) for (at, bound), place in windows.items())
    for first in rows:
        held, covered = dict(first[2]), {first[1]}
        for _, at, bound in sorted(rows, key=lambda w: (abs(w[0] - w[1] - first[0] + first[1]), abs(w[0] - first[0]))):
            if at not in covered and all(held.get(slot, value) == value for slot, value in bound):
                held.update(bound)
                covered.add(at)
        if len(covered) >= needed:
            return len(covered)
    return 0


def _readings(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [(r["key"], r["item"], consistent(r["found"], _needed(r["of"]))) for r in batch.to_pylist()]
        yield _batch([r for r in rows if r[2]], (pa.binary(), pa.int64(), pa.int64()), ("key", "item", "n"))


def benchmark_windows(benchmark: DataFrame) -> DataFrame:
    """(item, text, at, width, mask, h, slots, said, of): windows of each item, ``of`` of them in all; text tells items of one id apart."""
    own = benchmark.select(F.col("item_id").cast("string").cast("binary").alias("key"), F.col("text").cast("string"))
    rows = own.mapInArrow(_item_windows, _ITEMS)
    return rows.select(F.col("key").cast("string").cast("long").alias("item"), "text", "at", "width", "mask", "h", "slots", "said", "of")


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(key, items, n_windows): documents with benchmark content, the items in order."""
    known = benchmark_windows(benchmark)
    bits: dict[int, bytes] = {}  # of 2 ** (WIDTH + 1) shapes at most
    for r in known.select("h", "width", "mask").mapInArrow(_summary, "shape int, bits binary").toLocalIterator():
        own = np.frombuffer(bytes(r["bits"]), np.uint8)
        bits[r["shape"]] = (own | np.frombuffer(bits[r["shape"]], np.uint8) if r["shape"] in bits else own).tobytes()
    own = docs.select(_key("doc_id").alias("key"), F.col("text").cast("string"))
    found = own.mapInArrow(_document_windows(bits), "key binary, place int, h long, values array<string>")
    joined = found.join(known.select("h", "item", "text", "at", "slots", "said", "of"), "h")
    groups = joined.groupBy("key", "item", "text").agg(F.first("of").alias("of"), F.collect_set("at").alias("ats"), F.collect_list(F.struct("at", "place", "slots", "said", "values")).alias("found"))
    covered = groups.where((F.size("ats") * 2 >= F.col("of")) | (F.size("ats") >= ENOUGH))
    leaks = covered.select("key", "item", "of", "found").mapInArrow(_readings, "key binary, item long, n long").groupBy("key", "item").agg(F.max("n").alias("n"))
    return leaks.groupBy("key").agg(F.sort_array(F.collect_set("item")).alias("items"), F.sum("n").alias("n_windows"))


def judged(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, contaminated, kept, items, n_windows) for every row; items joined by commas."""
    told = docs.select("doc_id", _key("doc_id").alias("key")).join(contaminated(docs, benchmark), "key", "left")
    return told.select("doc_id", F.col("items").isNotNull().alias("contaminated"), F.col("items").isNull().alias("kept"), F.coalesce(F.array_join(F.col("items").cast("array<string>"), ","), F.lit("")).alias("items"), F.coalesce("n_windows", F.lit(0)).alias("n_windows"))


def decontaminate(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of ``docs`` without benchmark content, with their own columns."""
    # written, so that the planner knows its size: it is broadcast where it is small, and texts stay where they are
    leaks = Scratch(docs.sparkSession, "decontaminate").cut(contaminated(docs, benchmark).select(F.col("key").alias("_leak")))
    return docs.join(leaks, _key("doc_id") == F.col("_leak"), "left_anti")
