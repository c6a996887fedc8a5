"""Language-model scores by deleted interpolation.

A text is its words and one end. The probability of a token mixes its bigram and
unigram maximum-likelihood estimates and the uniform one; the mixture weights
depend on how often the context was seen and are learned by expectation
maximisation: estimates come from four remainders' documents without those of
``DELETED``, and the weights from the counts of the latter.

The order of the model is two. Counts are over all training documents. A task
turns its documents to chunks of ``chunk_tokens``; of each chunk its distinct
unigram and bigram keys go, sorted and packed, to the key ranges that add up all
chunks' counts, and the sums come back to the chunk in the same order. No task
holds more than a chunk or a key range, however frequent a word is, because a
chunk names a key once. Keys are hashes of 56 bits: a key shares its count with
another with a probability of the number of distinct words and pairs over 2**56.
Held-out events are gathered as a histogram of probability ratios in steps of an
eighth of an octave, whose size has a bound that does not depend on the corpus;
the weights are fitted to it on the driver.

Each chunk sends a block to each key range. Beyond ``Sizes.even`` characters both
grow with the square root of the corpus, so the number of blocks grows with the
corpus and not with its square; executors need memory for them (``Sizes``).

Defined cases: a null text is empty and scores its end alone; a null doc_id hashes
as the empty string; rows with repeated doc_id are texts of their own; without
training tokens the base score is log10(0.5 / 0.5) for each token and the model
is uniform; other columns are not looked at.
"""

from __future__ import annotations

import math
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagscope.llm.near_dedup import _mixed
from tagscope.llm.scratch import Scratch

#: Remainders of crc32(doc_id) mod 5: held out from training; deleted from estimates while weights are learned.
HELD_OUT, DELETED = 1, 0
CONTEXT_BUCKETS = 48
#: Steps of the ratio histogram in an octave, and octaves.
STEPS, OCTAVES = 8, 48
_KIND = np.uint64(0xFF)
_END = np.uint64(xxhash.xxh3_64_intdigest(b"\x00end")) & ~_KIND
_COLUMNS = "chunk long, bucket int, k binary, n binary, body binary"
_FIELDS = [("chunk", pa.int64()), ("bucket", pa.int32()), ("k", pa.binary()), ("n", pa.binary()), ("body", pa.binary())]


@dataclass(frozen=True)
class Sizes:
    """Tokens of a chunk and bytes of text for each key range, up to a corpus of ``even`` bytes; both grow with its square root from there on.

    A chunk takes about 200 bytes of a task's memory for each token, a range about 40 for each byte of text.
    """

    chunk_tokens: int = 3 << 19
    range_chars: int = 6_000_000
    even: int = 1 << 36

    def of(self, chars: int) -> Sizes:
        grown = max(1.0, math.sqrt(chars / self.even))
        return Sizes(int(self.chunk_tokens * grown), int(self.range_chars * grown), self.even)


def pack(x: np.ndarray) -> bytes:
    """Whole numbers as byte planes, as many as the largest needs, each compressed by itself: low ones are random, high ones are not."""
    wide = np.ascontiguousarray(x, "<u8")
    planes = (int(wide.max()).bit_length() + 7) // 8 if len(wide) else 0
    squeeze = zstandard.ZstdCompressor(level=1).compress
    rows = np.ascontiguousarray(wide.view(np.uint8).reshape(-1, 8).T[:planes])
    return _joined([struct.pack("<I", len(wide)), *[squeeze(plane.tobytes()) for plane in rows]])


def unpack(data: bytes) -> np.ndarray:
    count, *planes = _parts(data)
    out = np.zeros((struct.unpack("<I", count)[0], 8), np.uint8)
    for k, plane in enumerate(planes):
        out[:, k] = np.frombuffer(zstandard.ZstdDecompressor().decompress(plane), np.uint8)
    return out.view("<u8").reshape(-1)


def pack_counts(a: np.ndarray, h: np.ndarray) -> bytes:
    """Two arrays of counts, one byte for both where both are under 15."""
    small = (a < 15) & (h < 15)
    code = np.where(small, a * 16 + h, 255).astype(np.uint8)
    coder = zlib.compressobj(strategy=zlib.Z_HUFFMAN_ONLY)  # few symbols in no order
    return _joined([struct.pack("<I", len(code)), coder.compress(code.tobytes()) + coder.flush(), pack(a[~small]), pack(h[~small])])


def unpack_counts(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    size, codes, a, h = _parts(data)
    code = np.frombuffer(zlib.decompress(codes, bufsize=max(1, struct.unpack("<I", size)[0])), np.uint8)
    out, large = np.stack([code >> 4, code & 15]).astype(np.int64), code == 255
    out[:, large] = unpack(a), unpack(h)
    return out[0], out[1]


def _deltas(x: np.ndarray) -> np.ndarray:
    return np.diff(x, prepend=np.uint64(0)) if len(x) else x


def _joined(parts: list[bytes]) -> bytes:
    return struct.pack("<I", len(parts)) + b"".join(struct.pack("<I", len(p)) for p in parts) + b"".join(parts)


def _parts(data: bytes) -> list[bytes]:
    count = struct.unpack_from("<I", data)[0]
    sizes, at, out = struct.unpack_from(f"<{count}I", data, 4), 4 + 4 * count, []
    for size in sizes:
        out.append(data[at : at + size])
        at += size
    return out


def remainder(doc_id: int | None) -> int:
    return zlib.crc32(b"" if doc_id is None else str(doc_id).encode()) % 5


class Chunk:
    """Documents as numbers of their distinct words; keys of their words and word pairs."""

    def __init__(self, ids: list, lengths: np.ndarray, words: np.ndarray, tokens: np.ndarray):
        self.ids, self.lengths, self.words, self.tokens = ids, lengths, words, tokens
        self.starts = np.concatenate([[0], np.cumsum(lengths)[:-1]]).astype(np.int64)
        self.end = int(tokens[-1])  # every document ends in the end token
        before = np.concatenate([[0], tokens[:-1]]).astype(np.int64)
        before[self.starts] = len(words)
        self.before = before
        self.pairs, self.pair = np.unique(before * len(words) + tokens, return_inverse=True)
        self.part = np.repeat(np.array([remainder(i) for i in ids], np.int64), lengths)

    @classmethod
    def of_texts(cls, ids: list, hashes: list[np.ndarray]) -> Chunk:
        words, tokens, count = np.unique(np.concatenate(hashes), return_inverse=True, return_counts=True)
        order = np.argsort(-count, kind="stable")  # frequent words have small numbers, which pack well
        number = np.empty(len(order), np.int64)
        number[order] = np.arange(len(order))
        return cls(ids, np.array([len(h) for h in hashes], np.int64), words[order], number[tokens])

    def keys(self) -> tuple[np.ndarray, np.ndarray]:
        """Keys of words, then of pairs, and the order that sorts them; the last bits tell the kind."""
        context = np.append(_mixed(self.words), np.uint64(1))
        count = np.int64(len(self.words))
        pair = _mixed(context[self.pairs // count] + self.words[self.pairs % count])
        keys = np.concatenate([_mixed(self.words) & ~_KIND, pair & ~_KIND | np.uint64(1)])
        return keys, np.argsort(keys, kind="stable")

    def counts(self, chosen: np.ndarray) -> np.ndarray:
        weights = chosen.astype(float)
        return np.concatenate([np.bincount(self.tokens, weights, len(self.words)), np.bincount(self.pair, weights, len(self.pairs))]).astype(np.int64)

    def body(self, with_words: bool) -> bytes:
        ids = b"".join(struct.pack("<?q", i is not None, i or 0) for i in self.ids)
        return _joined([ids, pack(self.lengths), pack(_deltas(self.words)) if with_words else struct.pack("<Q", len(self.words)), pack(self.tokens)])

    @classmethod
    def of_body(cls, data: bytes, with_words: bool) -> Chunk:
        ids, lengths, words, tokens = _parts(data)
        known = [i if has else None for has, i in struct.iter_unpack("<?q", ids)]
        own = np.cumsum(unpack(words), dtype=np.uint64) if with_words else np.zeros(struct.unpack("<Q", words)[0], np.uint64)
        return cls(known, unpack(lengths).astype(np.int64), own, unpack(tokens).astype(np.int64))


def _hashes(text: bytes | None) -> np.ndarray:
    words = text.lower().split() if text else []
    return np.append(np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words)) & ~_KIND, _END)


def _rows(rows: list[tuple]) -> pa.Table:
    return pa.table({name: pa.array([r[k] for r in rows], kind) for k, (name, kind) in enumerate(_FIELDS)})


def _asker(ranges: int, sizes: Sizes):
    def requests(number: int, ids: list, hashes: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        chunk = Chunk.of_texts(ids, hashes)
        keys, order = chunk.keys()
        keys = keys[order]
        estimate = chunk.counts((chunk.part != HELD_OUT) & (chunk.part != DELETED))[order]
        deleted = chunk.counts(chunk.part == DELETED)[order]
        edges = np.searchsorted((keys >> np.uint64(32)) * np.uint64(ranges) >> np.uint64(32), np.arange(ranges + 1, dtype=np.uint64))
        rows = [(number, b, pack(_deltas(keys[x:y])), pack_counts(estimate[x:y], deleted[x:y]), None) for b, (x, y) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if y > x]
        yield from _rows([*rows, (number, number % ranges, None, None, chunk.body(True))]).to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        number, ids, hashes, size = (context.partitionId() if context else 0) << 32, [], [], 0
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for doc, text in zip(part.column(0).to_pylist(), part.column(1).cast(pa.binary()).to_pylist(), strict=True):
                    ids.append(doc)
                    hashes.append(_hashes(text))
                    size += len(hashes[-1])
                    if size >= sizes.chunk_tokens:
                        yield from requests(number, ids, hashes)
                        number, ids, hashes, size = number + 1, [], [], 0
        if ids:
            yield from requests(number, ids, hashes)

    return run


def _add_up(table: pa.Table) -> pa.Table:
    """Sums of a key range, returned to each chunk in the order of its keys; chunk -1: tokens and kinds of words."""
    rows = table.to_pylist()
    asked = [r for r in rows if r["k"] is not None]
    out = [(r["chunk"], -1, None, None, r["body"]) for r in rows if r["k"] is None]
    if asked:
        lists = [np.cumsum(unpack(r["k"]), dtype=np.uint64) for r in asked]
        kinds, at = np.unique(np.concatenate(lists), return_inverse=True)
        counts = zip(*[unpack_counts(r["n"]) for r in asked], strict=True)
        estimate, deleted = (np.bincount(at, np.concatenate(own).astype(float), len(kinds)).astype(np.int64) for own in counts)
        word = kinds & _KIND == 0
        out.append((-1, 0, struct.pack("<4q", estimate[word].sum(), (estimate[word] > 0).sum(), (estimate + deleted)[word].sum(), ((estimate + deleted)[word] > 0).sum()), None, None))
        edge = 0
        for r, own in zip(asked, lists, strict=True):
            back = at[edge : edge + len(own)]
            edge += len(own)
            out.append((r["chunk"], r["bucket"], None, pack_counts(estimate[back], deleted[back]), None))
    return _rows(out)


def _meet(table: pa.Table) -> pa.Table:
    """A chunk with the sums of its keys; chunk -1: the corpus totals."""
    rows = table.to_pylist()
    if rows[0]["chunk"] < 0:
        return _rows([(-1, 0, struct.pack("<4q", *np.sum([struct.unpack("<4q", r["k"]) for r in rows], axis=0)), None, None)])
    chunk = Chunk.of_body(next(r["body"] for r in rows if r["body"] is not None), True)
    replies = sorted((r for r in rows if r["body"] is None), key=lambda r: r["bucket"])
    _, order = chunk.keys()
    sums = np.zeros((2, len(order)), np.int64)
    for own, parts in zip(sums, zip(*[unpack_counts(r["n"]) for r in replies], strict=True), strict=True):
        own[order] = np.concatenate(parts)
    return _rows([(rows[0]["chunk"], 0, None, pack_counts(*sums), chunk.body(False))])


def _buckets(context: np.ndarray) -> np.ndarray:
    """0 for an unseen context, else one for each doubling of its count."""
    return np.where(context > 0, np.minimum(1 + np.floor(np.log2(np.maximum(context, 1))), CONTEXT_BUCKETS - 1), 0).astype(np.int64)


def _estimates(chunk: Chunk, sums: np.ndarray, tokens: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each token its bigram and unigram estimates and its context's bucket."""
    words, pairs = sums[: len(chunk.words)], sums[len(chunk.words) :]
    seen = np.append(words, words[chunk.end])[chunk.before]  # as many texts begin as end
    return pairs[chunk.pair] / np.maximum(seen, 1), words[chunk.tokens] / max(1, tokens), _buckets(seen)


def _ratio_bins(p: np.ndarray, kinds: int) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.where(p > 0, np.clip(np.floor(np.log2(p * (kinds + 1)) * STEPS), -8 * STEPS, (OCTAVES - 8) * STEPS - 1) + 8 * STEPS + 1, 0).astype(np.int64)


_BINS = OCTAVES * STEPS + 1


def _event_counter(tokens: int, kinds: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):
                chunk = Chunk.of_body(row["body"], False)
                deleted = chunk.part == DELETED
                bigram, unigram, bucket = _estimates(chunk, unpack_counts(row["n"])[0], tokens)
                code = (bucket * _BINS + _ratio_bins(bigram, kinds)) * _BINS + _ratio_bins(unigram, kinds)
                found, count = np.unique(code[deleted], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.int64()), pa.array(count, pa.int64())], names=["event", "n"])

    return run


def fit_weights(events: np.ndarray, counts: np.ndarray, rounds: int = 60) -> np.ndarray:
    """Weights of the bigram, unigram and uniform estimates for each context bucket, by expectation maximisation."""
    weights = np.tile([0.0, 0.9, 0.1], (CONTEXT_BUCKETS, 1))
    ratio = lambda b: np.where(b > 0, 2.0 ** ((b - 1 - 8 * STEPS + 0.5) / STEPS), 0.0)
    bucket, parts = events // (_BINS * _BINS), np.stack([ratio(events // _BINS % _BINS), ratio(events % _BINS), np.ones(len(events))], 1)
    for b in range(CONTEXT_BUCKETS):
        own, n = parts[bucket == b], counts[bucket == b]
        if b:
            weights[b] = weights[b - 1] if not len(n) else [0.4, 0.5, 0.1]
        if not len(n):
            continue
        if b == 0:
            own = own * [0, 1, 1]
        for _ in range(rounds):
            share = own * weights[b]
            weights[b] = (n[:, None] * share / share.sum(1, keepdims=True)).sum(0) + [0, 0, 1e-3]
            weights[b] /= weights[b].sum()
    return weights


def _scorer(tokens: int, kinds: int, weights: np.ndarray):
    names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):
                chunk = Chunk.of_body(row["body"], False)
                sums = np.add(*unpack_counts(row["n"]))
                bigram, unigram, bucket = _estimates(chunk, sums, tokens)
                mix = weights[bucket]
                odds = np.log10(mix[:, 0] * bigram + mix[:, 1] * unigram + mix[:, 2] / (kinds + 1))
                count = sums[chunk.tokens]
                base = np.log10((count + 0.5) / (tokens + 0.5 * (kinds + 1)))
                add = lambda x: np.add.reduceat(x, chunk.starts)
                yield pa.RecordBatch.from_arrays([
                    pa.array(chunk.ids, pa.int64()), pa.array([remainder(i) == HELD_OUT for i in chunk.ids]), pa.array(chunk.lengths), pa.array(add((count > 0).astype(np.int64))),
                    pa.array(np.full(len(chunk.ids), tokens)), pa.array(add(base)), pa.array(add(odds)),
                ], names=names)

    return run


def score(docs: DataFrame, sizes: Sizes = Sizes()) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every text."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    chars, last = own.select(F.octet_length("text").alias("n"), F.spark_partition_id().alias("part")).agg(F.coalesce(F.sum("n"), F.lit(0)), F.coalesce(F.max("part"), F.lit(0))).first()
    sizes = sizes.of(chars)
    ranges = max(1, -(-chars // sizes.range_chars))
    asked = own.mapInArrow(_asker(ranges, sizes), _COLUMNS)
    summed = asked.repartitionById(ranges, F.col("bucket")).groupBy("bucket").applyInArrow(_add_up, _COLUMNS)
    # the first chunks of all tasks in a row, then their second ones, and so on; the totals by themselves
    place = F.when(F.col("chunk") < 0, ranges).otherwise((F.shiftright("chunk", 32) + F.col("chunk").bitwiseAND(F.lit(0xFFFFFFFF)) * (last + 1)) % ranges).cast("int")
    dealt = summed.withColumn("place", place).repartitionById(ranges + 1, F.col("place"))
    chunks = Scratch(docs.sparkSession, "lm-score").cut(dealt.groupBy("place", "chunk").applyInArrow(lambda table: _meet(table.drop_columns("place")), _COLUMNS))
    totals = chunks.where("chunk = -1").select("k").collect()
    estimate, estimate_kinds, tokens, kinds = struct.unpack("<4q", totals[0]["k"]) if totals else (0, 0, 0, 0)
    bodies = chunks.where("chunk >= 0")
    events = bodies.mapInArrow(_event_counter(estimate, estimate_kinds), "event long, n long").groupBy("event").agg(F.sum("n").alias("n")).collect()  # CONTEXT_BUCKETS * _BINS ** 2 rows at most
    weights = fit_weights(np.array([e["event"] for e in events], np.int64), np.array([e["n"] for e in events], float))
    return bodies.mapInArrow(_scorer(tokens, kinds, weights), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
