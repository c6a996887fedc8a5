"""Byte-level BPE through a sentencepiece model made from the vocabulary.

The ranks of a byte-level vocabulary become a BPE model: each piece is spelled in
a printable alphabet of one character for each byte, its score is its negative
rank, and the normaliser is the identity, so the merges that the model makes are
those of the ranks. A text is cut into pre-tokens by the vocabulary's pattern and
each is encoded on its own; a pre-token that is a piece itself is that piece, as
in the usual encoders. Decoding maps pieces back to bytes.

Defined cases: a null text is empty and has no ids; the empty text's digests are
those of the empty string; text that spells a special token is plain text; rows
with repeated or null doc_id are encoded each; other columns are not looked at.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
from collections.abc import Callable, Iterable, Iterator
from itertools import chain

import pyarrow as pa
import regex
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tagscope.llm.batches import by_bytes

#: Parts of texts that a worker remembers, in each of two generations, and the longest of them in characters.
REMEMBERED, SHORT = 400_000, 48
#: First characters that stand before or in a run of letters without ending it.
_PLAIN_START = frozenset(" ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz")
#: Spaces as the patterns of byte-level vocabularies have them (white space of the Unicode standard).
_SPACES = "\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"


def byte_letters() -> list[str]:
    """A printable character for each byte: itself where it is visible Latin-1, else the next from U+0100."""
    visible = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in visible else chr(next(spare)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """The byte strings of a rank file in the order of their ids, which must be 0, 1, ..."""
    with open(path, "rb") as lines:
        pairs = sorted((int(rank), base64.b64decode(piece)) for piece, rank in map(bytes.split, lines))
    if [rank for rank, _ in pairs] != list(range(len(pairs))):
        raise ValueError("ranks must run from 0 without gaps")
    return [piece for _, piece in pairs]


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 0x7F:
        out.append(n & 0x7F | 0x80)
        n >>= 7
    return bytes(out) + bytes([n])


def _number(field: int, value: int) -> bytes:
    return _varint(field << 3) + _varint(value)


def _block(field: int, body: bytes) -> bytes:
    return _varint(field << 3 | 2) + _varint(len(body)) + body


def model_bytes(pieces: list[bytes]) -> bytes:
    """A serialised sentencepiece BPE model; its last id, after the pieces, is the unknown piece that is never used."""
    letters = byte_letters()
    # fixed values of the public model format: pieces 1 (text 1, score 2, type 3), trainer 2 (type 3, size 4, unknown id 40, others 41-43), normaliser 3 (name 1, dummy prefix 3, extra spaces 4, escapes 5)
    out = [_block(1, _block(1, "".join(letters[b] for b in p).encode()) + b"\x15" + struct.pack("<f", -rank)) for rank, p in enumerate(pieces)]
    out.append(_block(1, _block(1, b"<unk>") + b"\x15" + struct.pack("<f", 0.0) + _number(3, 2)))
    off = 2**64 - 1
    out.append(_block(2, _number(3, 2) + _number(4, len(pieces) + 1) + _number(40, len(pieces)) + _number(41, off) + _number(42, off) + _number(43, off)))
    out.append(_block(3, _block(1, b"identity") + _number(3, 0) + _number(4, 0) + _number(5, 0)))
    return b"".join(out)


class ByteBpe:
    """Encoder and decoder of one vocabulary.

    A text is cut at each step from what is no space to a space. No match of the
    pattern goes across such a step, and none looks behind it, so the pieces are
    encoded apart; ``keep`` says what of a piece's ids is remembered. Pieces of over
    ``SHORT`` characters are encoded each time.
    """

    def __init__(self, pieces: list[bytes], pattern: str, keep: Callable[[list[int]], object] = tuple):
        self.pieces, self.keep = pieces, keep
        self.whole = {p: i for i, p in enumerate(pieces)}
        self.split = regex.compile(pattern).findall
        self.steps = re.compile(f"[{_SPACES}]*[^{_SPACES}]+|[{_SPACES}]+").findall
        self.model = sentencepiece.SentencePieceProcessor(model_proto=model_bytes(pieces))
        self.spell = {b: letter for b, letter in enumerate(byte_letters())}
        self.young: dict[str, object] = {}
        self.old: dict[str, object] = {}

    def _tokens(self, part: str) -> list[str]:
        word = part[1:]
        return [part] if word.isascii() and word.isalpha() and part[0] in _PLAIN_START else self.split(part)

    def _spelled(self, token: str) -> str:
        if token.isascii() and token.isprintable():
            return token.replace(" ", self.spell[0x20])
        return token.encode().decode("latin-1").translate(self.spell)

    def _ids(self, parts: list[str]) -> Iterator[list[int]]:
        """Ids of each part; the pre-tokens that are no piece go to the model in one call."""
        tokens = [self._tokens(part) for part in parts]
        known: dict[str, list[int]] = {}
        hard = []
        for token in set().union(*tokens):
            if (one := self.whole.get(token.encode())) is not None:
                known[token] = [one]
            else:
                hard.append(token)
        if hard:
            known.update(zip(hard, self.model.encode([self._spelled(token) for token in hard], num_threads=1), strict=True))
        for own in tokens:
            yield known[own[0]] if len(own) == 1 else [i for token in own for i in known[token]]

    def _learn(self, parts: set[str]) -> dict[str, object]:
        """What is kept of parts that are not remembered; those that are long are only given back."""
        new, passing = [], {}
        for part in parts:
            if (value := self.old.get(part)) is None:
                new.append(part)
            else:
                self.young[part] = value
        for part, ids in zip(new, self._ids(new), strict=True):
            (passing if len(part) > SHORT else self.young)[part] = self.keep(ids)
        return passing

    def encode(self, texts: list[str]) -> Iterator[list]:
        """For each text what is kept of its parts, in order."""
        if len(self.young) > REMEMBERED:
            self.old, self.young = self.young, {}
        cut = [self.steps(text) for text in texts]
        found = self.young
        passing = self._learn(set().union(*cut).difference(found))
        for parts in cut:
            yield [passing[p] if p in passing else found[p] for p in parts] if passing else list(map(found.__getitem__, parts))

    def decode(self, ids: Iterable[int]) -> bytes:
        return b"".join(map(self.pieces.__getitem__, ids))


def _digests(pieces: list[bytes], pattern: str):
    schema = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name = [str(i) for i in range(len(pieces))]
        # of a part's ids their spelling and the bytes that they decode to
        coder = ByteBpe(pieces, pattern, lambda ids: (" ".join([name[i] for i in ids]), b"".join([pieces[i] for i in ids])))
        for batch in batches:
            for part in by_bytes(batch, 1):
                rows = []
                for parts in coder.encode([text or "" for text in part.column(1).to_pylist()]):
                    ids = " ".join([p[0] for p in parts])
                    data = b"".join([p[1] for p in parts])
                    rows.append((ids.count(" ") + 1 if ids else 0, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(data).hexdigest()))
                columns = [pa.array([r[k] for r in rows], t) for k, t in enumerate((pa.int64(), pa.string(), pa.string()))]
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), *columns], schema=schema)

    return run


def _encoder(pieces: list[bytes], pattern: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = ByteBpe(pieces, pattern)
        for batch in batches:
            for part in by_bytes(batch, 1):
                ids = [list(chain.from_iterable(parts)) for parts in coder.encode([text or "" for text in part.column(1).to_pylist()])]
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return run


def _decoder(pieces: list[bytes]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data = [None if ids is None else b"".join(map(pieces.__getitem__, ids)) for ids in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(data, pa.binary())], names=["doc_id", "data"])

    return run


def _id_and_text(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def encode(docs: DataFrame, pieces: list[bytes], pattern: str) -> DataFrame:
    """(doc_id, ids) of every text."""
    return _id_and_text(docs).mapInArrow(_encoder(pieces, pattern), "doc_id long, ids array<int>")


def decode(encoded: DataFrame, pieces: list[bytes]) -> DataFrame:
    """(doc_id, data): the bytes that the ids stand for."""
    return encoded.select("doc_id", "ids").mapInArrow(_decoder(pieces), "doc_id long, data binary")


def round_trip_digests(docs: DataFrame, pieces: list[bytes], pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): ids of every text, and what they decode to."""
    return _id_and_text(docs).mapInArrow(_digests(pieces, pattern), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
