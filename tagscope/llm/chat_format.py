"""Chat formatting with a loss mask aligned by offsets.

A conversation is rendered as a whole: each turn is an opening mark, its role, a
mark, its text, a closing mark. The rendered text is encoded once with offsets;
the assistants' text spans, in order, are intersected with the token spans by
binary search, and the tokens they hold are the loss mask.

Marks are ``<|`` + word + ``|>``. In roles and texts every ``<`` that backslashes
and ``|`` follow gets one backslash more, so no text can spell a mark, and taking
one away gives the text back.

Rows are sorted by conversation and turn; a conversation is rendered whole, encoded
once, and is one row of the result, so a task holds one conversation at a time, as
its row in the result must be held anyway.

Defined cases: a null text or role is empty; equal turns of one conversation are
ordered by role and text, null turns come first; a null conv_id is one
conversation of its own; an empty assistant text has no token under the mask;
other columns are not looked at.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import AddedToken, Tokenizer

OPEN, SAYS, CLOSE = "<|turn|>", "<|says|>", "<|end|>"
TRAINED_ROLE = "assistant"

_HIDE, _SHOW = re.compile(r"<(\\*)\|"), re.compile(r"<\\(\\*)\|")


def escape(text: str) -> str:
    return _HIDE.sub(lambda m: f"<\\{m[1]}|", text)


def unescape(text: str) -> str:
    return _SHOW.sub(lambda m: f"<{m[1]}|", text)


@dataclass
class Rendered:
    """A run of whole turns, and where the trained texts stand in it, in order."""

    parts: list[str] = field(default_factory=list)
    size: int = 0
    spans: list[tuple[int, int]] = field(default_factory=list)

    def add(self, role: str, text: str) -> None:
        head, body = f"{OPEN}{escape(role)}{SAYS}", escape(text)
        start = self.size + len(head)
        if role == TRAINED_ROLE:
            self.spans.append((start, start + len(body)))
        self.parts += [head, body, CLOSE]
        self.size = start + len(body) + len(CLOSE)

    @property
    def text(self) -> str:
        return "".join(self.parts)


def masked_tokens(offsets: list[tuple[int, int]], spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """For each span the tokens [first, last) that overlap it; offsets and spans are sorted."""
    starts, ends = [a for a, _ in offsets], [b for _, b in offsets]
    return [(bisect_right(ends, lo), bisect_left(starts, hi)) if hi > lo else (0, 0) for lo, hi in spans]


def read_turns(text: str) -> Iterator[tuple[str, str]]:
    """Role and text of each turn of a rendered text."""
    for turn in text.split(OPEN)[1:]:
        role, _, rest = turn.partition(SAYS)
        body, _, _ = rest.partition(CLOSE)
        yield unescape(role), unescape(body)


def tokenizer(data: bytes) -> Tokenizer:
    """A public tokenizer from the bytes of its file, with the marks as tokens; other special tokens are plain text."""
    made = Tokenizer.from_buffer(data)
    made.encode_special_tokens = True
    made.add_tokens([AddedToken(mark, normalized=False, special=False) for mark in (OPEN, SAYS, CLOSE)])
    return made


def digest(conv: int | None, rendered: Rendered, coder: Tokenizer) -> tuple:
    """What the contract wants of one conversation, read back from its rendered text and mask."""
    text = rendered.text
    offsets = coder.encode(text, add_special_tokens=False).offsets
    said, loss, turns, loss_chars, trained = hashlib.sha256(), hashlib.sha256(), 0, 0, 0
    for first, last in masked_tokens(offsets, rendered.spans):
        if last > first:
            shown = unescape(text[offsets[first][0] : offsets[last - 1][1]])
            loss_chars += len(shown)
            trained += last - first
            loss.update(shown.encode())
    for role, body in read_turns(text):
        turns += 1
        said.update(f"{role}\n{body}\n".encode())
    return conv, turns, said.hexdigest(), loss_chars, loss.hexdigest(), len(text), len(offsets), trained


_FIELDS = [("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64()), ("n_tokens", pa.int64()), ("loss_tokens", pa.int64())]


def _conversations(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int | None, Iterator[tuple[str, str]]]]:
    def rows():
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                yield from zip(*[part.column(k).to_pylist() for k in range(3)], strict=True)

    for conv, turns in groupby(rows(), key=lambda r: r[0]):
        yield conv, ((role or "", text or "") for _, role, text in turns)


def rendered(turns: Iterable[tuple[str, str]]) -> Rendered:
    whole = Rendered()
    for role, text in turns:
        whole.add(role, text)
    return whole


def _formatter(data: bytes):
    schema = pa.schema(_FIELDS)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, ready = tokenizer(data), []
        for conv, turns in _conversations(batches):
            ready.append(digest(conv, rendered(turns), coder))
            if len(ready) >= 512:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*ready, strict=True), _FIELDS, strict=True)], schema=schema)
                ready = []
        if ready:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*ready, strict=True), _FIELDS, strict=True)], schema=schema)

    return run


def _trainer(data: bytes):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = tokenizer(data)
        for conv, turns in _conversations(batches):
            whole = rendered(turns)
            encoded = coder.encode(whole.text, add_special_tokens=False)
            mask = [False] * len(encoded.ids)
            for first, last in masked_tokens(encoded.offsets, whole.spans):
                mask[first:last] = [True] * (last - first)
            row = [pa.array([conv], pa.int64()), pa.array([whole.text]), pa.array([encoded.ids], pa.list_(pa.int32())), pa.array([mask], pa.list_(pa.bool_()))]
            yield pa.RecordBatch.from_arrays(row, names=["conv_id", "text", "ids", "loss_mask"])

    return run


def _in_order(conversations: DataFrame) -> DataFrame:
    turns = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return turns.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "role", "text")


def format_conversations(conversations: DataFrame, data: bytes) -> DataFrame:
    """(conv_id, text, ids, loss_mask): what a trainer reads; one row for each conversation."""
    return _in_order(conversations).mapInArrow(_trainer(data), "conv_id long, text string, ids array<int>, loss_mask array<boolean>")


def conversation_digests(conversations: DataFrame, data: bytes) -> DataFrame:
    """One row for each conversation: counts and digests read back from the rendered text and its loss mask."""
    return _in_order(conversations).mapInArrow(_formatter(data), "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long, loss_tokens long")
