"""Chat formatting at token level: segments are encoded apart, reserved ids are spliced between them, and the loss
mask follows from prefix sums of the segments' lengths.

A turn is OPEN role MID text CLOSE. Its control strings have ids of their own, beyond the vocabulary, which encoding a
text can never give; and in the formatted text they can't occur inside a role or text, because there an
occurrence is escaped: one more ESC is put after its first character than there was. That is undone by taking one
away, so any text comes back as it was.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._vocab import ByteEncoder

OPEN, MID, CLOSE, ESC = "<|turn|>", "<|says|>", "</s>", "\\"
#: Strings that no role or text may hold bare: the template's own and those common in other templates (fixed values).
CONTROL = (OPEN, MID, CLOSE, "<s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>")
_GUARD = re.compile("|".join(f"{re.escape(c[0])}{re.escape(ESC)}*{re.escape(c[1:])}" for c in CONTROL))
_TURN = re.compile(f"{re.escape(OPEN)}(.*?){re.escape(MID)}(.*?){re.escape(CLOSE)}", re.S)


def escape(text: str) -> str:
    return _GUARD.sub(lambda m: m[0][0] + ESC + m[0][1:], text)


def unescape(text: str) -> str:
    return _GUARD.sub(lambda m: m[0][0] + m[0][2:] if m[0][1] == ESC else m[0], text)


def read_turns(formatted: str) -> list[tuple[str, str]]:
    """The (role, text) pairs of a formatted conversation."""
    return [(unescape(r), unescape(t)) for r, t in _TURN.findall(formatted)]


class Formatter:
    def __init__(self, vocabulary: str, learn_from: str = "assistant"):
        self.encoder = ByteEncoder(vocabulary)
        first = max(self.encoder.tokens) + 2  # the vocabulary's own special token keeps its place
        self.reserved = {c: first + i for i, c in enumerate((OPEN, MID, CLOSE))}
        self.strings = {i: c for c, i in self.reserved.items()}
        self.learn_from = learn_from

    def turn(self, role: str, text: str) -> tuple[list[np.ndarray], str, list[bool], list[int]]:
        """Of one turn: id segments, formatted text, whether each segment is under the loss mask, characters of each."""
        parts = [OPEN, escape(role), MID, escape(text), CLOSE]
        ids = [np.array([self.reserved[p]], np.uint32) if k % 2 == 0 else self.encoder.encode(p) for k, p in enumerate(parts)]
        return ids, "".join(parts), [False, False, False, role == self.learn_from, False], [len(p) for p in parts]

    def decode(self, ids: np.ndarray) -> str:
        out, at = [], 0
        for i in np.flatnonzero(ids >= min(self.strings)):
            out += [self.encoder.decode(ids[at:i].tolist()), self.strings[int(ids[i])]]
            at = i + 1
        return "".join([*out, self.encoder.decode(ids[at:].tolist())])


def spans(sizes: list[int], mask: list[bool]) -> list[tuple[int, int]]:
    """[begin, end) of the masked segments, by prefix sums of all segments' sizes."""
    ends = np.cumsum(sizes)
    return [(int(e - n), int(e)) for n, e, m in zip(sizes, ends, mask, strict=True) if m]


def _ordered(turns: DataFrame) -> DataFrame:
    plain = turns.select(
        F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    n = turns.sparkSession.conf.get("spark.sql.shuffle.partitions")
    return plain.repartition(int(n), "conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")


def _conversations(batches: Iterator[pa.RecordBatch]):
    """Runs of turns of a conversation, as the sorted rows stream by: (conv_id, [(role, text), ...], is it the last part)."""
    pending, rows = None, []
    for batch in batches:
        for conv, _, role, text in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if rows and conv != pending:
                yield pending, rows, True
                rows = []
            elif len(rows) >= 4096:
                yield pending, rows, False
                rows = []
            pending = conv
            rows.append((role, text))
    if rows:
        yield pending, rows, True


def format_conversations(turns: DataFrame, vocabulary: str, learn_from: str = "assistant") -> DataFrame:
    """``turns(conv_id, turn, role, text)`` -> one row a conversation: ``conv_id, formatted, ids, loss_tokens,
    loss_chars`` (the spans under the loss mask, in tokens and characters).

    Turns go by ``turn``, then role and text (ties, repeated rows are all kept); null role or text is empty; a null
    conv_id is a conversation of its own; other columns are ignored; an empty table gives no rows. Building whole
    conversations as rows needs memory for the longest one; ``conversation_digests`` streams them.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = Formatter(vocabulary, learn_from)
        ids, text, mask, chars = [], [], [], []
        pair = pa.list_(pa.struct([("begin", pa.int64()), ("end", pa.int64())]))
        for conv, rows, last in _conversations(batches):
            for role, said in rows:
                made, shown, masked, lengths = make.turn(role, said)
                ids += made
                mask += masked
                chars += lengths
                text.append(shown)
            if last:
                token_spans, char_spans = spans([len(i) for i in ids], mask), spans(chars, mask)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([conv], pa.int64()), pa.array(["".join(text)]), pa.array([np.concatenate(ids).tolist()], pa.list_(pa.int32())),
                     *(pa.array([[{"begin": a, "end": b} for a, b in s]], pair) for s in (token_spans, char_spans))],
                    ["conv_id", "formatted", "ids", "loss_tokens", "loss_chars"])
                ids, text, mask, chars = [], [], [], []

    span = "array<struct<begin: long, end: long>>"
    return _ordered(turns).mapInArrow(run, f"conv_id long, formatted string, ids array<int>, loss_tokens {span}, loss_chars {span}")


def conversation_digests(turns: DataFrame, vocabulary: str, learn_from: str = "assistant") -> DataFrame:
    """Digests of the formatted conversations, read back from the ids: ``conv_id, n_turns, turns_sha256, loss_chars,
    loss_sha256, formatted_chars, n_tokens, loss_tokens``. Nulls, ties and repeats as in ``format_conversations``.

    A conversation's turns stream through running digests in order, a few thousand at a time, so memory
    doesn't grow with its length.

    A conversation is one key and is read by one task, as its digests run over its turns in order; it is streamed, so its length
    costs time and no memory.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        make = Formatter(vocabulary, learn_from)
        turn_hash, loss_hash = hashlib.sha256(), hashlib.sha256()
        n_turns = loss_chars = formatted = n_tokens = loss_tokens = 0
        done: list[tuple] = []

        def out() -> pa.RecordBatch:
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*done, strict=True), kinds, strict=True)], _DIGEST_NAMES)

        for conv, rows, last in _conversations(batches):
            ids, mask = [], []
            for role, said in rows:
                made, _, masked, _ = make.turn(role, said)
                ids += made
                mask += masked
            sizes = [len(i) for i in ids]
            stream = np.concatenate(ids)
            back = make.decode(stream)  # from here on only what was written is read
            for role, said in read_turns(back):
                turn_hash.update(f"{role}\n{said}\n".encode())
                n_turns += 1
            for a, b in spans(sizes, mask):
                said = unescape(make.encoder.decode(stream[a:b].tolist()))
                loss_hash.update(said.encode())
                loss_chars += len(said)
                loss_tokens += b - a
            formatted += len(back)
            n_tokens += len(stream)
            if last:
                done.append((conv, n_turns, turn_hash.hexdigest(), loss_chars, loss_hash.hexdigest(), formatted, n_tokens, loss_tokens))
                turn_hash, loss_hash = hashlib.sha256(), hashlib.sha256()
                n_turns = loss_chars = formatted = n_tokens = loss_tokens = 0
                if len(done) >= 2000:
                    yield out()
                    done = []
        if done:
            yield out()

    return _ordered(turns).mapInArrow(run, "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long, n_tokens long, loss_tokens long")


_DIGEST_NAMES = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars", "n_tokens", "loss_tokens"]
