"""Language-model scoring by logistic context mixing of online bit predictions.

A text is its words, A-Z lowered, each followed by one space, and an end, a lone space. A word's bits are predicted one after the
other, in reading order, by predictors with a pair of bit counts under a hashed context each:

- the two, and the three, bytes before (a word begins after a space), over all training tokens;
- the word that followed the word before when this text last held it.

They are mixed in the logistic domain by weights that a gate chooses (how much the contexts have been seen, and whether a word
is expected); a second stage refines the mixed probability by what happened before at about that probability. Bits that a context, seen
often enough, has only ever seen one way are taken at its word. A word so spelled is last mixed with its own probabilities: after the
word before, and by itself, over all training tokens, and in this text so far; the shares, by how much the word before has been
seen, adapt as well. Every text starts from the same weights, refinement and shares, and all are updated while it is read, after every
STEP words.

Counts are looked up, not gathered in one place: each block of texts sends the sorted hashes of the words, pairs of words and
contexts it meets, with how often its training texts meet them, to partitions by hash, which send back the totals. Nothing is
capped; hashes of pairs and contexts grow by a bit with each doubling of the input, and words are known by 64 bits.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import mix, staged

END = b" "
STEP = 32
INPUTS, GATES = 3, 4 * 4 * 3
LEVELS = 33  # half a unit of the logistic domain apart
SHARES, SOURCES = 6, 4
SURE_OF = 4  # a context seen so often, and only one way, isn't mixed
PART_BYTES = 1 << 24  # text bytes whose contexts one partition counts
GROUP_TEXTS = 128  # texts that are read side by side
#: How sure the word that followed before makes its bits, when it was seen once, and when it was right before.
SURE = np.array([0.0, 2.0, 4.0], np.float32)
_RATE = 0.02
_BIT = 1 / math.log(2)
_U = np.uint64
_VALUES = mix(np.arange(1, 257, dtype=np.uint64) * _U(0x9E3779B97F4A7C15), 11) | _U(1)
_PLAIN, _PAIR, _BYTES, _START = (_U(x) for x in (0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F))
_PARTIAL = np.arange(9)


@dataclass
class Block:
    """Texts as numbers of their distinct words: ``order`` from ``starts`` on; words end in the only space they hold."""

    ids: list
    held: np.ndarray
    starts: np.ndarray
    order: np.ndarray
    words: list[bytes]

    def __post_init__(self) -> None:
        self.sizes = np.fromiter(map(len, self.words), np.int64, len(self.words))
        self.first = np.cumsum(self.sizes) - self.sizes
        self.raw = np.frombuffer(b"".join(self.words), np.uint8)
        self.text = np.repeat(np.arange(len(self.held)), np.diff(self.starts))
        self.taught = ~self.held[self.text]

    def word_hashes(self) -> np.ndarray:
        place = np.arange(len(self.raw)) - np.repeat(self.first, self.sizes)
        weights = mix(np.arange(1, int(self.sizes.max()) + 1, dtype=np.uint64) * _PLAIN) | _U(1)
        return mix(np.add.reduceat(_VALUES[self.raw] * weights[place], self.first))

    def pairs(self, hashes: np.ndarray) -> np.ndarray:
        """A hash of every token with the token before."""
        last = np.concatenate((np.zeros(1, np.uint64), hashes[self.order[:-1]]))
        last[self.starts[:-1]] = _START
        return mix(last * _PAIR + hashes[self.order])

    def bytes_met(self) -> np.ndarray:
        """For every byte of the words: the three bytes before and itself, as one number."""
        out = self.raw.astype(np.uint32)
        for back in (1, 2, 3):
            past = np.full(len(self.raw), 32, np.uint8)
            past[back:] = self.raw[:-back]  # the space before a word is the end of the word that stands before it here
            for k in range(back - 1):  # bytes before that space aren't the word's
                past[np.minimum(self.first + k, len(past) - 1)[self.sizes > k]] = 0
            out |= past.astype(np.uint32) << np.uint32(8 * back)
        return out


def _nodes(met: np.ndarray, order: int) -> np.ndarray:
    """Contexts of the bits of the distinct bytes ``met``: the ``order`` bytes before with the byte's first 0 to 8 bits, nine a row."""
    met = met.astype(np.uint64)
    byte = (met & _U(255)).astype(np.int64)[:, None]
    partial = ((1 << _PARTIAL) | byte >> (8 - _PARTIAL)).astype(np.uint64)
    before = (met >> _U(8)) & _U((1 << 8 * order) - 1)
    return mix((before << _U(9))[:, None] + partial + _U(order << 40), 5)


def _packed(values: np.ndarray) -> bytes:
    """Numbers, compressed with like bytes side by side."""
    import zstandard

    width = 8 if len(values) and int(values.max()) >> 32 else 4
    split = np.ascontiguousarray(values.astype(f"<u{width}")).view(np.uint8).reshape(-1, width).T.tobytes()
    return bytes([width]) + zstandard.ZstdCompressor(level=1).compress(split)


def _unpacked(raw: bytes) -> np.ndarray:
    import zstandard

    split = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw[1:]), np.uint8).reshape(raw[0], -1)
    return np.ascontiguousarray(split.T).view(f"<u{raw[0]}").ravel().astype(np.uint64)


def _steps(values: np.ndarray) -> bytes:
    return _packed(np.diff(values, prepend=values[:1] * 0))


def _climbed(raw: bytes) -> np.ndarray:
    return np.cumsum(_unpacked(raw), dtype=np.uint64)


def _numbers(raw: bytes) -> np.ndarray:
    return _unpacked(raw).astype(np.int64)


_BLOCK = "block long, ids array<long>, held array<boolean>, starts array<int>, places binary, names binary, bytes long"
_RESULT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def _blocks(size: int):
    """Documents in blocks of about ``size`` bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 32
        local: dict[bytes, int] = defaultdict(count().__next__)  # words without their ends
        ids, held, starts, order = [], [], [0], []
        filled = 0

        def out() -> pa.RecordBatch:
            nonlocal number
            number += 1
            names = zstandard.ZstdCompressor(level=3).compress(END.join((*local, b"")))
            return pa.RecordBatch.from_arrays(
                [pa.array([number - 1]), pa.array([ids], pa.list_(pa.int64())), pa.array([held], pa.list_(pa.bool_())), pa.array([starts], pa.list_(pa.int32())),
                 pa.array([_packed(np.array(order))]), pa.array([names]), pa.array([filled])], [c.split()[0] for c in _BLOCK.split(", ")])

        for batch in batches:
            for doc, text, is_held in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                words = (text or b"").lower().split()
                words.append(b"")
                order.extend(map(local.__getitem__, words))
                ids.append(doc)
                held.append(bool(is_held))
                starts.append(len(order))
                filled += len(text or b"") + 64
                if filled >= size:
                    yield out()
                    local = defaultdict(count().__next__)
                    ids, held, starts, order, filled = [], [], [0], [], 0
        if ids:
            yield out()

    return run


def _block(row: dict) -> Block:
    import zstandard

    names = zstandard.ZstdDecompressor().decompress(row["names"])
    words = [w + END for w in names[:-1].split(END)]
    return Block(row["ids"], np.array(row["held"], bool), np.array(row["starts"], np.int64), _numbers(row["places"]), words)


def _distinct(met: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct numbers of 32 bits, and where each stands in them: by marks in a table of the halves that are met, if it's small."""
    halves, ranks = [], []
    met = met.astype(np.uint32)
    for half in (met >> np.uint32(16), met & np.uint32(0xFFFF)):
        half = half.astype(np.int64)
        seen = np.zeros(1 << 16, bool)
        seen[half] = True
        halves.append(np.flatnonzero(seen))
        ranks.append((np.cumsum(seen) - 1).take(half))
    wide = len(halves[1])
    if len(halves[0]) * wide > 1 << 24:
        return np.unique(met, return_inverse=True)
    cell = ranks[0] * wide + ranks[1]
    seen = np.zeros(len(halves[0]) * wide, bool)
    seen[cell] = True
    held = np.flatnonzero(seen)
    out = (halves[0][held // wide] << 16 | halves[1][held % wide]).astype(np.uint32)
    return out, (np.cumsum(seen, dtype=np.int32) - 1).take(cell).astype(np.int64)


@dataclass
class Asked:
    """What a block asks for: sorted hashes of words and of other contexts, and how often its training texts meet them. Where its words,
    its tokens' pairs and its bytes' contexts (rows of ``met``) stand in them."""

    words: np.ndarray
    words_n: np.ndarray
    keys: np.ndarray
    keys_n: np.ndarray
    word_at: np.ndarray
    pair_at: np.ndarray
    two_at: np.ndarray
    three_at: np.ndarray
    met: np.ndarray
    byte_at: np.ndarray


def _asked(block: Block, bits: int) -> Asked:
    hashes = block.word_hashes()
    learned = np.bincount(block.order[block.taught], minlength=len(block.words))
    words, word_at = np.unique(hashes, return_inverse=True)
    met, byte_at = _distinct(block.bytes_met())
    met_n = np.bincount(byte_at, np.repeat(learned, block.sizes), len(met)).astype(np.int64)
    pairs, pair_at = np.unique(block.pairs(hashes) >> _U(64 - bits), return_inverse=True)
    parts = [pairs, *(_nodes(met, k).ravel() >> _U(64 - bits) for k in (2, 3))]
    keys, at = np.unique(np.concatenate(parts), return_inverse=True)
    n = np.concatenate((np.bincount(pair_at, block.taught, len(pairs)).astype(np.int64), np.repeat(met_n, 9), np.repeat(met_n, 9)))
    at_pairs, two, three = np.split(at, np.cumsum([len(p) for p in parts[:-1]]))
    return Asked(
        words, np.bincount(word_at, learned, len(words)).astype(np.int64), keys, np.bincount(at, n, len(keys)).astype(np.int64),
        word_at, at_pairs[pair_at], two.reshape(-1, 9), three.reshape(-1, 9), met, byte_at)


def _cuts(keys: np.ndarray, parts: int, bits: int) -> np.ndarray:
    """Where the parts begin in sorted keys of so many bits."""
    edge = [(i << bits) // parts for i in range(1, parts)]
    return np.concatenate(([0], np.searchsorted(keys, np.array(edge, np.uint64)), [len(keys)])).astype(np.int64)


def _requests(parts: int, bits: int):
    """Blocks -> a row for each block, part and kind of key that has any: sorted keys and counts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                row = {n: c[k].as_py() for n, c in zip(batch.schema.names, batch.columns, strict=True)}
                asked = _asked(_block(row), bits)
                out: list[tuple] = []
                for kind, found, n, width in ((0, asked.words, asked.words_n, 64), (1, asked.keys, asked.keys_n, bits)):
                    cut = _cuts(found, parts, width)
                    out += [(p, row["block"], kind, _steps(found[a:b]), _packed(n[a:b])) for p, (a, b) in enumerate(zip(cut, cut[1:], strict=False)) if a < b]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int32(), pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], ["part", "block", "kind", "keys", "n"])

    return run


def _totals(table: pa.Table) -> pa.Table:
    """A part's totals, sent back to each block that asked; a row of block null tells the part's training tokens and distinct words."""
    out: list[tuple] = []
    part = table.column("part")[0].as_py()
    kinds = table.column("kind").to_numpy()
    for kind in (0, 1):
        rows = np.flatnonzero(kinds == kind)
        keys = [_climbed(table.column("keys")[int(r)].as_py()) for r in rows]
        n = [_numbers(table.column("n")[int(r)].as_py()) for r in rows]
        if not keys:
            continue
        _, at = np.unique(np.concatenate(keys), return_inverse=True)
        total = np.bincount(at, np.concatenate(n)).astype(np.int64)
        if kind == 0:
            out.append((None, part, -1, b"", int(total.sum()), int((total > 0).sum())))
        ends = np.cumsum([0, *map(len, keys)])
        for r, a, b in zip(rows, ends, ends[1:], strict=False):
            out.append((table.column("block")[int(r)].as_py(), part, kind, _packed(total[at[a:b]]), None, None))
    kinds_of = (pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.int64(), pa.int64())
    return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds_of, strict=True)], ["block", "part", "kind", "n", "tokens", "distinct"])


_totals.__annotations__ = {"table": pa.Table, "return": pa.Table}  # Spark reads them, and not as text


def _stretched(n: np.ndarray, ones: np.ndarray, least: float) -> np.ndarray:
    return np.log((ones + least) / (n - ones + least)).astype(np.float32)


def _ranked(key: np.ndarray) -> np.ndarray:
    """Places of the keys (not below 0) in their order, the first of equal ones first."""
    n = len(key)
    if n * (int(key.max()) + 1) >> 63:
        return np.argsort(key, kind="stable")
    return np.sort(key * n + np.arange(n)) % n


def _followers(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """For every token, the word that followed the word before when the text last held it (-1: it never did), and how sure
    that is: 1, or 2 if the same guess was right then."""
    before = np.concatenate(([-1], block.order[:-1]))
    before[block.starts[:-1]] = -1
    key = block.text * (len(block.words) + 1) + before + 1
    rank = _ranked(key)
    again = np.flatnonzero(key[rank][1:] == key[rank][:-1])
    guess, earlier = np.full(len(key), -1), np.full(len(key), -1)
    earlier[rank[again + 1]] = rank[again]
    some = np.flatnonzero(earlier >= 0)
    guess[some] = block.order[earlier[some]]
    right = guess == block.order
    sure = (earlier >= 0).astype(np.int64)
    sure[some] += right[earlier[some]]
    return guess, sure


def _agreement(block: Block, guess: np.ndarray) -> np.ndarray:
    """For every token, how many of its word's bits the guess has in common with it, from the first on (-1: no guess)."""
    out = np.where(guess >= 0, 0, -1)
    same = guess == block.order
    out[same] = 8 * block.sizes[block.order[same]]
    live = np.flatnonzero((guess >= 0) & ~same)
    a, b = block.first[block.order[live]], block.first[guess[live]]
    while len(live):  # words differ somewhere, and none begins another
        x = block.raw[a] ^ block.raw[b]
        apart = x != 0
        out[live[apart]] += 7 - np.floor(np.log2(x[apart])).astype(np.int64)
        live, a, b = live[~apart], a[~apart] + 1, b[~apart] + 1
        out[live] += 8
    return out


class Reader:
    """Weights, refinement and shares of texts that are read side by side; they begin alike."""

    def __init__(self, texts: int):
        weights = np.empty((INPUTS, texts, 4, 4, 3), np.float32)
        weights[:] = np.array([0.25, 0.75, 0.5], np.float32)[:, None, None, None, None]
        weights[1, :, 0], weights[0, :, 0] = 0.0, 0.9  # three bytes that were never seen
        weights = weights.reshape(INPUTS, texts * GATES)
        self.pair, self.third = np.ascontiguousarray(weights[:2].T), weights[2]  # the first two inputs' side by side
        self.seen = np.full((texts, LEVELS), 30.0)
        self.ones = self.seen / (1 + np.exp(-(np.arange(LEVELS) / 2 - 8)))
        share = np.array([0.2, 0.45, 0.15, 0.2])  # by the word before, by itself, in this text, spelled
        self.took = np.tile(8 * share, (texts * SHARES, 1)).T.copy()
        self.took[0, ::SHARES] = 0.0  # the word before was never seen

    def bits(self, m: int, cell: np.ndarray, level: np.ndarray, x: tuple) -> np.ndarray:
        """Natural logarithms of the probabilities of the bits (of the first ``m`` texts), predicted by the state so far, which they then update. ``cell``: each one's text
        and gate; ``level``: where its text's refinement of its bits that are 1, or of those that are 0, begins; inputs have the bit's sign
        (above 0: for the bit as it is); the last one is given where it isn't zero, with its values."""
        held = self.pair.view(np.complex64).ravel().take(cell).view(np.float32)
        raw = held[::2] * x[0]
        raw += held[1::2] * x[1]
        some, said = x[2]
        there = cell.take(some)
        raw[some] += said * self.third.take(there)
        np.clip(raw, -12, 12, out=raw)
        odds = np.exp(raw)
        error = 1 / (odds + 1)  # the probability of the other bit
        odds *= error
        raw += raw
        raw += 16.5
        np.clip(raw, 0, LEVELS - 1, out=raw)
        level += raw.astype(np.int64)
        happened = (self.ones[:m] / self.seen[:m]).astype(np.float32)
        chance = np.concatenate((1 - happened[:, ::-1], happened), axis=1).ravel().take(level)
        chance += odds
        chance *= 0.5
        np.maximum(chance, 1e-6, out=chance)
        cost = np.log(chance, out=chance)
        top = m * GATES
        for weights, at, moved in ((self.pair[:, 0], cell, error * x[0]), (self.pair[:, 1], cell, error * x[1]), (self.third, there, error.take(some) * said)):
            weights[:top] += np.clip(_RATE * np.bincount(at, moved, top), -0.1, 0.1)
        met = np.bincount(level, minlength=2 * m * LEVELS).reshape(m, 2, LEVELS)
        self.seen[:m] += met[:, 1] + met[:, 0, ::-1]
        self.ones[:m] += met[:, 1]
        return cost

    def words(self, m: int, text: np.ndarray, share: np.ndarray, chances: np.ndarray) -> np.ndarray:
        """Cost of words to which the sources give the probabilities of which ``chances`` are the binary logarithms."""
        cell = text * SHARES + share
        took = self.took[:, :m * SHARES]
        with np.errstate(divide="ignore"):
            each = np.log2(took / took.sum(axis=0)).take(cell, axis=1)
        each += chances
        most = each.max(axis=0)
        each -= most
        np.exp2(each, out=each)
        total = each.sum(axis=0)
        each /= total
        for k in range(SOURCES):
            self.took[k, :m * SHARES] += np.bincount(cell, each[k], m * SHARES)
        return -np.log2(total) - most


def _before(block: Block) -> tuple[np.ndarray, np.ndarray]:
    """For every token: how often its text held the word before it, and how many tokens it had by then."""
    key = block.text * len(block.words) + block.order
    rank = _ranked(key)
    new = np.concatenate(([True], key[rank][1:] != key[rank][:-1]))
    begin = np.flatnonzero(new)
    n = np.empty(len(key), np.int64)
    n[rank] = np.arange(len(key)) - np.repeat(begin, np.diff(np.append(begin, len(key))))
    return n, np.arange(len(key)) - block.starts[block.text]


def _costs(block: Block, asked: Asked, word_n: np.ndarray, key_n: np.ndarray, tokens: int, texts_taught: int) -> np.ndarray:
    """Bits that each text of the block costs, given the totals of the words and contexts it asked for."""
    # the bits of the distinct bytes under three bytes
    bit = (asked.met & _U(255)).astype(np.int64)[:, None] >> (7 - np.arange(8)) & 1
    x, n = [], []
    for at, least in ((asked.two_at, 0.05), (asked.three_at, 0.05)):
        met = key_n[at].astype(np.float32)
        n.append(met[:, :8])
        after = np.minimum(met[:, 1:], met[:, :8])  # more only where hashes meet
        x.append(_stretched(met[:, :8], np.where(bit == 1, after, met[:, :8] - after), least))
    closed = (n[1] >= SURE_OF) & ((x[1] > np.log((SURE_OF + 0.04) / 0.05)) | (x[1] < -np.log((SURE_OF + 0.04) / 0.05)))
    right = (x[1] > 0) == (bit == 1)
    sure_cost = np.where(closed, np.log2(1 + np.exp(np.where(right, -1, 1) * np.abs(x[1]))), 0).sum(axis=1)
    gates = (np.searchsorted(np.array([0.5, 7.5, 127.5]), n[1]) * 4 + np.searchsorted(np.array([0.5, 31.5, 1023.5]), n[0])) * 3
    # of every bit, side by side: both inputs with the bit's sign, its gate, and where the refinement of such bits begins
    facts = np.empty((bit.size, 4), np.float32)
    for k in (0, 1):
        np.multiply(x[k].ravel(), 2 * bit.ravel() - 1, out=facts[:, k], casting="same_kind")
    facts.view(np.int32)[:, 2], facts.view(np.int32)[:, 3] = gates.ravel(), LEVELS * bit.ravel()
    facts = facts.view(np.complex128).ravel()
    # the bits of every word that are mixed, and how many of a byte's bits are up to each
    open_bits = ~closed
    facts = facts[open_bits.ravel()]
    rank = (np.cumsum(open_bits.ravel(), dtype=np.int32) - 1).reshape(open_bits.shape)
    which = rank.take(asked.byte_at, axis=0)[open_bits.take(asked.byte_at, axis=0)]
    up_to = np.cumsum(open_bits, axis=1)
    opened = np.concatenate(([0], np.cumsum(up_to[:, 7].take(asked.byte_at))))
    begin = opened.take(block.first)
    length = opened.take(block.first + block.sizes) - begin
    plain = np.add.reduceat(sure_cost[asked.byte_at], block.first)

    guess, sure = _followers(block)
    agreed = _agreement(block, guess)
    # of every token: how many of its bits that are mixed hear the guess, and whether the last of them tells that it fails
    hears, fails = np.zeros(len(guess), np.int64), np.zeros(len(guess), bool)
    some = np.flatnonzero(guess >= 0)
    same = agreed[some] == 8 * block.sizes[block.order[some]]
    hears[some[same]] = length[block.order[some[same]]]
    some = some[~same]
    at = block.first[block.order[some]] + (agreed[some] >> 3)
    byte, place = asked.byte_at[at], agreed[some] & 7
    hears[some] = opened[at] + up_to[byte, place] - begin[block.order[some]]
    fails[some] = open_bits[byte, place]
    last = np.concatenate(([0], word_n[block.order[:-1]])).astype(np.float64)
    last[block.starts[:-1]] = texts_taught
    held, read = _before(block)
    with np.errstate(divide="ignore", invalid="ignore"):
        told = np.log2(np.stack((np.where(last > 0, np.minimum(key_n[asked.pair_at] / last, 1), 0), held / np.maximum(read, 1))))
        alone = np.log2(word_n / max(tokens, 1))
    share = np.searchsorted(np.array([0.5, 1.5, 3.5, 15.5, 255.5]), last)

    sizes_of = np.diff(block.starts)
    longest_first = np.argsort(-sizes_of, kind="stable")
    cost = np.zeros(len(sizes_of))
    done = 0
    while done < len(sizes_of):
        group = longest_first[done:done + GROUP_TEXTS]
        done += len(group)
        sizes, starts = sizes_of[group], block.starts[group]
        reader = Reader(len(group))
        for a in range(0, int(sizes[0]), STEP):
            m = int(np.searchsorted(-sizes, -a, side="left"))
            each = np.minimum(STEP, sizes[:m] - a)
            text = np.repeat(np.arange(m), each)
            token = np.repeat(starts[:m] + a - (np.cumsum(each) - each), each) + np.arange(len(text))
            word = block.order[token]
            long = length[word]
            ends = np.cumsum(long)
            where = np.repeat(begin[word] - (ends - long), long)
            where += np.arange(len(where))
            met = facts.take(which.take(where))
            inputs, marks = met.view(np.float32), met.view(np.int32)
            cell = np.repeat(text * GATES, long)
            cell += marks[2::4]
            level = np.repeat(text * (2 * LEVELS), long)
            level += marks[3::4]
            # up to the bit where the guess fails, it's heard
            told_of = hears.take(token)
            heard = np.flatnonzero(told_of)
            told_of, heard_of = told_of.take(heard), token.take(heard)
            after = np.cumsum(told_of)
            live = np.repeat((ends - long).take(heard) - (after - told_of), told_of)
            live += np.arange(len(live))
            firm = sure.take(heard_of)
            cell[live] += np.repeat(firm, told_of)
            firm = SURE.take(firm)
            said = np.repeat(firm, told_of)
            failed = fails.take(heard_of)
            said[after[failed] - 1] = -firm[failed]
            run = np.zeros(len(where) + 1)
            np.cumsum(reader.bits(m, cell, level, (inputs[::4], inputs[1::4], (live, said))), out=run[1:])
            spelled = plain.take(word)
            spelled += (run.take(ends - long) - run.take(ends)) * _BIT
            chances = np.empty((SOURCES, len(token)))
            chances[0], chances[2] = told[0].take(token), told[1].take(token)
            chances[1], chances[3] = alone.take(word), -spelled
            paid = reader.words(m, text, share.take(token), chances)
            cost[group[:m]] += np.bincount(text, paid, m)
    return cost


def _scores(tokens: int, distinct: int, texts_taught: int, bits: int):
    def run(blocks: pa.Table, facts: pa.Table) -> pa.Table:
        block = _block({c: blocks.column(c)[0].as_py() for c in blocks.schema.names})
        facts = facts.sort_by([("kind", "ascending"), ("part", "ascending")])
        kinds, packs = facts.column("kind").to_numpy(), facts.column("n").to_pylist()
        totals = [np.concatenate([_numbers(p) for p, k in zip(packs, kinds, strict=True) if k == kind]) for kind in (0, 1)]
        asked = _asked(block, bits)
        counts = totals[0][asked.word_at]
        cost = _costs(block, asked, counts, totals[1], tokens, texts_taught)
        begins = block.starts[:-1]
        base = np.add.reduceat(np.log10((counts + 1) / (tokens + distinct + 1))[block.order], begins)
        known = np.add.reduceat((counts > 0)[block.order].astype(np.int64), begins)
        n_bytes = np.add.reduceat(block.sizes[block.order], begins)
        n = np.diff(block.starts)
        return pa.Table.from_arrays(
            [pa.array(block.ids, pa.int64()), pa.array(block.held), pa.array(n), pa.array(known), pa.array(np.full(len(n), tokens)), pa.array(base), pa.array(-cost * math.log10(2)), pa.array(cost / n_bytes)],
            [c.split()[0] for c in _RESULT.split(", ")])

    run.__annotations__ = {"blocks": pa.Table, "facts": pa.Table, "return": pa.Table}  # Spark reads them, and not as text
    return run


def score_documents(docs: DataFrame, held_out, block_bytes: int = 1 << 22) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte``.

    Learns from the rows for which ``held_out`` (a Column over ``docs``) does not hold, and scores all. Tokens are the whole
    text's words, A-Z lowered, and one end. base_score: add-one unigram log10 probability; score: the mixing
    model's; bits_per_byte: the model's total bits over the bytes it coded.

    Null text is empty (its end only); null ids pass (the column ``held_out`` decides; null counts as held out); repeated rows are
    scored, and learned, each; an empty table gives no rows; other columns are ignored.
    """
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary"), F.coalesce(held_out, F.lit(True)).alias("held"))
    blocks = staged(rows.mapInArrow(_blocks(block_bytes), _BLOCK), "text-blocks")
    size, texts_taught = blocks.agg(F.coalesce(F.sum("bytes"), F.lit(0)), F.coalesce(F.sum(F.expr("size(filter(held, x -> NOT x))")), F.lit(0))).first()
    parts = max(8, -(-size // PART_BYTES))
    bits = min(64, max(32, int(size).bit_length() + 12))
    asked = blocks.drop("bytes").mapInArrow(_requests(parts, bits), "part int, block long, kind int, keys binary, n binary")
    shape = "block long, part int, kind int, n binary, tokens long, distinct long"
    told = staged(asked.groupBy("part").applyInArrow(_totals, shape), "context-totals")
    tokens, distinct = told.filter("block IS NULL").agg(F.coalesce(F.sum("tokens"), F.lit(0)), F.coalesce(F.sum("distinct"), F.lit(0))).first()
    facts = told.filter("block IS NOT NULL").select(F.col("block").alias("of"), "part", "kind", "n")
    return blocks.drop("bytes").groupBy("block").cogroup(facts.groupBy("of")).applyInArrow(_scores(int(tokens), int(distinct), int(texts_taught), bits), _RESULT)
