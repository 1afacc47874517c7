"""Exact encoding and decoding with a merge-type (BPE) SentencePiece model.

A sequence of pieces is the model's encoding if and only if every two neighbours are what re-merging their joined
text gives. So the encoder walks a word with the longest match at each place, keeps a piece only if it is
compatible with the one before it, and otherwise tries the next shorter match or steps back; a bitfield of places
known to lead nowhere keeps the walk short. The longest matches come in one scan, and most words need no step back.
Two pieces are compatible if no merge across their border comes before those that make them. No piece holds a space mark after another character, so words
(cut before a space mark that follows something else) are encoded one by one and remembered.
"""

from __future__ import annotations

import hashlib
import heapq
import math
from array import array
from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import appended

SPACE = "▁"
_KEPT = 500_000


class _Fits(dict):
    """Whether two pieces are compatible, kept for the pairs that were asked for."""

    def __init__(self, test: Callable[[str, str], bool]):
        self.test = test

    def __missing__(self, pair: tuple[str, str]) -> bool:
        if len(self) > _KEPT:
            self.clear()
        self[pair] = found = self.test(*pair)
        return found


class _Heads(dict):
    """The longest piece that a text begins with (none: empty), kept for the beginnings of pieces that were asked for."""

    def __init__(self, pieces: dict[str, int]):
        self.pieces = pieces

    def __missing__(self, text: str) -> str:
        self[text] = found = text if text in self.pieces or not text else self[text[:-1]]
        return found


class PieceModel:
    """The pieces of a model file; ``encode`` and ``decode`` agree with the library's, without begin and end ids."""

    def __init__(self, path: str):
        import ahocorasick
        from sentencepiece import sentencepiece_model_pb2 as pb

        model = pb.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        spec, kind = model.normalizer_spec, pb.ModelProto.SentencePiece
        if model.trainer_spec.model_type != pb.TrainerSpec.BPE or not model.trainer_spec.byte_fallback:
            raise ValueError("a BPE model with byte fallback is needed")
        if spec.precompiled_charsmap or spec.remove_extra_whitespaces or not spec.escape_whitespaces or not spec.add_dummy_prefix:
            raise ValueError("a model with the identity normaliser and a leading space is needed")
        self.pieces = [p.piece for p in model.pieces]
        self.ids = {p.piece: i for i, p in enumerate(model.pieces) if p.type in (kind.NORMAL, kind.UNUSED)}
        self.rank = {p.piece: -p.score for p in model.pieces if p.type in (kind.NORMAL, kind.UNUSED)}
        if any(p.type == kind.USER_DEFINED for p in model.pieces) or any(SPACE in p.lstrip(SPACE) for p in self.ids):
            raise ValueError("pieces that cross words aren't supported")
        self.begin_id, self.end_id = (next(i for i, p in enumerate(model.pieces) if p.piece == t) for t in ("<s>", "</s>"))
        raw = {int(p.piece[3:5], 16): i for i, p in enumerate(model.pieces) if p.type == kind.BYTE}
        self.byte_ids = [raw[b] for b in range(256)]
        self.letters = {p for p in self.ids if len(p) == 1}
        self.widest = max(map(len, self.ids))
        self.heads = _Heads(self.ids)
        self.shorter = {p: self.heads[p[:-1]] for p in self.ids}
        runs = [len(p) for p in self.ids if not p.strip(SPACE)]
        self.run = max(runs)
        self.plain_runs = sorted(runs) == list(range(1, self.run + 1)) and len({self.rank[SPACE * n] for n in runs if n > 1}) <= 1
        #: A run of space marks is merged by itself only if a merge with a letter always comes first.
        self.runs_last = all(self.rank[SPACE * n] > self.rank[p] for n in runs if n > 1 for p in self.ids if p[0] == SPACE and p.strip(SPACE))
        self.mixed_runs = any(p.startswith(SPACE * 2) and p.strip(SPACE) for p in self.ids)
        self.matcher = ahocorasick.Automaton()
        for p in self.ids:
            self.matcher.add_word(p, p)
        self.matcher.make_automaton()
        self.histories: dict[str, tuple[list[float], list[str], list[str]] | None] = {}
        self.fit = _Fits(self.compatible)
        self.known: dict[str, bytes] = {}
        control = {i for i, p in enumerate(model.pieces) if p.type == kind.CONTROL}
        self.shown = [b"" if i in control else p.replace(SPACE, " ").encode() for i, p in enumerate(self.pieces)]
        for b, i in raw.items():
            self.shown[i] = bytes([b])

    def merged(self, text: str) -> list[str]:
        """Merging by rank, leftmost first among equals: the definition, in O(n log n)."""
        part = list(text)
        rank = self.rank
        if len(part) <= 24:  # short: look for the best pair again each time
            while len(part) > 1:
                found = [(rank[p], i) for i, p in enumerate(map(str.__add__, part, part[1:])) if p in rank]
                if not found:
                    break
                i = min(found)[1]
                part[i:i + 2] = [part[i] + part[i + 1]]
            return part
        after = [*range(1, len(part)), -1]
        before = list(range(-1, len(part) - 1))
        heap: list[tuple[float, int, int, str]] = []

        def offer(i: int) -> None:
            if i >= 0 and (j := after[i]) >= 0 and (p := part[i] + part[j]) in self.rank:
                heapq.heappush(heap, (self.rank[p], i, j, p))

        for i in range(len(part) - 1):
            offer(i)
        while heap:
            _, i, j, p = heapq.heappop(heap)
            if not part[i] or not part[j] or after[i] != j or part[i] + part[j] != p:
                continue
            part[i], part[j] = p, ""
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
            offer(before[i])
            offer(i)
        return [p for p in part if p]

    def grown(self, piece: str) -> tuple[list[float], list[str], list[str]] | None:
        """How merging makes ``piece`` of its characters: the ranks of its merges in their order, then infinity, and what stands first and
        what last before each of them. None if merging doesn't make it."""
        if piece in self.histories:
            return self.histories[piece]
        part, rank = list(piece), self.rank
        ranks, first, last = [], [part[0]], [part[-1]]
        while len(part) > 1:
            found = [(rank[p], i) for i, p in enumerate(map(str.__add__, part, part[1:])) if p in rank]
            if not found:
                break
            best, i = min(found)
            part[i:i + 2] = [part[i] + part[i + 1]]
            ranks.append(best)
            first.append(part[0])
            last.append(part[-1])
        out = self.histories[piece] = ([*ranks, math.inf], first, last) if len(part) == 1 else None
        return out

    def compatible(self, left: str, right: str) -> bool:
        """Does merging the joined text give these two pieces? The merges of both go on in turn, the lower rank first and the left one
        among equals, unless at some time a merge across their border comes before the next of either."""
        one, two = self.grown(left), self.grown(right)
        if one is None or two is None:
            return False
        (own, _, ends), (other, begins, _), rank = one, two, self.rank
        i = j = 0
        while True:
            across = rank.get(ends[i] + begins[j], math.inf)
            if across < own[i] and across <= other[j]:
                return False
            if own[i] <= other[j]:
                if own[i] == math.inf:
                    return True
                i += 1
            else:
                j += 1

    def backtracked(self, text: str) -> list[str]:
        """The encoding of a text whose characters are all pieces."""
        fit = self.fit
        out = [p for _, p in self.matcher.iter_long(text)]
        if all(map(fit.__getitem__, pairwise(out))):  # no step back is needed
            return out
        keep = next(k for k, pair in enumerate(pairwise(out), 1) if not fit[pair])
        size, widest, reach, heads, shorter = len(text), self.widest, self.matcher.longest_prefix, self.heads, self.shorter
        dead: set[int] = set()  # places known to lead nowhere
        p = shorter[out[keep]]
        del out[keep:]
        at, last = sum(map(len, out)), out[-1]
        while True:
            while p and (last and not fit[last, p] or dead and at + len(p) in dead):
                p = shorter[p]
            if p:
                out.append(p)
                last = p
                at += len(p)
                if at == size:
                    return out
                near = text[at:at + widest]
                p = heads[near[:reach(near)]]
            else:
                dead.add(at)
                at -= len(last)
                p = shorter[last]
                out.pop()  # never empty here: a first character fits by itself
                last = out[-1] if out else ""

    def _marks(self, n: int) -> list[str]:
        if not self.plain_runs:
            return self.merged(SPACE * n)
        return [SPACE * self.run] * (n // self.run) + ([SPACE * (n % self.run)] if n % self.run else [])

    def _word(self, word: str) -> list[int]:
        """Ids of a word: space marks, then characters that aren't."""
        letters, ids = self.letters, self.ids
        if word[1:2] != SPACE and letters.issuperset(word):
            return [ids[p] for p in self.backtracked(word)]
        out: list[int] = []
        body = word.lstrip(SPACE)
        lead = len(word) - len(body)
        if lead and body and lead > 1 and (self.mixed_runs or not self.runs_last):
            pieces = self.merged(word)
        else:
            pieces = []
            start = 0
            text = (SPACE if lead else "") + body if body else ""
            for i in range(len(text) + 1):  # characters without a piece stand alone
                if i == len(text) or text[i] not in self.letters:
                    if i > start:
                        part = text[start:i]
                        pieces += self.backtracked(part)
                    if i < len(text):
                        pieces.append(text[i])
                    start = i + 1
            marks = lead
            if text and lead:
                marks = lead - 1
                if pieces[0] == SPACE:  # stayed alone, so it belongs to the run
                    pieces, marks = pieces[1:], lead
            if marks:
                pieces = self._marks(marks) + pieces
        for p in pieces:
            i = self.ids.get(p)
            if i is None:
                out += [self.byte_ids[b] for b in p.encode()]
            else:
                out.append(i)
        return out

    def encode_bytes(self, text: str) -> bytes:
        """The ids as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        words = text.replace(SPACE, " ").split(" ")
        # an empty word is a space mark more before the next one
        if "" in words:
            joined, lead = [], 1
            for w in words:
                if w:
                    joined.append(SPACE * (lead - 1) + w)
                    lead = 1
                else:
                    lead += 1
            if lead > 1:
                joined.append(SPACE * (lead - 1))
            words = joined
        known = self.known
        parts = list(map(known.get, words))
        if None in parts:
            for k, found in enumerate(parts):
                if found is None:
                    w = words[k]
                    found = known.get(w)
                    if found is None:
                        found = array("I", self._word(SPACE + w if w.strip(SPACE) else w)).tobytes()
                        if len(w) < 64:
                            if len(known) > _KEPT:
                                known.clear()
                            known[w] = found
                    parts[k] = found
        return b"".join(parts)

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(self.encode_bytes(text), np.uint32).tolist()

    def decode_bytes(self, ids) -> bytes:
        """UTF-8 of the text that ``ids`` stand for; the leading space is dropped."""
        out = b"".join(map(self.shown.__getitem__, ids))
        first = next((i for i in ids if self.shown[i]), None)
        if first is not None and self.pieces[first].startswith(SPACE):
            out = out[1:]
        try:
            out.decode()
        except UnicodeDecodeError:
            out = out.decode("utf-8", "replace").encode()
        return out

    def decode(self, ids) -> str:
        return self.decode_bytes(ids).decode()


@lru_cache(maxsize=2)
def piece_model(path: str) -> PieceModel:
    return PieceModel(path)


def encode_documents(docs: DataFrame, model_path: str, text: str = "text") -> DataFrame:
    """Adds ``piece_ids array<int>``, with begin and end ids, and ``decoded string``, the text read back from them.

    Null text is empty (begin and end only); other columns pass through, one of these names is replaced.
    """
    out, schema = appended(docs, {"piece_ids": "array<int>", "decoded": "string"})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = piece_model(model_path)
        for batch in batches:
            values = [[model.begin_id, *model.encode(t or ""), model.end_id] for t in batch.column(batch.schema.get_field_index(text)).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array(values, pa.list_(pa.int32())), pa.array([model.decode(v) for v in values])], [*batch.schema.names, "piece_ids", "decoded"])

    return out.mapInArrow(run, schema)


def encode_digests(docs: DataFrame, model_path: str) -> DataFrame:
    """``docs(doc_id, text)`` -> ``doc_id, n_tokens, ids_sha256, decoded_sha256``, without building the lists of ids as rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = piece_model(model_path)
        first, last = (np.array([i], "<u4").tobytes() for i in (model.begin_id, model.end_id))
        for batch in batches:
            rows = []
            for t in batch.column(1).to_pylist():
                raw = first + model.encode_bytes(t or "") + last
                ids = array("I", raw)
                rows.append((len(ids), hashlib.sha256(raw).hexdigest(), hashlib.sha256(model.decode_bytes(ids)).hexdigest()))
            columns = list(zip(*rows, strict=True)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.string()), pa.array(columns[2], pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
