"""Packing of tokenised documents into fixed windows by order-preserving dynamic programming."""

from __future__ import annotations

import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._vocab import ByteEncoder

DOC_CUT, SENTENCE_CUT, FREE_CUT = 0, 2, 8
SCHEMA = ("doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")


def plan_cuts(points: np.ndarray, penalty: np.ndarray, window: int, powers: bool = True) -> list[int]:
    """Cut positions, among ``points`` (increasing, the first is 0 and the last the end), of the windows of least cost.

    A window of n tokens costs its padding (window - n; with ``powers`` none if n is a power of two) and the
    penalty of the point it ends at. The cheapest cost of ending at a point is a minimum over the points of the last ``window``
    positions; since padding is linear in the start, a monotone queue keeps that minimum as the range slides,
    and the few starts a power of two away are looked at one by one.
    Gaps between points must not exceed ``window``.
    """
    place = points.tolist()
    price = penalty.tolist()
    at = {p: i for i, p in enumerate(place)} if powers else {}
    sizes = [1 << k for k in range(window.bit_length()) if powers and 1 << k < window]
    cost = [0] * len(place)
    back = [0] * len(place)
    queue: deque[tuple[int, int, int]] = deque([(place[0], place[0], 0)])  # key = cost + start
    for j in range(1, len(place)):
        end = place[j]
        while end - queue[0][1] > window:
            queue.popleft()
        best, source = queue[0][0] + window - end, queue[0][2]
        for size in sizes:
            i = at.get(end - size)
            if i is not None and cost[i] < best:
                best, source = cost[i], i
        best += price[j]
        cost[j], back[j] = best, source
        key = best + end
        while queue and queue[-1][0] >= key:
            queue.pop()
        queue.append((key, end, j))
    cuts, j = [], len(place) - 1
    while j:
        cuts.append(place[j])
        j = back[j]
    return cuts[::-1]


class _Stream:
    """Documents of one partition in their order; windows are planned a chunk at a time, and the last,
    unfinished part of a chunk is carried to the next, so that only the end of a partition is padded."""

    def __init__(self, window: int, first_id: int, ends: np.ndarray):
        self.window, self.next_id, self.ends = window, first_id, ends
        self.docs: list[tuple[object, np.ndarray, int]] = []  # id, ids, where the part that is left begins
        self.size = 0

    def add(self, doc_id, ids: np.ndarray) -> None:
        self.docs.append((doc_id, ids, 0))
        self.size += len(ids)

    def _points(self, stream: np.ndarray, doc_ends: np.ndarray, last: bool):
        n, step = len(stream), 64
        cost = np.full(n + 1, -1, np.int8)
        marks = np.flatnonzero(self.ends[stream]) + 1
        cost[marks] = SENTENCE_CUT
        cost[doc_ends] = DOC_CUT
        edges = np.concatenate(([0], np.flatnonzero(cost >= 0), [n]))
        gaps = np.diff(edges)
        wide = np.flatnonzero(gaps > step)  # stretches without a sentence end
        extra = (gaps[wide] - 1) // step
        inner = np.arange(extra.sum()) - np.repeat(np.cumsum(extra) - extra, extra)
        cost[np.repeat(edges[wide], extra) + (inner + 1) * step] = FREE_CUT
        if last:  # powers of two before the end let the rest be padded little
            tail = n - (1 << np.arange(self.window.bit_length()))
            rest = n & ~np.cumsum(1 << np.arange(self.window.bit_length()))
            for p in (tail, n - rest, rest):
                p = p[(p > 0) & (p < n)]
                cost[p[cost[p] < 0]] = FREE_CUT
        cost[0], cost[n] = 0, 0
        points = np.flatnonzero(cost >= 0)
        return points, cost[points].astype(np.int64)

    def flush(self, last: bool) -> Iterator[tuple]:
        if not self.size:
            return
        parts = [ids[begin:] for _, ids, begin in self.docs]
        stream = np.concatenate(parts)
        doc_ends = np.cumsum([len(p) for p in parts])
        cuts = plan_cuts(*self._points(stream, doc_ends, last), self.window, last)
        if not last:
            keep = [c for c in cuts if c <= len(stream) - self.window]
            cuts = keep
            if not cuts:
                return
        done, cut, begin = 0, 0, 0
        left = []
        for (doc_id, ids, first), part in zip(self.docs, parts, strict=True):
            at, stop = done, done + len(part)
            while at < stop and cut < len(cuts):
                end = min(stop, cuts[cut])
                piece = part[at - done:end - done]
                yield (doc_id, first + at - done, len(piece), zlib.crc32(piece.tobytes()), len(ids), self.next_id, at - begin)
                at = end
                if at == cuts[cut]:
                    begin, cut = cuts[cut], cut + 1
                    self.next_id += 1
            if at < stop:
                left.append((doc_id, ids, first + at - done))
            done = stop
        self.docs = left
        self.size = sum(len(ids) - first for _, ids, first in left)


def pack(docs: DataFrame, tokenizer_path: str, window: int = 2048, end_id: int = 1, chunk_tokens: int = 1 << 20) -> DataFrame:
    """``docs(doc_id, text)`` -> one row a piece: ``doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset``.

    Each partition of the input is a stream in its own order, packed where it lies: no shuffle, and memory is
    bounded by a chunk of ``chunk_tokens`` and the longest document. Sequence ids hold the partition's number in
    their high bits, so they are unique and rerunning a lost task gives the same ones. Cuts fall at document
    ends for nothing, at sentence ends for SENTENCE_CUT, elsewhere (every 64 tokens of a stretch without
    sentence ends) for FREE_CUT; a padded token costs 1.

    Added tokens of the vocabulary that a text holds are one id each, as in the vocabulary's library.
    Null text is empty (such a document is its end id); a null doc_id stays null; repeated rows are packed
    each; an empty table gives no rows; other columns are ignored.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encoder = ByteEncoder(tokenizer_path)
        stream = _Stream(window, TaskContext.get().partitionId() << 33, encoder.sentence_ends(end_id))
        tail = np.array([end_id], np.uint32)

        def out(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"])

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                stream.add(doc_id, np.concatenate((encoder.encode_as_library(text.as_py() or ""), tail)))
                if stream.size >= chunk_tokens and (rows := list(stream.flush(False))):
                    yield out(rows)
        if rows := list(stream.flush(True)):
            yield out(rows)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, SCHEMA)
