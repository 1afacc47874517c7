"""Approximate nearest neighbours: forests of random-projection trees searched through one shared priority queue.

A top tree of random projections, fitted on a bounded sample, deals all rows to segments that lie together; each segment is indexed
whole, by a forest of its own, in one task. A query walks all trees of a forest at once: the queue holds the branches not taken,
nearest splitting plane first, over all trees. Leaves are opened, and their rows ranked by exact distance, until the next branch's plane
is further away than ``slack`` standard deviations of what a step to the k-th neighbour found is along a random direction (its
distance over the root of the number of components): the work follows the data's structure and has no fixed share. The sample gives each query a bound on its k-th distance beforehand; by the same rule, with ``route`` for the one
tree, it decides which segments the query is sent to. A last step merges the segments' answers.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import drop_staged, staged

SAMPLE_ROWS, SAMPLE_BYTES = 8192, 1 << 24
LEAST_SAMPLE = 32  # rows of the sample in a segment of the top tree
QUERY_BLOCK = 1 << 15
_OPENED = 16  # leaves opened before distances are looked at again


class Forest:
    """Random-projection trees over rows, each split at the median of a random direction."""

    def __init__(self, rows: np.ndarray, trees: int, leaf: int, seed: int = 1):
        self.rows = rows
        rng = np.random.default_rng(seed)
        self.planes: list[np.ndarray] = []
        self.offsets: list[float] = []
        self.kids: list[tuple[int, int]] = []  # a node >= 0, or ~leaf
        self.leaves: list[np.ndarray] = []
        self.roots = [self._split(np.arange(len(rows)), leaf, rng) for _ in range(trees)]
        self.normals = np.array(self.planes) if self.planes else np.zeros((0, rows.shape[1]))
        self.shift = np.array(self.offsets)

    def _split(self, members: np.ndarray, leaf: int, rng) -> int:
        if len(members) <= leaf:
            self.leaves.append(members)
            return ~(len(self.leaves) - 1)
        normal = rng.standard_normal(self.rows.shape[1])
        normal /= np.linalg.norm(normal) or 1
        along = self.rows[members] @ normal
        order = np.argsort(along, kind="stable")  # the median by rank: equal rows are halved as well
        half = len(members) // 2
        node = len(self.kids)
        self.planes.append(normal)
        self.offsets.append(float(along[order[half]]))
        self.kids.append((0, 0))
        self.kids[node] = (self._split(members[order[:half]], leaf, rng), self._split(members[order[half:]], leaf, rng))
        return node

    def margins(self, queries: np.ndarray) -> np.ndarray:
        return queries @ self.normals.T - self.shift

    def search(self, query: np.ndarray, margins: np.ndarray, k: int, slack: float, bound: float = np.inf) -> tuple[np.ndarray, np.ndarray]:
        """Rows ranked for a query, and their distances. ``bound``: its k-th neighbour is known to be no further."""
        queue = [(0.0, r) for r in self.roots]
        heapq.heapify(queue)
        slack /= np.sqrt(len(query))
        new = np.ones(len(self.rows), bool)
        found, gaps = [np.zeros(0, np.int64)], [np.zeros(0)]
        best = np.full(k, np.inf)
        while queue:
            opened = []
            while queue and len(opened) < _OPENED:
                gap, node = heapq.heappop(queue)
                if gap > slack * bound:
                    queue = []
                    break
                while node >= 0:
                    m = margins[node]
                    low, high = self.kids[node]
                    near, far = (high, low) if m >= 0 else (low, high)
                    heapq.heappush(queue, (max(gap, abs(m)), far))
                    node = near
                opened.append(self.leaves[~node])
            if not opened:
                break
            rows = np.unique(np.concatenate(opened))
            rows = rows[new[rows]]
            new[rows] = False
            found.append(rows)
            gaps.append(np.sqrt(((self.rows[rows] - query) ** 2).sum(axis=1)))
            if len(rows):
                best = np.partition(np.concatenate((best, gaps[-1])), k - 1)[:k]
                bound = min(bound, float(best.max()))
        return np.concatenate(found), np.concatenate(gaps)

    def places(self, margins: np.ndarray) -> np.ndarray:
        """The leaf of the first tree that each query falls into."""
        out = np.full(len(margins), self.roots[0])
        kids = np.array(self.kids).reshape(-1, 2)
        while (inner := np.flatnonzero(out >= 0)).size:
            node = out[inner]
            out[inner] = kids[node, (margins[inner, node] >= 0).astype(int)]
        return ~out

    def within(self, margins: np.ndarray, reach: float) -> list[int]:
        """Leaves of the first tree that a query reaches without crossing a plane further away than ``reach``."""
        out, todo = [], [self.roots[0]]
        while todo:
            node = todo.pop()
            if node < 0:
                out.append(~node)
                continue
            low, high = self.kids[node]
            if margins[node] <= reach:
                todo.append(low)
            if margins[node] >= -reach:
                todo.append(high)
        return out


def _usable(batches):
    for batch in batches:
        out = []
        for v in batch["embedding"]:
            ok = v is not None and len(v) > 0 and not any(x is None for x in v)
            x = np.asarray(v, np.float64) if ok else None
            out.append((x + 0.0).tobytes() if ok and np.isfinite(x).all() and np.any(x) else None)
        yield pd.DataFrame({"vec_id": batch["vec_id"], "raw": out})


def _vectors(raw) -> np.ndarray:
    return np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1)


def _placed(tops):
    """Each vector's segment: its number of components and its leaf in the top tree for that number."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            spot = np.zeros(len(batch), np.int64)
            widths = batch["raw"].map(len).to_numpy()
            for width in np.unique(widths):
                if int(width) in tops.value:
                    at = np.flatnonzero(widths == width)
                    top = tops.value[int(width)]
                    spot[at] = top.places(top.margins(_vectors(batch["raw"].iloc[at])))
            yield batch.assign(place=[f"{w}/{s}" for w, s in zip(widths, spot, strict=True)])

    return run


def _routed(tops, k: int, route: float):
    """A row for each segment that a query is sent to, with the bound on its k-th distance."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for width, part in batch.groupby(batch["raw"].map(len)):
                top = tops.value.get(int(width))
                for a in range(0, len(part), 256):
                    some = part.iloc[a:a + 256]
                    x = _vectors(some["raw"])
                    if top is None:
                        out += [(q, raw, f"{width}/0", np.inf) for q, raw in zip(some["vec_id"], some["raw"], strict=True)]
                        continue
                    margins = top.margins(x)
                    for q, raw, row, m in zip(some["vec_id"], some["raw"], x, margins, strict=True):
                        gaps = np.sqrt(((top.rows - row) ** 2).sum(axis=1))
                        bound = float(np.partition(gaps, k)[k]) if len(gaps) > k else np.inf
                        out += [(q, raw, f"{width}/{leaf}", bound) for leaf in top.within(m, route * bound / np.sqrt(x.shape[1]))]
            yield pd.DataFrame(out, columns=["query_id", "raw", "place", "bound"])

    return run


def _segment(k: int, trees: int, leaf: int, slack: float):
    def run(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        out = {"query_id": [], "vec_id": [], "score": [], "ranked": []}
        if len(left) and len(right):
            left = left.sort_values("raw")
            forest = Forest(_vectors(left["raw"]), trees, leaf)
            holders = left["ids"].to_list()
            right = right.sort_values("query_id")
            for a in range(0, len(right), 256):
                some = right.iloc[a:a + 256]
                x = _vectors(some["raw"])
                for query, row, margins, bound in zip(some["query_id"], x, forest.margins(x), some["bound"], strict=True):
                    rows, gaps = forest.search(row, margins, k + 1, slack, bound)
                    # the nearest vectors of different values, enough for k ids besides the query's own
                    cut = np.partition(gaps, k)[k] if len(gaps) > k else np.inf
                    near = gaps <= cut
                    held = [holders[r] for r in rows[near]]
                    ids = np.concatenate([np.zeros(0, np.int64), *held]).astype(np.int64)
                    spread = np.repeat(gaps[near], [len(h) for h in held])
                    other = ids != query
                    order = np.lexsort((ids[other], spread[other]))[:k]
                    out["query_id"] += [query] * len(order)
                    out["vec_id"] += ids[other][order].tolist()
                    out["score"] += spread[other][order].tolist()
                    out["ranked"] += [len(rows)] + [0] * (len(order) - 1) if len(order) else []
        return pd.DataFrame(out).astype({"query_id": "int64", "vec_id": "int64", "score": "float64", "ranked": "int64"})

    return run


def _tops(vectors: DataFrame, segment_rows: int) -> dict[int, Forest]:
    """Top trees by the vectors' length in bytes, from a sample: the rows of the smallest hashes, bounded in number and bytes."""
    first = vectors.first()
    total = vectors.count()
    if first is None:
        return {}
    wanted = max(1, min(SAMPLE_ROWS, SAMPLE_BYTES // len(first["raw"])))
    drawn = vectors.withColumn("h", F.xxhash64("raw", F.lit(3))).orderBy("h", "raw").limit(wanted).select("raw").collect()
    by_width: dict[int, list[bytes]] = {}
    for r in drawn:
        by_width.setdefault(len(r["raw"]), []).append(bytes(r["raw"]))
    found = {}
    for width, raws in by_width.items():
        segments = max(1.0, total * len(raws) / len(drawn) / segment_rows)
        found[width] = Forest(_vectors(sorted(raws)), 1, max(LEAST_SAMPLE, int(len(raws) / segments)))
    return found


def nearest(vectors: DataFrame, every: int = 100, k: int = 10, segment_rows: int = 32768, trees: int = 8, leaf: int = 48, slack: float = 0.75, route: float = 2.0) -> DataFrame:
    """``vectors(vec_id, embedding)`` -> ``query_id, rank, vec_id, score, ranked``: the ``k`` nearest rows found for each row
    whose vec_id is divisible by ``every``, by Euclidean distance in double precision, ties to the smaller vec_id.
    ``ranked``: how many distinct vectors were compared with the query.

    Every usable row is indexed. ``slack`` and ``route`` set recall against work, alike at every size: 0 opens only the leaves a query falls
    into, some standard deviations all that could hold a neighbour. Data without structure make any such search rank most rows.
    The top tree's sample is the 8192 distinct vectors of the smallest hashes (16 MB at most). A segment of more than ``segment_rows`` vectors
    is dealt on by hash, and the queries of a segment are searched in blocks.

    Null, empty, zero or non-finite vectors and null ids take no part; vectors of another length are not compared; rows that
    repeat an id stand for one vector, that of the smallest bytes; an empty table gives no rows; other columns are ignored.
    """
    spark = vectors.sparkSession
    usable = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>")).mapInPandas(_usable, "vec_id long, raw binary")
    rows = staged(usable.filter("raw IS NOT NULL AND vec_id IS NOT NULL").groupBy("vec_id").agg(F.min("raw").alias("raw")), "ann-rows")
    # equal vectors are one row of the index; the k + 1 smallest ids are all that can be answers
    few = rows.withColumn("r", F.expr("row_number() OVER (PARTITION BY raw ORDER BY vec_id)")).filter(F.col("r") <= k + 1)
    distinct = staged(few.groupBy("raw").agg(F.sort_array(F.collect_list("vec_id")).alias("ids")), "ann-vectors")
    tops = spark.sparkContext.broadcast(_tops(distinct, segment_rows))
    placed = staged(distinct.mapInPandas(_placed(tops), "raw binary, ids array<long>, place string"), "ann-placed")
    queries = rows.filter(F.pmod("vec_id", F.lit(every)) == 0).mapInPandas(_routed(tops, k, route), "query_id long, raw binary, place string, bound double")
    routed = staged(queries, "ann-queries")
    load = placed.groupBy("place").agg(F.ceil(F.count("*") / segment_rows).alias("pieces")).join(
        routed.groupBy("place").agg(F.ceil(F.count("*") / QUERY_BLOCK).alias("blocks")), "place")
    pieces = F.sequence(F.lit(0), F.col("pieces") - 1)
    blocks = F.sequence(F.lit(0), F.col("blocks") - 1)
    index = placed.join(load, "place").select("place", F.pmod(F.xxhash64("raw", F.lit(9)), F.col("pieces")).alias("piece"), F.explode(blocks).alias("block"), "raw", "ids")
    asked = routed.join(load, "place").select("place", F.explode(pieces).alias("piece"), F.pmod(F.xxhash64("query_id"), F.col("blocks")).alias("block"), "query_id", "raw", "bound")
    key = ["place", "piece", "block"]
    found = staged(index.groupBy(*key).cogroup(asked.groupBy(*key)).applyInPandas(_segment(k, trees, leaf, slack), "query_id long, vec_id long, score double, ranked long"), "ann-found")
    for done in (placed, routed, distinct):
        drop_staged(done)
    effort = found.groupBy("query_id").agg(F.sum("ranked").alias("ranked"))
    rank = F.expr("row_number() OVER (PARTITION BY query_id ORDER BY score, vec_id)")
    best = found.select("query_id", "vec_id", "score").withColumn("rank", rank).filter(F.col("rank") <= k)
    return best.join(effort, "query_id").select("query_id", "rank", "vec_id", "score", "ranked")
