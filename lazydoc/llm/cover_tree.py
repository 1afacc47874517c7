"""Near-duplicate embeddings by cover trees: exact threshold pairs from a dual traversal.

Vectors are scaled to length one, where cosine >= c is a distance of at most sqrt(2 - 2c). A tree's levels are
nested nets with halving radii; two nodes whose centres are further apart than the threshold plus both covering
radii (the largest distance below the centre) are pruned with all that is below them. A traversal goes down a whole level of
node pairs at a time; what is left at the leaves is compared as blocks of rows. A node whose next net would have more than
a quarter as many centres as it has rows, so that nothing could be pruned by it, stays a leaf.

For Spark, equal vectors of a label are one, and a label's vectors are dealt to cells of bounded size, those of a large label around
pivots. Cells are the trees' top level: pairs of cells are pruned by the same bound. Each cell's tree is built once and kept
beside its vectors; each left pair of cells is a task-sized traversal, so a label of any size is spread over many tasks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._components import components
from ._shared import drop_staged, staged

LEAF = 32
_BLOCK = 512
_PAIRS = 1 << 21  # row or node pairs compared at once
_SLACK = 1e-9  # bounds are compared loosely; the last word is the cosine itself
MAX_PIVOTS = 4096  # of all labels together: what the driver and a broadcast hold
LABEL_PIVOTS = 128


class Tree:
    """A cover tree over unit vectors. ``order`` lists the rows so that every node's lie side by side, from ``first`` to ``last``;
    ``centre`` is a place in that order; a node's children are the nodes from ``kid`` to ``kid_end``."""

    FIELDS = ("first", "last", "centre", "kid", "kid_end")

    def __init__(self, unit: np.ndarray | None = None, leaf: int = LEAF):
        if unit is not None:
            self._grow(unit, leaf)

    def _grow(self, unit: np.ndarray, leaf: int) -> None:
        self.order = np.arange(len(unit))
        nodes = [[0, len(unit), 0, 0, 0]]
        radius: list[float] = []
        covers = [2.0]
        at = 0
        while at < len(nodes):
            first, last, centre, _, _ = nodes[at]
            rows = self.order[first:last]
            gap = np.sqrt(np.maximum(2 - 2 * (unit[rows] @ unit[self.order[centre]]), 0))
            # products are exact to about 1e-8 in the distance
            radius.append(float(gap.max()) + 1e-7 if len(rows) > 1 else 0.0)
            cover = covers[at]
            if len(rows) > leaf and cover > 1e-4 and radius[at] > 2e-7:
                while cover / 2 >= radius[at]:
                    cover /= 2  # levels that would hold this node alone
                parts = self._net(unit, rows, centre - first, 1 - cover * cover / 8, len(rows) // 4)
                if parts is not None:
                    nodes[at][3], nodes[at][4] = len(nodes), len(nodes) + len(parts)
                    begin = first
                    self.order[first:last] = np.concatenate(parts)
                    nodes[at][2] = first + int(np.flatnonzero(self.order[first:last] == rows[centre - first])[0])
                    for part in parts:  # a part's centre comes first in it
                        nodes.append([begin, begin + len(part), begin, 0, 0])
                        covers.append(cover / 2)
                        begin += len(part)
            at += 1
        table = np.array(nodes, np.int64)
        for k, name in enumerate(self.FIELDS):
            setattr(self, name, table[:, k])
        self.radius = np.array(radius)

    @staticmethod
    def _net(unit: np.ndarray, rows: np.ndarray, centre: int, least: float, most: int) -> list[np.ndarray] | None:
        """The rows dealt to a greedy net of centres, each the first row that no centre before covers; None beyond ``most``."""
        left = np.concatenate(([centre], np.delete(np.arange(len(rows)), centre)))
        points, parts = unit[rows], []
        while len(left):
            close = points[left[:_BLOCK]] @ points[left].T >= least
            free = np.ones(len(left), bool)
            for k in range(len(close)):
                if free[k]:
                    near = close[k] & free
                    near[k] = True
                    free &= ~near
                    own = left[near]
                    parts.append(rows[np.concatenate(([left[k]], own[own != left[k]]))])
                    if len(parts) > most:
                        return None
            left = left[free]
        return parts

    def packed(self) -> bytes:
        return np.concatenate([getattr(self, f) for f in self.FIELDS] + [self.radius.view(np.int64)]).tobytes()

    @classmethod
    def unpacked(cls, raw: bytes) -> Tree:
        out = cls()
        table = np.frombuffer(raw, np.int64).reshape(len(cls.FIELDS) + 1, -1)
        for name, row in zip(cls.FIELDS, table, strict=False):
            setattr(out, name, row)
        out.radius = table[-1].view(np.float64)
        return out


def _fanned(begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All numbers of each range, and which range each is of."""
    sizes = end - begin
    of = np.repeat(np.arange(len(sizes)), sizes)
    return np.arange(len(of)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + begin[of], of


def dual_pairs(a: Tree, xa: np.ndarray, b: Tree, xb: np.ndarray, same: bool, limit: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of leaves (arrays of nodes) that the bounds could not prune; each unordered pair of nodes once if ``same``.
    ``xa`` and ``xb`` hold the unit vectors in their tree's order."""
    x, y = np.zeros(1, np.int64), np.zeros(1, np.int64)
    while len(x):
        keep = np.empty(len(x), bool)
        for i in range(0, len(x), _PAIRS >> 5):
            s = slice(i, i + (_PAIRS >> 5))
            square = 2 - 2 * np.einsum("ij,ij->i", xa[a.centre[x[s]]], xb[b.centre[y[s]]])
            bound = limit + a.radius[x[s]] + b.radius[y[s]] + 1e-6
            keep[s] = square <= bound * bound
        x, y = x[keep], y[keep]
        end_a, end_b = a.kid[x] == a.kid_end[x], b.kid[y] == b.kid_end[y]
        done = end_a & end_b
        if done.any():
            yield x[done], y[done]
        x, y, end_a, end_b = x[~done], y[~done], end_a[~done], end_b[~done]
        equal = (x == y) if same else np.zeros(len(x), bool)
        left = ~equal & (end_b | ~end_a & (a.radius[x] >= b.radius[y]))  # go down on the wider side
        right = ~equal & ~left
        kids_a, of_a = _fanned(a.kid[x[left]], a.kid_end[x[left]])
        kids_b, of_b = _fanned(b.kid[y[right]], b.kid_end[y[right]])
        twin, of_twin = _fanned(a.kid[x[equal]], a.kid_end[x[equal]])
        mate, of_mate = _fanned(twin, a.kid_end[x[equal]][of_twin])  # each child with itself and those after it
        x, y = np.concatenate((kids_a, x[right][of_b], twin[of_mate])), np.concatenate((y[left][of_a], kids_b, mate))


def _near_rows(a: Tree, xa, ua, la, b: Tree, xb, ub, lb, same: bool, limit: float, cosine: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Places of rows whose cosine is at least ``cosine``, each unordered pair once if ``same``. u: unit vectors, l: lengths."""
    fa, fb = ua.astype(np.float32), ub.astype(np.float32)
    for x, y in dual_pairs(a, ua, b, ub, same, limit):
        order = np.lexsort((y, x))
        x, y = x[order], y[order]
        for part in np.split(np.arange(len(x)), np.flatnonzero(np.diff(x)) + 1):
            i = int(x[part[0]])
            rows = np.arange(a.first[i], a.last[i])
            step = max(1, _PAIRS // max(1, len(rows)))
            for k in range(0, len(rows), _PAIRS >> 9):
                mine = rows[k:k + (_PAIRS >> 9)]
                cols, _ = _fanned(b.first[y[part]], b.last[y[part]])
                for j in range(0, len(cols), step):
                    some = cols[j:j + step]
                    p, q = np.nonzero(fa[mine] @ fb[some].T >= cosine - 1e-5)
                    p, q = mine[p], some[q]
                    if same:  # within a leaf both orders come up
                        keep = (p < q) | (q < a.first[i]) | (q >= a.last[i])
                        p, q = p[keep], q[keep]
                    near = np.einsum("ij,ij->i", xa[p], xb[q]) / (la[p] * lb[q]) >= cosine
                    if near.any():
                        yield p[near], q[near]


def _sunk(p: np.ndarray, q: np.ndarray, n: int) -> np.ndarray:
    """The smallest place each of n places reaches by the edges (p, q)."""
    label = np.arange(n)
    while True:
        x, y = label[p], label[q]
        apart = x != y
        if not apart.any():
            return label
        p, q, x, y = p[apart], q[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while (label[label] != label).any():
            label = label[label]


def _links(limit: float, cosine: float):
    """For each pair of cells: partial link counts, and edges that connect what its links do."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                row = {n: c[k].as_py() for n, c in zip(batch.schema.names, batch.columns, strict=True)}
                same = row["cell_a"] == row["cell_b"]
                got = []
                for s in "a" if same else "ab":
                    ids = np.frombuffer(row["ids_" + s], np.int64)
                    x = np.frombuffer(row["raw_" + s], np.float64).reshape(len(ids), -1)
                    length = np.linalg.norm(x, axis=1)
                    got.append((ids, np.frombuffer(row["copies_" + s], np.int64), Tree.unpacked(row["tree_" + s]), x, x / length[:, None], length))
                (ia, na, *ta), (ib, nb, *tb) = got[0], got[-1]
                shift = 0 if same else len(ia)
                ids, counts = (ia, np.zeros(len(ia), np.int64)) if same else (np.concatenate((ia, ib)), np.zeros(len(ia) + len(ib), np.int64))
                label = np.arange(len(ids))
                for p, q in _near_rows(*ta, *tb, same, limit, cosine):
                    q = q + shift
                    counts += np.bincount(p, nb[q - shift], len(ids)).astype(np.int64) + np.bincount(q, na[p], len(ids)).astype(np.int64)
                    moved = np.flatnonzero(label != np.arange(len(ids)))
                    label = _sunk(np.concatenate((p, moved)), np.concatenate((q, label[moved])), len(ids))
                some, moved = np.flatnonzero(counts), np.flatnonzero(label != np.arange(len(ids)))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.concatenate((ids[some], ids[label[moved]]))), pa.array(np.concatenate((counts[some], np.zeros(len(moved), np.int64)))),
                     pa.array(np.concatenate((np.zeros(len(some), np.int64), ids[moved])), mask=np.concatenate((np.ones(len(some), bool), np.zeros(len(moved), bool))))], ["id", "n", "other"])

    return run


_CELL = "cell string, label string, bytes int, pivot long, reach double, ids binary, copies binary, raw binary, tree binary"


def _cell(table: pa.Table) -> pa.Table:
    """A cell's vectors in the order of their tree, and the tree."""
    raw = np.frombuffer(b"".join(table.column("raw").to_pylist()), np.float64).reshape(table.num_rows, -1)
    by_id = np.argsort(table.column("id").to_numpy())
    raw = raw[by_id]
    tree = Tree(raw / np.linalg.norm(raw, axis=1, keepdims=True))
    take = by_id[tree.order]
    whole = [table.column(c).to_numpy()[take].astype(np.int64).tobytes() for c in ("id", "copies")]
    reach = max(x for x in table.column("gap").to_pylist())
    first = [table.column(c)[0].as_py() for c in ("cell", "label", "bytes", "pivot")]
    values = [*first, reach, *whole, raw[tree.order].tobytes(), tree.packed()]
    kinds = (pa.string(), pa.string(), pa.int32(), pa.int64(), pa.float64(), *[pa.binary()] * 4)
    return pa.table([pa.array([v], t) for v, t in zip(values, kinds, strict=True)], names=[c.split()[0] for c in _CELL.split(", ")])


_cell.__annotations__ = {"table": pa.Table, "return": pa.Table}  # Spark reads them, and not as text


def _valid(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Vectors as bytes of doubles; null where one takes no part."""
    for batch in batches:
        out = []
        for v in batch.column(1).to_pylist():
            ok = v is not None and len(v) and None not in v
            x = np.array(v, np.float64) if ok else None
            # adding zero makes -0 and 0 the same bytes
            out.append((x + 0.0).tobytes() if ok and np.isfinite(x).all() and np.linalg.norm(x) > 0 else None)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary()), batch.column(2)], ["vec_id", "raw", "label"])


def _unit(raw: list[bytes]) -> np.ndarray:
    x = np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _pivot_of(pivots):
    """Each vector's nearest pivot of its label, and how far it is; none (-1) for labels without pivots."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            pivot, gap = np.full(n, -1, np.int64), np.zeros(n)
            groups: dict[tuple, list[int]] = {}
            raws = batch.column(2).to_pylist()
            for k, (label, raw) in enumerate(zip(batch.column(1).to_pylist(), raws, strict=True)):
                if (label, len(raw)) in pivots.value:
                    groups.setdefault((label, len(raw)), []).append(k)
            for key, at in groups.items():
                cosines = _unit([raws[k] for k in at]) @ pivots.value[key].T
                pivot[at] = cosines.argmax(axis=1)
                gap[at] = np.sqrt(np.maximum(0, 2 - 2 * cosines.max(axis=1))) + 1e-7
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(pivot), pa.array(gap)], [*batch.schema.names, "pivot", "gap"])

    return run


def _pivots(distinct: DataFrame, cell_rows: int) -> dict[tuple[str, int], np.ndarray]:
    """Pivots of the labels that need more than one cell, MAX_PIVOTS in all at most, dealt by the labels' sizes. Labels whose share
    is less than two get none."""
    sizes = staged(distinct.groupBy("label", F.length("raw").alias("bytes")).agg(F.count("*").alias("n")), "label-sizes")
    total = sizes.agg(F.coalesce(F.sum("n"), F.lit(1))).first()[0]
    share = F.least(F.ceil(F.col("n") / cell_rows), F.lit(LABEL_PIVOTS), F.floor(F.col("n") * (MAX_PIVOTS / total))).cast("long")
    large = sizes.withColumn("k", share).filter("k >= 2")
    drawn = distinct.select("label", F.length("raw").alias("bytes"), "id", "raw").join(large, ["label", "bytes"]).withColumn("h", F.xxhash64("id", F.lit(7)))
    drawn = drawn.filter(F.pmod("h", F.lit(1 << 30)) < (4 * F.col("k") + 32) / F.col("n") * (1 << 30))
    chosen = drawn.withColumn("r", F.expr("row_number() OVER (PARTITION BY label, bytes ORDER BY h, id)")).filter("r <= k")
    found: dict[tuple[str, int], list[bytes]] = {}
    for r in chosen.orderBy("label", "bytes", "r").select("label", "bytes", "raw").collect():
        found.setdefault((r["label"], r["bytes"]), []).append(bytes(r["raw"]))
    return {key: _unit(raw) for key, raw in found.items()}


def near_duplicate_vectors(vectors: DataFrame, cosine: float = 0.93, cell_rows: int = 4096) -> DataFrame:
    """``vectors(vec_id, embedding, label)`` -> ``vec_id, n_links, component_id, kept``, one row a row.

    Rows of an equal, non-null label (and dimension) are linked if the cosine of their vectors, in double precision,
    is at least ``cosine``. component_id: smallest vec_id reachable; kept: it is the row's own.
    Labels of more than ``cell_rows`` distinct vectors are dealt to cells around pivots; a pivot's rows beyond
    ``cell_rows``, and labels beyond the bounded number of pivots, are dealt by hash.

    Null, zero, empty or non-finite vectors and rows without label link with nothing; a null vec_id gives a null
    component, not kept. Every row is a vector of its own, also where rows share a vec_id: equal vectors of a label link with
    each other, and rows of one vec_id with different vectors or labels are linked only if their vectors are. Other columns are ignored.
    """
    context = vectors.sparkSession.sparkContext
    rows = staged(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>"), F.col("label").cast("string"))
                  .mapInArrow(_valid, "vec_id long, raw binary, label string").withColumn("row", F.monotonically_increasing_id()), "vectors")
    real = rows.filter("raw IS NOT NULL AND label IS NOT NULL AND vec_id IS NOT NULL")
    # a class of equal vectors is known by its first row's number, which no other class has
    distinct = staged(real.groupBy("label", "raw").agg(F.min("row").alias("id"), F.min("vec_id").alias("least"), F.count("*").alias("copies")).select("id", "label", "raw", "copies", "least"), "distinct-vectors")
    pivots = _pivots(distinct, cell_rows)
    placed = staged(distinct.select("id", "label", "raw", "copies").mapInArrow(_pivot_of(context.broadcast(pivots)), "id long, label string, raw binary, copies long, pivot long, gap double")
                    .withColumn("bytes", F.length("raw")), "placed-vectors")
    group = ["label", "bytes", "pivot"]
    bulk = placed.groupBy(*group).agg(F.count("*").alias("m"))
    part = F.pmod(F.xxhash64("id"), F.ceil(F.col("m") / cell_rows))
    cells = staged(placed.join(bulk, group).withColumn("cell", F.concat_ws("/", "bytes", "pivot", part, "label")).drop("m").groupBy("cell").applyInArrow(_cell, _CELL), "cells")
    limit = float(np.sqrt(2 - 2 * cosine)) + _SLACK
    near = []
    reach = {(r["label"], r["bytes"], r["pivot"]): r["reach"] for r in cells.filter("pivot >= 0").groupBy(*group).agg(F.max("reach").alias("reach")).collect()}  # MAX_PIVOTS at most
    for (label, size), x in pivots.items():
        wide = np.array([reach.get((label, size, k), -9.0) for k in range(len(x))])
        apart = np.sqrt(np.maximum(0, 2 - 2 * (x @ x.T)))
        for i, j in zip(*np.nonzero(apart <= wide[:, None] + wide[None, :] + limit + 1e-6), strict=True):
            near.append((label, size, int(i), int(j)))
    heads = cells.select("cell", *group)
    left, right = (heads.select("label", "bytes", F.col("cell").alias(f"cell_{s}"), F.col("pivot").alias(f"pivot_{s}")) for s in "ab")
    allowed = vectors.sparkSession.createDataFrame(near, "label string, bytes int, pivot_a long, pivot_b long")
    key = ["label", "bytes"]
    pairs = left.filter("pivot_a >= 0").join(allowed, [*key, "pivot_a"]).join(right, [*key, "pivot_b"]).select("cell_a", "cell_b")
    pairs = pairs.unionByName(left.filter("pivot_a < 0").join(right.filter("pivot_b < 0"), key).select("cell_a", "cell_b")).filter("cell_a <= cell_b")
    body = cells.select("cell", "ids", "copies", "raw", "tree")
    one, two = (body.select(*[F.col(c).alias(f"{c}_{s}") for c in body.columns]) for s in "ab")
    # a cell with itself is one body, most jobs where labels are small
    alone = one.select("*", F.col("cell_a").alias("cell_b"), *[F.lit(None).cast("binary").alias(f"{c}_b") for c in body.columns[1:]])
    apart = staged(pairs.filter("cell_a < cell_b"), "cell-pairs")
    jobs = apart.join(one, "cell_a").join(two, "cell_b").select(alone.columns).unionByName(alone)
    found = staged(jobs.mapInArrow(_links(limit, cosine), "id long, n long, other long"), "links")
    counts = found.filter("other IS NULL").groupBy("id").agg(F.sum("n").alias("n"))
    groups = staged(components(found.filter("other IS NOT NULL").select(F.col("id").alias("a"), F.col("other").alias("b"))), "groups")
    least = groups.join(distinct.select("id", "least"), "id").groupBy("component").agg(F.min("least").alias("smallest"))
    tail = distinct.select("id", "copies", "least").join(counts, "id", "left").join(groups, "id", "left").join(least, "component", "left")
    several = distinct.filter("copies > 1").select(F.col("id").alias("rep"), "label", "raw")
    out = real.join(several, ["label", "raw"], "left").select("vec_id", F.coalesce("rep", "row").alias("id")).join(tail, "id", "left")
    out = out.select("vec_id", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).cast("long").alias("n_links"), F.coalesce("smallest", "least").alias("component_id"))
    idle = rows.filter("raw IS NULL OR label IS NULL OR vec_id IS NULL").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    drop_staged(placed)
    return out.unionByName(idle).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))
