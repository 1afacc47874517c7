"""All focused probes of a pattern in one pass over the documents' top-level subtrees.

The same masks as in ``matcher`` (one bit a pattern node), but found subtree by subtree: the rows below one child of a document's root lie
side by side in a partition, go up by depth (which sub-patterns a node can meet) and down again (which pattern nodes it is the
image of while all other branches hold), with numpy, many subtrees at a time. One shuffle of the nodes and one job serve all probes,
however high the pattern is. A document's root is the only node above its subtrees: where the pattern's root has several
branches, a first pass tells which of them each document can meet at all.

A task holds FLUSH rows, or one subtree if that is larger; documents with larger subtrees than a task holds take ``matcher.candidates``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import CHILD, DESC, Flat

FLUSH = 1 << 18
#: Label of elements that hold the binding tuples of a pushed pattern node, before its number; no document has such elements.
BINDING = "binding:"


def top() -> Column:
    """The child of the document's root that a row lies below (or is)."""
    return F.when(F.size("anc") > 1, F.col("anc")[1]).when(F.size("anc") == 1, F.col("node_id"))


class Masks:
    """The pattern as bit masks: what a row can be by itself, and what each pattern node needs below it."""

    def __init__(self, q: Flat, elig: dict[str, int] | None, finished: int = 0, ahead: bool = True):
        self.q, self.ahead = q, ahead
        self.every = (1 << len(q.nodes)) - 2
        self.calls = {fn: m & ~finished for fn, m in (elig or {}).items()}
        self.unknown = self.every & ~finished  # a function that nobody described, or any without types
        self.child = sum(1 << i for i, p in enumerate(q.nodes) if i and p.edge == CHILD)
        self.desc = sum(1 << i for i, p in enumerate(q.nodes) if i and p.edge == DESC)
        self.inner = [i for i in range(len(q.nodes)) if q.kids[i]]

    def alone(self, kinds: list[str], labels: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each (kind, label): the leaves of the pattern it is an image of, its inner nodes by label alone, and what a call may supply."""
        leaf, inner, able = (np.zeros(len(kinds), np.int64) for _ in range(3))
        for k, (kind, label) in enumerate(zip(kinds, labels, strict=True)):
            for i, p in enumerate(self.q.nodes):
                if p.call is not None:
                    fits = kind == "call" and (not p.call or label in p.call)
                elif p.label is None and p.var is None and not p.value:
                    fits = kind != "call"
                else:
                    fits = kind == ("text" if p.value else "elem") and p.label in (None, label)
                if fits:
                    (inner if self.q.kids[i] else leaf)[k] |= 1 << i
            if kind == "elem" and label.startswith(BINDING):  # tuples of a pushed subquery stand for its match
                leaf[k] |= 1 << int(label[len(BINDING):])
            if kind == "call":
                able[k] = self.calls.get(label, self.unknown) if self.calls else self.unknown
        return leaf, inner, able

    def known(self, label: str) -> bool:
        return label in self.calls or label.startswith(BINDING) or any(label == p.label or label in (p.call or ()) for p in self.q.nodes)

    def needs(self, i: int, without: int = -1) -> tuple[int, int]:
        """What must be met by children, and by anything below, of an image of ``i``; by a walk that can't look ahead, only by nodes
        before ``without``."""
        kids = [c for c in self.q.kids[i] if c != without and (self.ahead or without < 0 or c < without)]
        return sum(1 << c for c in kids if self.q.nodes[c].edge == CHILD), sum(1 << c for c in kids if self.q.nodes[c].edge == DESC)


def _single(q: Flat) -> bool:
    return len(q.kids[0]) == 1


class _Tree:
    """Whole subtrees: rows sorted by depth, with the place of each one's parent (the nearest kept ancestor), -1 at the top."""

    def __init__(self, masks: Masks, batch: pa.Table):
        self.masks = masks
        order = np.argsort(batch.column("depth").to_numpy(), kind="stable")
        batch = batch.take(pa.array(order))
        self.batch, self.depth = batch, batch.column("depth").to_numpy()
        doc, node, up = (batch.column(c).combine_chunks() for c in ("doc_id", "node_id", "parent_id"))
        keys = pc.binary_join_element_wise(doc, node, "\0")
        parents = pc.index_in(pc.binary_join_element_wise(doc, pc.fill_null(up, ""), "\0"), value_set=keys)
        parent = pc.fill_null(parents, -1).to_numpy().astype(np.int64)
        self.near = parent >= 0  # its own parent, not only an ancestor, is there
        lost = np.flatnonzero(~self.near & (self.depth > 1))
        if len(lost):
            place = {k: i for i, k in enumerate(keys.to_pylist())}
            docs, ancestors = doc.take(pa.array(lost)).to_pylist(), batch.column("anc").combine_chunks().take(pa.array(lost)).to_pylist()
            for k, d, anc in zip(lost.tolist(), docs, ancestors, strict=True):
                parent[k] = next((place[key] for a in reversed(anc) if (key := f"{d}\0{a}") in place), -1)
        self.parent = parent
        self.levels = np.append(np.flatnonzero(np.diff(self.depth, prepend=-1)), len(order))
        kind, label = batch.column("kind").combine_chunks().to_pylist(), batch.column("label").combine_chunks().to_pylist()
        pairs: dict[tuple[str, str], int] = {}
        which = np.array([pairs.setdefault((a, b if masks.known(b) or a == "call" else "\0"), len(pairs)) for a, b in zip(kind, label, strict=True)])
        self.leaf, self.inner, self.able = (m[which] for m in masks.alone([a for a, _ in pairs], [b for _, b in pairs]))

    def up(self) -> None:
        m, n = self.masks, len(self.depth)
        self.below, self.far = np.zeros(n, np.int64), np.zeros(n, np.int64)  # met by children, by anything below
        self.met = self.leaf | self.able
        for a, b in zip(self.levels[-2::-1], self.levels[:0:-1], strict=True):
            rows = slice(a, b)
            for i in m.inner:
                near, far = m.needs(i)
                held = ((self.below[rows] & near) == near) & ((self.far[rows] & far) == far) & (self.inner[rows] >> i & 1 == 1)
                self.met[rows] |= held.astype(np.int64) << i
            inside = np.flatnonzero(self.parent[rows] >= 0) + a
            over = self.parent[inside]
            direct = self.near[inside]
            np.bitwise_or.at(self.below, over[direct], self.met[inside[direct]] & m.child)
            np.bitwise_or.at(self.far, over, (self.met[inside] & m.desc) | self.far[inside])

    def roots(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For the top rows: their places, and what they are for the root as children and as nodes below."""
        tops = np.flatnonzero(self.parent < 0)
        direct = self.depth[tops] == 1
        return tops, np.where(direct, self.met[tops] & self.masks.child, 0), (self.met[tops] & self.masks.desc) | self.far[tops]

    def down(self, near: np.ndarray, far: np.ndarray) -> np.ndarray:
        """``near``, ``far``: what the root met, per row. Bits of the probes that find each call."""
        m, n = self.masks, len(self.depth)
        opened, wide = np.zeros(n, np.int64), np.zeros(n, np.int64)  # for children of a row, and for anything below it
        out = np.zeros(n, np.int64)
        root_near, root_far = self._granted(np.ones(n, np.int64), near, far, [0])
        for a, b in zip(self.levels[:-1], self.levels[1:], strict=True):
            rows = np.arange(a, b)
            over = self.parent[rows]
            from_near = np.where(over < 0, np.where(self.depth[rows] == 1, root_near[rows], 0), np.where(self.near[rows], opened[over], 0))
            from_far = np.where(over < 0, root_far[rows], wide[over])
            here = from_near | from_far
            out[rows] = here & self.able[rows]
            image = here & self.inner[rows]
            got_near, got_far = self._granted(image, self.below[rows], self.far[rows], [i for i in m.inner if i])
            opened[rows] = got_near
            wide[rows] = got_far | from_far
        return out

    def _granted(self, image: np.ndarray, below: np.ndarray, far: np.ndarray, nodes: list[int]) -> tuple[np.ndarray, np.ndarray]:
        near_out, far_out = np.zeros(len(image), np.int64), np.zeros(len(image), np.int64)
        for i in nodes:
            is_image = image >> i & 1 == 1
            if not is_image.any():
                continue
            for c in self.masks.q.kids[i]:
                near, wide = self.masks.needs(i, c)
                held = (is_image & ((below & near) == near) & ((far & wide) == wide)).astype(np.int64) << c
                if self.masks.q.nodes[c].edge == CHILD:
                    near_out |= held
                else:
                    far_out |= held
        return near_out, far_out


def _whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Runs of whole subtrees (rows sorted by document and top), FLUSH rows or more each."""
    held: list[pa.RecordBatch] = []
    rows = 0
    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= FLUSH:
            table = pa.Table.from_batches(held).combine_chunks()
            last = (table.column("doc_id")[-1].as_py(), table.column("top")[-1].as_py())
            same = pc.and_(pc.equal(table.column("doc_id"), last[0]), pc.equal(table.column("top"), last[1]))
            cut = pc.index(same, True).as_py()
            if cut:
                yield table.slice(0, cut)
                held, rows = table.slice(cut).to_batches(), table.num_rows - cut
    if rows:
        yield pa.Table.from_batches(held).combine_chunks()


def _met(masks: Masks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole(batches):
            tree = _Tree(masks, table)
            tree.up()
            tops, near, far = tree.roots()
            yield pa.RecordBatch.from_arrays([tree.batch.column("doc_id").combine_chunks().take(pa.array(tops)), pa.array(near), pa.array(far)], ["doc_id", "near", "far"])

    return run


def _found(masks: Masks):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole(batches):
            tree = _Tree(masks, table)
            tree.up()
            near, far = (tree.batch.column(c).to_numpy() if c in tree.batch.column_names else np.zeros(len(tree.depth), np.int64) for c in ("root_near", "root_far"))
            mask = tree.down(near, far)
            hit = pa.array(np.flatnonzero(mask))
            out = tree.batch.select(["doc_id", "top", "node_id", "label"]).take(hit)
            yield from out.append_column("mask", pa.array(mask).take(hit)).to_batches()

    return run


def candidates(nodes: DataFrame, q: Flat, elig: dict[str, int] | None, finished: int = 0, ahead: bool = True, closed: bool = False) -> DataFrame:
    """Calls among ``nodes`` (data and calls) that focused probes find: ``doc_id, top, node_id, label, mask``; bit i of mask: by the
    probe of node i. With ``elig``, typed probes; without ``ahead``, a walk that knows only the conditions before each node. ``closed``: no element's or value's parent
    was left out by a projection, so that only calls look for a nearer ancestor and the other rows' lists of ancestors stay behind."""
    masks = Masks(q, elig, finished, ahead)
    call = F.col("kind") == "call"  # calls stay whatever a projection names, also where their own parents don't
    above = F.when(call if closed else call | (F.size("anc") > 1), F.col("anc"))
    rows = nodes.filter("parent_id IS NOT NULL").select("doc_id", top().alias("top"), "node_id", "parent_id", above.alias("anc"), "depth", "kind", "label")
    if not _single(q):
        met = _sorted(rows).mapInArrow(_met(masks), "doc_id string, near long, far long").groupBy("doc_id").agg(F.bit_or("near").alias("root_near"), F.bit_or("far").alias("root_far"))
        rows = rows.join(met, "doc_id")
    return _sorted(rows).mapInArrow(_found(masks), "doc_id string, top string, node_id string, label string, mask long")


def _sorted(rows: DataFrame) -> DataFrame:
    return rows.repartition("doc_id", "top").sortWithinPartitions("doc_id", "top")
