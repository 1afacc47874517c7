"""Answers a pattern over documents with calls: fires the calls that could matter, then matches.

The driver holds the pattern, the probes and their order; candidates, results and documents stay in DataFrames.
Each round evaluates all probes at once and fires a batch of one stratum: all calls that are independent, otherwise one
call a document (relevance in one document never depends on another, so that is one job as well). Documents are append-only: a
round adds its results and notes what it fired.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import IntensionalDocs, View, frames
from .operators import guide as guides
from .operators import subtree
from .operators.matcher import call_bits, candidates as candidates_by_frames, exact_candidates, label_test, snapshot
from .plans.pattern import CHILD, DESC, P, flatten, labels, walk
from .plans.probes import Probe, drop_finished, minimise, path_probes
from .plans.schema import Eligibility, SignatureSchema
from .plans.sequence import strata, unconditional
from .storage import dropped, staged

COMPACT = 6  # rounds between compactions of the table of open calls


@dataclass(frozen=True)
class Strategy:
    """``how``: all calls, by position ("paths") or by conditions ("focused"); ``types``: only functions that can give the probed
    node; ``typed``: conditions may be met only by such functions as well; ``guide``: positions come from the call guide; ``order``: by
    strata, or one after another ("loop"); ``fire``: all calls that may be fired at once ("batch"), or one a document ("one");
    ``ahead``: conditions after a node are looked at too."""

    how: str
    types: bool = False
    typed: bool = False
    guide: bool = False
    order: str = "strata"
    fire: str = "batch"
    ahead: bool = True
    exact: bool = False  # value joins in probes, after a pass without


STRATEGIES = {
    "materialise_all": Strategy("all"),
    "topdown": Strategy("focused", ahead=False),
    "paths": Strategy("paths"),
    "guide": Strategy("paths", guide=True),
    "guide_types": Strategy("paths", types=True, guide=True),
    "guide_focused": Strategy("focused", guide=True),
    "guide_types_focused": Strategy("focused", types=True, guide=True),
    "focused": Strategy("focused"),
    "focused_exact": Strategy("focused", exact=True),
    "typed": Strategy("focused", types=True, typed=True),  # by strata, independent probes in parallel
    "typed_exact": Strategy("focused", types=True, typed=True, exact=True),
    "layered": Strategy("focused", types=True, typed=True, fire="one"),
    "probe_loop": Strategy("focused", types=True, typed=True, order="loop", fire="one"),
    "speculative": Strategy("paths", types=True, order="loop"),
}


@dataclass
class Budget:
    """Bounds a rewriting that may not end by itself."""

    max_rounds: int = 10_000
    max_calls: int = 1 << 40
    deadline_s: float = 1e9


@dataclass
class Result:
    answer: DataFrame
    docs: IntensionalDocs
    trace: DataFrame
    status: str
    metrics: dict[str, float] = field(default_factory=dict)
    counted: Callable[[], int] | None = None  # counts the answers without spelling them out

    def size(self) -> int:
        return self.counted() if self.counted else self.answer.count()


def _sizes() -> list[Column]:
    return [F.count("*").alias("n"), F.sum(F.length("label")).alias("bytes")]


class Measures(dict):
    """Measures by name. What views of results transfer is counted when it is asked for: firing needn't make their nodes."""

    def __init__(self, *given):
        super().__init__(*given)
        self.waiting: list[View] = []

    def settled(self) -> None:
        parts, self.waiting = self.waiting, []
        for made in frames(parts):
            n, size = made.agg(*_sizes()).first()
            self["nodes_transferred"] += n
            self["bytes_transferred"] += size or 0

    def __getitem__(self, name: str):
        if self.waiting and name in ("nodes_transferred", "bytes_transferred"):
            self.settled()
        return super().__getitem__(name)

    def items(self):
        self.settled()
        return super().items()


def _trace(calls: DataFrame, number: int) -> DataFrame:
    return calls.select("doc_id", F.col("node_id").alias("call_id"), F.col("label").alias("fn"), F.concat(F.lit("/"), F.array_join("path", "/")).alias("path"), F.lit(number).alias("round"), "ord", "call_chain")


def fire(docs: IntensionalDocs, provider, chosen: DataFrame, most: int | None = None, pattern: P | None = None, mask: int | None = None, whole: bool = False) -> tuple[IntensionalDocs, dict]:
    """Replace the chosen calls (doc_id, node_id) by what they return: removed from the calls, results appended. ``most``: at most so many,
    first in document order. With ``mask``, ``chosen`` is all open calls with their own masks, and those that meet it are fired: they are told
    from the rest row by row, without a join. ``whole``: every open call is fired."""
    number = docs.round + 1
    marked = (mask is not None or whole) and most is None
    if whole and marked:
        batch = docs.calls
    elif marked:
        batch = staged(chosen.filter(F.col("mask").bitwiseAND(F.lit(mask)) != 0).drop("mask"), "fired")
    else:
        if mask is not None:
            chosen = chosen.filter(F.col("mask").bitwiseAND(F.lit(mask)) != 0)
        picked = docs.calls.join(chosen.select("doc_id", "node_id").distinct(), ["doc_id", "node_id"], "left_semi")
        if most is not None:
            picked = picked.orderBy("doc_id", "ord", "node_id").limit(most)
        batch = staged(picked, "fired")
    per_path = batch.groupBy(F.concat(F.lit("/"), F.array_join("path", "/")).alias("path"), F.col("label").alias("fn")).agg(F.count("*").alias("n")).collect()
    fired = sum(r["n"] for r in per_path)
    if not fired:
        return docs, {"fired": 0, "nodes": 0, "bytes": 0, "gone": [], "new": [], "views": []}
    views: list[View] = []
    if hasattr(provider, "views"):
        views, new = provider.views(batch, number, docs.labels, {r["fn"] for r in per_path})
        data, made = views, new
    else:
        made = staged(provider.invoke(batch, number, docs.labels), "results")
        data, new = [made.filter("kind <> 'call'")], made.filter("kind = 'call'")
    told = made.groupBy("kind", F.when(F.col("kind") == "call", F.concat(F.lit("/"), F.array_join("path", "/"))).alias("path"), F.when(F.col("kind") == "call", F.col("label")).alias("fn")).agg(*_sizes()).collect()
    left = new
    if marked and not whole:
        left = chosen.filter(F.col("mask").bitwiseAND(F.lit(mask)) == 0).drop("mask").unionByName(new)
    elif not marked:
        left = docs.calls.join(batch.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_anti").unionByName(new)
    if number % COMPACT == 0 and not (marked and whole):
        left = staged(left, "calls")
    after = IntensionalDocs([*docs.parts, *data], left, docs.labels, number, [*docs.trace, _trace(batch, number)])
    seen = {"fired": fired, "nodes": sum(r["n"] for r in told), "bytes": sum(r["bytes"] or 0 for r in told), "gone": [(r["path"], r["fn"], -r["n"]) for r in per_path], "new": [(r["path"], r["fn"], r["n"]) for r in told if r["fn"]], "views": views}
    return after, seen


class Rewriting:
    """One rewriting under way: strata, guide, what has run dry, and the measures."""

    def __init__(self, docs: IntensionalDocs, pattern: P, provider, strategy: str, budget: Budget, exact: bool, frames: bool = False):
        self.docs, self.pattern, self.q, self.provider, self.budget, self.frames = docs, pattern, flatten(pattern), provider, budget, frames
        self.plan = STRATEGIES[strategy]
        self.began = time.time()
        self.status = "complete"
        self.targets: list[int] = []
        self.measures = Measures({"calls_fired": 0, "rounds": 0, "probe_evals": 0, "analysis_s": 0.0, "nodes_transferred": 0, "bytes_transferred": 0, "service_rounds": 0})
        began = time.time()
        schema: SignatureSchema | None = provider.schema if self.plan.types else None
        self.elig = Eligibility(schema, self.q, "exact" if exact else "lenient", tuple(provider.schema.outputs) if self.plan.types else ())
        table = self.elig.table if self.plan.types else None
        targets = list(range(1, len(self.q.nodes)))
        if self.plan.types:  # a node that no function can give is never probed
            targets = [t for t in targets if any(m >> t & 1 for m in self.elig.table.values())]
        self.groups = strata(self.q, targets, table) if self.plan.order == "strata" else [targets] if targets else []
        self.probes = path_probes(self.q, merge=False)
        if self.plan.how == "paths" and not self.plan.types:
            self.probes = minimise(self.q, self.probes)
        self.finished: set[int] = set()
        self.guide = guides.Guide(docs.calls) if self.plan.guide else None
        self.closed = closed(docs.labels, getattr(provider, "schema", None), getattr(provider, "whole", frozenset()))
        self.live: DataFrame | None = None  # top-level subtrees that had candidates
        self.measures["analysis_s"] += time.time() - began

    @property
    def table(self) -> dict[str, int] | None:
        return self.elig.table if self.plan.types else None

    def document(self) -> DataFrame:
        """What probes look at: data and open calls."""
        return self.docs.nodes

    def over(self) -> bool:
        return self.docs.round >= self.budget.max_rounds or self.measures["calls_fired"] >= self.budget.max_calls or time.time() - self.began > self.budget.deadline_s

    def wanted(self) -> list[Probe]:
        return drop_finished(self.probes, self.finished)

    def placed(self) -> DataFrame:
        """Calls where probes' positions are: ``doc_id, node_id, fn, mask``."""
        if self.guide is not None:
            return self.guide.candidates(self.docs.calls, self.wanted(), self.table)
        return guides.candidates(guides.build(self.docs.calls), self.wanted(), self.table)

    def positional(self) -> bool:
        """Do positions alone decide which calls are found? So they do where no probe that is left has a condition."""
        return self.plan.how == "paths" or not self.plan.exact and all(unconditional(self.q, p.target) for p in self.wanted())

    def leading(self) -> list[int]:
        """Targets whose probes have no condition, of the group whose turn it is: their calls are fired first, and positions tell them."""
        if self.plan.how != "focused" or self.plan.order != "strata" or self.plan.fire != "batch" or not self.plan.ahead:
            return []
        group = next((g for g in self.groups if not set(g) <= self.finished), [])
        return [t for t in group if unconditional(self.q, t)]

    def marked(self, targets: list[int] | None = None) -> DataFrame:
        """The open calls, each with the mask of the probes (of ``targets``) at whose positions it stands (0: none)."""
        wanted = [p for p in self.wanted() if targets is None or p.target in targets]
        if self.guide is not None:
            return self.guide.marked(self.docs.calls, wanted, self.table)
        return guides.marked(self.docs.calls, wanted, self.table)

    def evaluate(self) -> DataFrame:
        """Candidates of all probes that aren't finished, on the documents as they are: ``doc_id, top, node_id, label, mask``."""
        done = sum(1 << t for t in self.finished)
        nodes = self.document()
        able = self.table if self.plan.typed else None
        if self.live is not None:
            nodes = nodes.withColumn("top", subtree.top()).join(F.broadcast(self.live) if self.live_n < 1 << 16 else self.live, ["doc_id", "top"], "left_semi").drop("top")
        placed = None
        if self.guide is not None:
            placed = staged(self.placed().groupBy("doc_id", "node_id").agg(F.bit_or("mask").alias("placed")), "placed")
            nodes = guides.around(nodes, self.docs.calls, placed)
        if self.frames:
            found = candidates_by_frames(nodes.filter("kind <> 'call'").unionByName(nodes.filter("kind = 'call'")), self.docs.calls, self.q, able, done, self.plan.ahead).withColumn("top", F.lit(None).cast("string"))
        else:
            found = subtree.candidates(nodes, self.q, able, done, self.plan.ahead, self.closed)
        root = self.q.nodes[0]
        if root.label is not None and not self.frames:
            found = found.join(frames(self.docs.parts[:1])[0].filter("parent_id IS NULL").filter(label_test(root)).select("doc_id"), "doc_id", "left_semi")
        if placed is not None:
            found = found.join(placed, ["doc_id", "node_id"]).withColumn("mask", F.col("mask").bitwiseAND(F.col("placed"))).drop("placed").filter("mask <> 0")
        elif self.plan.types and not self.plan.typed:
            found = found.withColumn("mask", F.col("mask").bitwiseAND(call_bits(self.table, self.q))).filter("mask <> 0")
        if self.plan.exact:
            found = exact_candidates(self.docs.data, self.docs.calls, found, self.q, able, done)
        return found

    def turn(self, sizes: dict[int, int]) -> tuple[list[int], str] | None:
        """The next targets to fire, and which of their calls: "all", those found by this probe "alone", or "one" a document. Strata before
        are finished.

        A call that stands in for a condition of another one's probe is found by the probe of that condition too. So calls found by one
        probe alone are independent of each other, and so are those of a probe without conditions, which nothing makes irrelevant."""
        for group in self.groups:
            asked = [t for t in group if any(m >> t & 1 for m in sizes)]
            if not asked:
                self.finished |= set(group) if self.plan.order == "strata" else set()
                continue
            if self.plan.fire == "one":
                return asked, "one"
            if self.plan.how == "paths" or not self.plan.ahead:
                return asked, "all"  # whatever is fired, positions stay
            for t in asked:
                if unconditional(self.q, t):
                    return [t], "all"
            for t in asked:
                if 1 << t in sizes:
                    return [t], "alone"
            return asked, "one"
        return None

    def run(self) -> Result:
        if self.plan.how == "all":
            while not self.docs.calls.isEmpty():
                if self.over():
                    self.status = "truncated"
                    break
                self.fired(self.docs.calls, True, whole=True)
        while self.plan.how != "all" and self.groups:
            began = time.time()
            by_place = self.positional()
            first = [] if by_place else self.leading()
            if first:
                found = self.marked(first)
                sizes = {r["mask"]: r["count"] for r in found.groupBy("mask").count().collect()}
                self.targets = [t for t in first if any(m >> t & 1 for m in sizes)][:1]
                if self.targets:
                    self.measures["analysis_s"] += time.time() - began
                    if self.over():
                        self.status = "truncated"
                        break
                    mask = 1 << self.targets[0]
                    self.fired(found, True, mask, all(m & mask for m in sizes))
                    continue
            found = self.marked() if by_place else staged(self.evaluate(), "candidates")
            self.measures["probe_evals"] += 1
            sizes = {r["mask"]: r["count"] for r in found.groupBy("mask").count().collect()}
            opened = sum(sizes.values())
            if by_place:
                sizes.pop(0, None)
            turn = self.turn(sizes)
            if turn is not None and not by_place and self.plan.how == "focused" and not self.frames and len(self.q.kids[0]) == 1:
                self.live = staged(found.select("doc_id", "top").distinct(), "live")
                self.live_n = self.live.count()
            self.measures["analysis_s"] += time.time() - began
            if turn is None:
                break
            if self.over():
                self.status = "truncated"
                break
            self.targets, which = turn
            mask = sum(1 << t for t in self.targets)
            if by_place and which == "all":
                self.fired(found, True, mask, sum(n for m, n in sizes.items() if m & mask) == opened)
                continue
            chosen = found.filter(F.col("mask") == mask if which == "alone" else F.col("mask").bitwiseAND(F.lit(mask)) != 0)
            if which == "one":
                rows = self.docs.calls.join(chosen.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_semi")
                chosen = rows.groupBy("doc_id").agg(F.min(F.struct("ord", "node_id")).alias("first")).select("doc_id", F.col("first.node_id").alias("node_id"))
            self.fired(chosen, which != "one")
            if not by_place:
                dropped(found)
        trace = reduce(DataFrame.unionByName, self.docs.trace) if self.docs.trace else _trace(self.docs.calls.limit(0), 0)
        self.measures.update({"rounds": self.docs.round, "total_s": time.time() - self.began})
        return Result(self.docs.data, self.docs, trace, self.status, self.measures)

    def fired(self, chosen: DataFrame, together: bool, mask: int | None = None, whole: bool = False) -> None:
        left = self.budget.max_calls - self.measures["calls_fired"]
        self.docs, seen = fire(self.docs, self.provider, chosen, left if self.budget.max_calls < 1 << 40 else None, self.pattern, mask, whole)
        self.measures["calls_fired"] += seen["fired"]
        for name in ("nodes", "bytes"):
            self.measures[f"{name}_transferred"] = dict.__getitem__(self.measures, f"{name}_transferred") + seen[name]
        self.measures.waiting += seen["views"]
        # a walk waits for every call; a batch for its slowest
        self.measures["service_rounds"] += 1 if together and self.plan.ahead else seen["fired"]
        began = time.time()
        if self.guide is not None:
            self.guide.apply(seen["gone"], seen["new"])
        if self.plan.types:
            self.elig.extend(fn for _, fn, _ in seen["new"])
        self.measures["analysis_s"] += time.time() - began


def rewrite(docs: IntensionalDocs, pattern: P, provider, strategy: str = "typed", budget: Budget | None = None, exact: bool = False, frames: bool = False) -> Result:
    """Fire calls by ``strategy`` until the documents are complete for the pattern or the budget is used up. ``exact``: types by the
    exact test; ``frames``: masks by DataFrame joins, for documents whose top-level subtrees are too large for a task."""
    return Rewriting(docs, pattern, provider, strategy, budget or Budget(), exact, frames).run()


def answer(docs: IntensionalDocs, pattern: P, provider, strategy: str = "typed", budget: Budget | None = None, keys: bool = False, exact: bool = False) -> Result:
    """The pattern's answer after a rewriting by ``strategy``; equal for all strategies when the status is ``complete``."""
    out = rewrite(docs, pattern, provider, strategy, budget, exact)
    out.answer = snapshot(out.docs.data, pattern, keys, identified=getattr(provider, "identified", None))
    return out


def is_complete(docs: IntensionalDocs, pattern: P, schema: SignatureSchema | None = None) -> bool:
    """No probe finds a call any more (typed probes, with a schema)."""
    q = flatten(pattern)
    elig = Eligibility(schema, q, "lenient", tuple(schema.outputs)).table if schema else None
    return subtree.candidates(docs.nodes, q, elig).isEmpty()


def projection(pattern: P, schema: SignatureSchema | None = None, whole: frozenset[str] = frozenset()) -> frozenset[str] | None:
    """What a document must keep for ``pattern``: the elements it names and, with a schema, those that can hold them. Of ``whole``, elements that a source
    leaves out with all that is in them, only those are kept that can stand between two of the pattern's nodes."""
    found = labels(pattern)
    if found is None and schema is not None:
        found = _possible(pattern, schema)
    if found is None or schema is None:
        return None if found is None else frozenset(found)
    holders = {s for s in schema.elements if schema.reaches(s) & found}
    return frozenset(found | (holders - {s for s in whole - found if not _between(pattern, s, schema)}))


def _between(pattern: P, label: str, schema: SignatureSchema) -> bool:
    """Can an element ``label``, which the pattern doesn't name, hold a part of an embedding? Only on the way that a descendant edge stands for."""
    below = schema.reaches(label)
    every = list(walk(pattern))
    if "any" in below or any(p.options or p.label is None and not p.value and p.call is None for p in every):
        return True
    return any(p.edge == DESC and (p.label is None or p.value or p.call is not None or p.label in below) for p in every)


def closed(kept: frozenset[str] | None, schema: SignatureSchema | None, whole: frozenset[str] = frozenset()) -> bool:
    """Does a projection keep, with every node, all elements above it? By the schema, if that describes everything; ``whole``: elements that a
    source leaves out with all that is in them."""
    if kept is None or schema is None or not kept <= set(schema.elements):
        return False
    reached = {s: schema.reaches(s) for s in schema.elements}
    return all("any" not in r and (s in kept or s in whole or not r & kept) for s, r in reached.items())


def levels(pattern: P, label: str) -> int | None:
    """How many elements ``label`` an embedding can have one below the other, at most; None if a step goes any number down."""
    if pattern.edge != CHILD:
        return None
    own = 0 if pattern.value or pattern.call is not None or pattern.options else int(pattern.label in (None, label))
    below = [levels(c, label) for c in pattern.children]
    ways = [levels(replace(o, edge=CHILD), label) if o.edge == CHILD else None for o in pattern.options]
    if None in below or None in ways:
        return None
    return own + max(ways, default=0) + max(below, default=0)


def _possible(pattern: P, schema: SignatureSchema) -> set[str] | None:
    """Elements that the pattern's nodes can be by the schema, steps of any label included; None if they can be anything."""
    found: set[str] = set()

    def walk(p: P, within: set[str]) -> bool:
        if p.options:
            return all([walk(replace(o, children=(*o.children, *p.children)), within) for o in p.options])
        if p.value or p.call is not None:
            return True
        here = within if p.label is None else {p.label}
        if "any" in here or not here - {"data"} <= set(schema.elements):
            return False
        found.update(here - {"data"})
        for c in p.children:
            below = set().union(*(schema.parts(s) if c.edge == CHILD else schema.reaches(s) for s in here - {"data"}))
            if not walk(c, below):
                return False
        return True

    return found if walk(pattern, set(schema.elements)) else None


def produced_by(docs: IntensionalDocs, call_id: str, transitive: bool = False) -> DataFrame:
    """Data nodes and calls that a call produced, itself or through the calls in its results."""
    test = F.array_contains("call_chain", call_id) if transitive else F.col("produced_by") == call_id
    return docs.nodes.filter(test)


def service_seconds(result: Result, latency_s: float = 0.5, parallel: bool = True) -> float:
    """Simulated time of services: a latency for each call that is waited for by itself, and one for each batch fired together."""
    return latency_s * (result.metrics["service_rounds"] if parallel else result.metrics["calls_fired"])
