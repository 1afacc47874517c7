"""Pushed subqueries: a provider that can select and project answers with binding tuples instead of documents' parts.

The pattern below the probed node goes along with the calls that its probe found. What comes back is either put in the document, as
elements that the final query takes as an alternative to the pattern node and that are removed at the end ("inline"), or kept in a
table beside it that the final query joins ("side"). Providers that can't, and calls that other probes found as well or whose
results may hold calls, are invoked plainly.

Where a provider says that a function's results depend on the call's key alone (``by_key``), calls of one key are answered once: what comes back
is kept once a key, and each call's place refers to it. So a batch takes as much room as it has calls and different results, not their product;
answers are spelled out when they are read, and can be counted without that. This also goes without pushing ("whole"): then the function
returns nodes, and the pattern below the probed node is matched in them once a key.
"""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .engine import Budget, Result, Rewriting, _trace
from .model import COLUMNS, IntensionalDocs, frames
from .operators.matcher import relation, snapshot
from .operators.subtree import BINDING
from .plans.pattern import CHILD, DESC, Flat, P, any_of, walk
from .storage import staged


def subquery_for(q: Flat, target: int) -> P:
    """What is pushed with the calls that the probe of ``target`` finds: the pattern from there on."""
    return q.nodes[target]


def capable(provider, q: Flat, target: int) -> list[str]:
    """Functions that can evaluate the subquery of ``target`` themselves, and whose results hold no further calls."""
    sub = subquery_for(q, target)
    plain = sub.label is not None and not sub.out and all(c.edge == CHILD and len(c.children) == 1 and c.children[0].value for c in sub.children)
    if not plain or not any(p.out for p in walk(sub)):
        return []
    able = [fn for fn, what in getattr(provider, "capability", {}).items() if what == "full" and not provider.schema.calls_below(fn)]
    return [fn for fn in able if provider.schema.satisfies_lenient(fn, sub)]


def keyed(provider, q: Flat, target: int, elig: dict[str, int]) -> list[str]:
    """Functions whose results depend on the key alone, hold no calls and can only be images of ``target`` and what is below it."""
    sub, names = subquery_for(q, target), [[p.out for p in q.nodes if p.out], [p.var for p in q.nodes if p.var]]
    if any(p.options for p in q.nodes) or any(len(n) > len(set(n)) for n in names) or not any(p.out for p in walk(sub)):
        return []
    return [fn for fn in getattr(provider, "by_key", ()) if elig.get(fn) == 1 << target and not provider.schema.calls_below(fn)]


class PushedRewriting(Rewriting):
    def __init__(self, docs: IntensionalDocs, pattern: P, provider, integration: str, strategy: str = "typed", budget: Budget | None = None):
        super().__init__(docs, pattern, provider, strategy, budget or Budget(), False)
        if integration not in ("inline", "side", "whole"):
            raise ValueError("tuples are put inline or kept beside the documents, or results come whole")
        self.integration = integration
        self.tuples: dict[int, list[DataFrame]] = {}
        self.refs: dict[int, list[DataFrame]] = {}  # calls answered by key: their places, with what they refer to
        self.shared: dict[int, list[DataFrame]] = {}  # what is referred to, once a key
        self.unfolded: list[DataFrame] = []  # nodes of results that were kept once a key, in all places: built when they are read
        self.measures["tuples_transferred"] = 0

    def outs(self, target: int) -> list[str]:
        return [p.out for p in walk(subquery_for(self.q, target)) if p.out]

    def able(self, target: int) -> list[str]:
        return keyed(self.provider, self.q, target, self.elig.table) if self.integration == "whole" else capable(self.provider, self.q, target)

    def elements(self, target: int, found: DataFrame, outs: list[str] | None = None) -> DataFrame:
        """Tuples as elements in the places of their calls, with a valued child for each result."""
        outs = outs or self.outs(target)
        number = F.sha1(F.concat_ws("\0", *outs))
        top = F.concat("call_id", F.lit("#"), number)
        parts = [F.struct(top.alias("node_id"), F.col("parent_id"), F.col("anc"), F.lit("elem").alias("kind"), F.lit(f"{BINDING}{target}").alias("label"))]
        for out in outs:
            holder = F.concat(top, F.lit("." + out))
            deep = F.concat("anc", F.array(top))
            parts.append(F.struct(holder.alias("node_id"), top.alias("parent_id"), deep.alias("anc"), F.lit("elem").alias("kind"), F.lit(out).alias("label")))
            parts.append(F.struct(F.concat(holder, F.lit(".t")).alias("node_id"), holder.alias("parent_id"), F.concat(deep, F.array(holder)).alias("anc"), F.lit("text").alias("kind"), F.col(out).alias("label")))
        flat = found.select("doc_id", "call_id", F.explode(F.array(*parts)).alias("x")).select("doc_id", "call_id", "x.*")
        none = F.lit(None).cast("string")
        given = {"path": F.transform("anc", lambda _: F.lit("")), "depth": F.size("anc"), "ord": F.array().cast("array<bigint>"), "tag": F.lit(f"{BINDING}{target}"), "key": none, "mode": F.lit("lazy"), "role": F.lit("data"),
                 "produced_by": F.col("call_id"), "call_chain": F.array("call_id"), "round": F.lit(self.docs.round), "ext_key": none}
        return flat.select(*[given[c].alias(c) if c in given else F.col(c) for c in COLUMNS])

    def document(self) -> DataFrame:
        nodes = super().document()
        if self.integration != "inline":  # probes must know that these places are supplied
            for t, parts in self.tuples.items():
                nodes = nodes.unionByName(self.elements(t, reduce(DataFrame.unionByName, parts)))
            for t, parts in self.refs.items():
                nodes = nodes.unionByName(self.elements(t, reduce(DataFrame.unionByName, parts), [f"#{t}"]))
        return nodes

    def leading(self) -> list[int]:
        """A call is pushed only if no other probe finds it, which its position doesn't tell."""
        found = super().leading()
        return [] if any(map(self.able, found)) else found

    def fired(self, chosen: DataFrame, together: bool, mask: int | None = None, whole: bool = False) -> None:
        target = self.targets[0] if together and len(self.targets) == 1 else 0
        able = self.able(target) if target else []
        if not able:
            return super().fired(chosen, together, mask, whole)
        if mask is not None:
            chosen = chosen.filter(F.col("mask").bitwiseAND(F.lit(mask)) != 0)
        calls = self.docs.calls.filter(F.col("label").isin(*able)).join(chosen.filter(F.col("mask") == 1 << target).select("doc_id", "node_id").distinct(), ["doc_id", "node_id"], "left_semi")
        batch = staged(calls, "pushed")
        n = batch.count()
        if n:
            by_key = set(able) <= set(keyed(self.provider, self.q, target, self.elig.table))
            if by_key:
                kept, rows, nodes, size = self.answered(target, batch)
            else:
                found = staged(self.provider.invoke_pushed(batch, subquery_for(self.q, target)), "tuples")
                rows, size = found.agg(F.count("*"), F.coalesce(F.sum(self.width(target)), F.lit(0))).first()
                nodes = rows * len(self.outs(target))
                self.tuples.setdefault(target, []).append(found)
                kept = self.elements(target, found)
            number = self.docs.round + 1
            left = staged(self.docs.calls.join(batch.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_anti"), "calls")
            self.docs = IntensionalDocs(self.docs.parts, left, self.docs.labels, number, [*self.docs.trace, _trace(batch, number)])
            if self.integration == "inline":
                self.docs.parts = [*self.docs.parts, staged(kept, "inline")]
            self.measures["calls_fired"] += n
            self.measures["tuples_transferred"] += rows
            self.measures["nodes_transferred"] = dict.__getitem__(self.measures, "nodes_transferred") + nodes
            self.measures["bytes_transferred"] = dict.__getitem__(self.measures, "bytes_transferred") + size
            self.measures["service_rounds"] += 1
            gone = batch.groupBy(F.concat(F.lit("/"), F.array_join("path", "/")).alias("path"), F.col("label").alias("fn")).count().collect() if self.guide else []
            if self.guide:
                self.guide.apply([(r["path"], r["fn"], -r["count"]) for r in gone], [])
        rest = chosen.join(batch.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_anti")
        if n < chosen.count():
            super().fired(rest, together)

    def width(self, target: int):
        return reduce(lambda a, b: a + b, [F.length(o) for o in self.outs(target)])

    def answered(self, target: int, batch: DataFrame) -> tuple[DataFrame, int, int, int]:
        """Answers each key of the batch once. What refers to that, as elements, and how many tuples, nodes and bytes all calls got."""
        ref = f"#{target}"
        named = batch.withColumn(ref, F.concat_ws("/", "label", "key"))
        asked = staged(named.dropDuplicates([ref]), "asked")
        sub, outs = subquery_for(self.q, target), self.outs(target)
        of_call = asked.select(F.col("node_id").alias("call_id"), F.col("parent_id").alias("place"), ref)
        if self.integration == "whole":
            made = staged(self.provider.invoke(asked.drop(ref), self.docs.round + 1, self.docs.labels), "results")
            sizes = made.groupBy(F.col("produced_by").alias("call_id")).agg(F.lit(0).alias("rows"), F.count("*").alias("nodes"), F.sum(F.length("label")).alias("bytes"))
            # each key's nodes are matched as a document of their own
            found = relation(made.withColumn("doc_id", F.col("produced_by")), sub).withColumnRenamed("doc_id", "call_id")
            found = staged(found.join(of_call, "call_id").filter("up = place").select(ref, *outs).distinct(), "tuples")
            self.unfolded.append(self.provider.invoke(batch, self.docs.round + 1, self.docs.labels))
        else:
            made = staged(self.provider.invoke_pushed(asked.drop(ref), sub), "tuples")
            sizes = made.groupBy("call_id").agg(F.count("*").alias("rows"), (F.count("*") * len(outs)).alias("nodes"), F.sum(self.width(target)).alias("bytes"))
            found = staged(made.join(of_call.drop("place"), "call_id").select(ref, *outs).distinct(), "tuples")
        times = named.groupBy(ref).agg(F.count("*").alias("times"))
        total = times.join(sizes.join(of_call, "call_id"), ref).agg(*[F.coalesce(F.sum(F.col(c) * F.col("times")), F.lit(0)) for c in ("rows", "nodes", "bytes")]).first()
        # a place without any tuple isn't supplied
        refs = staged(named.join(found.select(ref).distinct(), ref, "left_semi").select("doc_id", F.col("node_id").alias("call_id"), "parent_id", "anc", ref), "refs")
        self.shared.setdefault(target, []).append(found)
        self.refs.setdefault(target, []).append(refs)
        return self.elements(target, refs, [ref]), *total

    def folded(self) -> DataFrame:
        """The answer with a column for each target that was answered by key: what its results are to be taken from (null: they are there)."""
        side = {}
        for t in {**self.tuples, **self.refs} if self.integration != "inline" else ():
            here = self.q.nodes[t]
            held = [(p, self.outs(t)) for p in self.tuples.get(t, [])] + [(p, [f"#{t}"]) for p in self.refs.get(t, [])]
            rows = [p.select("doc_id", F.col("call_id").alias("at"), F.col("anc" if here.edge == DESC else "parent_id").alias("up"), *c) for p, c in held]
            side[here] = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), rows)
        pattern = self.alternative(self.pattern) if self.integration == "inline" else self.pattern
        found = relation(self.docs.data, pattern, side=side, root=True).filter("up IS NULL")
        return found.select("doc_id", *dict.fromkeys(p.out for p in walk(self.pattern) if p.out), *(f"`#{t}`" for t in self.refs)).distinct()

    def spelled(self, found: DataFrame) -> DataFrame:
        """``folded`` rows with the results that they refer to."""
        columns = [c for c in found.columns if not c.startswith("#")]
        for t, parts in self.shared.items():
            ref, outs = f"#{t}", self.outs(t)
            kept = reduce(DataFrame.unionByName, parts)
            there = found.filter(F.col(f"`{ref}`").isNull()).drop(ref)
            found = there.unionByName(found.filter(F.col(f"`{ref}`").isNotNull()).drop(*outs).join(kept, ref).drop(ref))
        return found.select(*columns).distinct()

    def count(self) -> int:
        """The number of answers. Those that differ in what isn't referred to differ in any case; only where such a row has several
        references, or results of its own, are they spelled out to be told apart."""
        if len(self.shared) != 1:
            return self.final().count()
        (t, parts), ref = next(iter(self.shared.items())), F.col(f"`#{next(iter(self.shared))}`")
        found = staged(self.folded(), "folded")
        own = [c for c in found.columns if not c.startswith("#") and c not in self.outs(t)]
        one = found.groupBy(*own).agg(F.count("*").alias("n"), F.max(ref).alias(f"#{t}"))
        alone = (F.col("n") == 1) & ref.isNotNull()
        sizes = reduce(DataFrame.unionByName, parts).distinct().groupBy(f"#{t}").agg(F.count("*").alias("size"))
        counted = one.filter(alone).join(sizes, f"#{t}").agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
        return counted + self.spelled(found.join(one.filter(~alone).select(*own), own, "left_semi")).count()

    def final(self) -> DataFrame:
        """The answer over the documents and the tuples."""
        if self.refs:
            return self.spelled(self.folded())
        if self.integration == "side":
            side = {}
            for t, parts in self.tuples.items():
                here = self.q.nodes[t]
                found = reduce(DataFrame.unionByName, parts)
                side[here] = found.select("doc_id", F.col("call_id").alias("at"), F.col("anc" if here.edge == DESC else "parent_id").alias("up"), *self.outs(t))
            return snapshot(self.docs.data, self.pattern, side=side)
        return snapshot(self.docs.data, self.alternative(self.pattern), False)

    def alternative(self, p: P) -> P:
        """The pattern, in which tuples, or what refers to them, are an alternative to each pushed node."""
        for t in {**self.tuples, **self.refs}:
            if p == self.q.nodes[t]:
                ways = [self.outs(t)] * (t in self.tuples) + [[f"#{t}"]] * (t in self.refs)
                held = [P(label=f"{BINDING}{t}", children=tuple(P(label=o, children=(P(value=True, out=o),)) for o in outs)) for outs in ways]
                return replace(any_of(replace(p, edge=CHILD), *held), edge=p.edge)
        return replace(p, children=tuple(self.alternative(c) for c in p.children))


def answer(docs: IntensionalDocs, pattern: P, provider, integration: str, strategy: str = "typed", budget: Budget | None = None) -> Result:
    """As ``engine.answer`` (without keys), with subqueries pushed. The documents of the result hold no tuples."""
    run = PushedRewriting(docs, pattern, provider, integration, strategy, budget)
    out = run.run()
    out.answer, out.counted = run.final(), run.count
    out.docs = replace(out.docs, parts=[*(p.filter(~F.coalesce(F.col("tag").startswith(BINDING), F.lit(False))) for p in frames(out.docs.parts)), *run.unfolded])
    return out
