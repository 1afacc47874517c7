"""Evaluation of tree patterns over node tables.

Two ways: joins that enumerate embeddings (a child step is an equi-join on the parent's id, a descendant step on the
exploded ancestors), and masks that carry all pattern nodes at once, one bit each: going up, which sub-patterns
a node can meet; going down, which pattern nodes it is the image of while all other branches hold. The second answers every
probe of a pattern in one pass, with as many aggregations as the pattern is high; ``subtree`` does the same in one job.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import CHILD, DESC, Flat, P, flatten, walk
from ..storage import staged

KEY = ["doc_id", "node_id"]


def label_test(p: P) -> Column:
    """May the row be the image of ``p``, going by itself alone?"""
    if p.call is not None:
        test = F.col("kind") == "call"
        return test & F.col("label").isin(*p.call) if p.call else test
    test = F.col("kind") == ("text" if p.value else "elem")
    if p.label is None:
        return (F.col("kind") != "call") if p.var is None and not p.value else test
    return test & (F.col("label") == p.label)


def _bits(q: Flat, nodes: list[int]) -> Column:
    """Of the listed pattern nodes, those whose own label test holds."""
    terms = [F.when(label_test(q.nodes[i]), F.lit(1 << i)).otherwise(F.lit(0)) for i in nodes]
    return reduce(lambda a, b: a.bitwiseOR(b), terms, F.lit(0).cast("bigint")).cast("bigint")


def _has(mask: str, bits: int) -> Column:
    return F.col(mask).bitwiseAND(F.lit(bits)) == F.lit(bits)


def _gathered(sat: DataFrame, q: Flat) -> DataFrame:
    """For each node with something below it: masks of what its children and its descendants meet."""
    by = {e: sum(1 << i for i, p in enumerate(q.nodes) if i and p.edge == e) for e in (CHILD, DESC)}
    found = []
    if by[CHILD]:
        near = sat.filter(F.col("mask").bitwiseAND(F.lit(by[CHILD])) != 0).filter("parent_id IS NOT NULL")
        found.append(near.select("doc_id", F.col("parent_id").alias("node_id"), F.col("mask").bitwiseAND(F.lit(by[CHILD])).alias("near"), F.lit(0).cast("bigint").alias("far")))
    if by[DESC]:
        far = sat.filter(F.col("mask").bitwiseAND(F.lit(by[DESC])) != 0)
        found.append(far.select("doc_id", F.explode("anc").alias("node_id"), F.lit(0).cast("bigint").alias("near"), F.col("mask").bitwiseAND(F.lit(by[DESC])).alias("far")))
    both = reduce(DataFrame.unionByName, found)
    return both.groupBy("doc_id", "node_id").agg(F.bit_or("near").alias("near"), F.bit_or("far").alias("far"))


def _needs(q: Flat, i: int, without: int = -1, ahead: bool = True) -> Column:
    kids = [c for c in q.kids[i] if c != without and (ahead or without < 0 or c < without)]
    near = sum(1 << c for c in kids if q.nodes[c].edge == CHILD)
    far = sum(1 << c for c in kids if q.nodes[c].edge == DESC)
    return _has("near", near) & _has("far", far)


def call_bits(elig: dict[str, int] | None, q: Flat, finished: int = 0) -> Column:
    """What a call in a place can stand for: the pattern nodes its function is eligible for (all, without types)."""
    every = (1 << len(q.nodes)) - 2
    if elig is None:
        return F.lit(every & ~finished).cast("bigint")
    out = F.lit(every & ~finished).cast("bigint")  # a function that nobody described
    for fn, mask in elig.items():
        out = F.when(F.col("label") == fn, F.lit(mask & ~finished)).otherwise(out)
    return out.cast("bigint")


def _kept(df: DataFrame) -> DataFrame:
    """Each level is read twice by the next, so its lineage is cut: otherwise plans double with every level."""
    return staged(df, "masks")


def up_masks(nodes: DataFrame, q: Flat, calls: Column | None = None) -> DataFrame:
    """``doc_id, node_id, parent_id, anc, kind, label, mask, near, far``: mask has bit i if the sub-pattern of node i can be met at the row;
    with ``calls``, a call row has that mask, so side conditions may be met by what it might return."""
    height = q.height
    base = nodes.select("doc_id", "node_id", "parent_id", "anc", "kind", "label")
    own = _bits(q, [i for i in range(len(q.nodes)) if not q.kids[i] and not q.nodes[i].options])
    sat = base.withColumn("mask", F.when(F.col("kind") == "call", own.bitwiseOR(calls if calls is not None else F.lit(0).cast("bigint"))).otherwise(own))
    sat = _kept(sat)
    for level in range(1, max(height) + 1):
        here = [i for i in range(len(q.nodes)) if height[i] == level]
        below = _gathered(sat, q)
        joined = sat.drop("near", "far").join(below, KEY, "left").fillna(0, ["near", "far"])
        more = reduce(lambda a, b: a.bitwiseOR(b), [F.when(label_test(q.nodes[i]) & _needs(q, i), F.lit(1 << i)).otherwise(F.lit(0)) for i in here], F.lit(0).cast("bigint"))
        sat = _kept(joined.withColumn("mask", F.col("mask").bitwiseOR(more.cast("bigint"))))
    return sat if max(height) else sat.withColumn("near", F.lit(0).cast("bigint")).withColumn("far", F.lit(0).cast("bigint"))


def down_masks(up: DataFrame, q: Flat, ahead: bool = True) -> DataFrame:
    """``doc_id, node_id, near_open, far_open``: bit c is set where a child (``near``) or any node below (``far``) may
    be the image of pattern node c: the node is the image of c's parent, all other branches of which hold."""
    depth = q.depth
    inner = [i for i in range(len(q.nodes)) if q.kids[i]]
    seen = up.select("doc_id", "node_id", "parent_id", "anc", "kind", "label", "near", "far").filter("kind = 'elem'")
    current = None
    opened: DataFrame | None = None
    for level in range(max(depth)):
        here = [i for i in inner if depth[i] == level]
        if level == 0:
            at = seen.filter("parent_id IS NULL").filter(label_test(q.nodes[0])).withColumn("image", F.lit(1).cast("bigint"))
        else:
            at = current
        near = reduce(lambda a, b: a.bitwiseOR(b), [F.when(_has("image", 1 << i) & _needs(q, i, c, ahead), F.lit(1 << c)).otherwise(F.lit(0)) for i in here for c in q.kids[i] if q.nodes[c].edge == CHILD] or [F.lit(0)], F.lit(0).cast("bigint"))
        far = reduce(lambda a, b: a.bitwiseOR(b), [F.when(_has("image", 1 << i) & _needs(q, i, c, ahead), F.lit(1 << c)).otherwise(F.lit(0)) for i in here for c in q.kids[i] if q.nodes[c].edge == DESC] or [F.lit(0)], F.lit(0).cast("bigint"))
        step = at.select("doc_id", "node_id", near.cast("bigint").alias("near_open"), far.cast("bigint").alias("far_open")).filter("near_open <> 0 OR far_open <> 0")
        step = _kept(step)
        opened = step if opened is None else opened.unionByName(step)
        following = [i for i in inner if depth[i] == level + 1]
        if not following:
            break
        fits = seen.withColumn("own", _bits(q, following)).filter("own <> 0")
        grants = []
        if any(q.nodes[i].edge == CHILD for i in following):
            grants.append(fits.join(step.select("doc_id", F.col("node_id").alias("parent_id"), F.col("near_open").alias("grant")), ["doc_id", "parent_id"]))
        if any(q.nodes[i].edge == DESC for i in following):
            over = fits.select("doc_id", "node_id", F.explode("anc").alias("above"))
            allowed = over.join(step.select("doc_id", F.col("node_id").alias("above"), F.col("far_open").alias("grant")), ["doc_id", "above"]).groupBy("doc_id", "node_id").agg(F.bit_or("grant").alias("grant"))
            grants.append(fits.join(allowed, KEY))
        got = reduce(lambda a, b: a.unionByName(b), grants)
        got = got.withColumn("image", F.col("own").bitwiseAND(F.col("grant"))).filter("image <> 0")
        if len(grants) > 1:
            first = [c for c in got.columns if c not in (*KEY, "image", "own", "grant")]
            got = got.groupBy(*KEY).agg(F.bit_or("image").alias("image"), *[F.first(c).alias(c) for c in first])
        current = _kept(got.drop("own", "grant"))
    return opened.groupBy("doc_id", "node_id").agg(F.bit_or("near_open").alias("near_open"), F.bit_or("far_open").alias("far_open"))


def candidates(nodes: DataFrame, calls: DataFrame, q: Flat, elig: dict[str, int] | None, finished: int = 0, ahead: bool = True) -> DataFrame:
    """Focused probes of all pattern nodes in one pass: ``doc_id, node_id, label, mask``, a row a call that some probe
    finds; bit i of mask: by the probe of node i. With ``elig``, typed probes."""
    able = call_bits(elig, q, finished)
    opened = down_masks(up_masks(nodes, q, able), q, ahead)
    asked = calls.select("doc_id", "node_id", "label", "parent_id", "anc", able.alias("able")).filter("able <> 0")
    near = asked.join(opened.select("doc_id", F.col("node_id").alias("parent_id"), F.col("near_open").alias("open")).filter("open <> 0"), ["doc_id", "parent_id"])
    out = near.select("doc_id", "node_id", "label", F.col("able").bitwiseAND(F.col("open")).alias("mask"))
    if any(p.edge == DESC for p in q.nodes[1:]):
        far = asked.select("doc_id", "node_id", "label", "able", F.explode("anc").alias("above")).join(
            opened.select("doc_id", F.col("node_id").alias("above"), F.col("far_open").alias("open")).filter("open <> 0"), ["doc_id", "above"])
        out = out.unionByName(far.select("doc_id", "node_id", "label", F.col("able").bitwiseAND(F.col("open")).alias("mask")))
    return out.filter("mask <> 0").groupBy("doc_id", "node_id", "label").agg(F.bit_or("mask").alias("mask"))


def matches(nodes: DataFrame, pattern: P) -> DataFrame:
    """Documents in which the pattern (its variables aside) has an embedding."""
    q = flatten(pattern)
    return up_masks(nodes, q).filter("parent_id IS NULL").filter(F.col("mask").bitwiseAND(F.lit(1)) != 0).select("doc_id").distinct()


def embeddings(nodes: DataFrame, q: Flat) -> DataFrame:
    """All embeddings of a choice-free pattern: ``doc_id, id0, id1, ...``, labels ``l0, ...`` of variables and results."""
    wanted = {i for i, p in enumerate(q.nodes) if p.out or p.var}

    def step(i: int) -> DataFrame:
        rows = nodes.filter(label_test(q.nodes[i]))
        columns = [F.col("doc_id"), F.col("node_id").alias(f"id{i}")]
        if i in wanted:
            columns.append(F.col("label").alias(f"l{i}"))
            columns.append(F.col("ext_key").alias(f"k{i}"))
        if i and q.nodes[i].edge == CHILD:
            columns.append(F.col("parent_id").alias("up"))
        elif i:
            columns.append(F.explode("anc").alias("up"))
        else:
            rows = rows.filter("parent_id IS NULL")
        return rows.select(*columns)

    out = step(0)
    bound: dict[str, int] = {}
    for i in range(1, len(q.nodes)):
        right = step(i).withColumnRenamed("up", f"id{q.parent[i]}")
        out = out.join(right, ["doc_id", f"id{q.parent[i]}"])
        var = q.nodes[i].var
        if var and var in bound:
            out = out.filter(F.col(f"l{i}") == F.col(f"l{bound[var]}"))
        elif var:
            bound[var] = i
    return out


def _named(p: P, taken: dict[str, int]) -> P:
    """The pattern with result columns numbered where a name comes up again (not across the options of one choice)."""
    out = p.out
    if out is not None:
        taken[out] = taken.get(out, 0) + 1
        out = out if taken[out] == 1 else f"{out}_{taken[out]}"
    branches = [(dict(taken), o) for o in p.options]
    options = tuple(_named(o, t) for t, o in branches)
    for t, _ in branches:
        for name, n in t.items():
            taken[name] = max(taken.get(name, 0), n)
    return replace(p, out=out, options=options, children=tuple(_named(c, taken) for c in p.children))


def relation(nodes: DataFrame, p: P, what: str = "label", side: dict[P, DataFrame] | None = None, root: bool = False, below_root: bool = False) -> DataFrame:
    """Images of ``p`` with all that hangs below it: ``doc_id, at, up`` (the places that a node above it may be at), a column for each
    result (its ``what``) and for each variable (``$name``; null where a call may supply it). Branches without results or
    variables are semi-joins; choices are the union of their options, one after the other and not multiplied out. Right below the pattern's
    ``root`` a descendant hangs in one place, its document's root, however deep it is."""
    if p.options:
        parts = [relation(nodes, replace(o, edge=p.edge, children=(*o.children, *p.children)), what, side, root, below_root) for o in p.options]
        return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
    columns = [F.col("doc_id"), F.col("node_id").alias("at"), F.col("parent_id" if p.edge == CHILD else "anc").alias("up")]
    if p.out:
        columns.append(F.col(what).alias(p.out))
    if p.var:
        columns.append(F.when(F.col("kind") != "call", F.col("label")).alias("$" + p.var))
    out = nodes.filter(label_test(p)).select(*columns)
    for c in p.children:
        below = relation(nodes, c, what, side, below_root=root).drop("at").withColumnRenamed("up", "at")
        if not root or len(p.children) > 1:  # the answer is made distinct anyway
            below = below.distinct()
        more = [n for n in below.columns if n not in ("doc_id", "at")]
        shared = [n for n in more if n.startswith("$") and n in out.columns]
        if not more:
            out = out.join(below, ["doc_id", "at"], "left_semi")
            continue
        for n in shared:
            below = below.withColumnRenamed(n, n + "'")
        out = out.join(below, ["doc_id", "at"])
        for n in shared:
            one, two = F.col(f"`{n}`"), F.col(f"`{n}'`")
            out = out.filter((one == two) | one.isNull() | two.isNull()).withColumn(n, F.coalesce(one, two)).drop(n + "'")
    if side and p in side:
        out = out.unionByName(side[p], allowMissingColumns=True)
    if p.edge == DESC:
        out = out.withColumn("up", F.get("up", F.lit(0)) if below_root else F.explode("up"))
    return out


def one_row_a_match(pattern: P) -> str | None:
    """The label of the only result, if ``relation`` gives one row for each of its images: their place tells all that is above, and everything beside
    it is a condition."""
    every = list(walk(pattern))
    outs = [p for p in every if p.out]
    if len(outs) != 1 or any(p.var or p.options for p in every):
        return None
    p = pattern
    while p is not outs[0]:
        p, over = next(c for c in p.children if any(x is outs[0] for x in walk(c))), p
        if p.edge != CHILD and over is not pattern:
            return None
    return p.label


def snapshot(nodes: DataFrame, pattern: P, keys: bool = False, side: dict[P, DataFrame] | None = None, identified: Callable[[str], bool] | None = None) -> DataFrame:
    """The pattern's answer on the documents as they are: one column a result node (its label; with ``keys`` its natural
    key), distinct rows; results of one name are numbered from the second on. Calls are never matched by data nodes. ``side``: binding
    tuples kept beside the documents, by the pattern node that they stand for. ``identified``: whether natural keys tell all elements of a label in a
    document apart; rows that are distinct by that are not compared."""
    named = _named(pattern, {})
    if side:
        side = {n: side[p] for p, n in zip(walk(pattern), walk(named), strict=True) if p in side}
    found = relation(nodes, named, "ext_key" if keys else "label", side, root=True).filter("up IS NULL")
    outs = list(dict.fromkeys(p.out for p in walk(named) if p.out))
    found = found.select("doc_id", *outs)
    alone = one_row_a_match(pattern) if keys and identified and not side else None
    return found if alone and identified(alone) else found.distinct()


def exact_candidates(data: DataFrame, calls: DataFrame, found: DataFrame, q: Flat, elig: dict[str, int] | None, finished: int = 0) -> DataFrame:
    """Of the candidates of a pass without value joins, those that some embedding supports in which equal variables are equal too; a
    variable that a call may supply is equal to anything. Looked at only in documents that have candidates."""
    from ..plans.probes import focused_pattern

    used = [p.var for p in q.nodes if p.var]
    if len(used) == len(set(used)):
        return found
    found = staged(found, "loose")
    asked = 0
    for r in found.select("mask").distinct().collect():
        asked |= r["mask"]
    touched = found.select("doc_id").distinct()
    nodes = data.join(touched, "doc_id", "left_semi").unionByName(calls.join(touched, "doc_id", "left_semi"))
    hits = []
    for t in (i for i in range(1, len(q.nodes)) if asked >> i & 1):
        able = None if elig is None else {i: tuple(fn for fn, m in elig.items() if m >> i & 1 and not finished >> i & 1) or ("\0none",) for i in range(len(q.nodes))}
        if elig is None and finished:
            able = {i: ("\0none",) for i in range(len(q.nodes)) if finished >> i & 1}
        probe = focused_pattern(q, t, able)
        got = relation(nodes, probe, "node_id").filter("up IS NULL").select("doc_id", F.col("call").alias("node_id"))
        hits.append(got.distinct().withColumn("exact", F.lit(1 << t).cast("bigint")))
    if not hits:
        return found
    real = reduce(DataFrame.unionByName, hits).groupBy(*KEY).agg(F.bit_or("exact").alias("exact"))
    return found.join(real, KEY).withColumn("mask", F.col("mask").bitwiseAND(F.col("exact"))).drop("exact").filter("mask <> 0")


def contributing(nodes: DataFrame, pattern: P) -> DataFrame:
    """Nodes that are images in some embedding, and those on the ways that descendant edges stand for."""
    q = flatten(pattern)
    found = embeddings(nodes, q)
    images = reduce(DataFrame.unionByName, [found.select("doc_id", F.col(f"id{i}").alias("node_id")) for i in range(len(q.nodes))])
    parts = [images]
    for i in range(1, len(q.nodes)):
        if q.nodes[i].edge == DESC:
            low = found.select("doc_id", F.col(f"id{q.parent[i]}").alias("top"), F.col(f"id{i}").alias("node_id")).distinct()
            way = low.join(nodes.select("doc_id", "node_id", "anc"), KEY)
            between = F.expr("slice(anc, array_position(anc, top) + 1, size(anc))")
            parts.append(way.select("doc_id", F.explode(between.cast("array<string>")).alias("node_id")))
    return reduce(DataFrame.unionByName, parts).distinct()
