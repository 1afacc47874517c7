"""Relevance by brute force, for tiny documents: every outcome of every call is tried. Tests hold the probes against it."""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

from .plans.pattern import DESC, Flat, P
from .plans.schema import Expr, SignatureSchema


@dataclass
class Tree:
    kind: str  # elem, text or call
    label: str
    kids: list[Tree] = field(default_factory=list)
    id: str = ""
    maker: str | None = None  # the call that produced it


def instance(p: P) -> Tree:
    """The smallest tree that meets a pattern."""
    if p.options:
        return instance(p.options[0])
    return Tree("text" if p.value else "elem", p.label or "x", [instance(c) for c in p.children])


def forests_of_anything(q: Flat) -> list[list[Tree]]:
    """What a function without signature may return, as far as the pattern can tell: a match of each of its parts. (More data never
    takes an embedding away, so the richest outcome stands for all.)"""
    return [[instance(p) for p in q.nodes[1:]]]


def forests(schema: SignatureSchema, e: Expr, deep: int = 3) -> list[list[Tree]]:
    """Outputs of an expression, with at most one repetition and so many levels; calls in them stay calls."""
    kind = e[0]
    if kind == "name":
        n = e[1]
        if n == "data":
            return [[Tree("text", v)] for v in ("1", "2")]
        if n in schema.outputs:
            return [[Tree("call", n)]]
        if not deep:
            return []
        return [[Tree("elem", n, kids)] for kids in forests(schema, schema.elements[n], deep - 1)]
    if kind == "alt":
        return [f for x in e[1:] for f in forests(schema, x, deep)]
    if kind in ("opt", "star"):
        return [[], *forests(schema, e[1], deep)]
    return [sum(parts, []) for parts in itertools.product(*(forests(schema, x, deep) for x in e[1:]))]


def _copy(t: Tree, maker: str | None) -> Tree:
    return Tree(t.kind, t.label, [_copy(k, maker or t.maker) for k in t.kids], t.id, maker or t.maker)


def calls(root: Tree) -> list[Tree]:
    return ([root] if root.kind == "call" else []) + [c for k in root.kids for c in calls(k)]


def replaced(root: Tree, outcome: dict[str, list[Tree] | None]) -> Tree:
    """The document in which each call with an outcome is replaced by it."""
    kids: list[Tree] = []
    for k in root.kids:
        got = outcome.get(k.id) if k.kind == "call" else None
        if got is not None:
            kids += [_copy(t, k.id) for t in got]
        else:
            kids.append(replaced(k, outcome))
    return Tree(root.kind, root.label, kids, root.id, root.maker)


def _fits(p: P, t: Tree) -> bool:
    if t.kind == "call":
        return p.call is not None and (not p.call or t.label in p.call)
    if p.call is not None:
        return False
    if p.label is None and p.var is None and not p.value:
        return True
    return t.kind == ("text" if p.value else "elem") and p.label in (None, t.label)


def _below(t: Tree) -> Iterator[Tree]:
    for k in t.kids:
        yield k
        yield from _below(k)


def embeddings(root: Tree, q: Flat) -> Iterator[dict[int, Tree]]:
    """Images of all pattern nodes; equal variables have equal labels."""

    def extend(i: int, at: dict[int, Tree]) -> Iterator[dict[int, Tree]]:
        if i == len(q.nodes):
            yield at
            return
        p, over = q.nodes[i], at.get(q.parent[i])
        for t in [root] if i == 0 else _below(over) if p.edge == DESC else over.kids:
            if _fits(p, t) and not (p.var and any(q.nodes[j].var == p.var and at[j].label != t.label for j in at)):
                yield from extend(i + 1, {**at, i: t})

    yield from extend(0, {})


def relevant_by_enumeration(root: Tree, q: Flat, outputs: Callable[[str], list[list[Tree]]]) -> set[str]:
    """Calls (by id) that produce, in some outcome of all calls (fired or not), a node that an embedding uses."""
    open_calls = calls(root)
    options = [[None, *outputs(c.label)] for c in open_calls]
    found: set[str] = set()
    for picks in itertools.product(*options):
        after = replaced(root, {c.id: got for c, got in zip(open_calls, picks, strict=True)})
        for images in embeddings(after, q):
            found |= {t.maker for t in images.values() if t.maker}
    return found & {c.id for c in open_calls}


def is_complete(root: Tree, q: Flat, outputs: Callable[[str], list[list[Tree]]]) -> bool:
    return not relevant_by_enumeration(root, q, outputs)


def check_rewriting(root: Tree, q: Flat, steps: list[tuple[str, list[Tree]]], outputs: Callable[[str], list[list[Tree]]]) -> tuple[bool, bool]:
    """Of a sequence of replacements (call, result): was each call relevant when it was fired, and is the document complete after?"""
    relevant = True
    for call, result in steps:
        relevant = relevant and call in relevant_by_enumeration(root, q, outputs)
        root = replaced(root, {call: result})
    return relevant, is_complete(root, q, outputs)


def rows(doc_id: str, root: Tree) -> list[tuple]:
    """The document in the columns of the node table (``model.NODES``)."""
    out: list[tuple] = []

    def add(t: Tree, parent: str | None, anc: list[str], path: list[str], order: list[int]) -> None:
        node = t.id or "/".join(map(str, order)) or "r"
        t.id = node
        tag = t.label if t.kind == "elem" else path[-1] if path else ""
        out.append((doc_id, node, parent, anc, path, len(path), order, t.kind, t.label, tag, None, "lazy", "data", None, [], 0, node))
        for n, k in enumerate(t.kids):
            add(k, node, [*anc, node], [*path, t.label], [*order, n])

    add(root, None, [], [], [])
    return out
