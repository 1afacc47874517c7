"""Probes against brute force on small random trees: exact relevance, value joins, order of firing, completeness."""

import itertools

import numpy as np
import pytest

from lazydoc import oracle
from lazydoc.engine import is_complete
from lazydoc.model import NODES, IntensionalDocs
from lazydoc.operators import subtree
from lazydoc.operators.matcher import candidates, exact_candidates, snapshot
from lazydoc.oracle import Tree
from lazydoc.plans import schema
from lazydoc.plans.pattern import flatten, parse
from lazydoc.plans.schema import Eligibility

PATTERNS = ['r/a[b="1"]/c', "r//a/b", "r[a]//c", 'r/a[b]//c[d="2"]', "r/*/b", 'r//b[c="1"]//d', "r[a/b]/c"]


def _random(rng, deep: int) -> Tree:
    kids = []
    for _ in range(int(rng.integers(1, 3))):
        kind = rng.random()
        if kind < 0.25:
            kids.append(Tree("call", str(rng.choice(["f", "g"]))))
        elif kind < 0.45 or not deep:
            kids.append(Tree("text", str(rng.integers(1, 3))))
        else:
            kids.append(_random(rng, deep - 1))
            kids[-1].label = str(rng.choice(list("abcd")))
    return Tree("elem", "r", kids)


def _documents(spark, number: int, seed: int = 1):
    rng = np.random.default_rng(seed)
    trees = {}
    while len(trees) < number:
        tree = _random(rng, 2)
        if 1 <= len(oracle.calls(tree)) <= 4:
            trees[f"t{len(trees)}"] = tree
    rows = [r for doc, tree in trees.items() for r in oracle.rows(doc, tree)]
    return trees, spark.createDataFrame(rows, NODES).cache()


def _by_doc(df):
    out: dict[str, set[str]] = {}
    for r in df.select("doc_id", "node_id").distinct().collect():
        out.setdefault(r["doc_id"], set()).add(r["node_id"])
    return out


def test_focused_probes_find_exactly_the_relevant_calls(spark):
    trees, nodes = _documents(spark, 60)
    for text in PATTERNS:
        q = flatten(parse(text))
        got = _by_doc(subtree.candidates(nodes, q, None))
        want = {doc: oracle.relevant_by_enumeration(t, q, lambda _: oracle.forests_of_anything(q)) for doc, t in trees.items()}  # noqa: B023
        assert got == {d: w for d, w in want.items() if w}, text
    assert _by_doc(candidates(nodes, nodes.filter("kind = 'call'"), q, None)) == got


RULES = """
r = (a | b | c | f | g)*
a = (b | c | d | data | f | g)*
b = (c | d | data | f | g)*
c = (d | data | f | g)*
d = (data | f | g)*
f : data -> data
g : data -> b | c
"""


def test_typed_probes_are_safe_and_tighter(spark):
    trees, nodes = _documents(spark, 40, 2)
    s = schema.parse(RULES)
    for text in PATTERNS[:4]:
        q = flatten(parse(text))
        elig = Eligibility(s, q, "lenient", tuple(s.outputs)).table
        typed, free = _by_doc(subtree.candidates(nodes, q, elig)), _by_doc(subtree.candidates(nodes, q, None))
        for doc, t in trees.items():
            if sum(c.label == "g" for c in oracle.calls(t)) > 2:
                continue
            relevant = oracle.relevant_by_enumeration(t, q, lambda fn: oracle.forests(s, s.outputs[fn], 2)[:6])
            assert relevant <= typed.get(doc, set()) <= free.get(doc, set()), (text, doc)


def test_value_joins_are_kept_by_the_exact_form(spark):
    def doc(x, y):
        return Tree("elem", "r", [Tree("elem", "a", [Tree("text", x)]), Tree("elem", "b", [Tree("text", y) if y else Tree("call", "f")]), Tree("elem", "c", [Tree("call", "g")])])

    trees = {f"d{n}": doc(x, y) for n, (x, y) in enumerate(itertools.product("12", ["1", "2", None]))}
    nodes = spark.createDataFrame([r for d, t in trees.items() for r in oracle.rows(d, t)], NODES)
    q = flatten(parse("r[a/$v and b/$v]/c/$w!"))
    loose = subtree.candidates(nodes, q, None)
    exact = exact_candidates(nodes.filter("kind <> 'call'"), nodes.filter("kind = 'call'"), loose, q, None)
    want = {}
    for d, t in trees.items():
        # the call of b may return either value
        got = oracle.relevant_by_enumeration(t, q, lambda fn: [[Tree("text", v)] for v in "12"])
        if got:
            want[d] = got
    assert _by_doc(exact) == want and len(_by_doc(loose)) == 6 > len(want)


def _outcomes(rng, trees):
    """What each call of each document returns, fixed beforehand; results hold no calls."""
    some = [[], [Tree("text", "1")], [Tree("text", "2")], [Tree("elem", "b", [Tree("text", "1")])], [Tree("elem", "c", [Tree("elem", "d", [Tree("text", "2")])])]]
    return {(d, c.id): some[int(rng.integers(len(some)))] for d, t in trees.items() for c in oracle.calls(t)}


def test_calls_found_alone_may_be_fired_together(spark):
    """No call that parallel firing takes with others would have become irrelevant, whichever of them had been fired first."""
    trees, nodes = _documents(spark, 40, 3)
    outcome = _outcomes(np.random.default_rng(4), trees)
    for text in PATTERNS[:5]:
        q = flatten(parse(text))
        found: dict[tuple[str, int], set[str]] = {}
        for r in subtree.candidates(nodes, q, None).collect():
            if bin(r["mask"]).count("1") == 1:
                found.setdefault((r["doc_id"], r["mask"]), set()).add(r["node_id"])
        for (doc, _), together in found.items():
            for first in together:
                after = oracle.replaced(trees[doc], {first: outcome[doc, first]})
                left = oracle.relevant_by_enumeration(after, q, lambda _: oracle.forests_of_anything(q))  # noqa: B023
                assert together - {first} <= left, (text, doc)


def test_completeness_and_rewritings(spark):
    t = Tree("elem", "r", [Tree("elem", "a", [Tree("elem", "b", [Tree("call", "f")]), Tree("call", "g")])])
    rows = oracle.rows("d", t)
    nodes = spark.createDataFrame(rows, NODES)
    q = flatten(parse('r/a[b="1"]/c!'))
    f, g = (c.id for c in oracle.calls(t))
    anything = lambda _: oracle.forests_of_anything(q)
    assert oracle.relevant_by_enumeration(t, q, anything) == {f, g}
    assert oracle.check_rewriting(t, q, [(f, [Tree("text", "2")])], anything) == (True, False)  # g may return another b
    assert oracle.check_rewriting(t, q, [(f, [Tree("text", "1")]), (g, [Tree("elem", "c")])], anything) == (True, True)
    docs = IntensionalDocs([nodes.filter("kind <> 'call'")], nodes.filter("kind = 'call'"))
    assert not is_complete(docs, parse('r/a[b="1"]/c!')) and is_complete(docs, parse("r/x/y"))


def test_choices_are_not_multiplied(spark):
    trees, nodes = _documents(spark, 30, 5)
    data = nodes.filter("kind <> 'call'")
    both = snapshot(data, parse("r//(a|b)/(c|d)/$v!"))
    parts = [snapshot(data, parse(f"r//{x}/{y}/$v!")) for x in "ab" for y in "cd"]
    want = {tuple(r) for p in parts for r in p.collect()}
    assert {tuple(r) for r in both.collect()} == want and want


@pytest.mark.parametrize("text", PATTERNS)
def test_answers_against_enumeration(spark, text):
    trees, nodes = _documents(spark, 40, 6)
    q = flatten(parse(text))
    got = {r["doc_id"] for r in snapshot(nodes.filter("kind <> 'call'"), parse(text)).collect()}
    assert got == {d for d, t in trees.items() if next(oracle.embeddings(t, q), None) is not None}
