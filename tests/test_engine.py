"""The golden sample: ten calls whose relevance under each kind of probe is known, and small market documents."""

import pytest
from pyspark.sql import functions as F

from lazydoc import engine
from lazydoc.model import NODES, IntensionalDocs
from lazydoc.operators import guide as guides
from lazydoc.operators import subtree
from lazydoc.operators.matcher import candidates, contributing, matches, snapshot
from lazydoc.plans import schema
from lazydoc.plans.pattern import flatten, parse
from lazydoc.plans.probes import path_probes
from lazydoc.plans.schema import Eligibility

QUERY = 'market/account[name="Acme" and grade="5"]/around//purchase[priority="1" and pname/$pname!]/site/$site!'
RULES = """
market = account* . fetch_accounts*
account = name . grade . around
name = data
grade = data | fetch_grade
around = (purchase | vendor | fetch_purchases | fetch_vendors)*
purchase = pname . site . priority
pname = data
site = data
priority = data
vendor = name
fetch_accounts : data -> account*
fetch_grade : data -> data
fetch_purchases : data -> purchase*
fetch_vendors : data -> vendor*
"""
TREE = {
    "A": ("Acme", "5", ["1 fetch_purchases", "2 fetch_vendors"]), "B": ("Acme", "3 fetch_grade", ["4 fetch_purchases", "5 fetch_vendors"]),
    "C": ("Acme", "6 fetch_grade", ["7 fetch_vendors"]), "D": ("Zenith", "8 fetch_grade", ["9 fetch_purchases"]),
}


def _row(node_id, parent, anc, path, kind, label, tag):
    return ("g", node_id, parent, anc, path, len(path), [0], kind, label, tag, None, "lazy", "data", None, [], 0, node_id)


@pytest.fixture(scope="module")
def golden(spark):
    rows = [_row("m", None, [], [], "elem", "market", "market"), _row("10", "m", ["m"], ["market"], "call", "fetch_accounts", "market")]
    for a, (name, grade, around) in TREE.items():
        top, path = ["m"], ["market"]
        rows.append(_row(a, "m", top, path, "elem", "account", "account"))
        for part in ("name", "grade", "around"):
            rows.append(_row(a + part, a, [*top, a], [*path, "account"], "elem", part, part))
        deep, below = lambda part: [*top, a, a + part], lambda part: [*path, "account", part]
        rows.append(_row(a + "nt", a + "name", deep("name"), below("name"), "text", name, "name"))
        for part, items in (("grade", [grade]), ("around", around)):
            for x in items:
                number, _, fn = x.partition(" ")
                rows.append(_row(number if fn else a + "gt", a + part, deep(part), below(part), "call" if fn else "text", fn or number, part))
    nodes = spark.createDataFrame(rows, NODES).cache()
    return IntensionalDocs([nodes.filter("kind <> 'call'")], nodes.filter("kind = 'call'"))


def _ids(df):
    return {int(r[0]) for r in df.select("node_id").distinct().collect()}


def test_golden_calls_by_strategy(spark, golden):
    q = flatten(parse(QUERY))
    s = schema.parse(RULES)
    elig = Eligibility(s, q, "lenient", tuple(s.outputs)).table
    probes = path_probes(q, merge=False)
    guide = guides.build(golden.calls)
    placed = _ids(guides.candidates(guide, probes))
    typed_places = _ids(guides.candidates(guide, probes, elig))
    focused = _ids(candidates(golden.nodes, golden.calls, q, None))
    typed = _ids(candidates(golden.nodes, golden.calls, q, elig))
    assert placed == set(range(1, 11))
    assert typed_places == {1, 3, 4, 6, 8, 9, 10}
    assert focused == {1, 2, 3, 4, 5, 6, 7, 10}
    assert focused & typed_places == {1, 3, 4, 6, 10}
    assert typed == {1, 3, 4, 10}
    assert snapshot(golden.data, parse(QUERY)).count() == 0


def test_matcher_basics(spark, golden):
    assert snapshot(golden.data, parse('market/account[grade="5"]/name/$n!')).collect()[0]["n"] == "Acme"
    assert matches(golden.data, parse('market//grade/"5"')).count() == 1
    assert matches(golden.data, parse('market//grade/"4"')).count() == 0
    assert snapshot(golden.data, parse("market/account/(name|grade)/$v!")).count() == 3
    assert snapshot(golden.nodes, parse("market//fetch_grade()!")).count() == 1
    got = {r["node_id"] for r in contributing(golden.data, parse('market//"5"')).collect()}
    assert got == {"m", "A", "Agrade", "Agt"}


def test_guide_delta_equals_rebuild(spark, golden):
    gone = golden.calls.filter("label = 'fetch_grade'")
    left = guides.apply_delta(guides.build(golden.calls), gone, golden.calls.filter("node_id = '3'"))
    again = guides.build(golden.calls.filter("label <> 'fetch_grade' OR node_id = '3'"))
    assert sorted(left.collect()) == sorted(again.collect())
    assert guides.to_nodes(again).filter("kind = 'call'").count() >= 3
    summary = guides.Guide(golden.calls)
    summary.apply([("/market/account/grade", "fetch_grade", -3)], [("/market/account/grade", "fetch_grade", 1)])
    assert summary.n == guides.Guide(golden.calls.filter("label <> 'fetch_grade' OR node_id = '3'")).n


def test_golden_on_subtrees(golden):
    """The one-job kernel finds what the mask joins find, typed or not, and by the guide's candidates."""
    q = flatten(parse(QUERY))
    s = schema.parse(RULES)
    elig = Eligibility(s, q, "lenient", tuple(s.outputs)).table
    probes = path_probes(q, merge=False)
    for able, want in ((None, {1, 2, 3, 4, 5, 6, 7, 10}), (elig, {1, 3, 4, 10})):
        by_joins = {(r["node_id"], r["mask"]) for r in candidates(golden.nodes, golden.calls, q, able).collect()}
        assert {(r["node_id"], r["mask"]) for r in subtree.candidates(golden.nodes, q, able).collect()} == by_joins
        assert {int(i) for i, _ in by_joins} == want
    found = guides.candidates(guides.build(golden.calls), probes, elig)
    assert _ids(guides.residual(golden.nodes, golden.calls, found, q, None)) == {1, 3, 4, 6, 10}


def test_kernel_cuts_at_subtrees(golden, monkeypatch):
    monkeypatch.setattr(subtree, "FLUSH", 3)
    q = flatten(parse(QUERY))
    assert _ids(subtree.candidates(golden.nodes, q, None)) == {1, 2, 3, 4, 5, 6, 7, 10}


def test_guide_is_a_document(golden):
    assert snapshot(guides.to_nodes(guides.build(golden.calls)).selectExpr("*", "node_id AS ext_key"), parse("market//around![fetch_vendors()]"), keys=True).count() == 1


@pytest.fixture(scope="module")
def market(spark):
    from lazydoc.sources.market import Market

    return Market(spark, "/root/testdata/sf0.001", 35)


@pytest.mark.parametrize("strategy, calls", [("guide_types", 73), ("guide", 317), ("topdown", 317), ("typed", 73)])
def test_any_depth(market, strategy, calls):
    pattern = parse("market//account!")
    out = engine.answer(market.documents(engine.projection(pattern, market.schema)), pattern, market, strategy, keys=True)
    assert out.status == "complete" and out.answer.count() == 215 and out.metrics["calls_fired"] == calls
    assert out.metrics["service_rounds"] == (317 if strategy == "topdown" else out.metrics["rounds"])


NESTED = 'market/account![grade="3"]/around/account![grade="3"]/around/account![grade="3"]'


def test_nested_filter_calls(market):
    pattern = parse(NESTED)
    docs = market.documents(engine.projection(pattern, market.schema))
    fired = {s: engine.rewrite(docs, pattern, market, s).metrics["calls_fired"] for s in ("guide", "guide_types", "guide_focused", "guide_types_focused", "typed")}
    assert fired == {"guide": 308, "guide_types": 147, "guide_focused": 80, "guide_types_focused": 52, "typed": 50}
    frames = engine.rewrite(docs, pattern, market, "typed", frames=True)
    assert frames.metrics["calls_fired"] == 50


def test_budgets(market):
    pattern = parse("market//account!")
    docs = market.documents(engine.projection(pattern, market.schema))
    out = engine.rewrite(docs, pattern, market, "guide_types", engine.Budget(max_rounds=1))
    assert out.status == "truncated" and out.trace.agg(F.max("round")).first()[0] == 1
    out = engine.rewrite(docs, pattern, market, "guide_types", engine.Budget(max_calls=10))
    assert out.status == "truncated" and out.metrics["calls_fired"] == 10


def test_sequencing_fires_the_same_calls(spark):
    """One call a document at a time, by strata or not, against parallel firing of independent calls."""
    from lazydoc.sources.market import Market

    market = Market(spark, "/root/testdata/sf0.001", 20, "account", accounts=40)
    pattern = parse(NESTED)
    docs = market.documents(engine.projection(pattern, market.schema))
    out = {s: engine.rewrite(docs, pattern, market, s) for s in ("layered", "probe_loop", "typed")}
    calls = {s: r.metrics["calls_fired"] for s, r in out.items()}
    assert calls["layered"] == calls["typed"] and calls["probe_loop"] >= calls["typed"] > 0
    assert out["layered"].metrics["rounds"] >= out["typed"].metrics["rounds"]


def test_provenance(market):
    pattern = parse("market//account!")
    out = engine.rewrite(market.documents(engine.projection(pattern, market.schema)), pattern, market, "guide_types")
    outer = out.trace.filter("size(call_chain) = 1").first()["call_chain"][0]
    own, all_below = (engine.produced_by(out.docs, outer, t).count() for t in (False, True))
    assert all_below >= own > 0


def test_market_ranks_are_cut_by_ranges(spark):
    from lazydoc.sources.market import ranked

    rows = spark.createDataFrame([(i % 3, i * 7) for i in range(100)], "g int, k long")
    got = {(r["g"], r["k"]): r["r"] for r in ranked(rows, ["g"], "k", width=50).collect()}
    for g in range(3):
        keys = sorted(k for x, k in got if x == g)
        assert [got[g, k] for k in keys] == list(range(1, len(keys) + 1))


@pytest.mark.parametrize("strategy", ["focused", "guide_focused", "guide_types_focused", "topdown"])
def test_probes_without_conditions_look_at_no_nodes(market, monkeypatch, strategy):
    """Where positions alone decide, no subtree is gathered, and the calls fired stay those of the guide."""
    def fail(*_):
        raise AssertionError("nodes were gathered")

    monkeypatch.setattr(subtree, "candidates", fail)
    pattern = parse("market//account!")
    out = engine.answer(market.documents(engine.projection(pattern, market.schema)), pattern, market, strategy, keys=True)
    assert out.status == "complete" and out.answer.count() == 215
    assert out.metrics["calls_fired"] == (73 if strategy == "guide_types_focused" else 317)
    left = out.docs.calls.groupBy("label").count().collect()
    assert bool(left) == (strategy == "guide_types_focused") and all(r["label"] != "fetch_peers" for r in left)


def test_firing_every_call_joins_nothing(market):
    """What is left after all calls were fired are the calls in their results: not found by a join with those before."""
    pattern = parse("market//account!")
    docs = market.documents(engine.projection(pattern, market.schema))
    after, seen = engine.fire(docs, market, docs.calls, whole=True)
    assert seen["fired"] == 308 and sum(n for _, _, n in seen["new"]) == after.calls.count()
    assert "Join" not in after.calls._jdf.queryExecution().optimizedPlan().toString()


def test_projection_of_any_label_by_schema(market):
    """A step of any label keeps what the schema allows there, not everything; without a schema nothing can be left out."""
    pattern = parse("market/*/around/account!")
    assert engine.projection(pattern) is None
    assert engine.projection(pattern, market.schema) == {"market", "account", "around"}
    assert "vendor" in engine.projection(parse("market//*!"), market.schema)
    assert engine.projection(parse("market/*/x!"), schema.parse("market = any")) is None


def test_descendants_of_a_root_are_not_exploded(golden):
    found = snapshot(golden.data, parse("market//account!"), keys=True)
    assert found.count() == 4 and "Generate" not in found._jdf.queryExecution().optimizedPlan().toString()


def test_accounts_deeper_than_a_pattern_are_not_built(spark):
    """A pattern of child steps that names accounts once keeps those at the top only, and finds the same."""
    from lazydoc.sources.market import Market

    text = "market/account![grade/$g]/around/purchase![priority/$g]"
    assert engine.levels(parse(text), "account") == 1 and engine.levels(parse(NESTED), "account") == 3
    assert engine.levels(parse("market/*/around/account"), "account") == 2 and engine.levels(parse("market//purchase"), "account") is None
    pattern, got = parse('market/account![grade="3"]'), []
    for levels in (engine.levels(pattern, "account"), None):
        docs = (made := Market(spark, "/root/testdata/sf0.001", 35, levels=levels)).documents(engine.projection(pattern, Market.schema))
        deep = docs.nodes.filter("label = 'account' AND depth > 1").count()
        assert (deep == 0) == (levels == 1)
        done = engine.answer(docs, pattern, made, "typed", keys=True)
        got.append((sorted(map(tuple, done.answer.collect())), done.metrics["calls_fired"]))
    assert got[0] == got[1] and got[0][0]


def test_rows_below_kept_parents_leave_their_ancestors_behind(market):
    kept = frozenset({"market", "account", "around", "grade"})
    assert engine.closed(kept, market.schema) and not engine.closed(kept - {"around"}, market.schema) and not engine.closed(None, market.schema)
    q = flatten(parse(NESTED))
    elig = Eligibility(market.schema, q, "lenient", tuple(market.schema.outputs)).table
    for labels in (kept, kept - {"grade"}):  # calls stand in grades that weren't kept
        assert engine.closed(labels, market.schema)
        docs = market.documents(labels)
        plain, short = (subtree.candidates(docs.nodes, q, elig, closed=c) for c in (False, True))
        assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, short.collect()))


def test_calls_found_by_position_come_before_subtrees(market, monkeypatch):
    """While a probe without conditions still finds calls, no subtree is gathered for the conditions of others; the same calls are fired."""
    pattern = parse('market//account[name/$who! and grade="5"]/around//purchase[priority="1"]/okey/$okey!')
    seen, real = [], subtree.candidates

    def look(nodes, *more):
        seen.append(nodes.filter("label = 'fetch_peers'").count())
        return real(nodes, *more)

    monkeypatch.setattr(subtree, "candidates", look)
    done = engine.answer(market.documents(engine.projection(pattern, market.schema)), pattern, market, "typed")
    assert done.status == "complete" and seen and not any(seen)
    peers = done.trace.filter("fn = 'fetch_peers'").count()
    assert peers == 73


def test_nodes_are_views_and_keys_that_tell_them_apart_are_not_compared(spark, tmp_path):
    """Of each account one row is written; an answer whose rows differ by their keys isn't made distinct, unless a table repeats a key."""
    from lazydoc.sources.market import Market

    pattern, sf = parse("market//vendor!"), "/root/testdata/sf0.001"
    for t in ("customer", "nation", "orders", "supplier"):
        rows = spark.read.parquet(f"{sf}/{t}.parquet")
        (rows.unionByName(rows) if t == "supplier" else rows).write.parquet(f"{tmp_path}/{t}.parquet")
    got = []
    for folder, told in ((sf, True), (str(tmp_path), False)):
        market = Market(spark, folder, 0)
        docs = market.documents(engine.projection(pattern, market.schema))
        assert (market.identified("vendor"), market.identified("account"), market.identified("name")) == (told, True, False)
        found = snapshot(docs.data, pattern, keys=True, identified=market.identified)
        plan = found._jdf.queryExecution().optimizedPlan().toString()
        assert ("Aggregate" not in plan) == told and "Generate" not in plan
        got.append(sorted(map(tuple, found.collect())))
        assert len(set(got[-1])) == len(got[-1])
        assert all("/spots-" in f or "/roots-" in f or f"{folder}/" in f for f in docs.data.inputFiles())
    assert got[0] == got[1] and got[0]


def test_elements_that_hold_no_part_of_an_embedding_are_left_out_whole(market):
    """Vendors have names, but the pattern asks for those of accounts: vendors and their names aren't kept, and the answer is the same."""
    pattern = parse('market//account[name/$who! and grade="5"]/around//purchase[priority="1"]/okey/$okey!')
    short, full = (engine.projection(pattern, market.schema, w) for w in (market.whole, frozenset()))
    assert full - short == {"vendor"}
    assert engine.closed(short, market.schema, market.whole) and not engine.closed(short, market.schema)
    for text in ("market//name", "market/*/name", "market//account[around/vendor/name]", "market//account/(name|around)"):
        assert "vendor" in engine.projection(parse(text), market.schema, market.whole)
    got = []
    for kept in (short, full):
        docs = market.documents(kept)
        assert (docs.data.filter("array_contains(path, 'vendor')").count() > 0) == (kept == full)
        done = engine.answer(docs, pattern, market, "typed")
        got.append((sorted(map(tuple, done.answer.collect())), done.metrics["calls_fired"], {r["call_id"] for r in done.trace.collect()}))
    assert got[0] == got[1] and got[0][0]


def test_rounds_are_read_as_one_view_and_counted_when_asked(market):
    """Views of all rounds' accounts are one scan; what calls transferred is counted on demand, and is what the results hold."""
    pattern = parse("market//account!")
    out = engine.rewrite(market.documents(engine.projection(pattern, market.schema)), pattern, market, "guide_types")
    assert out.metrics["rounds"] > 2 and out.metrics.waiting
    assert out.docs.data.filter("kind = 'elem' AND label = 'account'")._jdf.queryExecution().optimizedPlan().toString().count("Relation") == 1
    made = out.docs.nodes.filter("produced_by IS NOT NULL").unionByName(out.docs.nodes.limit(0))
    data = made.filter("kind <> 'call'").count()
    calls = out.metrics["nodes_transferred"] - data
    assert not out.metrics.waiting and calls >= made.filter("kind = 'call'").count() > 0
