"""Pushing, markup, SQL, streams: each against a plain twin."""

import datetime as dt
import time
import uuid

import pytest
from pyspark.sql import functions as F

from lazydoc import engine, metrics, push
from lazydoc.functions import surface
from lazydoc.model import NODES
from lazydoc.operators.matcher import snapshot
from lazydoc.plans.pattern import flatten, parse
from lazydoc.sources import markup
from lazydoc.sources.market import Market
from lazydoc.sources.nation import NationMarket
from lazydoc.streaming import sessions

SF = "/root/testdata/sf0.001"
SAMPLE = 'market//account[name/$who! and grade="5"]/around//purchase[priority="1"]/okey/$okey!'


def test_pushing_gives_the_same_answer_and_transfers_less(spark):
    market, pattern = Market(spark, SF, 35), parse(SAMPLE)
    docs = market.documents(engine.projection(pattern, market.schema))
    plain = engine.answer(docs, pattern, market, "typed")
    for integration in ("inline", "side"):
        pushed = push.answer(docs, pattern, market, integration)
        assert metrics.same_answer(plain.answer, pushed.answer)
        assert pushed.metrics["calls_fired"] == plain.metrics["calls_fired"] and pushed.metrics["nodes_transferred"] < plain.metrics["nodes_transferred"]
        assert pushed.docs.data.filter("label LIKE 'binding:%'").isEmpty()  # removed at the end
    table = {r["measure"]: r["value"] for r in metrics.measures(spark, plain, docs.calls.count(), relevant=100).collect()}
    assert table["total_s"] == pytest.approx(table["analysis_s"] + 0.5 * plain.metrics["calls_fired"]) and table["service_batched_s"] < table["service_s"]
    assert 0 < table["precision"] < 1 and table["calls_fired.fetch_grade"] > 0


def test_capabilities(spark):
    market, q = Market(spark, SF, 35), flatten(parse(SAMPLE))
    target = next(i for i, p in enumerate(q.nodes) if p.label == "purchase")
    assert push.capable(market, q, target) == ["fetch_purchases"]
    assert push.capable(market, q, 1) == []  # accounts may hold further calls
    scan = market.invoke_pushed(market.documents(frozenset()).calls.filter("label = 'fetch_purchases'"), push.subquery_for(q, target))
    plan = scan._jdf.queryExecution().executedPlan().toString()
    assert "StringStartsWith(o_orderpriority,1)" in plan  # the condition reaches the scan


def test_neighbours_grow_with_the_square(spark):
    market, pattern = NationMarket(spark, SF), parse(NationMarket.QUERY)
    docs = market.documents()
    plain, side = engine.answer(docs, pattern, market, "typed"), push.answer(docs, pattern, market, "side")
    assert metrics.same_answer(plain.answer, side.answer)
    assert plain.metrics["nodes_transferred"] >= 5 * side.metrics["nodes_transferred"]


@pytest.mark.parametrize("text", [NationMarket.QUERY, 'market/account[grade="5"]/around/near[grade="5"]/id/$two!'])
def test_calls_of_one_key_are_answered_once(spark, text):
    """With the second pattern a row of the answer may come from several nations' results."""
    market, pattern = NationMarket(spark, SF), parse(text)
    docs = market.documents()
    plain, asked = engine.answer(docs, pattern, market, "typed"), []
    for name in ("invoke", "invoke_pushed"):
        real = getattr(market, name)
        setattr(market, name, lambda calls, *more, real=real: asked.append(calls) or real(calls, *more))
    for integration in ("whole", "inline", "side"):
        done = push.answer(docs, pattern, market, integration)
        once = asked[0]
        assert once.count() == once.select("key").distinct().count() < plain.metrics["calls_fired"] == done.metrics["calls_fired"]
        assert metrics.same_answer(plain.answer, done.answer) and done.size() == plain.answer.count()
        if integration == "whole":
            assert done.metrics["nodes_transferred"] == plain.metrics["nodes_transferred"]
            assert metrics.same_answer(plain.docs.data.select("doc_id", "node_id"), done.docs.data.select("doc_id", "node_id"))
        asked.clear()


def test_xml_there_and_back(spark, tmp_path):
    text = '<r><a x="1">one &lt; two</a><call fn="f" key="7"/><b><c/>tail</b></r>'
    nodes = markup.from_xml(spark.createDataFrame([("d", text), ("bad", "<r>"), ("none", None)], "doc_id string, body string"))
    assert markup.to_xml(nodes).collect()[0]["body"] == '<r><a>one &lt; two</a><call fn="f" key="7"/><b><c></c>tail</b></r>'
    again = markup.from_xml(markup.to_xml(nodes))
    assert sorted(map(str, again.select("node_id", "label", "key").collect())) == sorted(map(str, nodes.select("node_id", "label", "key").collect()))
    markup.save(nodes, str(tmp_path / "nodes"))
    assert markup.load(spark, str(tmp_path / "nodes")).count() == nodes.count()
    pages = spark.createDataFrame([("p", "<html><body><ul><li><a href=x>one</a><li><a>two</a></ul><br><p>x</body>")], "doc_id string, body string")
    assert {r["v"] for r in snapshot(markup.from_html(pages), parse("html//li/a/$v!")).collect()} == {"one", "two"}
    assert [f.name for f in nodes.schema] == [c.split()[0] for c in NODES.split(", ")]


def test_sql_surface(spark):
    market = Market(spark, SF, 20)
    found = surface.sql(spark, "SELECT g, count(*) AS n FROM tree_match('market/account/grade/$g!') GROUP BY g", market)
    assert {r["g"] for r in found.collect()} == set("12345")
    docs = market.documents(frozenset())
    surface.views(docs)
    assert spark.sql("SELECT sum(n) FROM guide").first()[0] == docs.calls.count()
    core, rest = surface.core_of("r/a/$x!", {"x": ("=", "1")})
    assert rest == "TRUE" and core == parse('r/a/"1"!') or core.children[0].children[0].label == "1"
    surface.service_function(spark, "answers", {"a": ["1", "2"]})
    assert [r[0] for r in spark.sql("SELECT value FROM answers('a') ORDER BY value").collect()] == ["1", "2"]


def _events(spark):
    at = dt.datetime(2024, 1, 1)
    rows = [(i, at + dt.timedelta(minutes=7 * i + (200 if i > 20 else 0)), i % 3, "click" if i % 2 else "view") for i in range(60)]
    return spark.createDataFrame(rows, "event_id long, ts timestamp, user_id long, event_type string")


@pytest.mark.parametrize("make", [sessions.tumbling, sessions.sliding, sessions.sessions])
def test_streams_equal_their_batch_twins(spark, tmp_path, make):
    events = _events(spark)
    # the last event closes all windows
    end = spark.createDataFrame([(999, dt.datetime(2025, 1, 1), 9, "end")], events.schema)
    events.coalesce(1).write.parquet(str(tmp_path / "in"))
    end.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = make(sessions.arriving(spark, str(tmp_path / "in"), events.schema, 10))
    name = "t" + uuid.uuid4().hex
    stream.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination(120)
    got = sorted(map(str, spark.table(name).collect()))
    assert got == sorted(map(str, make(events).collect()))


def test_streaming_guide_equals_the_batch_guide(spark, tmp_path):
    changes = spark.createDataFrame([("/a", "f", 1), ("/a", "f", 1), ("/b", "g", 1), ("/a", "f", -1), ("/b", "g", -1), ("/c", "f", 1)], "path string, fn string, change long")
    for n, part in enumerate((changes.limit(3), changes.subtract(changes.limit(3)).unionByName(changes.limit(0)))):
        part.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    kept = sessions.StreamingGuide(spark, str(tmp_path / "guide"))
    kept.follow(sessions.arriving(spark, str(tmp_path / "in"), changes.schema), str(tmp_path / "ck")).awaitTermination(120)
    whole = spark.read.parquet(str(tmp_path / "in")).groupBy("path", "fn").agg(F.sum("change").alias("n")).filter("n <> 0")
    last = max(int(p.name.split("=")[1]) for p in (tmp_path / "guide").iterdir())
    assert sorted(map(tuple, kept.at(last).collect())) == sorted(map(tuple, whole.collect()))


def test_results_late_repeated_and_due(spark):
    t = dt.datetime(2024, 1, 1)
    calls = spark.createDataFrame([("a", t), ("b", t)], "call string, asked timestamp")
    results = spark.createDataFrame([("a", t + dt.timedelta(minutes=5), "1"), ("a", t + dt.timedelta(minutes=5), "1"), ("b", t + dt.timedelta(hours=2), "2")], "call string, ts timestamp, value string")
    got = {r["call"]: r["value"] for r in sessions.answered(calls, sessions.without_repeats(results)).collect()}
    assert got == {"a": "1", "b": None}  # the second came too late: expired
    fired = spark.createDataFrame([("a", t), ("b", t + dt.timedelta(minutes=50)), ("c", None)], "call string, fired timestamp")
    assert {r["call"] for r in sessions.due(fired, t + dt.timedelta(hours=1), "30 minutes").collect()} == {"a", "c"}


def test_as_of_and_interval_joins(spark):
    results = spark.createDataFrame([("a", 1, "x"), ("a", 5, "y"), ("b", 9, "z")], "call string, ts int, value string")
    asked = spark.createDataFrame([("a", 1), ("a", 4), ("a", 7), ("b", 8), ("c", 1)], "call string, ts int")
    assert {(r["call"], r["ts"], r["value"]) for r in surface.latest(results, asked).collect()} == {("a", 1, "x"), ("a", 4, "x"), ("a", 7, "y"), ("b", 8, None), ("c", 1, None)}
    spans = spark.createDataFrame([("k", 0, 25), ("k", 10, 12)], "key string, low int, high int")
    points = spark.createDataFrame([("k", i) for i in range(0, 40, 3)], "key string, at int")
    want = {(a, b) for a, b in ((0, 25), (10, 12)) for i in range(0, 40, 3) if a <= i <= b}
    got = surface.during(spans, points, 7)
    assert got.count() == sum(a <= i <= b for a, b in ((0, 25), (10, 12)) for i in range(0, 40, 3)) and {(r["low"], r["high"]) for r in got.collect()} == want


def test_pattern_queries_count_the_calls_of_given_tables(spark):
    """They read the customers: what they tell follows from the documents' calls, not from the pattern alone."""
    from lazydoc import queries

    sf = "/root/testdata/sf0.001"
    fired = {r["fn"]: r["calls"] for r in queries.QUERIES["initial_calls_by_fn_f20"](spark, sf).collect()}
    assert {(r["fn"], r["qnode"]): r["calls"] for r in queries.QUERIES["eligibility_matrix"](spark, sf).collect()} == {
        **{("fetch_grade", i): fired["fetch_grade"] for i in (3, 7, 11)}, **{("fetch_peers", i): fired["fetch_peers"] for i in (1, 5, 9)}}
    at = {r["qnode"]: r["calls"] for r in queries.QUERIES["strata"](spark, sf).collect()}
    assert at[1] == at[2] == at[4] == 0 and at[3] > 0 and at[5] > 0
    assert {r["calls"] for r in queries.QUERIES["influence_edges"](spark, sf).filter("source = 3").collect()} == {at[3]}


def test_nearest_items_of_many_copies(spark, tmp_path):
    from lazydoc.sources import records

    rows = [(i, [float(i % 3), 1.0], i % 2) for i in range(20_000)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    began = time.time()
    source = records.neighbours(spark, str(tmp_path), 3, 100)
    found = source.services["fetch_similar"].rows.orderBy("key", "place").collect()
    assert [r["item_key"] for r in found[3:6]] == [2, 5, 8] and [r["item_key"] for r in found[6:9]] == [2, 5, 8]  # vec_id 100 and 200
    assert len(found) == 600 and all(r["key"] != r["item_key"] for r in found)
    assert time.time() - began < 30  # a number was looked up for each pair before
