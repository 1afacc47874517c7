"""Queries over the market documents and other tables, each with SQL that gives the same rows from the base tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import engine, metrics, push
from .functions import surface
from .operators import guide as guides
from .operators import subtree
from .operators.matcher import snapshot
from .plans.pattern import Flat, flatten, parse
from .plans.probes import path_probes
from .plans.schema import Eligibility
from .plans.sequence import influence_edges, strata
from .sources import markup, records
from .sources.market import Market
from .sources.nation import NationMarket
from .storage import staged
from .streaming import sessions

ANY_DEPTH = "market//account!"
NESTED = 'market/account![grade="3"]/around/account![grade="3"]/around/account![grade="3"]'
SAMPLE = 'market//account[name/$who! and grade="5"]/around//purchase[priority="1"]/okey/$okey!'
VALUE_JOIN = "market/account![grade/$g]/around/purchase![priority/$g]"
DENSITIES = (2, 20, 27, 35)
STRATEGIES = ("materialise_all", "topdown", "paths", "guide", "guide_types", "guide_focused", "guide_types_focused", "focused", "typed")

Query = Callable[[SparkSession, str], DataFrame]


def _market(spark: SparkSession, sf_dir: str, text: str, density: int, granularity: str = "region"):
    market, pattern = Market(spark, sf_dir, density, granularity), parse(text)
    return market, pattern, market.documents(engine.projection(pattern, market.schema, market.whole))


def any_depth(strategy: str, density: int = 20) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, ANY_DEPTH, density)
        found = engine.answer(docs, pattern, market, strategy, keys=True).answer
        return found.select(F.col("doc_id").alias("region"), F.col("account").alias("account_path"))

    return run


def nested(strategy: str, density: int = 20) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, NESTED, density)
        found = engine.answer(docs, pattern, market, strategy, keys=True).answer
        return found.select(F.col("doc_id").alias("region"), F.col("account").alias("account_1"), F.col("account_2"), F.col("account_3"))

    return run


def sample(integration: str | None, density: int = 20) -> Query:
    """The sample query, without pushing or with tuples integrated one way or the other."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, SAMPLE, density)
        done = push.answer(docs, pattern, market, integration) if integration else engine.answer(docs, pattern, market, "typed")
        return done.answer.select("who", "okey").distinct()

    return run


def bytes_by_push(integration: str | None, density: int = 20) -> Query:
    """What the calls of the neighbours query transfer: ``mode, calls, nodes``."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market = NationMarket(spark, sf_dir)
        pattern = parse(NationMarket.QUERY)
        docs = market.documents()
        done = push.answer(docs, pattern, market, integration or "whole")
        m = done.metrics
        return spark.createDataFrame([(integration or "nopush", int(m["calls_fired"]), int(m["nodes_transferred"]), done.size())], "mode string, calls long, nodes long, answers long")

    return run


def value_join(strategy: str, density: int = 20) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        pattern = parse(VALUE_JOIN)
        market = Market(spark, sf_dir, density, levels=engine.levels(pattern, "account"))
        docs = market.documents(engine.projection(pattern, market.schema))
        found = engine.answer(docs, pattern, market, strategy, keys=True).answer
        return found.select(F.col("doc_id").alias("region"), "account", "purchase")

    return run


def _by_fn(calls: DataFrame, name: str = "label") -> DataFrame:
    return calls.groupBy(F.col(name).alias("fn")).agg(F.count("*").alias("calls"))


def initial_calls(density: int) -> Query:
    return lambda spark, sf_dir: _by_fn(Market(spark, sf_dir, density).open_calls(), "fn")


def fired_calls(text: str, strategy: str, density: int, granularity: str = "region") -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, text, density, granularity)
        return _by_fn(engine.rewrite(docs, pattern, market, strategy).trace, "fn")

    return run


def grid(text: str, density: int, strategies: tuple[str, ...]) -> Query:
    """Measures of several strategies on one set of documents: ``strategy, measure, value``."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, text, density)
        initial, out, least = docs.calls.count(), None, None
        for strategy in strategies:
            done = engine.answer(docs, pattern, market, strategy)
            least = done.metrics["calls_fired"] if least is None else least
            one = metrics.measures(spark, done, initial, relevant=int(least)).select(F.lit(strategy).alias("strategy"), "measure", "value")
            out = one if out is None else out.unionByName(one)
        return out

    return run


def _guide(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls = Market(spark, sf_dir, 20).open_calls()
    return calls.groupBy("doc_id", "path", "fn").agg(F.count("*").alias("n"))


def guide_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _guide(spark, sf_dir).select(F.col("doc_id").alias("region"), "path", "fn", "n")


def guide_groups(kind: str) -> Query:
    """Calls by document and function with all their totals (``rollup`` or ``cube``)."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        found = _guide(spark, sf_dir)
        return getattr(found, kind)("doc_id", "fn").agg(F.sum("n").alias("calls")).select(F.col("doc_id").alias("region"), "fn", "calls")

    return run


def guide_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = _guide(spark, sf_dir)
    return found.groupBy("path", "fn").agg(F.sum("n").alias("calls")).orderBy(F.desc("calls"), "path", "fn").limit(5)


def guide_document(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The guide queried as a document: which functions stand at which element, at any depth."""
    nodes = guides.to_nodes(_guide(spark, sf_dir)).withColumn("ext_key", F.col("node_id")).filter("doc_id IS NOT NULL")
    return snapshot(nodes, parse("market//around![fetch_peers()]"), keys=True).select(F.col("doc_id").alias("region"), F.col("around").alias("path"))


def path_probe_candidates(typed: bool) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market = Market(spark, sf_dir, 20)
        q = flatten(parse(NESTED))
        elig = Eligibility(market.schema, q, "lenient", tuple(market.schema.outputs)).table if typed else None
        calls = market.open_calls().withColumn("node_id", F.lit(""))
        return _by_fn(guides.candidates(calls, path_probes(q, merge=False), elig), "fn")

    return run


def focused_round0(typed: bool) -> Query:
    """Calls that all focused probes of the nested query find before anything is fired."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, NESTED, 20)
        q = flatten(pattern)
        elig = Eligibility(market.schema, q, "lenient", tuple(market.schema.outputs)).table if typed else None
        return _by_fn(subtree.candidates(docs.nodes, q, elig))

    return run


def eligibility_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which pattern nodes each function that the documents call can supply, and how many open calls it has there."""
    q = flatten(parse(NESTED))
    calls = _by_fn(Market(spark, sf_dir, 20).open_calls(), "fn").filter("fn IS NOT NULL")
    elig = Eligibility(Market.schema, q, "lenient", tuple(r["fn"] for r in calls.select("fn").collect()))
    return elig.frame(spark).join(calls, "fn")


def _calls_at(spark: SparkSession, sf_dir: str, q: Flat) -> DataFrame:
    """``qnode, calls``: open calls of the documents at the position of each pattern node, if there are any."""
    calls = Market(spark, sf_dir, 20).open_calls().withColumn("node_id", F.lit(""))
    found = guides.candidates(calls, path_probes(q, merge=False)).groupBy("mask").agg(F.count("*").alias("n"))
    held = F.explode(F.array_compact(F.array(*[F.when(F.col("mask").bitwiseAND(F.lit(1 << i)) != 0, F.lit(i)) for i in range(1, len(q.nodes))])))
    return found.select(held.alias("qnode"), "n").groupBy("qnode").agg(F.sum("n").alias("calls"))


def influence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which nodes' probes may be changed by firing a node's calls, and how many of these the documents hold."""
    q = flatten(parse('market/account[grade="3"]/around/purchase'))
    calls = _calls_at(spark, sf_dir, q).withColumnRenamed("qnode", "source")
    return influence_edges(q, spark).join(calls, "source", "left").select("source", "target", F.coalesce("calls", F.lit(0)).alias("calls"))


def strata_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The order of the probes, and how many open calls of the documents stand where each looks."""
    q = flatten(parse('market/account[grade="3"]/around/purchase'))
    order = spark.createDataFrame([(n, i) for n, g in enumerate(strata(q)) for i in g], "stratum int, qnode int")
    return order.join(_calls_at(spark, sf_dir, q), "qnode", "left").select("stratum", "qnode", F.coalesce("calls", F.lit(0)).alias("calls"))


def matcher_query(text: str, *columns: str, density: int = 0, calls: bool = False) -> Query:
    """A pattern on the documents as they are (by default without any call): the matcher alone."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market, pattern, docs = _market(spark, sf_dir, text, density)
        found = snapshot(docs.nodes if calls else docs.data, pattern, keys=True, identified=market.identified)
        return found.select(F.col("doc_id").alias("region"), *columns)  # all its columns: rows stay distinct

    return run


def strategy_sets(kind: str) -> Query:
    """Set operations over the candidates of two strategies in the first round."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        market = Market(spark, sf_dir, 20)
        q = flatten(parse(ANY_DEPTH))
        extents = staged(guides.build(market.documents(frozenset()).calls), "extents")
        probes = path_probes(q)
        elig = Eligibility(market.schema, q, "lenient", tuple(market.schema.outputs)).table
        every, typed = (guides.candidates(extents, probes, e).select(F.col("doc_id").alias("region"), "node_id", "fn") for e in (None, elig))
        joined = {"diff": every.exceptAll(typed), "intersect": every.intersect(typed), "union": every.union(typed).distinct()}[kind]
        return joined.groupBy("region", "fn").agg(F.count("*").alias("calls"))

    return run


def trace_running(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Peers calls of the any-depth query, round by round: a call nested in n calls' results is fired in round n + 1."""
    market, pattern, docs = _market(spark, sf_dir, ANY_DEPTH, 35)
    return metrics.running_calls(engine.rewrite(docs, pattern, market, "guide_types").trace).withColumn("round", F.col("round").cast("int"))


def first_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    market, pattern, docs = _market(spark, sf_dir, ANY_DEPTH, 35)
    return metrics.first_per_position(engine.rewrite(docs, pattern, market, "guide_types").trace).select("path", "fn", F.col("first_round").cast("int").alias("first_round"))


def asof_latest(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each click of a user, the last purchase before it: versions of a call's result."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").cast("string").alias("call"), "ts", F.col("event_id").cast("string").alias("value"), "event_type")
    versions = events.filter("event_type = 'purchase'").groupBy("call", "ts").agg(F.max("value").alias("value"))
    return surface.latest(versions, events.filter("event_type = 'click'").select("call", "ts").distinct())


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events within an hour after each purchase of the same user: ``event_id, purchases``."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("user_id").alias("key"), F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)").alias("at"), "event_id", "event_type")
    spans = events.filter("event_type = 'purchase'").select("key", F.col("at").alias("low"), (F.col("at") + 3_600_000_000).alias("high"))
    return surface.during(spans, events.select("key", "at", "event_id"), 3_600_000_000).groupBy("event_id").agg(F.count("*").alias("purchases"))


def doc_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = records.corpus(spark, sf_dir, 35)
    pattern = parse('corpus/doc![lang="en"][quality="1"]')
    done = engine.answer(source.documents(), pattern, source, "typed", keys=True)
    return done.answer.select(F.col("doc").cast("long").alias("doc_id"))


def doc_label_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Label calls fired for the English documents' quality: those of other languages are irrelevant."""
    source = records.corpus(spark, sf_dir, 35)
    pattern = parse('corpus/doc![lang="en"][quality="1"]')
    done = engine.rewrite(source.documents(), pattern, source, "typed")
    return done.trace.groupBy(F.col("doc_id").alias("collection")).agg(F.count("*").alias("calls"))


def conv_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = records.conversations(spark, sf_dir, 35)
    pattern = parse('conversation//turn![role="assistant"]')
    done = engine.answer(source.documents(), pattern, source, "typed", keys=True)
    return done.answer.groupBy(F.col("doc_id").cast("long").alias("conv_id")).agg(F.count("*").alias("turns"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select(F.col("page_id").cast("string").alias("doc_id"), F.col("html").alias("body"))
    found = snapshot(markup.from_html(pages), parse("html/body//li/a!"), keys=True)
    return found.groupBy(F.col("doc_id").cast("long").alias("page_id")).agg(F.count("*").alias("links"))


def similar(spark: SparkSession, sf_dir: str) -> DataFrame:
    source = records.neighbours(spark, sf_dir, 3, 50)
    pattern = parse("items/item!/near/item!")
    done = engine.answer(source.documents(), pattern, source, "typed", keys=True)
    return done.answer.select(F.col("item").cast("long").alias("vec_id"), F.col("item_2").cast("long").alias("near"))


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet")


def tree_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = "SELECT doc_id AS region, count(*) AS accounts FROM tree_match('market/account!/grade/\"4\"') GROUP BY doc_id"
    market = Market(spark, sf_dir, 20, "nation")
    return surface.sql(spark, text.replace("account!", "account").replace('"4"', '"4"!'), market)


def core_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A query with an equality and an inequality on its variables: the core knows the first, the second is applied after."""
    pattern, rest = surface.core_of("market/account![grade/$g!]/around/purchase![priority/$p!]", {"g": ("=", "5"), "p": ("<", "3")})
    market = Market(spark, sf_dir, 20)
    done = engine.answer(market.documents(engine.projection(pattern, market.schema)), pattern, market, "typed")
    return done.answer.filter(rest).groupBy("p").agg(F.count("*").alias("n"))


_ALL = ("materialise_all", "topdown", "guide", "guide_types", "guide_focused", "guide_types_focused", "focused", "typed")

QUERIES: dict[str, Query] = {
    **{f"any_depth_answer_{s}": any_depth(s) for s in _ALL},
    **{f"nested_filter_answer_{s}": nested(s) for s in _ALL},
    **{f"sample_answer_{n}": sample(i) for n, i in (("nopush", None), ("inline", "inline"), ("side", "side"))},
    **{f"bytes_by_push_{n}": bytes_by_push(i) for n, i in (("nopush", None), ("inline", "inline"), ("side", "side"))},
    **{f"value_join_answer_{n}": value_join(s) for n, s in (("exact", "typed_exact"), ("relaxed", "typed"))},
    **{f"initial_calls_by_fn_f{f}": initial_calls(f) for f in DENSITIES},
    **{f"closure_calls_by_fn_f{f}": fired_calls(ANY_DEPTH, "materialise_all", f) for f in DENSITIES},
    **{f"any_depth_calls_guide_f{f}": fired_calls(ANY_DEPTH, "guide", f) for f in DENSITIES},
    **{f"any_depth_calls_types_f{f}": fired_calls(ANY_DEPTH, "guide_types", f) for f in DENSITIES},
    **{f"any_depth_calls_{s}_f35": fired_calls(ANY_DEPTH, s, 35) for s in ("guide_focused", "guide_types_focused", "speculative")},
    **{f"nested_filter_calls_{s}_f{f}": fired_calls(NESTED, s, f) for s in ("guide_types_focused", "typed") for f in DENSITIES},
    **{f"nested_filter_calls_{s}_f{f}": fired_calls(NESTED, s, f) for s in ("guide", "guide_types", "guide_focused") for f in (2, 35)},
    "nested_filter_calls_layered_f20": fired_calls(NESTED, "layered", 20, "account"),
    "nested_filter_measures_f35": grid(NESTED, 35, ("typed", "guide_types_focused", "guide_types", "guide_focused", "guide")),
    "guide_paths": guide_paths, "guide_rollup": guide_groups("rollup"), "guide_cube": guide_groups("cube"), "guide_topk": guide_topk, "guide_document": guide_document,
    "path_probe_candidates": path_probe_candidates(False), "type_filtered_candidates": path_probe_candidates(True),
    "focused_candidates_round0": focused_round0(False), "typed_candidates_round0": focused_round0(True),
    "eligibility_matrix": eligibility_matrix, "influence_edges": influence, "strata": strata_order,
    "matcher_child_step": matcher_query("market/account!", "account"),
    "matcher_desc_step": matcher_query("market//vendor!", "vendor"),
    "matcher_star": matcher_query("market/*/around/account!", "account"),
    "matcher_value": matcher_query('market/account![grade="5"]', "account"),
    "matcher_or": matcher_query('market/account![grade/("4"|"5")]', "account"),
    "matcher_call_test": matcher_query("market/account![grade/fetch_grade()]", "account", density=20, calls=True),
    **{f"set_{k}_candidates": strategy_sets(k) for k in ("diff", "intersect", "union")},
    "trace_running_calls": trace_running, "first_call_per_position": first_positions, "asof_latest_result": asof_latest, "interval_join_purchases": interval_join,
    "doc_quality_answer": doc_quality, "doc_missing_label_calls": doc_label_calls, "conv_turn_answer": conv_turns, "page_links_answer": page_links, "similar_neighbours": similar,
    "event_tumbling_calls": lambda spark, sf_dir: sessions.tumbling(_events(spark, sf_dir)), "event_sliding_calls": lambda spark, sf_dir: sessions.sliding(_events(spark, sf_dir)),
    "event_sessions_docs": lambda spark, sf_dir: sessions.sessions(_events(spark, sf_dir)),
    "tree_match_sql": tree_match, "core_query_answer": core_query,
}

#: Accounts with grade, nation and heap rank, and their peers.
_BASE = """acc AS (SELECT c_custkey AS k, c_name, n_name, n_regionkey AS rk, c_nationkey AS nk, c_mktsegment AS sg,
    1 + floor(greatest(least(c_acctbal, 9999.99), 0) / 2000)::BIGINT AS grade,
    row_number() OVER (PARTITION BY c_nationkey, c_mktsegment ORDER BY c_custkey) AS r
  FROM customer JOIN nation ON c_nationkey = n_nationkey),
peer AS (SELECT a.k AS k, b.k AS kid FROM acc a JOIN acc b ON a.nk = b.nk AND a.sg = b.sg AND b.r IN (2 * a.r, 2 * a.r + 1))"""
_SLOT = "((({k} * 7919 + {s} * 104729) % 9973) % 100 < {f})"
_TREE = f"""WITH RECURSIVE {_BASE},
t AS (SELECT rk, k, k::VARCHAR AS p, '/market' AS spot, 0 AS hidden FROM acc
  UNION ALL SELECT t.rk, peer.kid, t.p || '/' || peer.kid, t.spot || '/account/around', t.hidden + CASE WHEN {{slot}} THEN 1 ELSE 0 END FROM t JOIN peer ON peer.k = t.k),
acct AS (SELECT t.*, acc.grade, acc.c_name, acc.nk FROM t JOIN acc USING (k))"""


def _tree(density: int) -> str:
    return _TREE.format(slot=_SLOT.format(k="t.k", s=2, f=density))


def _calls(density: int, only_open: bool) -> str:
    parts = " UNION ALL ".join(
        f"SELECT rk, spot || '/account/{'grade' if s == 1 else 'around'}' AS path, '{fn}' AS fn FROM acct WHERE {_SLOT.format(k='k', s=s, f=density)}{' AND hidden = 0' if only_open else ''}"
        for s, fn in ((1, "fetch_grade"), (2, "fetch_peers"), (3, "fetch_purchases"), (4, "fetch_vendors")))
    return f"{_tree(density)}, calls AS ({parts})"


_ANY = f"{_tree(20)} SELECT rk::VARCHAR AS region, p AS account_path FROM acct"
_NESTED = f"""WITH {_BASE} SELECT a.rk::VARCHAR AS region, a.k::VARCHAR AS account_1, a.k || '/' || b.k AS account_2, a.k || '/' || b.k || '/' || c.k AS account_3
FROM acc a JOIN peer x ON x.k = a.k JOIN acc b ON b.k = x.kid JOIN peer y ON y.k = b.k JOIN acc c ON c.k = y.kid WHERE a.grade = 3 AND b.grade = 3 AND c.grade = 3"""
_SAMPLE = f"""WITH RECURSIVE {_BASE}, below AS (SELECT k AS top, k FROM acc UNION ALL SELECT below.top, peer.kid FROM below JOIN peer USING (k))
SELECT DISTINCT c_name AS who, o_orderkey::VARCHAR AS okey FROM below JOIN acc ON acc.k = below.top AND acc.grade = 5 JOIN orders ON o_custkey = below.k WHERE o_orderpriority LIKE '1%'"""
_FNS = "SELECT fn, count(*) AS calls FROM calls"
_GRADES = "len(string_split(path, '/account')) <= 4"
_PEERS = "len(string_split(path, '/account')) <= 3"


def _nested_calls(density: int, rooms: str, fires: str) -> str:
    """Calls that the focused probes of the nested query fire, stratum by stratum. ``rooms``: slots whose open call could supply an account
    below ``around``; ``fires``: those that are fired."""

    def slot(s: int, k: str) -> str:
        return _SLOT.format(k=k, s=s, f=density)

    fns = {2: "fetch_peers", 3: "fetch_purchases", 4: "fetch_vendors"}
    room = lambda k: "(" + " OR ".join(slot(int(s), k) for s in rooms.split(",")) + ")"
    fits = lambda t: f"({slot(1, t + '.k')} OR {t}.grade = 3)"
    third = "EXISTS (SELECT 1 FROM peer z JOIN acc d ON d.k = z.kid WHERE z.k = {k} AND NOT " + slot(2, "z.k") + f" AND {fits('d')})"
    second = f"({room('b.k')} OR {third.format(k='b.k')})"
    first = f"({room('a.k')} OR EXISTS (SELECT 1 FROM peer y JOIN acc b ON b.k = y.kid WHERE y.k = a.k AND NOT {slot(2, 'y.k')} AND {fits('b')} AND {second}))"
    two = "acc a JOIN peer x ON x.k = a.k JOIN acc b ON b.k = x.kid"
    parts = [f"SELECT 'fetch_grade' AS fn FROM acc a WHERE {slot(1, 'a.k')} AND {first}"]
    parts += [f"SELECT '{fns[int(s)]}' FROM acc a WHERE a.grade = 3 AND {slot(int(s), 'a.k')}" for s in fires.split(",")]
    parts.append(f"SELECT 'fetch_grade' FROM {two} WHERE a.grade = 3 AND {slot(1, 'b.k')} AND {second}")
    parts += [f"SELECT '{fns[int(s)]}' FROM {two} WHERE a.grade = 3 AND b.grade = 3 AND {slot(int(s), 'b.k')}" for s in fires.split(",")]
    parts.append(f"SELECT 'fetch_grade' FROM {two} JOIN peer y ON y.k = b.k JOIN acc c ON c.k = y.kid WHERE a.grade = 3 AND b.grade = 3 AND {slot(1, 'c.k')}")
    return f"WITH {_BASE}, calls AS ({' UNION ALL '.join(parts)}) {_FNS} GROUP BY fn"


def _round0(density: int, rooms: str, typed: bool) -> str:
    """Calls that the focused probes find before anything is fired: on the nodes that are there."""

    def slot(s: int, k: str) -> str:
        return _SLOT.format(k=k, s=s, f=density)

    fns = {2: "fetch_peers", 3: "fetch_purchases", 4: "fetch_vendors"}
    slots = [int(s) for s in rooms.split(",")]
    room = lambda k: "(" + " OR ".join(slot(s, k) for s in slots) + ")"
    fits = lambda t: f"({slot(1, t + '.k')} OR {t}.grade = 3)"
    near = lambda k: f"NOT {slot(2, k)}"
    third = f"EXISTS (SELECT 1 FROM peer z JOIN acc d ON d.k = z.kid WHERE z.k = b.k AND {near('z.k')} AND {fits('d')})"
    second = f"({room('b.k')} OR {third})"
    first = f"({room('a.k')} OR EXISTS (SELECT 1 FROM peer y JOIN acc b ON b.k = y.kid WHERE y.k = a.k AND {near('y.k')} AND {fits('b')} AND {second}))"
    two = f"acc a JOIN peer x ON x.k = a.k AND {near('x.k')} JOIN acc b ON b.k = x.kid"
    three = f"{two} JOIN peer y ON y.k = b.k AND {near('y.k')} JOIN acc c ON c.k = y.kid"
    parts = [f"SELECT 'fetch_grade' AS fn FROM acc a WHERE {slot(1, 'a.k')} AND {first}"]
    parts += [f"SELECT '{fns[s]}' FROM acc a WHERE {fits('a')} AND {slot(s, 'a.k')}" for s in slots]
    parts.append(f"SELECT 'fetch_grade' FROM {two} WHERE {fits('a')} AND {slot(1, 'b.k')} AND {second}")
    parts += [f"SELECT '{fns[s]}' FROM {two} WHERE {fits('a')} AND {fits('b')} AND {slot(s, 'b.k')}" for s in slots]
    parts.append(f"SELECT 'fetch_grade' FROM {three} WHERE {fits('a')} AND {fits('b')} AND {slot(1, 'c.k')}")
    return f"WITH {_BASE}, calls AS ({' UNION ALL '.join(parts)}) {_FNS} GROUP BY fn"


_NATION = f"""WITH {_BASE}, one AS (SELECT a.k, a.nk, a.grade FROM acc a), asked AS (SELECT * FROM one WHERE grade = 5),
found AS (SELECT asked.k, b.k AS near, b.grade FROM asked JOIN one b ON b.nk = asked.nk)"""
_COUNT = "(SELECT count(*) FROM asked)::BIGINT AS calls"
_PAIRS = "(SELECT count(DISTINCT (k, near)) FROM found WHERE grade = 5)::BIGINT AS answers"

#: Open calls at the position of a pattern node of ``market/account[grade="3"]/around/purchase``.
_AT = "CASE {i} WHEN 3 THEN (SELECT count(*) FROM calls WHERE path = '/market/account/grade') WHEN 5 THEN (SELECT count(*) FROM calls WHERE path = '/market/account/around') ELSE 0 END::BIGINT"

ORACLE_SQL: dict[str, str] = {
    **{f"any_depth_answer_{s}": _ANY for s in _ALL},
    **{f"nested_filter_answer_{s}": _NESTED for s in _ALL},
    **{f"sample_answer_{n}": _SAMPLE for n in ("nopush", "inline", "side")},
    "bytes_by_push_nopush": f"{_NATION} SELECT 'nopush' AS mode, {_COUNT}, (SELECT 5 * count(*) FROM found)::BIGINT AS nodes, {_PAIRS}",
    **{f"bytes_by_push_{n}": f"{_NATION} SELECT '{n}' AS mode, {_COUNT}, (SELECT count(*) FROM found WHERE grade = 5)::BIGINT AS nodes, {_PAIRS}" for n in ("inline", "side")},
    **{f"value_join_answer_{n}": f"""WITH {_BASE} SELECT rk::VARCHAR AS region, k::VARCHAR AS account, k || '/' || o_orderkey AS purchase FROM acc JOIN orders ON o_custkey = k
        WHERE o_orderpriority[1] = grade::VARCHAR""" for n in ("exact", "relaxed")},
    **{f"initial_calls_by_fn_f{f}": f"{_calls(f, True)} {_FNS} GROUP BY fn" for f in DENSITIES},
    **{f"{k}_f{f}": f"{_calls(f, False)} {_FNS} GROUP BY fn" for k in ("closure_calls_by_fn", "any_depth_calls_guide") for f in DENSITIES},
    **{f"any_depth_calls_types_f{f}": f"{_calls(f, False)} {_FNS} WHERE fn = 'fetch_peers' GROUP BY fn" for f in DENSITIES},
    "any_depth_calls_guide_focused_f35": f"{_calls(35, False)} {_FNS} GROUP BY fn",
    **{f"any_depth_calls_{s}_f35": f"{_calls(35, False)} {_FNS} WHERE fn = 'fetch_peers' GROUP BY fn" for s in ("guide_types_focused", "speculative")},
    **{f"nested_filter_calls_guide_f{f}": f"{_calls(f, False)} {_FNS} WHERE CASE WHEN fn = 'fetch_grade' THEN {_GRADES} ELSE {_PEERS} END GROUP BY fn" for f in (2, 35)},
    **{f"nested_filter_calls_guide_types_f{f}": f"{_calls(f, False)} {_FNS} WHERE fn = 'fetch_grade' AND {_GRADES} OR fn = 'fetch_peers' AND {_PEERS} GROUP BY fn" for f in (2, 35)},
    **{f"nested_filter_calls_guide_focused_f{f}": _nested_calls(f, "2,3,4", "2,3,4") for f in (2, 35)},
    **{f"nested_filter_calls_guide_types_focused_f{f}": _nested_calls(f, "2,3,4", "2") for f in DENSITIES},
    **{f"nested_filter_calls_typed_f{f}": _nested_calls(f, "2", "2") for f in DENSITIES},
    "nested_filter_calls_layered_f20": _nested_calls(20, "2", "2"),
    "guide_paths": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, path, fn, count(*) AS n FROM calls GROUP BY ALL",
    "guide_rollup": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, fn, count(*) AS calls FROM calls GROUP BY ROLLUP (rk, fn)",
    "guide_cube": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, fn, count(*) AS calls FROM calls GROUP BY CUBE (rk, fn)",
    "guide_topk": f"{_calls(20, True)} SELECT path, fn, count(*) AS calls FROM calls GROUP BY path, fn ORDER BY calls DESC, path, fn LIMIT 5",
    "guide_document": f"{_calls(20, True)} SELECT DISTINCT rk::VARCHAR AS region, ltrim(path, '/') AS path FROM calls WHERE fn = 'fetch_peers'",
    "path_probe_candidates": f"{_calls(20, True)} {_FNS} WHERE CASE WHEN fn = 'fetch_grade' THEN {_GRADES} ELSE {_PEERS} END GROUP BY fn",
    "type_filtered_candidates": f"{_calls(20, True)} {_FNS} WHERE fn = 'fetch_grade' AND {_GRADES} OR fn = 'fetch_peers' AND {_PEERS} GROUP BY fn",
    "focused_candidates_round0": _round0(20, "2,3,4", False), "typed_candidates_round0": _round0(20, "2", True),
    "eligibility_matrix": f"""{_calls(20, True)}, v(fn, qnode) AS (VALUES ('fetch_grade', 3), ('fetch_grade', 7), ('fetch_grade', 11), ('fetch_peers', 1), ('fetch_peers', 5), ('fetch_peers', 9))
SELECT fn, qnode::INT AS qnode, count(*) AS calls FROM v JOIN calls USING (fn) GROUP BY fn, qnode""",
    "influence_edges": f"""{_calls(20, True)}, v(s, t) AS (VALUES (1, 1), (1, 2), (1, 3), (1, 4), (1, 5), (2, 2), (2, 3), (2, 4), (2, 5), (3, 3), (4, 2), (4, 3), (4, 4), (4, 5), (5, 5))
SELECT s::INT AS source, t::INT AS target, {_AT.format(i='s')} AS calls FROM v""",
    "strata": f"""{_calls(20, True)}, v(n, i) AS (VALUES (0, 1), (1, 2), (1, 4), (2, 3), (3, 5))
SELECT n::INT AS stratum, i::INT AS qnode, {_AT.format(i='i')} AS calls FROM v""",
    "matcher_child_step": f"WITH {_BASE} SELECT rk::VARCHAR AS region, k::VARCHAR AS account FROM acc",
    "matcher_desc_step": f"{_tree(0)} SELECT rk::VARCHAR AS region, p || '/' || s_suppkey AS vendor FROM acct JOIN supplier ON s_nationkey = nk",
    "matcher_star": f"WITH {_BASE} SELECT rk::VARCHAR AS region, peer.k || '/' || kid AS account FROM acc JOIN peer USING (k)",
    "matcher_value": f"WITH {_BASE} SELECT rk::VARCHAR AS region, k::VARCHAR AS account FROM acc WHERE grade = 5",
    "matcher_or": f"WITH {_BASE} SELECT rk::VARCHAR AS region, k::VARCHAR AS account FROM acc WHERE grade IN (4, 5)",
    "matcher_call_test": f"WITH {_BASE} SELECT rk::VARCHAR AS region, k::VARCHAR AS account FROM acc WHERE {_SLOT.format(k='k', s=1, f=20)}",
    "set_diff_candidates": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, fn, count(*) AS calls FROM calls WHERE fn <> 'fetch_peers' GROUP BY ALL",
    "set_intersect_candidates": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, fn, count(*) AS calls FROM calls WHERE fn = 'fetch_peers' GROUP BY ALL",
    "set_union_candidates": f"{_calls(20, True)} SELECT rk::VARCHAR AS region, fn, count(*) AS calls FROM calls GROUP BY ALL",
    "trace_running_calls": f"""{_tree(35)}, r AS (SELECT hidden + 1 AS round, count(*) AS calls FROM acct WHERE {_SLOT.format(k='k', s=2, f=35)} GROUP BY 1)
SELECT round::INT AS round, calls, (sum(calls) OVER (ORDER BY round))::BIGINT AS running, calls - coalesce(lag(calls) OVER (ORDER BY round), 0) AS change FROM r""",
    "first_call_per_position": f"""{_tree(35)} SELECT spot || '/account/around' AS path, 'fetch_peers' AS fn, min(hidden + 1)::INT AS first_round FROM acct
WHERE {_SLOT.format(k='k', s=2, f=35)} GROUP BY 1""",
    "asof_latest_result": """WITH v AS (SELECT user_id::VARCHAR AS call, ts, max(event_id::VARCHAR) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL),
a AS (SELECT DISTINCT user_id::VARCHAR AS call, ts FROM events WHERE event_type = 'click') SELECT a.call, a.ts, v.value FROM a ASOF LEFT JOIN v ON a.call = v.call AND a.ts >= v.ts""",
    "interval_join_purchases": """SELECT e.event_id, count(*) AS purchases FROM events e JOIN events p ON p.event_type = 'purchase' AND p.user_id = e.user_id AND e.ts BETWEEN p.ts AND p.ts + INTERVAL 1 HOUR
GROUP BY e.event_id""",
    "doc_quality_answer": "SELECT DISTINCT d.doc_id FROM documents d JOIN labels l USING (doc_id) WHERE d.lang = 'en' AND l.quality = 1",
    "doc_missing_label_calls": f"""SELECT 'en/' || coalesce(source, '?') AS collection, count(*) AS calls FROM documents d LEFT JOIN (SELECT doc_id, max(quality) AS q FROM labels GROUP BY doc_id) l USING (doc_id)
WHERE lang = 'en' AND (q IS NULL OR {_SLOT.format(k='doc_id', s=1, f=35)}) GROUP BY 1""",
    "conv_turn_answer": "SELECT conv_id, count(DISTINCT turn) AS turns FROM conversations WHERE role = 'assistant' GROUP BY conv_id",
    "page_links_answer": """SELECT page_id, len(regexp_extract_all(html, '<li[^>]*>\\s*<a[ >]')) AS links FROM pages WHERE len(regexp_extract_all(html, '<li[^>]*>\\s*<a[ >]')) > 0""",
    "similar_neighbours": """WITH p AS (SELECT a.vec_id, b.vec_id AS near, list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS s FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id AND a.vec_id % 50 = 0)
SELECT vec_id, near FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY s DESC, near) AS r FROM p) WHERE r <= 3""",
    "event_tumbling_calls": "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS calls FROM events GROUP BY ALL",
    "event_sliding_calls": "SELECT w AS start, count(*) AS calls FROM (SELECT unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS w FROM events) GROUP BY w",
    "event_sessions_docs": """WITH g AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS cut FROM events),
s AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS finish, count(*) AS events FROM s GROUP BY user_id, n""",
    "tree_match_sql": f"WITH {_BASE} SELECT nk::VARCHAR AS region, 1::BIGINT AS accounts FROM acc WHERE grade = 4 GROUP BY nk",
    "core_query_answer": f"""WITH {_BASE} SELECT p, count(*) AS n FROM (SELECT DISTINCT rk, o_orderpriority[1] AS p FROM acc JOIN orders ON o_custkey = k WHERE grade = 5 AND o_orderpriority[1] < '3') GROUP BY p""",
}
