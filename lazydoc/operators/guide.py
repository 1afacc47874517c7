"""The call guide: the distinct paths that lead to calls, and the calls at each.

The summary (path, function, number of calls) is small, as documents of one kind share their paths: the driver holds it and keeps it up
to date by what each round removes and adds. The extents are the rows of the calls, which a path finds by equality; they are never
gathered into one row.
"""

from __future__ import annotations

from collections import Counter
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.pattern import Flat
from ..plans.probes import Probe
from .subtree import top

#: Paths beyond this number are matched on the rows instead of the driver.
MAX_PATHS = 1 << 17


def spot():
    return F.concat(F.lit("/"), F.array_join("path", "/")).alias("path")


def build(calls: DataFrame) -> DataFrame:
    """Extents: ``doc_id, path, fn, node_id``, a row a call, in one pass."""
    return calls.select("doc_id", spot(), F.col("label").alias("fn"), "node_id")


def positions(calls: DataFrame) -> DataFrame:
    """``doc_id, path, fn, n``: partial aggregation keeps what is shuffled as small as the guide."""
    return calls.groupBy("doc_id", spot(), F.col("label").alias("fn")).agg(F.count("*").alias("n"))


def _mask(probes: list[Probe], elig: dict[str, int] | None, path: str = "path"):
    terms = []
    for p in probes:
        found = F.col(path).rlike(p.position)
        if elig is not None:
            able = [fn for fn, m in elig.items() if m >> p.target & 1]
            found = found & (F.col("fn").isin(*able) | ~F.col("fn").isin(*elig) if elig else F.lit(True))
        terms.append(F.when(found, F.lit(1 << p.target)).otherwise(F.lit(0)))
    return reduce(lambda a, b: a.bitwiseOR(b), terms, F.lit(0).cast("bigint")).cast("bigint")


def candidates(extents: DataFrame, probes: list[Probe], elig: dict[str, int] | None = None) -> DataFrame:
    """Calls that path probes find, by their paths alone; with ``elig`` only functions that can give the
    probed node. ``doc_id, node_id, fn, mask``."""
    return extents.withColumn("mask", _mask(probes, elig)).filter("mask <> 0").select("doc_id", "node_id", "fn", "mask")


def marked(calls: DataFrame, probes: list[Probe], elig: dict[str, int] | None = None) -> DataFrame:
    """The calls themselves, each with the mask of the path probes that find it (0: none)."""
    spots = calls.withColumn("fn", F.col("label")).withColumn("spot", spot())
    return spots.withColumn("mask", _mask(probes, elig, "spot")).drop("fn", "spot")


def apply_delta(extents: DataFrame, removed: DataFrame, added: DataFrame) -> DataFrame:
    """The extents after calls ``removed`` (doc_id, node_id) went and the call rows ``added`` came; equals a rebuild."""
    kept = extents.join(removed.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_anti")
    return kept.select("doc_id", "path", "fn", "node_id").unionByName(build(added))


class Guide:
    """The summary of the open calls of a rewriting, on the driver."""

    def __init__(self, calls: DataFrame):
        rows = calls.groupBy(spot(), F.col("label").alias("fn")).agg(F.count("*").alias("n")).limit(MAX_PATHS + 1).collect()
        self.whole = len(rows) <= MAX_PATHS
        self.n: Counter[tuple[str, str]] = Counter({(r["path"], r["fn"]): r["n"] for r in rows})

    def apply(self, removed: list[tuple[str, str, int]], added: list[tuple[str, str, int]]) -> None:
        """Numbers (negative for what went) by path and function, of one round."""
        for path, fn, n in (*removed, *added):
            self.n[path, fn] += n
        self.n = +self.n
        self.whole = self.whole and len(self.n) <= MAX_PATHS

    def candidates(self, calls: DataFrame, probes: list[Probe], elig: dict[str, int] | None) -> DataFrame:
        """As the function of that name: paths are matched on the summary, and calls found by equal path and function."""
        if not self.whole:
            return candidates(build(calls), probes, elig)
        return build(calls).join(F.broadcast(self._hit(calls, probes, elig)), ["path", "fn"]).select("doc_id", "node_id", "fn", "mask")  # MAX_PATHS rows at most

    def _hit(self, calls: DataFrame, probes: list[Probe], elig: dict[str, int] | None) -> DataFrame:
        summary = calls.sparkSession.createDataFrame([(p, f) for p, f in self.n], "path string, fn string")
        return summary.withColumn("mask", _mask(probes, elig)).filter("mask <> 0")

    def marked(self, calls: DataFrame, probes: list[Probe], elig: dict[str, int] | None) -> DataFrame:
        """As the function of that name, by the summary."""
        if not self.whole:
            return marked(calls, probes, elig)
        hit = self._hit(calls, probes, elig).withColumnsRenamed({"path": "spot", "fn": "label"})
        spots = calls.withColumn("spot", spot())
        return spots.join(F.broadcast(hit), ["spot", "label"], "left").select(*calls.columns, F.coalesce("mask", F.lit(0)).alias("mask"))  # MAX_PATHS rows at most


def around(nodes: DataFrame, calls: DataFrame, found: DataFrame) -> DataFrame:
    """Nodes of the top-level subtrees that hold candidates (doc_id, node_id): all that a probe's conditions can be about."""
    tops = calls.join(found.select("doc_id", "node_id"), ["doc_id", "node_id"], "left_semi").select("doc_id", top().alias("top")).distinct()
    return nodes.withColumn("top", top()).join(tops, ["doc_id", "top"], "left_semi").drop("top")


def residual(nodes: DataFrame, calls: DataFrame, found: DataFrame, q: Flat, elig: dict[str, int] | None) -> DataFrame:
    """Of the guide's candidates, those whose probes' conditions hold too: ``doc_id, node_id, label, mask``."""
    from . import subtree

    near = around(nodes, calls, found) if len(q.kids[0]) == 1 else nodes.join(found.select("doc_id").distinct(), "doc_id", "left_semi")
    placed = found.groupBy("doc_id", "node_id").agg(F.bit_or("mask").alias("placed"))
    both = subtree.candidates(near, q, elig).join(placed, ["doc_id", "node_id"])
    return both.withColumn("mask", F.col("mask").bitwiseAND(F.col("placed"))).filter("mask <> 0").select("doc_id", "node_id", "label", "mask")


def to_nodes(summary: DataFrame) -> DataFrame:
    """The guide (``doc_id, path, fn``) as a document of its own: one element for each distinct path prefix, calls as leaves."""
    steps = summary.select("doc_id", F.split(F.expr("substring(path, 2)"), "/").alias("parts"), "fn").distinct()
    prefix = F.explode(F.transform(F.sequence(F.lit(1), F.size("parts")), lambda k: F.slice("parts", 1, k)))
    spots = steps.select("doc_id", prefix.alias("parts")).distinct()
    name = lambda c: F.array_join(c, "/")
    above = F.slice("parts", F.lit(1), F.size("parts") - 1)
    ids = lambda c, n: F.transform(F.sequence(F.lit(1), n), lambda k: name(F.slice(c, 1, k)))
    none = F.array().cast("array<string>")
    elems = spots.select("doc_id", name("parts").alias("node_id"), F.when(F.size("parts") > 1, name(above)).alias("parent_id"), F.when(F.size("parts") > 1, ids("parts", F.size("parts") - 1)).otherwise(none).alias("anc"),
                         above.alias("path"), F.lit("elem").alias("kind"), F.element_at("parts", -1).alias("label"))
    calls = steps.select("doc_id", F.concat_ws("/", name("parts"), F.concat(F.lit("@"), "fn")).alias("node_id"), name("parts").alias("parent_id"), ids("parts", F.size("parts")).alias("anc"),
                         F.col("parts").alias("path"), F.lit("call").alias("kind"), F.col("fn").alias("label"))
    return elems.unionByName(calls).withColumn("depth", F.size("path"))
