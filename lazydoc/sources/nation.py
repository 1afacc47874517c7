"""Documents whose accounts each list all accounts of their nation by a call: the service is a query over the same accounts, so what its
calls return grows with the square of their number."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import COLUMNS, IntensionalDocs
from ..plans import schema as signatures
from ..plans.pattern import P
from ..storage import staged
from .market import accounts_info

def _none():
    return F.lit(None).cast("string")


class NationMarket:
    """``market/account(grade, around)``; ``around`` holds the call ``fetch_peers_all``, which returns the nation's accounts with their grades."""

    schema = signatures.parse("""
market = account*
account = id . grade . around
id = data
grade = data
around = near* | fetch_peers_all
near = id . grade
fetch_peers_all : data -> near*
""")
    capability = {"fetch_peers_all": "full"}
    #: Functions whose results depend on the call's key alone: all accounts of a nation get the same ones.
    by_key = frozenset({"fetch_peers_all"})
    QUERY = 'market/account[id/$one! and grade="5"]/around/near[grade="5"]/id/$two!'

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark = spark
        self.info = staged(accounts_info(spark, sf_dir).select(F.col("c_custkey").cast("string").alias("id"), "grade", F.col("c_nationkey").alias("nation"), F.col("n_regionkey").cast("string").alias("region")), "nation-accounts")

    @staticmethod
    def _valued(top, above: list, names: list, fields: tuple[str, ...], order) -> list:
        out = []
        for n, f in enumerate(fields):
            holder = F.concat(top, F.lit("." + f))
            out.append(NationMarket._node(holder, [*above, top], names, "elem", F.lit(f), f, F.concat(order, F.array(F.lit(n).cast("bigint")))))
            out.append(NationMarket._node(F.concat(holder, F.lit(".t")), [*above, top, holder], [*names, f], "text", F.col(f), f, F.concat(order, F.array(F.lit(n).cast("bigint"), F.lit(0).cast("bigint")))))
        return out

    @staticmethod
    def _node(node_id, above: list, names: list, kind: str, label, tag: str, order, key=None):
        anc = F.array(*above)
        return F.struct(node_id.alias("node_id"), above[-1].alias("parent_id"), anc.alias("anc"), F.array(*map(F.lit, names)).alias("path"), F.lit(len(names)).alias("depth"), order.alias("ord"),
                        F.lit(kind).alias("kind"), label.alias("label"), F.lit(tag).alias("tag"), (_none() if key is None else key.cast("string")).alias("key"))

    @staticmethod
    def _rows(spots: DataFrame, items: list, made_by=None, number: int = 0) -> DataFrame:
        flat = spots.select("region", F.explode(F.array(*items)).alias("x"), (_none() if made_by is None else made_by).alias("made_by"))
        given = {"doc_id": F.col("region"), "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": F.col("made_by"), "call_chain": F.array_compact(F.array("made_by")), "round": F.lit(number), "ext_key": _none()}
        return flat.select(*[given.get(c, F.col(f"x.{c}")).alias(c) for c in COLUMNS])

    def documents(self, labels=None) -> IntensionalDocs:
        root = F.concat(F.lit("r"), "region")
        top, place = F.concat(root, F.lit("/"), "id"), F.array(F.col("id").cast("bigint"))
        around = F.concat(top, F.lit(".a"))
        at = F.concat(place, F.array(F.lit(2).cast("bigint")))
        items = [self._node(top, [root], ["market"], "elem", F.lit("account"), "account", place), *self._valued(top, [root], ["market", "account"], ("id", "grade"), place),
                 self._node(around, [root, top], ["market", "account"], "elem", F.lit("around"), "around", at),
                 self._node(F.concat(around, F.lit("@")), [root, top, around], ["market", "account", "around"], "call", F.lit("fetch_peers_all"), "around", F.concat(at, F.array(F.lit(0).cast("bigint"))), F.col("nation"))]
        empty = F.array().cast("array<string>")
        given = {"doc_id": F.col("region"), "node_id": F.concat(F.lit("r"), "region"), "parent_id": _none(), "anc": empty, "path": empty, "depth": F.lit(0), "ord": F.array().cast("array<bigint>"), "kind": F.lit("elem"), "label": F.lit("market"),
                 "tag": F.lit("market"), "key": _none(), "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": _none(), "call_chain": empty, "round": F.lit(0), "ext_key": _none()}
        roots = self.info.select("region").distinct().select(*[given[c].alias(c) for c in COLUMNS])
        made = staged(roots.unionByName(self._rows(self.info, items)), "nation-nodes")
        return IntensionalDocs([made.filter("kind <> 'call'")], made.filter("kind = 'call'"), labels)

    def invoke(self, calls: DataFrame, number: int, labels=None) -> DataFrame:
        spots = calls.select(F.col("doc_id").alias("region"), F.col("node_id").alias("call"), "anc", F.col("key").cast("int").alias("nation"), "ord").join(self.info.select("id", "grade", "nation"), "nation")
        top, order = F.concat(F.element_at("anc", -1), F.lit("/"), "id"), F.concat("ord", F.array(F.col("id").cast("bigint")))
        above = [F.col("anc")[k] for k in range(3)]
        names = ["market", "account", "around"]
        items = [self._node(top, above, names, "elem", F.lit("near"), "near", order), *self._valued(top, above, [*names, "near"], ("id", "grade"), order)]
        return self._rows(spots, items, F.col("call"), number=number)

    def invoke_pushed(self, calls: DataFrame, subquery: P) -> DataFrame:
        spots = calls.select("doc_id", F.col("node_id").alias("call_id"), "parent_id", "anc", F.col("key").cast("int").alias("nation"))
        rows, outs = self.info, []
        for part in subquery.children:
            for test in part.children:
                if test.value and test.label is not None:
                    rows = rows.filter(F.col(part.label) == test.label)
                elif test.out:
                    outs.append(F.col(part.label).alias(test.out))
        return spots.join(rows.select("nation", *outs), "nation").drop("nation")
