"""Documents of records from any table: ``root/item{field}``; a field's value, a whole item, or an item's neighbours may be a call."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import COLUMNS, IntensionalDocs
from ..plans import schema as signatures
from ..storage import staged

ASKED = 64  # items whose scores a task holds at a time


def _none():
    return F.lit(None).cast("string")


@dataclass
class Service:
    """``rows``: ``key`` and the columns that a call with this key returns; no row, no result. ``gives``: "value" (a column ``value``) or
    "item" (the fields of whole items, in order of the key)."""

    rows: DataFrame
    gives: str = "value"


class Records:
    """A table as documents: ``rows(doc_id, key, <fields>)``; ``hidden``: for a field, or for "" (the whole item), the condition under which
    a call stands in its place and the function's name."""

    def __init__(self, rows: DataFrame, root: str, item: str, fields: list[str], services: dict[str, Service], hidden: dict[str, tuple[Column, str]], rules: str, asks: Column | None = None):
        """``asks``: what a call passes to its service, the item's key if not given."""
        self.asks = F.col("key") if asks is None else asks
        self.rows, self.root, self.item, self.fields, self.services, self.hidden = rows, root, item, fields, services, hidden
        self.schema = signatures.parse(rules)
        self.capability: dict[str, str] = {}

    @staticmethod
    def _node(node_id: Column, above: list[Column], names: list[Column], kind: str, label: Column, tag: Column, order: Column, key: Column | None = None, when: Column | None = None) -> Column:
        anc = F.concat(F.col("anc"), F.array(*above)) if above else F.col("anc")
        path = F.concat(F.col("path"), F.array(*names)) if names else F.col("path")
        made = F.struct(node_id.alias("node_id"), (above[-1] if above else F.element_at("anc", -1)).alias("parent_id"), anc.alias("anc"), path.alias("path"), F.size(path).alias("depth"),
                        F.concat("ord", order).alias("ord"), F.lit(kind).alias("kind"), label.alias("label"), tag.alias("tag"), (_none() if key is None else key.cast("string")).alias("key"))
        return made if when is None else F.when(when, made)

    def _items(self, spots: DataFrame, labels: frozenset[str] | None, open_calls: bool) -> DataFrame:
        """Nodes of items below spots ``(doc_id, anc, path, ord, n, key, <fields>, produced_by, call_chain, round)``; ``n``: the place among siblings."""
        here = F.concat(F.element_at("anc", -1), F.lit("/"), F.col("n").cast("string"))
        at, key = F.array(F.col("n").cast("bigint")), F.col("key").cast("string")
        away = self.hidden[""][0] if open_calls and "" in self.hidden else F.lit(False)
        items = [self._node(here, [], [], "elem", F.lit(self.item), F.lit(self.item), at, when=~away)]
        if open_calls and "" in self.hidden:
            items.append(self._node(F.concat(here, F.lit("@")), [], [], "call", F.lit(self.hidden[""][1]), F.lit(self.root), at, self.asks, when=away))
        for k, field in enumerate(self.fields):
            if labels is not None and field not in labels and field not in self.hidden:
                continue
            place = F.concat(at, F.array(F.lit(k).cast("bigint")))
            holder = F.concat(here, F.lit("." + field))
            test, fn = self.hidden.get(field, (F.lit(False), "")) if open_calls else (F.lit(False), "")
            items.append(self._node(holder, [here], [F.lit(self.item)], "elem", F.lit(field), F.lit(field), place, when=~away))
            inner = F.concat(place, F.array(F.lit(0).cast("bigint")))
            value = F.col(field).cast("string")
            items.append(self._node(F.concat(holder, F.lit(".t")), [here, holder], [F.lit(self.item), F.lit(field)], "text", value, F.lit(field), inner, when=~away & ~test & value.isNotNull()))
            if fn:
                items.append(self._node(F.concat(holder, F.lit("@")), [here, holder], [F.lit(self.item), F.lit(field)], "call", F.lit(fn), F.lit(field), inner, self.asks, when=~away & test))
        flat = spots.select("doc_id", "produced_by", "call_chain", "round", key.alias("ext_key"), F.explode(F.array_compact(F.array(*items))).alias("x"))
        given = {"doc_id": F.col("doc_id"), "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": F.col("produced_by"), "call_chain": F.col("call_chain"), "round": F.col("round"), "ext_key": F.col("ext_key")}
        return flat.select(*[given.get(c, F.col(f"x.{c}")).alias(c) for c in COLUMNS])

    def documents(self, labels: frozenset[str] | None = None) -> IntensionalDocs:
        empty, numbers = F.array().cast("array<string>"), F.array().cast("array<bigint>")
        given = {"node_id": F.lit("r"), "parent_id": _none(), "anc": empty, "path": empty, "depth": F.lit(0), "ord": numbers, "kind": F.lit("elem"), "label": F.lit(self.root), "tag": F.lit(self.root), "key": _none(),
                 "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": _none(), "call_chain": empty, "round": F.lit(0), "ext_key": _none()}
        root = self.rows.select("doc_id").distinct().select(*[F.col(c) if c == "doc_id" else given[c].alias(c) for c in COLUMNS])
        spots = self.rows.select("*", F.array(F.lit("r")).alias("anc"), F.array(F.lit(self.root)).alias("path"), numbers.alias("ord"), F.col("key").alias("n"), _none().alias("produced_by"), empty.alias("call_chain"), F.lit(0).alias("round"))
        made = staged(root.unionByName(self._items(spots, labels, True)), "records")
        return IntensionalDocs([made.filter("kind <> 'call'")], made.filter("kind = 'call'"), labels)

    def invoke(self, calls: DataFrame, number: int, labels: frozenset[str] | None = None) -> DataFrame:
        out = []
        for fn, service in self.services.items():
            spots = calls.filter(F.col("label") == fn).select(
                "doc_id", "anc", "path", F.expr("slice(ord, 1, size(ord) - 1)").alias("ord"), F.element_at("ord", -1).alias("n"), F.col("node_id").alias("produced_by"),
                F.concat("call_chain", F.array("node_id")).alias("call_chain"), F.lit(number).alias("round"), F.col("key").alias("asked"))
            joined = spots.join(service.rows.withColumnRenamed("key", "asked_key"), F.col("asked") == F.col("asked_key").cast("string"))
            if service.gives == "value":
                node = self._node(F.concat("produced_by", F.lit(".t")), [], [], "text", F.col("value").cast("string"), F.element_at("path", -1), F.array(F.col("n")))
                flat = joined.select("doc_id", "produced_by", "call_chain", "round", F.col("asked").alias("ext_key"), node.alias("x"))
                given = {"mode": F.lit("lazy"), "role": F.lit("data")}
                out.append(flat.select(*[F.col(c) if c in flat.columns else given[c].alias(c) if c in given else F.col(f"x.{c}").alias(c) for c in COLUMNS]))
            else:
                whole = joined.withColumn("key", F.coalesce("item_key", "asked")) if "item_key" in joined.columns else joined.withColumn("key", F.col("asked"))
                whole = whole.withColumn("n", F.col("place")) if "place" in joined.columns else whole
                out.append(self._items(whole, labels, False))
        return reduce(DataFrame.unionByName, out)


def slot(key: Column, n: int, density: int) -> Column:
    return F.pmod(F.pmod(key * 7919 + n * 104729, F.lit(9973)), F.lit(100)) < density


def corpus(spark, sf_dir: str, density: int) -> Records:
    """One document for each language and source; a document's quality is a call where the label is hidden or unknown."""
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    marked = labels.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    rows = docs.select(F.concat_ws("/", F.coalesce("lang", F.lit("?")), F.coalesce("source", F.lit("?"))).alias("doc_id"), F.col("doc_id").alias("key"), "lang", "source").join(marked.withColumnRenamed("doc_id", "key"), "key", "left")
    hidden = F.col("quality").isNull() | slot(F.col("key"), 1, density)
    service = Service(marked.select(F.col("doc_id").alias("key"), F.col("quality").alias("value")))
    rules = "corpus = doc*\ndoc = lang . source . quality\nlang = data\nsource = data\nquality = data | fetch_label\nfetch_label : data -> data"
    return Records(rows, "corpus", "doc", ["lang", "source", "quality"], {"fetch_label": service}, {"quality": (hidden, "fetch_label")}, rules)


def conversations(spark, sf_dir: str, density: int) -> Records:
    """One document a conversation; odd turns are calls under the slot rule."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("string").alias("doc_id"), F.col("conv_id"), F.col("turn").cast("bigint").alias("turn"), "role", "text")
    rows = turns.withColumn("key", F.col("turn"))
    service = Service(turns.select(F.concat_ws(":", "conv_id", "turn").alias("key"), F.col("turn").alias("item_key"), F.col("turn").alias("place"), "role", "text"), "item")
    hidden = (F.pmod("turn", F.lit(2)) == 1) & slot(F.col("conv_id"), 1, density)
    rules = "conversation = (turn | fetch_turn)*\nturn = role . text\nrole = data\ntext = data\nfetch_turn : data -> turn*"
    return Records(rows, "conversation", "turn", ["role", "text"], {"fetch_turn": service}, {"": (hidden, "fetch_turn")}, rules, F.concat_ws(":", "doc_id", "key"))


def neighbours(spark, sf_dir: str, k: int, every: int) -> Records:
    """Items of one document; the field ``near`` of every ``every``-th item is a call that returns its ``k`` nearest by dot product. The
    items asked about go to all vectors in blocks of rows, each of which keeps its ``k`` best."""
    import numpy as np
    import pandas as pd

    vectors = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").cast("bigint").alias("key"), "embedding", "label")
    asked = vectors.filter(F.pmod("key", F.lit(every)) == 0)

    def best(query, rows: pd.DataFrame, whole: pd.DataFrame) -> pd.DataFrame:
        a, b = (np.stack(x["embedding"].to_list()).astype(float) if len(x) else np.zeros((0, 1)) for x in (rows, whole))
        keys, labels, own = (x.to_numpy() for x in (whole["key"], whole["label"], rows["key"]))
        by_key = np.argsort(keys, kind="stable")
        first, last = (np.searchsorted(keys[by_key], own, side) for side in ("left", "right"))
        slack = 1e-12 * np.linalg.norm(a, axis=1) * (np.linalg.norm(b, axis=1).max() if len(b) else 0)
        picked, scored = [np.zeros(0, np.int64)], [np.zeros(0)]
        asked_for = np.zeros(len(own), np.int64)
        for at in range(0, len(own) if len(keys) else 0, ASKED):
            for i, line in enumerate(a[at:at + ASKED] @ b.T, at):
                line[by_key[first[i]:last[i]]] = -np.inf  # nothing is near itself
                least = np.partition(line, -k)[-k] if k < len(line) else -np.inf
                near = np.flatnonzero(~(line < least - slack[i]))  # with all that may tie for the last place
                near = near[keys[near] != own[i]]
                score = (b[near] * a[i]).cumsum(axis=1)[:, -1]  # summed one way wherever a row stands, so that copies tie
                best_of = np.lexsort((keys[near], -score))[:k]
                near = near[best_of]
                picked.append(near)
                scored.append(score[best_of])
                asked_for[i] = len(near)
        found = np.concatenate(picked)
        return pd.DataFrame({"key": np.repeat(own, asked_for), "item_key": keys[found], "score": np.concatenate(scored), "label": labels[found]})

    parts = max(1, -(-vectors.count() // (1 << 16)))
    left = asked.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    right = vectors.withColumn("part", F.pmod(F.xxhash64("key"), F.lit(parts)).cast("int"))
    found = left.groupBy("part").cogroup(right.groupBy("part")).applyInPandas(best, "key long, item_key long, score double, label int")
    ranked = found.withColumn("place", F.expr("row_number() OVER (PARTITION BY key ORDER BY score DESC, item_key)")).filter(F.col("place") <= k)
    rows = vectors.select(F.lit("all").alias("doc_id"), "key", "label", F.lit(None).cast("string").alias("near"))
    rules = "items = item*\nitem = label . near\nlabel = data\nnear = item* | fetch_similar\nfetch_similar : data -> item*"
    service = Service(staged(ranked.select("key", "item_key", "place", "label", F.lit(None).cast("string").alias("near")), "similar"), "item")
    return Records(rows, "items", "item", ["label", "near"], {"fetch_similar": service}, {"near": (F.pmod("key", F.lit(every)) == 0, "fetch_similar")}, rules)
