"""Market documents: accounts of a region with their grade, peers, purchases and vendors, each inline or left as a call.

What is written is a row an account instance; its nodes are a view of that, one branch a kind of node. A branch's kind, label and tag are
constants, so a reader that names a label computes only that label's rows, and of these only the columns that it reads.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import COLUMNS, NODES, IntensionalDocs, View, frames
from ..plans import schema as signatures
from ..plans.pattern import P
from ..storage import staged

SIGNATURES = """
market = account*
account = name . nation . grade . around
name = data
nation = data
grade = data | fetch_grade
around = (account* | fetch_peers) . (purchase* | fetch_purchases) . (vendor* | fetch_vendors)
purchase = okey . priority
okey = data
priority = data
vendor = name . nation
fetch_grade : data -> data
fetch_peers : data -> account*
fetch_purchases : data -> purchase*
fetch_vendors : data -> vendor*
"""
SLOTS = {1: "fetch_grade", 2: "fetch_peers", 3: "fetch_purchases", 4: "fetch_vendors"}
INFO = "c_custkey c_name n_name c_nationkey c_mktsegment n_regionkey grade kids".split()


def is_call(slot: int, density: int) -> Column:
    return F.pmod(F.pmod(F.col("c_custkey") * 7919 + slot * 104729, F.lit(9973)), F.lit(100)) < density


#: Keys of customers whose order one task settles.
RANGE = 1 << 18
#: Account instances whose nodes one task builds.
SHARE = 1 << 12


def ranked(rows: DataFrame, group: list[str], key: str, width: int = RANGE) -> DataFrame:
    """``rows`` with ``r``, their rank by ``key`` in their group. A group is counted range by range of the key and a running sum over the
    ranges gives where each begins, so no task sorts a whole group."""
    cut = rows.withColumn("range", F.floor(F.col(key) / width))
    counts = cut.groupBy(*group, "range").agg(F.count("*").alias("n"))
    before = counts.select(*group, "range", F.coalesce(F.sum("n").over(Window.partitionBy(*group).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = F.row_number().over(Window.partitionBy(*group, "range").orderBy(key))
    return cut.withColumn("inside", inside).join(before, [*group, "range"]).withColumn("r", (F.col("before") + F.col("inside")).cast("int")).drop("range", "inside", "before")


def accounts_info(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A row a customer: grade, nation and the keys of its two peers (heap order within nation and segment)."""
    customer, nation = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("customer", "nation"))
    placed = ranked(customer.select("c_custkey", "c_name", "c_nationkey", "c_mktsegment", "c_acctbal"), ["c_nationkey", "c_mktsegment"], "c_custkey")
    kid = placed.select(F.col("c_custkey").alias("kid"), "c_nationkey", "c_mktsegment", F.floor(F.col("r") / 2).alias("r")).filter("r >= 1")
    kids = kid.groupBy("c_nationkey", "c_mktsegment", "r").agg(F.array_sort(F.collect_list("kid")).alias("kids"))  # two at most
    grade = 1 + F.floor(F.greatest(F.least(F.col("c_acctbal"), F.lit(9999.99)), F.lit(0.0)) / 2000)
    return (
        placed.join(kids, ["c_nationkey", "c_mktsegment", "r"], "left").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
        .select("c_custkey", "c_name", "n_name", "c_nationkey", "c_mktsegment", "n_regionkey", grade.cast("string").alias("grade"), F.coalesce("kids", F.array().cast("array<bigint>")).alias("kids"))
    )


class Market:
    """Documents and services of the market at one density of calls."""

    schema = signatures.parse(SIGNATURES)
    #: What a function can do with a pushed subquery: these select and project, others return everything.
    capability = {"fetch_purchases": "full", "fetch_vendors": "full", "fetch_grade": "none", "fetch_peers": "none"}
    #: Elements that a projection without them leaves out with all that is in them.
    whole = frozenset({"vendor"})
    #: What a document stands for, as a column of its accounts.
    ROOTS = {"all": "'all'", "region": "string(n_regionkey)", "nation": "string(c_nationkey)", "account": "string(c_custkey)"}

    def __init__(self, spark: SparkSession, sf_dir: str, density: int, granularity: str = "region", accounts: int | None = None, levels: int | None = None):
        """``granularity``: what a document holds the accounts of; ``accounts``: only customers up to this key are listed at the top;
        ``levels``: a projection, accounts that stand inline deeper than so many are never built (those deeper down that a call returns may be)."""
        self.spark, self.sf_dir, self.density, self.granularity, self.accounts, self.levels = spark, sf_dir, density, granularity, accounts, levels
        self.info = staged(accounts_info(spark, sf_dir), "accounts")
        self.unfolded = staged(self._unfold(), "unfolded")
        self.spread = max(1, self.unfolded.count() // SHARE)
        self.orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderpriority", F.substring("o_orderpriority", 1, 1).alias("priority"))
        nation = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_name")
        supplier = spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", "s_name", "s_nationkey")
        self.suppliers = supplier.join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))

    def _unfold(self) -> DataFrame:
        """``seed, way, c_custkey`` and the account's columns: every account that stands inline below another (or is it), with the keys on
        the way to it. A level of nesting is one join, and is done once for all documents and calls."""
        level = self.info.select(F.col("c_custkey").alias("seed"), F.array("c_custkey").alias("way"), *INFO)
        levels = []
        while True:
            level = staged(level, "unfolding")
            if levels and level.isEmpty():
                return reduce(DataFrame.unionByName, levels)
            levels.append(level)
            if len(levels) == self.levels:
                return reduce(DataFrame.unionByName, levels)
            kids = level.filter(~is_call(2, self.density)).select("seed", "way", F.explode("kids").alias("c_custkey"))
            level = kids.join(self.info, "c_custkey").select("seed", F.concat("way", F.array("c_custkey")).alias("way"), *INFO)

    # -- rows under a place: a "spot" is (doc_id, parent_id, anc, path, ord, produced_by, call_chain, round, ext_key)

    @staticmethod
    def _item(node_id: Column, label: Column | str, kind: str, tag: str, below: tuple[Column, ...] = (), names: tuple[str, ...] = (), at: tuple = (0,), ext: Column | None = None, key: Column | None = None, when: Column | None = None) -> tuple[str, dict[str, Column], Column | None]:
        """A node ``below`` the spot's parent (ids) whose labels are ``names``; there only ``when`` that holds."""
        anc = F.concat(F.col("anc"), F.array(F.col("parent_id"), *below))
        path = F.concat(F.col("path"), F.array(*map(F.lit, names))) if names else F.col("path")
        order = F.array(*((x if isinstance(x, Column) else F.lit(x)).cast("bigint") for x in at))
        made = {
            "node_id": node_id, "parent_id": below[-1] if below else F.col("parent_id"), "anc": anc, "path": path, "depth": F.size(path),
            "ord": F.concat("ord", order), "kind": F.lit(kind), "label": F.lit(label) if isinstance(label, str) else label, "tag": F.lit(tag),
            "key": (key if key is not None else F.lit(None)).cast("string"), "ext_key": ext if ext is not None else F.col("ext_key")}
        return ("" if kind == "call" else tag), made, when

    @staticmethod
    def _rows(spots: DataFrame, items: list[tuple[str, dict[str, Column], Column | None]], labels: frozenset[str] | None) -> DataFrame | None:
        """All nodes of the spots, a branch an item; those that the projection doesn't name are never built."""
        given = {"doc_id": F.col("doc_id"), "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": F.col("produced_by"), "call_chain": F.col("call_chain"), "round": F.col("round")}
        parts = []
        for tag, made, when in items:
            if labels is None or not tag or tag in labels:
                here = spots if when is None else spots.filter(when)
                parts.append(here.select(*[(made | given)[c].alias(c) for c in COLUMNS]))
        return reduce(DataFrame.unionByName, parts) if parts else None

    def _account_rows(self, a: DataFrame, labels: frozenset[str] | None) -> list[DataFrame | None]:
        """Nodes of account instances ``a``: spots with ``c_custkey``, the account's columns and ``id``."""
        here, number = F.col("id"), F.col("c_custkey")
        parts = [F.concat(here, F.lit(s)) for s in (".n", ".c", ".g", ".a")]
        items = [self._item(here, "account", "elem", "account", at=(number,))]
        for k, (tag, col) in enumerate((("name", "c_name"), ("nation", "n_name"), ("grade", "grade"))):
            if labels is not None and tag not in labels:
                continue
            items.append(self._item(parts[k], tag, "elem", tag, (here,), ("account",), (number, k)))
            items.append(self._item(F.concat(parts[k], F.lit(".t")), F.col(col), "text", tag, (here, parts[k]), ("account", tag), (number, k, 0), when=~is_call(1, self.density) if tag == "grade" else None))
        items.append(self._item(parts[3], "around", "elem", "around", (here,), ("account",), (number, 3)))
        around = a.withColumn("anc", F.concat("anc", F.array("parent_id", here))).withColumn("parent_id", parts[3])
        around = around.withColumn("path", F.concat("path", F.array(F.lit("account"), F.lit("around")))).withColumn("ord", F.concat("ord", F.array(number, F.lit(3).cast("bigint"))))
        return [self._rows(a, items, labels), self._purchase_rows(around.filter(~is_call(3, self.density)), labels), self._vendor_rows(around.filter(~is_call(4, self.density)), labels)]

    def _account_calls(self, a: DataFrame) -> DataFrame:
        """The open calls of account instances ``a``."""
        here, number, items = F.col("id"), F.col("c_custkey"), []
        parts = [F.concat(here, F.lit(s)) for s in (".n", ".c", ".g", ".a")]
        for slot, fn in SLOTS.items():
            holder, tag = (parts[2], "grade") if slot == 1 else (parts[3], "around")
            key = F.col("c_nationkey") if slot == 4 else number
            items.append(self._item(F.concat(holder, F.lit(f"@{fn}")), fn, "call", tag, (here, holder), ("account", tag), (number, 2 if slot == 1 else 3, slot), key=key, when=is_call(slot, self.density)))
        return self._rows(a, items, None)

    def _listed(self, spots: DataFrame, tag: str, item: Column, parts: dict[str, Column], labels: frozenset[str] | None) -> DataFrame | None:
        """Elements ``tag`` right below the spots' parents, with one valued child for each part."""
        top = F.concat("parent_id", F.lit("." + tag[0]), item.cast("string"))
        ext = F.concat_ws("/", "ext_key", item.cast("string"))
        items = [self._item(top, tag, "elem", tag, at=(item,), ext=ext)]
        for k, (name, col) in enumerate(parts.items()):
            holder = F.concat(top, F.lit("." + name))
            items.append(self._item(holder, name, "elem", name, (top,), (tag,), (item, k), ext))
            items.append(self._item(F.concat(holder, F.lit(".t")), col, "text", name, (top, holder), (tag, name), (item, k, 0), ext))
        return self._rows(spots, items, labels)

    def _purchase_rows(self, spots: DataFrame, labels: frozenset[str] | None) -> DataFrame | None:
        if labels is not None and not labels & {"purchase", "okey", "priority"}:
            return None
        joined = spots.join(self.orders, F.col("c_custkey") == F.col("o_custkey"))
        return self._listed(joined, "purchase", F.col("o_orderkey"), {"okey": F.col("o_orderkey").cast("string"), "priority": F.col("priority")}, labels)

    def _vendor_rows(self, spots: DataFrame, labels: frozenset[str] | None) -> DataFrame | None:
        if labels is not None and "vendor" not in labels:
            return None
        joined = spots.drop("n_name").join(self.suppliers, F.col("c_nationkey") == F.col("s_nationkey"))
        return self._listed(joined, "vendor", F.col("s_suppkey"), {"name": F.col("s_name"), "nation": F.col("n_name")}, labels)

    def _accounts(self, seeds: DataFrame, labels: frozenset[str] | None) -> tuple[View, DataFrame]:
        """Nodes of the accounts at ``seeds`` (spots with c_custkey) and of all inline accounts around them, and their calls: one join, whose rows are
        written."""
        placed = seeds.withColumnRenamed("c_custkey", "seed").join(self.unfolded, "seed")
        above = F.size("way") - 1
        near = F.transform(F.sequence(F.lit(1), above), lambda k: F.concat(F.col("parent_id"), F.lit("/"), F.array_join(F.slice("way", F.lit(1), k), ".a/")))
        # a column of its own, so that it is made once a row
        placed = placed.withColumn("lists", F.when(above > 0, F.flatten(F.transform(near, lambda x: F.array(x, F.concat(x, F.lit(".a")))))))
        lists = F.col("lists")
        deep = above > 0
        anc = F.when(deep, F.concat("anc", F.array("parent_id"), F.slice(lists, F.lit(1), F.size(lists) - 1))).otherwise(F.col("anc"))
        steps = F.flatten(F.transform(F.slice("way", F.lit(1), above), lambda k: F.array(k, F.lit(3).cast("bigint"))))
        spots = placed.select(
            "doc_id", anc.alias("anc"), F.when(deep, F.element_at(lists, -1)).otherwise(F.col("parent_id")).alias("parent_id"),
            F.when(deep, F.concat("path", F.flatten(F.array_repeat(F.array(F.lit("account"), F.lit("around")), above)))).otherwise(F.col("path")).alias("path"),
            F.when(deep, F.concat("ord", steps)).otherwise(F.col("ord")).alias("ord"), "produced_by", "call_chain", "round",
            F.concat_ws("/", "ext_key", F.array_join("way", "/")).alias("ext_key"), *INFO)
        # accounts take few bytes and their nodes many: by bytes alone all would be built in one task
        spots = spots.withColumn("id", F.concat("parent_id", F.lit("/"), F.col("c_custkey").cast("string"))).repartition(self.spread, "id")
        spots = staged(spots, "spots")
        return View(("accounts", labels), spots, lambda s: self._union(self._account_rows(s, labels))), staged(self._account_calls(spots), "calls")

    def _union(self, rows: list[DataFrame | None]) -> DataFrame:
        there = [r for r in rows if r is not None]
        return reduce(DataFrame.unionByName, there) if there else self.spark.createDataFrame([], NODES)

    # -- documents and services

    def documents(self, labels: frozenset[str] | None = None) -> IntensionalDocs:
        """One document a region, with its customers as accounts."""
        empty, none = F.array().cast("array<string>"), F.lit(None).cast("string")
        place = F.expr(self.ROOTS[self.granularity])
        listed = self.info if self.accounts is None else self.info.filter(F.col("c_custkey") <= self.accounts)
        docs = listed.select(place.alias("doc_id")).distinct()
        given = {"doc_id": F.col("doc_id"), "node_id": F.concat(F.lit("r"), "doc_id"), "parent_id": none, "anc": empty, "path": empty, "depth": F.lit(0), "ord": F.array().cast("array<bigint>"), "kind": F.lit("elem"),
                 "label": F.lit("market"), "tag": F.lit("market"), "key": none, "mode": F.lit("lazy"), "role": F.lit("data"), "produced_by": none, "call_chain": empty, "round": F.lit(0), "ext_key": none}
        root = docs.select(*[given[c].alias(c) for c in COLUMNS])
        seeds = listed.select(place.alias("doc_id"), F.concat(F.lit("r"), place).alias("parent_id"), empty.alias("anc"), F.array(F.lit("market")).alias("path"), given["ord"].alias("ord"), none.alias("produced_by"), empty.alias("call_chain"), F.lit(0).alias("round"), none.alias("ext_key"), "c_custkey")
        accounts, calls = self._accounts(seeds, labels)
        return IntensionalDocs([staged(root, "roots"), accounts], calls, labels)

    def identified(self, label: str) -> bool:
        """Does no document hold two elements ``label`` of one natural key? Keys are made of those of the base tables, which are looked at."""
        own = {"account": [], "vendor": [("supplier", "s_suppkey")], "purchase": [("orders", "o_orderkey")]}.get(label)
        if own is None:
            return False
        tables = [self.spark.read.parquet(f"{self.sf_dir}/{t}.parquet").agg((F.count("*") == F.count_distinct(k)).alias("one")) for t, k in (*own, ("customer", "c_custkey"), ("nation", "n_nationkey"))]
        return all(t.first()["one"] for t in tables)

    def open_calls(self) -> DataFrame:
        """The calls of the documents as they begin, ``doc_id, path, fn``, from the unfolded accounts alone: no node is built."""
        place = F.expr(self.ROOTS[self.granularity])
        listed = self.info if self.accounts is None else self.info.filter(F.col("c_custkey") <= self.accounts)
        at = self.unfolded.join(listed.select(F.col("c_custkey").alias("seed"), place.alias("doc_id")), "seed")
        calls = [F.when(is_call(s, self.density), F.struct(F.lit("grade" if s == 1 else "around").alias("tag"), F.lit(fn).alias("fn"))) for s, fn in SLOTS.items()]
        flat = at.select("doc_id", F.size("way").alias("deep"), F.explode(F.array_compact(F.array(*calls))).alias("x"))
        path = F.concat(F.lit("/market/account"), F.repeat(F.lit("/around/account"), F.col("deep") - 1), F.lit("/"), F.col("x.tag"))
        return flat.select("doc_id", path.alias("path"), F.col("x.fn").alias("fn"))

    def invoke(self, calls: DataFrame, number: int, labels: frozenset[str] | None = None) -> DataFrame:
        """Results of a batch of calls as nodes in the calls' places; only what a projection names is built."""
        views, opened = self.views(calls, number, labels, {r["label"] for r in calls.select("label").distinct().collect()})
        return self._union([*frames(views), opened])

    def views(self, calls: DataFrame, number: int, labels: frozenset[str] | None, asked: set[str]) -> tuple[list[View], DataFrame]:
        """The same, the data as views of their spots, which are written, and the calls in it. ``asked``: the functions that the batch calls."""
        spots = calls.select(
            "doc_id", "label", "parent_id", F.expr("slice(anc, 1, size(anc) - 1)").alias("anc"), "path", F.expr("slice(ord, 1, size(ord) - 1)").alias("ord"),
            F.col("node_id").alias("produced_by"), F.concat("call_chain", F.array("node_id")).alias("call_chain"), F.lit(number).alias("round"), "ext_key", F.col("key").cast("bigint").alias("c_custkey"))
        makers = {
            "fetch_grade": lambda s: self._rows(s.join(self.info.select("c_custkey", "grade"), "c_custkey"), [self._item(F.concat("parent_id", F.lit(".t")), F.col("grade"), "text", "grade")], labels),
            "fetch_purchases": lambda s: self._purchase_rows(s, labels),
            "fetch_vendors": lambda s: self._vendor_rows(s.withColumnRenamed("c_custkey", "c_nationkey").withColumn("n_name", F.lit(None)), labels)}
        views, opened = [], self.spark.createDataFrame([], NODES)
        for fn in sorted(asked & set(makers)):
            views.append(View((fn, labels), staged(spots.filter(F.col("label") == fn), "spots"), makers[fn]))
        if "fetch_peers" in asked:
            peers = spots.filter("label = 'fetch_peers'").join(self.info.select("c_custkey", "kids"), "c_custkey").select("doc_id", "parent_id", "anc", "path", "ord", "produced_by", "call_chain", "round", "ext_key", F.explode("kids").alias("c_custkey"))
            accounts, opened = self._accounts(peers, labels)
            views.append(accounts)
        return views, opened

    def invoke_pushed(self, calls: DataFrame, subquery: P) -> DataFrame:
        """Binding tuples instead of nodes: ``doc_id, call_id, parent_id, anc`` and a column for each result of ``subquery``, which is matched
        on the provider's columns before anything is built, so that its conditions and columns reach the scan."""
        label = subquery.label
        spots = calls.select("doc_id", F.col("node_id").alias("call_id"), "parent_id", "anc", F.col("key").cast("bigint").alias("place"))
        if label == "purchase":
            rows = self.orders.withColumnRenamed("o_custkey", "place")
            columns = {"okey": F.col("o_orderkey").cast("string"), "priority": F.substring("o_orderpriority", 1, 1)}
            tests = {"priority": lambda v: F.col("o_orderpriority").startswith(v)}
        else:
            rows = self.suppliers.withColumnRenamed("s_nationkey", "place")
            columns, tests = {"name": F.col("s_name"), "nation": F.col("n_name")}, {}
        outs = []
        for part in subquery.children:
            for test in part.children:
                if test.value and test.label is not None:
                    rows = rows.filter(tests[part.label](test.label) if part.label in tests else columns[part.label] == test.label)
                elif test.out:
                    outs.append(columns[part.label].alias(test.out))
        found = rows.select("place", *outs)
        return spots.join(found, "place").drop("place")
