"""SQL over documents: views of nodes, calls, guide and trace; ``tree_match('pattern')`` in SQL text; a service as a table function."""

from __future__ import annotations

import re
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from .. import engine
from ..model import IntensionalDocs
from ..operators import guide as guides
from ..plans.pattern import P, parse, walk

_CALL = re.compile(r"tree_match\(\s*'((?:[^']|'')*)'\s*\)", re.I)


def views(docs: IntensionalDocs, trace: DataFrame | None = None) -> None:
    """Temporary views ``nodes``, ``calls``, ``guide`` and, after a rewriting, ``trace``."""
    docs.data.createOrReplaceTempView("nodes")
    docs.calls.createOrReplaceTempView("calls")
    guides.positions(docs.calls).createOrReplaceTempView("guide")
    if trace is not None:
        trace.createOrReplaceTempView("trace")


def sql(spark: SparkSession, text: str, source, strategy: str = "typed") -> DataFrame:
    """SQL in which ``tree_match('pattern')`` stands for the pattern's answer over the documents of ``source``; calls are fired as needed, all
    else is Spark's. Each pattern's answer is a temporary view."""
    number = 0

    def view(found: re.Match) -> str:
        nonlocal number
        number += 1
        pattern = parse(found[1].replace("''", "'"))
        done = engine.answer(source.documents(engine.projection(pattern, source.schema)), pattern, source, strategy)
        name = f"tree_match_{number}"
        done.answer.createOrReplaceTempView(name)
        return name

    return spark.sql(_CALL.sub(view, text))


def core_of(text: str, where: dict[str, tuple[str, str]]) -> tuple[P, str]:
    """A richer query's tree-pattern core, and the SQL condition left for its result columns. ``where``: for result columns, an
    operator and a literal; equality on a variable's value becomes a part of the pattern (so probes know it), all else is applied after."""
    pattern = parse(text)
    equal = {name: value for name, (op, value) in where.items() if op == "="}

    def narrowed(p: P) -> P:
        fixed = p.value and p.label is None and p.out in equal
        return replace(p, label=equal[p.out] if fixed else p.label, var=None if fixed else p.var, children=tuple(map(narrowed, p.children)), options=tuple(map(narrowed, p.options)))

    kept = {p.out for p in walk(pattern) if p.value and p.label is None and p.out in equal}
    rest = [f"{name} {op} '{value.replace(chr(39), chr(39) * 2)}'" for name, (op, value) in where.items() if name not in kept]
    return narrowed(pattern), " AND ".join(rest) or "TRUE"


def service_function(spark: SparkSession, name: str, table: dict[str, list[str]]) -> None:
    """Registers a bounded lookup as the table function ``name(key)``, a row a value: how a Python service is called from SQL."""

    @udtf(returnType="value string")
    class Lookup:
        def eval(self, key: str):
            for value in table.get(key, ()):
                yield (value,)

    spark.udtf.register(name, Lookup)


def latest(results: DataFrame, asked: DataFrame) -> DataFrame:
    """As-of join: for ``asked(call, ts)`` the last of ``results(call, ts, value)`` at or before it (null if none): ``call, ts, value``. Both sides
    meet as one sorted sequence a call, so no pair of versions is built."""
    both = results.select("call", "ts", "value", F.lit(0).alias("side")).unionByName(asked.select("call", "ts", F.lit(None).cast("string").alias("value"), F.lit(1).alias("side")))
    order = Window.partitionBy("call").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("value", F.last("value", ignorenulls=True).over(order)).filter("side = 1").select("call", "ts", "value")


def during(spans: DataFrame, points: DataFrame, width: int) -> DataFrame:
    """Interval join: points (key, at) inside spans (key, low, high), by buckets of ``width`` so that each point meets only the spans of its
    bucket."""
    cut = spans.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor(F.col("high") / width))))
    return points.withColumn("bucket", F.floor(F.col("at") / width)).join(cut, ["key", "bucket"]).filter("at BETWEEN low AND high").drop("bucket")
