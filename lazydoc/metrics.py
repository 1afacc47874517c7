"""Measures of a rewriting as a DataFrame, a row a measure."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .engine import Result, service_seconds
from .operators import guide as guides


def guide_compactness(calls: DataFrame, nodes: DataFrame) -> float:
    """Rows of the guide's summary for each node of the documents."""
    return guides.positions(calls).count() / max(nodes.count(), 1)


def measures(spark: SparkSession, result: Result, initial: int | None = None, latency_s: float = 0.5, relevant: int | None = None, equal: bool | None = None) -> DataFrame:
    """``measure, value``: calls fired (all and by function) and initial, analysis, service (waiting for each call, and for each batch) and
    total seconds, what was transferred, evaluations and rounds; with the number of ``relevant`` calls, waste and precision; ``equal``: whether
    the answer is that of another strategy."""
    m = result.metrics
    rows = [(k, float(v)) for k, v in m.items() if k not in ("total_s", "service_rounds")]
    rows += [(f"calls_fired.{r['fn']}", float(r["count"])) for r in result.trace.groupBy("fn").count().collect()]
    one_by_one, batched = (service_seconds(result, latency_s, parallel=p) for p in (False, True))
    rows += [("service_s", one_by_one), ("service_batched_s", batched), ("total_s", m["analysis_s"] + one_by_one), ("total_batched_s", m["analysis_s"] + batched), ("wall_s", m["total_s"])]
    if initial is not None:
        rows.append(("calls_initial", float(initial)))
    if relevant is not None:
        rows += [("waste", m["calls_fired"] - relevant), ("precision", relevant / m["calls_fired"] if m["calls_fired"] else 1.0)]
    if equal is not None:
        rows.append(("answer_equal", float(equal)))
    return spark.createDataFrame([(k, float(v)) for k, v in rows], "measure string, value double")


def same_answer(a: DataFrame, b: DataFrame) -> bool:
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def running_calls(trace: DataFrame) -> DataFrame:
    """Calls fired up to each round, and how many more than in the round before: ``round, calls, running, change``."""
    per = trace.groupBy("round").agg(F.count("*").alias("calls"))
    order = Window.orderBy("round")  # a row a round
    return per.select("round", "calls", F.sum("calls").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), (F.col("calls") - F.coalesce(F.lag("calls").over(order), F.lit(0))).alias("change"))


def first_per_position(trace: DataFrame) -> DataFrame:
    """The first call fired at each position: ``path, fn, first_round, call_id``."""
    first = trace.groupBy("path", "fn").agg(F.min(F.struct("round", "call_id")).alias("x"))
    return first.select("path", "fn", F.col("x.round").alias("first_round"), F.col("x.call_id").alias("call_id"))
