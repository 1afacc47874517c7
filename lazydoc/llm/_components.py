"""Connected components of an undirected graph held in a DataFrame, without bringing edges to the driver."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import drop_staged, staged

#: So many edges (16 bytes each) are finished by one task, in memory.
ONE_TASK = 1 << 20


def _finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Components of at most ONE_TASK edges: labels sink to the smallest of an edge's ends until none changes."""
    ends = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches]
    if not ends:
        return
    u, v = (np.concatenate(x) for x in zip(*ends, strict=True))
    ids, at = np.unique(np.concatenate((u, v)), return_inverse=True)
    a, b = at[:len(u)], at[len(u):]
    label = np.arange(len(ids))
    while True:
        x, y = label[a], label[b]
        apart = x != y
        if not apart.any():
            break
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while (label[label] != label).any():
            label = label[label]
    yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(ids[label])], ["id", "component"])


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
    return (both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u > v").distinct())


def _small_star(edges: DataFrame) -> DataFrame:
    low = edges.groupBy("u").agg(F.min("v").alias("m"))
    near = edges.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u > v")
    return near.union(low.select("u", F.col("m").alias("v"))).distinct()


def components(edges: DataFrame) -> DataFrame:
    """``edges(a, b)`` of ids -> ``(id, component)`` for every id that has an edge; component: the smallest id reachable.

    Alternates the large-star and small-star steps, each of which keeps connectivity, until the set of
    edges (compared by count and an order-free hash) no longer changes and so is a forest of stars; once no more than
    ONE_TASK edges are left, one task finishes them.
    Loops and null ends are ignored; repeated edges count once. Groups are reduced by partial
    aggregation before any shuffle, and hub ids meet only in joins that can be split.
    """
    now = staged(
        edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u > v").distinct(), "edges")
    mark = None
    while True:
        found = now.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        if found == mark or not found[0]:
            break
        if found[0] <= ONE_TASK:
            return now.coalesce(1).mapInArrow(_finish, "id long, component long")
        mark = found
        after = staged(_small_star(_large_star(now)), "edges")
        drop_staged(now)
        now = after
    roots = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).union(roots)
