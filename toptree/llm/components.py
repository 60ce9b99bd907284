"""Connected components of a table of links, by alternating star contraction.

Each round links every node's larger neighbours to its smallest neighbour, then every node's
smaller neighbours likewise, and ends when nothing changes. Minima are pre-aggregated before
the shuffle and joined back, so a node with most of the links is never one group in a task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.llm import storage


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def _to_smallest(both: DataFrame, larger: bool) -> DataFrame:
    """both: (u, v) seen from u. Links v (larger or smaller than u), and u itself, to u's smallest."""
    near = both if larger else both.where("v < u")
    low = near.groupBy("u").agg(F.min("v").alias("low")).withColumn("low", F.least("u", "low"))
    moved = near.join(low, "u")
    if larger:
        moved = moved.where("v > u").select(F.col("v").alias("u"), F.col("low").alias("v"))
    else:
        moved = moved.select(F.col("v").alias("u"), F.col("low").alias("v")).unionAll(low.select("u", F.col("low").alias("v")))
    return moved.where("u > v").distinct()


def components(links: DataFrame) -> DataFrame:
    """(id, component) for every node of ``links`` (columns a, b); component = smallest id reachable."""
    edges = storage.written(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u > v").distinct())
    mark = _mark(edges)
    while True:
        both = edges.unionAll(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = storage.written(_to_smallest(both, larger=True))
        before, edges = edges, storage.written(_to_smallest(large, larger=False))
        storage.discard(before, large)
        now = _mark(edges)
        if now == mark:
            break
        mark = now
    roots = edges.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("component"))
    return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).unionAll(roots)
