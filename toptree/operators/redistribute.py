"""Rows moved from one distribution over nodes to another at least cost on the worst link."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.operators import primitives
from toptree.operators.placement import NODE, PlacedFrame, tie
from toptree.plans import flow
from toptree.plans.cost import CostMeter


def held(p: PlacedFrame, rel: str | None = None) -> dict[str, dict[str, int]]:
    """Rows per relation and node; the relation is a column, or all rows are one."""
    which = F.col(rel) if rel else F.lit("")
    rows = p.df.groupBy(which.alias("_rel"), NODE).count().collect()  # relations x nodes
    out: dict[str, dict[str, int]] = {}
    for r in rows:
        out.setdefault(r["_rel"], dict.fromkeys(p.topo.compute_nodes, 0))[r[NODE]] = r["count"]
    return out


def redistribute(p: PlacedFrame, target: Mapping[str, Mapping[str, int]] | None = None, rel: str | None = None, meter: CostMeter | None = None) -> PlacedFrame:
    """The rows with new holders; ``target`` (default: even) gives rows per relation and node.

    One numbering pass and a broadcast of the routing table (a few rows per node); the move
    itself is the exchange of whatever reads ``_node`` next.
    """
    source = held(p, rel)
    if target is None:
        target = {k: flow.even_target(p.topo, sum(x.values())) for k, x in source.items()}
    routes = flow.routing_matrix(p.topo, source, target)
    if meter is not None:
        loads: dict = {}
        for _, src, dst, lo, hi in routes:
            for e in p.topo.path(src, dst):
                loads[e] = loads.get(e, 0) + hi - lo
        meter.charge_links("redistribute", loads)
    table: dict[tuple[str, str], list] = {}
    for k, src, dst, lo, hi in routes:
        table.setdefault((k, src), []).append((lo, hi, dst))
    spark = p.df.sparkSession
    ways = spark.createDataFrame([(k, v, x) for (k, v), x in table.items()], "_k string, _src string, _ways array<struct<lo:long,hi:long,dst:string>>")
    rows = p.df.withColumn("_k", F.col(rel).cast("string") if rel else F.lit("")).withColumn("_tie", tie(p.df))
    rows = primitives.multi_number(rows, ["_k", NODE], ["_tie"])
    rows = rows.withColumnRenamed(NODE, "_src").join(F.broadcast(ways), ["_k", "_src"], "left")
    way = F.filter("_ways", lambda w: (F.col("_rn") > w["lo"]) & (F.col("_rn") <= w["hi"]))
    moved = rows.withColumn(NODE, F.coalesce(F.get(way, F.lit(0))["dst"], F.col("_src")))
    return p.with_rows(moved.select(*p.columns, NODE))


def holders(p: PlacedFrame) -> DataFrame:
    return p.df.groupBy(NODE).agg(F.count("*").alias("rows")).withColumnRenamed(NODE, "node")
