"""Tables, networks and placements of the workloads, for Spark and as SQL text."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.operators.placement import PlacedFrame, place
from toptree.plans.topology import FIXTURES, Topology

#: Placement expressions and weights.
EXPR = {
    "lineitem": "l_orderkey*31+l_linenumber*17+l_partkey*7",
    "orders": "o_orderkey*13+o_custkey*5",
    "part": "p_partkey*11",
    "supplier": "s_suppkey*3",
    "customer": "c_custkey*3",
    "nation": "n_nationkey*7",
    "region": "r_regionkey*7",
    "documents": "doc_id*7",
    "events": "event_id*7",
}
K8 = (40, 20, 10, 10, 5, 5, 5, 5)
K16 = (24, 20, 16, 12, 6, 5, 4, 3, 2, 2, 1, 1, 1, 1, 1, 1)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def network(name: str) -> Topology:
    return FIXTURES[name]()


def weights(topo: Topology, kind: str) -> Sequence[int]:
    return {"U": [1] * len(topo.compute), "K8": K8, "K16": K16}[kind]


def placed(spark: SparkSession, sf_dir: str, name: str, topo: Topology, kind: str, columns: Sequence[str], where: str | None = None) -> PlacedFrame:
    """A table's columns (SQL expressions) on its nodes; the placement sees the table's own columns."""
    rows = table(spark, sf_dir, name)
    if where:
        rows = rows.where(where)
    at = place(rows, topo, F.expr(EXPR[name]), weights(topo, kind))
    return at.with_rows(at.df.selectExpr(*columns, "_node"))


def node_sql(name: str, topo: Topology, kind: str) -> str:
    """The node of a row, as SQL."""
    w = weights(topo, kind)
    upto, cases = 0, []
    for node, x in zip(topo.compute_nodes, w, strict=True):
        upto += x
        cases.append(f"WHEN ({EXPR[name]}) % {sum(w)} < {upto} THEN '{node}'")
    return f"CASE {' '.join(cases)} END"


def sides_sql(topo: Topology) -> str:
    """VALUES (link_src, link_dst, w, node) of the compute nodes on each directed link's tail side."""
    rows = []
    for (u, v), w in topo.bandwidth.items():
        for node in topo.compute_nodes:
            path = topo.path(node, v)
            if path and (u, v) in path or node == u:
                rows.append(f"('{u}', '{v}', {float(w)!r}, '{node}')")
    return f"sides(link_src, link_dst, w, node) AS (VALUES {', '.join(rows)})"


def cents(column: str) -> str:
    return f"CAST(ROUND({column} * 100) AS BIGINT)"
