"""Rows and the nodes that hold them.

A placed frame is a DataFrame with a column ``_node``. The holder is logical: Spark decides
where partitions run; the plans control and meter nodes. Names that start with an underscore
are reserved.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from toptree.plans.topology import Topology

NODE = "_node"


@dataclass(frozen=True)
class PlacedFrame:
    df: DataFrame
    topo: Topology

    @property
    def columns(self) -> list[str]:
        """The caller's columns, without the holder."""
        return [c for c in self.df.columns if c != NODE]

    @property
    def rows(self) -> DataFrame:
        return self.df.select(*self.columns)

    def with_rows(self, df: DataFrame) -> PlacedFrame:
        return PlacedFrame(df, self.topo)


def tie(df: DataFrame) -> Column:
    """A hash of the whole row; maps, which have no order, enter as sorted entries."""

    def flat(field: T.StructField) -> Column:
        c = F.col(f"`{field.name}`")
        return F.array_sort(F.map_entries(c)) if isinstance(field.dataType, T.MapType) else c

    return F.xxhash64(*(flat(f) for f in df.schema if f.name != NODE))


#: Most buckets whose nodes are listed one by one.
LISTED = 1 << 8


def node_expr(expr: Column, weights: Sequence[int], nodes: Sequence[str]) -> Column:
    """The node of bucket ``expr`` modulo the sum of weights, by cumulative weights: looked up, for a
    chain of cases repeats ``expr`` so often that the JVM leaves the code uncompiled."""
    bucket = F.pmod(expr, F.lit(sum(weights)))
    held = [(v, w) for v, w in zip(nodes, weights, strict=True) if w]
    if sum(weights) <= LISTED:
        return F.get(F.array(*(F.lit(v) for v, w in held for _ in range(w))), bucket.cast("int"))
    place, upto = F.lit(0), 0
    for _, w in held[:-1]:
        upto += w
        place = place + (bucket >= upto).cast("int")
    return F.get(F.array(*(F.lit(v) for v, _ in held)), place)


def place(df: DataFrame, topo: Topology, expr: Column, weights: Sequence[int] | None = None) -> PlacedFrame:
    """Rows dealt to compute nodes by an integer expression and whole-number weights. Map only."""
    if reserved := [c for c in df.columns if c.startswith("_")]:
        raise ValueError(f"reserved column names: {reserved}")
    nodes = topo.compute_nodes
    weights = list(weights) if weights is not None else [1] * len(nodes)
    if len(weights) != len(nodes) or min(weights) < 0 or not sum(weights):
        raise ValueError(f"{len(nodes)} nodes need as many weights, none negative, not all 0")
    return PlacedFrame(df.withColumn(NODE, node_expr(expr, weights, nodes)), topo)


def place_by(df: DataFrame, topo: Topology, column: str) -> PlacedFrame:
    """Rows whose holder is named in a column."""
    return PlacedFrame(df.withColumn(NODE, F.col(column)), topo)


def cardinalities(r: PlacedFrame, s: PlacedFrame) -> DataFrame:
    """_node, r_rows, s_rows for every compute node: one partial aggregate, a row per node shuffled."""
    both = r.df.select(NODE, F.lit(1).alias("a"), F.lit(0).alias("b")).unionAll(s.df.select(NODE, F.lit(0).alias("a"), F.lit(1).alias("b")))
    nodes = both.sparkSession.createDataFrame([(v, 0, 0) for v in r.topo.compute_nodes], "_node string, a int, b int")
    return both.unionAll(nodes).groupBy(NODE).agg(F.sum("a").cast("long").alias("r_rows"), F.sum("b").cast("long").alias("s_rows"))


def sizes_of(r: PlacedFrame, s: PlacedFrame) -> dict[str, tuple[int, int]]:
    return {x[NODE]: (x["r_rows"], x["s_rows"]) for x in cardinalities(r, s).collect()}  # a row per node


def conforms(r: PlacedFrame, s: PlacedFrame, phi: dict[str, tuple[int, int]]) -> bool:
    return sizes_of(r, s) == {v: phi.get(v, (0, 0)) for v in r.topo.compute_nodes}


def owner_filter(joined: DataFrame) -> DataFrame:
    """Of equal result rows made on several nodes, those of the smallest node: for protocols that
    may emit a row more than once (rows equal within one node all stay)."""
    values = [c for c in joined.columns if c != NODE]
    owner = joined.groupBy(*values).agg(F.min(NODE).alias("_owner"))
    same = [joined[c].eqNullSafe(owner[c]) for c in values]
    test = joined[NODE] == owner["_owner"]
    for t in same:
        test = test & t
    return joined.join(owner, test, "left_semi")


def output_size(r: DataFrame, s: DataFrame, on: Sequence[str]) -> DataFrame:
    """out_rows of the equi-join, from the two key histograms, without joining rows."""
    a = r.groupBy(*on).agg(F.count("*").alias("_a"))
    b = s.groupBy(*on).agg(F.count("*").alias("_b"))
    return a.join(b, list(on)).agg(F.coalesce(F.sum(F.col("_a") * F.col("_b")), F.lit(0)).alias("out_rows"))
