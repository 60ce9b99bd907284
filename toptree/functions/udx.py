"""User-facing functions. Row paths use SQL expressions; Python only expands plans or audits."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from toptree.operators import blocksort
from toptree.operators.join import compare
from toptree.operators.placement import node_expr
from toptree.plans import packing
from toptree.plans.anatomy import anatomy
from toptree.plans.topology import Topology


def node_of(bucket: Column, weights: Sequence[int], nodes: Sequence[str]) -> Column:
    """The node of a bucket number by cumulative weights; stays in generated code."""
    return node_expr(bucket, weights, nodes)


def cell(rank: Column, level: int) -> Column:
    """The cell of side 2**level that holds a row number."""
    return F.shiftright(rank, level)


@F.pandas_udf(T.MapType(T.IntegerType(), T.LongType()))
def square_type_map(area: pd.Series, cap: pd.Series) -> pd.Series:
    """Digits of 8 * area in base 4, unlimited at the cap (an audit of plans, not a row path)."""
    return pd.Series([{int(k): int(v) for k, v in packing.square_types(a, int(c)).items()} for a, c in zip(area, cap, strict=True)])


@F.pandas_udf(T.DoubleType())
def fold_product(value: pd.Series) -> float:
    """A grouped aggregate with an operator that Spark lacks as a built-in sum: the product."""
    return float(value.prod())


def tree_path_udtf(topo: Topology):
    """A table function (u, v) -> the directed links between two nodes, in order."""
    paths = {(u, v): topo.path(u, v) for u in topo.nodes for v in topo.nodes}

    class TreePath:
        def eval(self, u: str, v: str) -> Iterator[tuple[int, str, str]]:
            for i, (a, b) in enumerate(paths.get((u, v), [])):
                yield i, a, b

    return F.udtf(TreePath, returnType="hop int, link_src string, link_dst string")


def boxes_udtf(topo: Topology):
    """A table function (r, s) -> the boxes of an r x s product packed over the tree."""
    tree = packing.Tree.of(topo, topo.centre)

    class Boxes:
        def eval(self, r: int, s: int) -> Iterator[tuple[int, int, int, int, str]]:
            for b in packing.place_squares(tree, packing.solve_pack_single(tree, r, s).areas[()], r, s):
                yield b.r_lo, b.r_hi, b.s_lo, b.s_hi, b.node

    return F.udtf(Boxes, returnType="r_lo long, r_hi long, s_lo long, s_hi long, node string")


def register(spark: SparkSession, topo: Topology, phi: Mapping[str, tuple[int, int]] | None = None) -> None:
    """SQL names: tree_path(u, v), tree_boxes(r, s), square_type_map(area, cap), fold_product(x); views
    tt_nodes, tt_links, tt_paths of the network and, with the rows each node holds, tt_blocks (block,
    node, rows) and tt_costs (strategy, cost) of what needs no run."""
    spark.udtf.register("tree_path", tree_path_udtf(topo))
    spark.udtf.register("tree_boxes", boxes_udtf(topo))
    spark.udf.register("square_type_map", square_type_map)
    spark.udf.register("fold_product", fold_product)
    for name, frame in topo.to_frames(spark).items():
        frame.createOrReplaceTempView(f"tt_{name}")
    if phi is not None:
        shape = anatomy(topo, phi)
        plan = blocksort.plan_blocks(shape, sum(x[0] for x in phi.values()))
        blocks = [(i, v, sum(phi[v])) for v, i in plan.block_of.items()]
        spark.createDataFrame(blocks, "block int, node string, rows long").createOrReplaceTempView("tt_blocks")
        costs = [(k, float(v)) for k, v in compare(topo, phi).items()]
        spark.createDataFrame(costs, "strategy string, cost double").createOrReplaceTempView("tt_costs")
