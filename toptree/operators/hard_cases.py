"""Inputs that no method can do cheaply, generated from a topology, cardinalities, output size and link."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.operators import primitives
from toptree.operators.placement import NODE, PlacedFrame
from toptree.plans.topology import Link, Topology, natural

Phi = Mapping[str, tuple[int, int]]
#: Disjoint key domains of the distinct keys and of the fillers.
D1, D2, D3, D4, D5, HEAVY = (i * 10**12 for i in range(1, 7))


def _spread(counts: Mapping[str, int]) -> list[tuple[str, int, int]]:
    """(node, first, past the last) positions of consecutive runs."""
    out, at = [], 0
    for v in sorted(counts, key=natural):
        if counts[v]:
            out.append((v, at, at + counts[v]))
            at += counts[v]
    return out


def _rows(spark: SparkSession, counts: Mapping[str, int], first_key: int) -> DataFrame:
    """(b, holder) with distinct consecutive keys from first_key, dealt to nodes by counts."""
    runs = _spread(counts)
    n = runs[-1][2] if runs else 0
    node = None
    for v, _, hi in runs:
        node = F.when(F.col("id") < hi, F.lit(v)) if node is None else node.when(F.col("id") < hi, F.lit(v))
    rows = spark.range(n)
    return rows.select((F.col("id") + first_key).alias("b"), (node if node is not None else F.lit("")).alias("holder"))


def hard_intersection(spark: SparkSession, topo: Topology, phi: Phi, out_rows: int, link: Link) -> tuple[DataFrame, DataFrame, dict]:
    """R(a, b, holder) and S(b, c, holder) whose join has about ``out_rows`` rows.

    A quarter of each node's rows are used. R rows before the link and S rows behind it share
    min(out_rows, ...) of their distinct keys; output beyond that comes from one heavy key with
    k1 rows of R and k2 of S whose product is within a factor 4 of the excess.
    """
    tail_nodes = {v for v in topo.compute if not topo.path(v, link[0]) or (link[1], link[0]) not in topo.path(v, link[0])}
    quarter = {v: (x[0] // 4, x[1] // 4) for v, x in phi.items()}
    tail = {v: quarter[v] for v in phi if v in tail_nodes}
    head = {v: quarter[v] for v in phi if v not in tail_nodes}
    m1, m2 = sum(x[0] for x in tail.values()), sum(x[0] for x in head.values())
    n1, n2 = sum(x[1] for x in tail.values()), sum(x[1] for x in head.values())
    shared = min(out_rows, m1, n2)
    r1 = _rows(spark, {v: x[0] for v, x in tail.items()}, D1)
    s1 = _rows(spark, {v: x[1] for v, x in head.items()}, D1 + m1 - shared)
    r2 = _rows(spark, {v: x[0] for v, x in tail.items()}, D2)
    s2 = _rows(spark, {v: x[1] for v, x in head.items()}, D3)
    r3 = _rows(spark, {v: 2 * x[0] for v, x in head.items()}, D4)
    s3 = _rows(spark, {v: 2 * x[1] for v, x in tail.items()}, D5)
    excess = out_rows - shared
    k1 = k2 = 0
    if excess > 0:
        most1, most2 = m1 + 2 * m2, n2 + 2 * n1
        k1 = min(most1, max(1, int(excess**0.5)))
        k2 = min(most2, max(1, excess // max(1, k1)))
        k1 = min(most1, max(k1, -(-excess // (4 * k2)))) if k2 else 0

    def heavy(first: DataFrame, second: DataFrame, base1: int, base2: int, n_first: int, k: int) -> DataFrame:
        a = first.withColumn("b", F.when(F.col("b") - base1 < min(k, n_first), F.lit(HEAVY)).otherwise(F.col("b")))
        c = second.withColumn("b", F.when(F.col("b") - base2 < max(0, k - n_first), F.lit(HEAVY)).otherwise(F.col("b")))
        return a.unionAll(c)

    r = r1.unionAll(heavy(r2, r3, D2, D4, m1, k1))
    s = s1.unionAll(heavy(s2, s3, D3, D5, n2, k2))
    r = r.withColumn("a", F.xxhash64("b", "holder")).select("a", "b", "holder")
    s = s.withColumn("c", F.xxhash64("b", "holder", F.lit(1))).select("b", "c", "holder")
    return r, s, {"m1": m1, "n2": n2, "shared": shared, "k1": k1, "k2": k2, "out": shared + k1 * k2}


def halve(p: PlacedFrame, key: list[str]) -> PlacedFrame:
    """Every second row of each key and node: a pack-heavy distribution with all counts halved."""
    rows = primitives.multi_number(p.df.withColumn("_h", F.xxhash64(*p.columns)), [*key, NODE], ["_h"])
    return p.with_rows(rows.where(F.col("_rn") % 2 == 0).drop("_h", "_rn"))


def hard_join(spark: SparkSession, topo: Topology, phi: Phi, out_rows: int, link: Link, heavy_r: PlacedFrame, heavy_s: PlacedFrame) -> tuple[DataFrame, DataFrame]:
    """The disjoint union of a hard intersection and a halved pack-heavy input, on other keys.

    heavy_r and heavy_s have columns b (and _node); keys are tagged so that halves never meet.
    """
    r, s, _ = hard_intersection(spark, topo, phi, out_rows, link)
    r = r.select("b", F.lit(0).alias("half"), "holder")
    s = s.select("b", F.lit(0).alias("half"), "holder")
    a, c = halve(heavy_r, ["b"]).df, halve(heavy_s, ["b"]).df
    return (
        r.unionAll(a.select(F.col("b").cast("long"), F.lit(1), F.col(NODE))),
        s.unionAll(c.select(F.col("b").cast("long"), F.lit(1), F.col(NODE))),
    )


def hard_worst_case(topo: Topology, r_rows: int, s_rows: int) -> dict[str, tuple[int, int]]:
    """Half of each relation on either side of the thinnest link."""
    link = min(topo.bandwidth, key=lambda e: (topo.bandwidth[e], e))
    near = [v for v in topo.compute_nodes if not topo.path(v, link[0]) or (link[1], link[0]) not in topo.path(v, link[0])]
    far = [v for v in topo.compute_nodes if v not in near]
    phi = {v: (0, 0) for v in topo.compute_nodes}
    phi[near[0]], phi[far[0]] = (r_rows // 2, s_rows // 2), (r_rows - r_rows // 2, s_rows - s_rows // 2)
    return phi


def observed_fractions(joined: DataFrame, on: list[str], root_of: Mapping[str, str], pairs_in: Column | None = None) -> DataFrame:
    """Share of each key's pairs that was made under each alpha root; ``pairs_in``: the pairs that a
    row stands for, if not one."""
    pairs = [x for v, r in sorted(root_of.items()) for x in (F.lit(v), F.lit(r))]
    rows = joined.withColumn("root", F.element_at(F.create_map(*pairs), F.col(NODE))).groupBy(*on, "root").agg((F.count("*") if pairs_in is None else F.sum(pairs_in)).alias("pairs"))
    return rows
