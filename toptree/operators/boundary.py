"""The boundary step: each key that spans nodes is a product, cut into boxes over the tree.

Rows of the longer side stay in their alpha tree as far as its share asks for them; the others
are redistributed at least cost on the worst link (their numbers say where they go, see
``fractions.plan_layout``). The shorter side goes to every tree with a box for it.
"""

from __future__ import annotations

import functools
from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from toptree.operators import boxes
from toptree.operators.placement import NODE, PlacedFrame
from toptree.plans import fractions
from toptree.plans.anatomy import TreeAnatomy
from toptree.plans.cost import CostMeter

ROUTINGS = ("fused", "staged")


def key_sizes(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], keys: DataFrame) -> DataFrame:
    """key, _node, r_rows, s_rows: a broadcast semi-join and one partial aggregate; keys x nodes rows."""
    few = F.broadcast(keys)
    a = r.df.join(few, list(on), "left_semi").select(*on, NODE, F.lit(1).alias("a"), F.lit(0).alias("b"))
    b = s.df.join(few, list(on), "left_semi").select(*on, NODE, F.lit(0).alias("a"), F.lit(1).alias("b"))
    return a.unionAll(b).groupBy(*on, NODE).agg(F.sum("a").cast("long").alias("r_rows"), F.sum("b").cast("long").alias("s_rows"))


def collected_sizes(rows: DataFrame, on: Sequence[str]) -> dict[tuple, dict[str, tuple[int, int]]]:
    out: dict[tuple, dict[str, tuple[int, int]]] = {}
    for x in rows.collect():  # boundary keys x nodes
        out.setdefault(tuple(x[c] for c in on), {})[x[NODE]] = (x["r_rows"], x["s_rows"])
    return both_sided(out)


def both_sided(sizes: Mapping) -> dict:
    return {k: v for k, v in sizes.items() if min(fractions.totals(v)) > 0}


def plan_boundary(anatomy: TreeAnatomy, sizes: dict, mode: str = "descent", slack: float = 1) -> fractions.Layout:
    return fractions.plan_layout(anatomy, sizes, fractions.search_fractions(anatomy, sizes, mode, slack), slack)


def resolve_boundary(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], sizes: Mapping, anatomy: TreeAnatomy, mode: str = "descent", slack: float = 1, routing: str = "fused", meter: CostMeter | None = None, held: Sequence[str] = (), counts: tuple[str, str] | None = None) -> DataFrame | None:
    """The join of the keys in ``sizes`` (key -> node -> rows of both sides) from the initial data, each
    pair once; None if no key has rows on both sides.

    ``fused``: rows go straight to their boxes. ``staged``: they climb to their alpha root, are
    redistributed over roots, topped up where trees share a strip, and packed down, a round each.
    Nodes in ``held`` have all of R already; what it sends them is not charged. ``counts``: see
    ``boxes.met``.
    """
    if routing not in ROUTINGS:
        raise ValueError(f"routing must be one of {ROUTINGS}, not {routing}")
    sizes = both_sided(sizes)
    if not sizes:
        return None
    layout = plan_boundary(anatomy, sizes, mode, slack)
    left, right = r, s
    if on:
        few = F.broadcast(r.df.sparkSession.createDataFrame(list(sizes), r.df.select(*on).schema))
        left, right = (PlacedFrame(x.df.join(few, list(on), "left_semi").select(*x.df.columns), x.topo) for x in (r, s))
    if routing == "staged":
        return ship_staged(left, right, on, anatomy, layout, meter, counts)
    return boxes.ship_boxes(left, right, on, layout.boxes, meter, "boundary", layout, held, counts)


def _mapped(column: Column, table: Mapping[str, str]) -> Column:
    return F.element_at(F.create_map(*(F.lit(x) for pair in sorted(table.items()) for x in pair)), column)


def ship_staged(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], anatomy: TreeAnatomy, layout: fractions.Layout, meter: CostMeter | None = None, counts: tuple[str, str] | None = None) -> DataFrame:
    """The boundary step hop by hop, every hop as rows.

    1. climb: rows go to the root of their alpha tree;
    2. redistribute: rows of each key's longer side go to the root that they are redistributed to;
    3. top-up: other roots whose regions need a row (trees that share a strip, and all that need
       a row of the shorter side) get it from there;
    4. pack: rows go down from each root to its boxes.

    Regions tile the grid exactly, so redistribution needs no dummy rows (``flow.pad_target``).
    """
    within = {b.box: anatomy.root_of[b.node] for b in layout.boxes}
    hops: list[DataFrame] = []
    sides = []
    for p, name, ways in ((r, "r", layout.r_ways), (s, "s", layout.s_ways)):
        side = boxes.numbered(p, on, ways, layout.boxes, name)
        rows = side.rows.withColumn("_own", _mapped(F.col("_from"), anatomy.root_of))
        rows = rows.withColumn("_home", F.coalesce("_home", "_own"))
        at_roots = boxes.matched(side, p, on, layout.regions, rows)
        at_roots = at_roots.withColumn("_roots", F.array_distinct(F.transform("_mine", lambda b: b["node"]))).drop("_mine")
        there = at_roots.withColumn("_region", F.explode("_roots")).drop("_roots", "_own", "_home")
        down = boxes.matched(side, p, on, layout.boxes, there, within)
        sides.append(down)
        hops.append(boxes.hops_of(at_roots, [(0, F.array("_own"), "_from"), (1, F.array("_home"), "_own"), (2, F.col("_roots"), "_home")]))
        hops.append(boxes.hops_of(down, [(3, F.transform("_mine", lambda b: b["node"]), "_region")]))
    if meter is not None:
        rounds = [f"boundary {name}" for name in ("climb", "redistribute", "top-up", "pack")]
        meter.charge_rounds(rounds, functools.reduce(DataFrame.unionByName, hops))
    return boxes.met(*sides, on, counts)
