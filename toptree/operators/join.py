"""Joins planned against a tree: the general join, its special shapes, products and intersections."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.operators import blocksort, boundary, primitives
from toptree.operators.placement import NODE, PlacedFrame, sizes_of, tie
from toptree.plans.anatomy import TreeAnatomy, anatomy
from toptree.plans.cost import CostMeter, as_sends, broadcast_loads, c_int, gather_cost, worst
from toptree.plans.topology import Topology

STRATEGIES = ("auto", "general", "single_tree", "star", "replicate", "worst_case", "uniform")


def without_null_keys(p: PlacedFrame, on: Sequence[str]) -> PlacedFrame:
    test = F.lit(True)
    for c in on:
        test = test & F.col(c).isNotNull()
    return p.with_rows(p.df.where(test))


def orient_sides(r: PlacedFrame, s: PlacedFrame, phi: dict | None = None) -> tuple[PlacedFrame, PlacedFrame, dict, bool]:
    """(smaller, larger, rows of both per node, whether they were swapped)."""
    phi = sizes_of(r, s) if phi is None else phi
    if sum(x[0] for x in phi.values()) <= sum(x[1] for x in phi.values()):
        return r, s, phi, False
    return s, r, {v: (b, a) for v, (a, b) in phi.items()}, True


def _ordered(df: DataFrame, on: Sequence[str], r: PlacedFrame, s: PlacedFrame) -> DataFrame:
    return df.select(*on, *(c for c in r.columns if c not in on), *(c for c in s.columns if c not in on), NODE)


def topo_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], how: str = "inner", strategy: str = "auto", meter: CostMeter | None = None, boundary_mode: str = "spanning", fractions: str = "descent", slack: float = 1, routing: str = "fused", grouping: str = "early_flush", spray: str = "direct", phi: dict | None = None, begun: blocksort.Sorted | None = None) -> DataFrame:
    """Equi-join of placed frames; the result keeps ``_node``, the node where each row was made.

    ``auto`` replicates the smaller side when every link is cheap to cross with it (no alpha
    link), else sorts in blocks and packs boundary keys. ``slack`` is the area that boxes get at
    first; where they do not cover a key's grid it grows until they do. ``spray`` says how the
    sort's first hop is metered (see ``blocksort.metered_sort``). ``phi`` gives the rows of both
    sides per node to plan with (a frozen plan); without it they are counted. ``begun`` is the sort
    of the same sides by the same blocks, planned before. Outer joins are the inner join and the
    rows without a partner, padded where they lie.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    if how not in ("inner", "left", "right", "full"):
        raise ValueError(f"how must be inner, left, right or full, not {how}")
    if clash := (set(r.columns) & set(s.columns)) - set(on):
        raise ValueError(f"columns on both sides: {sorted(clash)}")
    a, b = without_null_keys(r, on), without_null_keys(s, on)
    frozen = phi is not None
    small, large, phi, _ = orient_sides(a, b, phi)
    shape = anatomy(r.topo, phi)
    if strategy == "worst_case":
        inner = worst_case_join(small, large, on, phi, meter)
    elif strategy == "replicate" or strategy in ("auto", "uniform") and shape.shape == "beta":
        inner = replicate_small(small, large, on, meter, rows=None if frozen else sum(x[0] for x in phi.values()))
    elif strategy == "star":
        inner = star_join(small, large, on, shape, meter, slack)
    else:
        if strategy == "single_tree" and shape.shape != "alpha":
            raise ValueError("some link is no alpha link: the network is not a single tree")
        plan = blocksort.plan_blocks(shape, sum(x[0] for x in phi.values()), grouping)
        rows = sum(x[0] for x in phi.values()) * len(plan.nodes) + sum(x[1] for x in phi.values())
        if begun is None:
            done = blocksort.block_sort_join(small, large, on, plan, meter, boundary_mode, rows, spray)
        else:
            done = begun
            if meter is not None:
                done.charge(meter, on, spray)
        rest = boundary.resolve_boundary(small, large, on, done.sizes, shape, fractions, slack, routing, meter)
        inner = done.joined if rest is None else _ordered(done.joined, on, r, s).unionAll(_ordered(rest, on, r, s))
    inner = _ordered(inner, on, r, s)
    if how in ("left", "full"):
        inner = inner.unionByName(_unmatched(r, s, on), allowMissingColumns=True)
    if how in ("right", "full"):
        inner = inner.unionByName(_unmatched(s, r, on), allowMissingColumns=True)
    return inner.select(*on, *(c for c in r.columns if c not in on), *(c for c in s.columns if c not in on), NODE)


def topo_join_sums(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], meter: CostMeter | None = None) -> DataFrame:
    """The general join for sums over its pairs, without making them: rows move as in ``topo_join``,
    and where they meet, in a partition or a box, each side is summed up first.

    A row per key and meeting place: ``_node``, the sums of both sides' columns there (numbers all),
    and ``_r_rows`` and ``_s_rows``. All rows of R there pair with all of S, so pairs are
    ``_r_rows * _s_rows``, and a column of R adds up to its sum times ``_s_rows`` over them.
    """
    if clash := (set(r.columns) & set(s.columns)) - set(on):
        raise ValueError(f"columns on both sides: {sorted(clash)}")
    small, large, phi, swapped = orient_sides(without_null_keys(r, on), without_null_keys(s, on))
    counts = ("_s_rows", "_r_rows") if swapped else ("_r_rows", "_s_rows")
    shape = anatomy(r.topo, phi)
    total = sum(x[0] for x in phi.values())
    plan = blocksort.plan_blocks(shape, total)
    done = blocksort.block_sort_join(small, large, on, plan, meter, total=total * len(plan.nodes) + sum(x[1] for x in phi.values()), counts=counts)
    rest = boundary.resolve_boundary(small, large, on, done.sizes, shape, meter=meter, counts=counts)
    return done.joined if rest is None else done.joined.unionByName(rest)


def _unmatched(p: PlacedFrame, other: PlacedFrame, on: Sequence[str]) -> DataFrame:
    """Merged, never broadcast: Spark takes a key column's size from the compressed file, and keys of
    millions of rows for small."""
    return p.df.join(other.df.select(*on).hint("merge"), list(on), "left_anti")


def copies(r: PlacedFrame, nodes: Sequence[str]) -> DataFrame:
    """R's rows at each of ``nodes``. Made by a product with the nodes, which Spark's size estimates
    count; ``explode`` they take for one row each, and so all copies for small enough to broadcast."""
    names = r.df.sparkSession.range(0, len(nodes), 1, 1).select(F.get(F.array(*map(F.lit, nodes)), F.col("id").cast("int")).alias(NODE))
    return r.rows.crossJoin(F.broadcast(names))


#: Most pairs that one task is to make; keys with more are sliced.
MOST_PAIRS = 1 << 22
#: Most tasks that a join is spread over.
MOST_TASKS = 1 << 13


def spread(r: DataFrame, s: DataFrame, on: Sequence[str]) -> DataFrame:
    """The join of ``r`` and ``s`` on ``on`` in tasks of about MOST_PAIRS pairs, however few bytes its
    sides have: adaptive execution goes by bytes, and puts two small sides with very many pairs into a
    task or two. Rows of S with a key of more pairs are dealt to slices, each with R's rows of the key.
    """
    a, b = (x.groupBy(*on).agg(F.count("*").alias(c)) for x, c in ((r, "_a"), (s, "_b")))
    found = a.join(b, list(on)).select(*on, F.ceil(F.col("_a") * F.col("_b") / MOST_PAIRS).cast("int").alias("_slices"))
    tasks = found.agg(F.sum("_slices")).first()[0] or 0
    parts = int(s.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    few = F.broadcast(found.where("_slices > 1"))  # as many rows as the pairs have MOST_PAIRS, at most
    one = F.coalesce("_slices", F.lit(1))
    left = r.join(few, list(on), "left").withColumn("_slice", F.explode(F.sequence(F.lit(0), one - 1))).drop("_slices")
    right = s.join(few, list(on), "left").withColumn("_slice", F.pmod(tie(s), one).cast("int")).drop("_slices")
    by = [*on, "_slice"]
    # a side small enough to broadcast would leave the pairs to as many tasks as the other has files
    return left.join(right.repartition(max(parts, min(tasks, MOST_TASKS)), *by).hint("merge"), by).drop("_slice")


#: Most copies that are broadcast.
FEW_COPIES = 1 << 12


def replicate_small(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], meter: CostMeter | None = None, even: bool = False, rows: int | None = None) -> DataFrame:
    """R to every node that holds rows of S; S stays. A merge join on (node, key), for by the sizes of
    compressed files Spark would broadcast sides of millions of rows; only copies of an R that was
    counted (``rows``) and is tiny are broadcast. ``even``: see ``spread``."""
    nodes = r.topo.compute_nodes
    if meter is not None:
        held = {x[NODE]: x["count"] for x in r.df.groupBy(NODE).count().collect()}  # a row per node
        meter.charge_links("replicate", broadcast_loads(r.topo, held))
    if even:
        return spread(copies(r, nodes), s.df, [*on, NODE])
    if rows is not None and rows * len(nodes) <= FEW_COPIES:
        return F.broadcast(copies(r, nodes)).join(s.df, [*on, NODE])
    return copies(r, nodes).join(s.df.hint("merge"), [*on, NODE])


def single_tree_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], meter: CostMeter | None = None) -> DataFrame:
    return topo_join(r, s, on, strategy="single_tree", meter=meter)


def star_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], shape: TreeAnatomy | None = None, meter: CostMeter | None = None, slack: float = 1, fractions: str = "descent") -> DataFrame:
    """One router: nodes behind beta links get all of R and join their own S; the others sort R with
    their own S. Their boundary keys are products over the whole star: nodes behind beta links,
    which have R already, take S rows in proportion to their fractions, the others squares."""
    small, large, phi, _ = orient_sides(r, s)
    shape = shape or anatomy(r.topo, phi)
    routers = [v for v in r.topo.nodes if v not in r.topo.compute]
    if len(routers) != 1:
        raise ValueError("not a star")
    heavy = [v for v in r.topo.compute_nodes if shape.classes[v, routers[0]] == "beta"]
    light = [v for v in r.topo.compute_nodes if v not in heavy]
    at_heavy = large.with_rows(large.df.where(F.col(NODE).isin(heavy)))
    at_light = large.with_rows(large.df.where(F.col(NODE).isin(light)))
    parts = []
    if heavy:
        if meter is not None:
            to = F.array(*map(F.lit, heavy))
            meter.charge("replicate", as_sends(small.df.withColumnRenamed(NODE, "_from").withColumn("_to", to)))
        parts.append(copies(small, heavy).join(at_heavy.df, [*on, NODE]))
    if light:
        plan = blocksort.BlockPlan((tuple(light),), {v: x[1] for v, x in phi.items() if v in light})
        done = blocksort.block_sort_join(small, at_light, on, plan, meter)
        parts.append(done.joined)
        rest = boundary.resolve_boundary(small, at_light, on, done.sizes, shape, fractions, slack, meter=meter, held=heavy)
        if rest is not None:
            parts.append(rest)
    out = _ordered(parts[0], on, r, s)
    for p in parts[1:]:
        out = out.unionAll(_ordered(p, on, r, s))
    return out


def worst_case_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], phi: dict | None = None, meter: CostMeter | None = None) -> DataFrame:
    """Gather on one node when both sides are equally large, else broadcast the smaller."""
    small, large, phi_, _ = orient_sides(r, s)
    if sum(x[0] for x in phi_.values()) == sum(x[1] for x in phi_.values()):
        return gather_join(small, large, on, None, meter)
    return replicate_small(small, large, on, meter, even=True)


def gather_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], node: str | None = None, meter: CostMeter | None = None) -> DataFrame:
    """All rows to one (logical) node, the best by default."""
    phi = sizes_of(r, s)
    node = node or gather_cost(r.topo, phi)[1]
    if meter is not None:
        to = F.array(F.lit(node))
        meter.charge("gather", as_sends(r.df.withColumnRenamed(NODE, "_from").withColumn("_to", to)).unionAll(as_sends(s.df.withColumnRenamed(NODE, "_from").withColumn("_to", to))))
    return r.rows.join(s.rows, list(on)).withColumn(NODE, F.lit(node))


def topo_cross(r: PlacedFrame, s: PlacedFrame, meter: CostMeter | None = None, slack: float = 1, fractions: str = "descent", routing: str = "fused") -> DataFrame:
    """The product of all rows: one key and no sort. The longer side is redistributed over the alpha
    trees by the fractions found, the shorter goes to every tree, each packs its part."""
    small, large, phi, _ = orient_sides(r, s)
    rows = boundary.resolve_boundary(small, large, [], {(): phi}, anatomy(r.topo, phi), fractions, slack, routing, meter)
    if rows is None:
        # one side is empty: no row of either meets another
        rows = small.rows.withColumn("_one", F.lit(0)).join(large.df.withColumn("_one", F.lit(1)), "_one").drop("_one")
    return _ordered(rows, [], r, s)


def topo_intersect(a: PlacedFrame, b: PlacedFrame, meter: CostMeter | None = None) -> DataFrame:
    """Rows in both, once: a join whose keys are distinct on either side, so no key needs boxes of its own."""
    on = a.columns
    left, right = (PlacedFrame(p.df.groupBy(*on).agg(F.min(NODE).alias(NODE)), p.topo) for p in (a, b))
    return topo_join(left, right, on, meter=meter).select(*on)


def compare(topo: Topology, phi: dict) -> dict[str, float]:
    """Costs that need no run: C_int, broadcast of the smaller side, best gather."""
    small = {v: x[0] for v, x in phi.items()}
    return {"c_int": c_int(topo, phi), "broadcast": worst(topo, broadcast_loads(topo, small)), "gather": gather_cost(topo, phi)[0]}


def semi(left: PlacedFrame, right: PlacedFrame, on: str, impl: str = "builtin") -> PlacedFrame:
    return left.with_rows(primitives.semi_join(left.df, right.df, on, impl))
