"""The sort step: R replicated once per block, both relations range-partitioned inside blocks.

Ranges are cut on (key, row hash) at the shares that nodes hold. Keys that come to lie on two
nodes are the boundary keys, left to the boundary step; so are keys that would fill more than
HEAVY of the physical partitions of their node, however equal their rows. Everything else joins
where it is, and no key is a partition's main share.

Cut points and candidates for heavy keys come from a sample of rows (not of distinct rows), whose
size depends on the number of nodes alone; both are counted exactly before they are used.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from toptree.operators.boxes import per_group
from toptree.operators.placement import NODE, PlacedFrame, node_expr, tie
from toptree.operators.primitives import FANOUT
from toptree.plans.anatomy import TreeAnatomy
from toptree.plans.cost import CostMeter, as_sends
from toptree.plans.grouping import Block, group_leaves

#: Most sampled rows per node when choosing splitters; three quarters of them are asked for.
PER_NODE = 200
#: A key is heavy beyond so many average partitions and so many rows.
HEAVY, HEAVY_ROWS = 2, 256
_SEED = 17


@dataclass(frozen=True)
class BlockPlan:
    """Blocks as lists of compute nodes, left to right, with the rows each node holds."""

    nodes: tuple[tuple[str, ...], ...]
    weights: Mapping[str, int]

    @property
    def block_of(self) -> dict[str, int]:
        return {v: i for i, nodes in enumerate(self.nodes) for v in nodes}


def plan_blocks(anatomy: TreeAnatomy, tau: float, mode: str = "early_flush") -> BlockPlan:
    order = anatomy.topo.leaf_order()
    if not anatomy.beta:
        return BlockPlan((tuple(order),), anatomy.weights)
    back = {leaf: root for root, leaf in anatomy.leaf_of.items()}
    blocks: list[Block] = group_leaves(anatomy.beta, anatomy.theta, tau, mode)
    nodes = [{v for leaf in b.leaves for v in anatomy.members[back[leaf]]} for b in blocks]
    return BlockPlan(tuple(tuple(v for v in order if v in part) for part in nodes), anatomy.weights)


def _lookup(column: Column, table: Mapping[str, int]) -> Column:
    pairs = [x for k, v in sorted(table.items()) for x in (F.lit(k), F.lit(v))]
    return F.element_at(F.create_map(*pairs), column)


def marked(r: PlacedFrame) -> DataFrame:
    return r.df.withColumnRenamed(NODE, "_from").withColumn("_tie", tie(r.df))


def spray(r: PlacedFrame, plan: BlockPlan) -> DataFrame:
    """R once per block. Copies go straight to where they are sorted to; the leaf of the block that
    a copy is drawn to first only enters the meter (see ``metered_sort``)."""
    return marked(r).withColumn("_block", F.explode(F.array(*map(F.lit, range(len(plan.nodes))))))


def drawn_leaf(plan: BlockPlan, block: int) -> Column:
    """The leaf of a block that a sprayed copy is drawn to, in proportion to the rows leaves hold."""
    nodes = plan.nodes[block]
    weights = [max(plan.weights.get(v, 0), 0) for v in nodes]
    return node_expr(F.xxhash64("_tie", F.lit(block)), weights if sum(weights) else [1] * len(nodes), nodes)


@dataclass(frozen=True)
class Sample:
    """Sampled (key..., hash) of each block in order, and the keys that may be heavy."""

    rows: list[list[tuple]]
    heavy: list[tuple]


def sample_rows(r: DataFrame, s: DataFrame, on: Sequence[str], plan: BlockPlan, total: int) -> Sample:
    """About 3/4 PER_NODE rows per node, whatever the table and however often its rows repeat."""
    by = [*on, "_tie"]
    p = sum(map(len, plan.nodes))
    part = min(1.0, 0.75 * PER_NODE * p / max(1, total))
    drawn = r.select(*by, F.lit(-1).alias("_block")).unionAll(s.select(*by, "_block"))
    if part < 1:
        drawn = drawn.sample(False, part, _SEED)
    found: list[list[tuple]] = [[] for _ in plan.nodes]
    counts: dict[tuple, int] = {}
    for row in drawn.collect():
        *values, block = row
        for i in range(len(plan.nodes)) if block < 0 else (block,):
            found[i].append(tuple(values))
            counts[i, *values[:-1]] = counts.get((i, *values[:-1]), 0) + 1
    # half of what a heavy key shows on average
    least = max(3, part * min(max(HEAVY_ROWS, HEAVY * total / _partitions(r, plan)), total / p) / 2)
    return Sample([sorted(x) for x in found], sorted({k[1:] for k, n in counts.items() if n >= least}))


def _partitions(r: DataFrame, plan: BlockPlan) -> int:
    """Physical partitions of the sorted rows, a whole number per node."""
    nodes = sum(map(len, plan.nodes))
    return nodes * max(1, -(-int(r.sparkSession.conf.get("spark.sql.shuffle.partitions")) // nodes))


def cut_points(sample: Sample, plan: BlockPlan) -> list[list[tuple]]:
    """Per block, the (key, hash) where each node's share of the sorted rows ends."""
    out = []
    for have, nodes in zip(sample.rows, plan.nodes, strict=True):
        total = sum(plan.weights.get(v, 0) for v in nodes)
        cuts, upto = [], 0
        for v in nodes[:-1]:
            upto += plan.weights.get(v, 0) if total else 1
            place = len(have) * upto // (total or len(nodes))
            cuts.append(have[place] if place < len(have) else None)
        out.append(cuts)
    return out


def _edges(cuts: list[list[tuple]], plan: BlockPlan, width: int) -> list[tuple]:
    """The (block, key, hash) from which on rows belong to the second, third, ... node of the plan.

    A block's first node starts with the block (nulls sort first); a node without a cut point
    starts where the next block does, and so gets nothing.
    """
    out: list[tuple] = []
    for i, (nodes, points) in enumerate(zip(plan.nodes, cuts, strict=True)):
        starts = [(i, *(None,) * width)] + [(i + 1, *(None,) * width) if c is None else (i, *c) for c in points]
        out += starts[: len(nodes)]
    return out[1:]


def _reached(mine: Sequence[Column], edge: Sequence[Column | None]) -> Column:
    """Whether a row is at the edge or beyond, nulls first. Column by column: as structs, edges made
    code too long for the JVM to compile, and every row was interpreted."""
    out = F.lit(True)
    for c, x in reversed(list(zip(mine, edge, strict=True))):
        out = c.isNotNull() | out if x is None else F.coalesce((c > x) | ((c == x) & out), F.lit(False))
    return out


def _rank(on: Sequence[str], cuts: list[list[tuple]], plan: BlockPlan, schema, block: Column) -> Column:
    """The row's node as its place in the plan: how many later nodes have started before it."""
    names = [*on, "_tie"]
    mine = [F.col(c) for c in names]
    kinds = [schema[c].dataType for c in names]
    edges = [(edge[0], [None if x is None else F.lit(x).cast(kind) for x, kind in zip(edge[1:], kinds, strict=True)]) for edge in _edges(cuts, plan, len(on) + 1)]
    if len(edges) > FANOUT:
        flat = [F.struct(F.lit(i).alias("k0"), *((F.lit(None).cast(kind) if x is None else x).alias(f"k{j}") for j, (x, kind) in enumerate(zip(edge, kinds, strict=True)))) for i, edge in edges]
        whole = F.struct(block.alias("k0"), *(c.alias(f"k{j}") for j, c in enumerate(mine)))
        return F.size(F.filter(F.array(*flat), lambda e: whole >= e))
    out = F.lit(0)
    for i in range(len(plan.nodes)):  # only cut points of a row's own block are compared
        starts = [all(x is None for x in edge) for _, edge in edges]
        here = F.lit(sum(at < i or at == i and start for (at, _), start in zip(edges, starts, strict=True)))
        for (at, edge), start in zip(edges, starts, strict=True):
            here = here + _reached(mine, edge).cast("int") if at == i and not start else here
        out = F.when(block >= i, here).otherwise(out) if i else here
    return out


def _name(plan: BlockPlan, rank: Column) -> Column:
    return F.get(F.array(*(F.lit(v) for nodes in plan.nodes for v in nodes)), rank)


def node_names(plan: BlockPlan) -> Column:
    return _name(plan, F.col("_rank"))


def weighted_range_sort(rows: DataFrame, on: Sequence[str], plan: BlockPlan, cuts: list[list[tuple]]) -> DataFrame:
    """Rows (with _block and _tie) with ``_rank``, the node by their place in the block's (key, hash) order."""
    return rows.withColumn("_rank", _rank(on, cuts, plan, rows.schema, F.col("_block")))


KeySizes = dict[tuple, dict[str, tuple[int, int]]]


def boundary_keys(left: DataFrame, right: DataFrame, on: Sequence[str], plan: BlockPlan, candidates: list[tuple], limit: float, every: bool = False) -> KeySizes:
    """Of candidate keys, those on two nodes or more of one block, or with more than ``limit`` rows in
    one (``every``: all of them), with the rows of both sides at each holder.

    One broadcast semi-join and one partial aggregate; the result has a few rows per key and node.
    """
    if not candidates:
        return {}
    few = F.broadcast(left.sparkSession.createDataFrame(candidates, left.select(*on).schema))
    sides = [x.join(few, list(on), "left_semi").select(*on, "_block", "_rank", "_from", F.lit(i).alias("side")) for i, x in enumerate((left, right))]
    rows = sides[0].unionAll(sides[1]).groupBy(*on, "_block", "_rank", "_from", "side").agg(F.count("*").alias("n")).collect()
    ranks: dict[tuple, set] = {}
    weight: dict[tuple, int] = {}
    sizes: KeySizes = {}
    for x in rows:
        key = tuple(x[c] for c in on)
        at = sizes.setdefault(key, {})
        ranks.setdefault((key, x["_block"]), set()).add(x["_rank"])
        weight[key, x["_block"]] = weight.get((key, x["_block"]), 0) + x["n"]
        if x["side"] == 1 or x["_block"] == 0:  # R is in every block; it counts once
            r, s = at.get(x["_from"], (0, 0))
            at[x["_from"]] = (r + x["n"], s) if x["side"] == 0 else (r, s + x["n"])
    chosen = {k for k, _ in ranks} if every else {k for (k, i), y in ranks.items() if len(y) > 1 or weight[k, i] > limit}
    return {k: sizes[k] for k in sorted(chosen)}


def end_keys(left: DataFrame, right: DataFrame, on: Sequence[str]) -> list[tuple]:
    """All first and last keys of nodes."""
    rows = left.select("_block", "_rank", *on).unionAll(right.select("_block", "_rank", *on))
    ends = rows.groupBy("_block", "_rank").agg(F.min(F.struct(*on)).alias("lo"), F.max(F.struct(*on)).alias("hi"))
    return sorted({tuple(k) for x in ends.collect() for k in (x["lo"], x["hi"])})  # two per node


def dealt(rows: DataFrame, on: Sequence[str], keys: DataFrame | None, plan: BlockPlan) -> DataFrame:
    """Rows of keys outside ``keys`` in the physical partitions of their node."""
    parts = _partitions(rows, plan)
    sub = parts // sum(map(len, plan.nodes))
    rows = rows.drop("_tie", "_from")
    rows = rows if keys is None else rows.join(F.broadcast(keys), list(on), "left_anti")
    # never null, so that the join need not test a long expression twice
    rows = rows.withColumn("_pid", F.coalesce(F.col("_rank") * sub + F.pmod(F.xxhash64(*on), F.lit(sub)).cast("int"), F.lit(0)))
    return rows.repartitionById(parts, F.col("_pid"))


def local_join(r: DataFrame, s: DataFrame, on: Sequence[str], keys: DataFrame | None, plan: BlockPlan, counts: tuple[str, str] | None = None) -> DataFrame:
    """The equi-join of keys outside ``keys``; both sides are dealt to nodes by id, with no further
    exchange. With ``counts``, sums of either side are joined instead (see ``boxes.per_group``)."""
    left, right, by = dealt(r, on, keys, plan), dealt(s, on, keys, plan).drop("_rank"), ["_pid", "_block", *on]
    if counts:
        left, right = per_group(left, [*by, "_rank"], counts[0]), per_group(right, by, counts[1])
    joined = left.join(right, by)
    return joined.withColumn(NODE, node_names(plan)).drop("_pid", "_block", "_rank")


@dataclass(frozen=True)
class Sorted:
    joined: DataFrame
    sizes: KeySizes  # boundary keys -> node -> rows of both sides
    plan: BlockPlan
    ranked: tuple  # what ``metered_sort`` charges: R, both sides with their places, cut points

    def charge(self, meter: CostMeter, on: Sequence[str], how: str = "direct") -> None:
        r, left, right, cuts = self.ranked
        metered_sort(meter, r, left, right, on, self.plan, cuts, how)


def metered_sort(meter: CostMeter, r: DataFrame, left: DataFrame, right: DataFrame, on: Sequence[str], plan: BlockPlan, cuts: list[list[tuple]], how: str) -> None:
    """Charges the sort. ``drawn``: R first goes, as its own round, to a leaf of each block drawn by the
    rows leaves hold, and from there to its place. ``direct``: one hop."""
    values = [c for c in r.columns if c not in ("_tie", "_from")]
    blocks = range(len(plan.nodes))
    moved = as_sends(right.select(*(c for c in right.columns if c not in ("_tie", "_block", "_rank")), F.array(node_names(plan)).alias("_to")))
    if how == "drawn":
        meter.charge("spray", as_sends(r.select(*values, "_from", F.array(*(drawn_leaf(plan, i) for i in blocks)).alias("_to"))))
        leaf = F.get(F.array(*(drawn_leaf(plan, i) for i in blocks)), F.col("_block"))
        copies = as_sends(left.select(*values, leaf.alias("_from"), F.array(node_names(plan)).alias("_to")))
    elif how == "direct":
        to = F.array(*(_name(plan, _rank(on, cuts, plan, r.schema, F.lit(i))) for i in blocks))
        copies = as_sends(r.select(*values, "_from", to.alias("_to")))
    else:
        raise ValueError(f"spray must be drawn or direct, not {how}")
    meter.charge("block sort", copies.unionAll(moved))


def block_sort_join(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], plan: BlockPlan, meter: CostMeter | None = None, mode: str = "spanning", total: int | None = None, how: str = "direct", counts: tuple[str, str] | None = None) -> Sorted:
    """Everything but boundary keys joined; and those keys: at most one per cut point, and a few heavy ones per node."""
    if mode not in ("spanning", "endpoint"):
        raise ValueError(f"mode must be spanning or endpoint, not {mode}")
    source = marked(r)
    block = F.coalesce(_lookup(F.col("_from"), plan.block_of), F.lit(0))
    right = marked(s).withColumn("_block", block)
    if total is None:
        total = r.df.count() * len(plan.nodes) + s.df.count()
    sample = sample_rows(source, right, on, plan, total)
    cuts = cut_points(sample, plan)
    left, right = weighted_range_sort(spray(r, plan), on, plan, cuts), weighted_range_sort(right, on, plan, cuts)
    found = {c[:-1] for points in cuts for c in points if c is not None} | set(sample.heavy)
    if mode == "endpoint":
        found |= set(end_keys(left, right, on))
    limit = max(HEAVY_ROWS, HEAVY * total / _partitions(left, plan))
    sizes = boundary_keys(left, right, on, plan, sorted(found), limit, mode == "endpoint")
    keys = r.df.sparkSession.createDataFrame(list(sizes), r.df.select(*on).schema) if sizes else None
    done = Sorted(local_join(left, right, on, keys, plan, counts), sizes, plan, (source, left, right, cuts))
    if meter is not None:
        done.charge(meter, on, how)
    return done
