"""What follows a join: aggregation, sparse matrix products, acyclic joins and their orders."""

from __future__ import annotations

import itertools
from collections.abc import Mapping, Sequence
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from toptree.operators.join import topo_join
from toptree.operators.placement import PlacedFrame
from toptree.plans.cost import CostMeter
from toptree.sources.tables import written


def join_then_aggregate(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], by: Sequence[str], aggs: Mapping[str, Column], meter: CostMeter | None = None, strategy: str = "auto") -> DataFrame:
    """The join, reduced where its rows lie before groups meet (partial aggregation)."""
    joined = topo_join(r, s, on, strategy=strategy, meter=meter)
    return joined.groupBy(*by).agg(*(c.alias(k) for k, c in aggs.items()))


def eager_aggregate(r: DataFrame, s: DataFrame, on: Sequence[str], by: Sequence[str], value: str, out: str = "total") -> DataFrame:
    """Sum of a column of S per group of R's columns, S summed per key before it meets R."""
    summed = s.groupBy(*on).agg(F.sum(value).alias("_sum"))
    return r.join(summed, list(on)).groupBy(*by).agg(F.sum("_sum").alias(out))


def sparse_matmul(a: PlacedFrame, b: PlacedFrame, meter: CostMeter | None = None) -> DataFrame:
    """(row, col, val) triples multiplied: join on the shared index, multiply, sum per cell."""
    left = a.with_rows(a.df.select(F.col("row").alias("i"), F.col("col").alias("k"), F.col("val").alias("x"), "_node"))
    right = b.with_rows(b.df.select(F.col("row").alias("k"), F.col("col").alias("j"), F.col("val").alias("y"), "_node"))
    joined = topo_join(left, right, ["k"], meter=meter)
    return joined.groupBy(F.col("i").alias("row"), F.col("j").alias("col")).agg(F.sum(F.col("x") * F.col("y")).alias("val"))


#: Independent joins that are metered at a time.
AT_ONCE = 4

Edge = tuple[str, str, str, str]  # relation, its column, relation, its column


def full_reduction(rels: Mapping[str, DataFrame], edges: Sequence[Edge]) -> dict[str, DataFrame]:
    """Semi-joins leaf to root and back along the join tree, so that no dangling row travels."""
    out = dict(rels)
    for a, x, b, y in [*edges, *((b, y, a, x) for a, x, b, y in reversed(edges))]:
        keys = out[a].select(F.col(x).alias(y)).distinct()
        out[b] = out[b].join(keys, y, "left_semi").select(*rels[b].columns)
    return {k: written(df) for k, df in out.items()}


def acyclic_join(rels: Mapping[str, PlacedFrame], edges: Sequence[Edge], order: Sequence[str] | None = None, reduce: bool = True, meter: CostMeter | None = None) -> DataFrame:
    """Pairwise planned joins in ``order`` (each relation must touch an earlier one); an
    intermediate result starts the next join from the nodes where it was made."""
    order = list(order or _orders(list(rels), edges)[0])
    frames = {k: p.df for k, p in rels.items()}
    if reduce:
        slim = full_reduction({k: p.df for k, p in rels.items()}, edges)
        frames = {k: slim[k] for k in rels}
    have, done = rels[order[0]].with_rows(frames[order[0]]), {order[0]}
    for name in order[1:]:
        joined = _joined(have, rels[name].with_rows(frames[name]), name, done, edges, meter)
        # the next join's plan starts from counts of this one: files, not the joins before
        have = have.with_rows(joined if name == order[-1] else written(joined))
        done.add(name)
    return have.df


def _joined(have: PlacedFrame, right: PlacedFrame, name: str, done: set[str], edges: Sequence[Edge], meter: CostMeter | None) -> DataFrame:
    """The next pairwise join, on every edge between the relation and those done."""
    links = [(x, y) for a, x, b, y in edges if a in done and b == name] + [(y, x) for a, x, b, y in edges if b in done and a == name]
    if not links:
        raise ValueError(f"{name} touches none of {sorted(done)}")
    left, other = have.df, right.df
    for i, (x, y) in enumerate(links):
        left, other = left.withColumn(f"j{i}", F.col(x)), other.withColumn(f"j{i}", F.col(y))
    on = [f"j{i}" for i in range(len(links))]
    return topo_join(have.with_rows(left), right.with_rows(other), on, meter=meter).drop(*on)


def _orders(names: Sequence[str], edges: Sequence[Edge]) -> list[tuple[str, ...]]:
    near: dict[str, set[str]] = {n: set() for n in names}
    for a, _, b, _ in edges:
        near[a].add(b)
        near[b].add(a)
    return [o for o in itertools.permutations(names) if all(near[o[i]] & set(o[:i]) for i in range(1, len(o)))]


def compare_orders(rels: Mapping[str, PlacedFrame], edges: Sequence[Edge], reduce: bool = True, most: int = 24) -> list[tuple[tuple[str, ...], float, int, int]]:
    """(order, metered cost, rounds, rows) of the legal orders of a small chain, cheapest first.

    Relations are reduced once, and orders that begin alike, or with the same two relations, share
    the joins that they begin with. Costs are of rows; whole results are counted, not written.
    AT_ONCE joins run side by side, since each is mostly small jobs one after the other.
    """
    topo = next(iter(rels.values())).topo
    orders = _orders(list(rels), edges)
    if len(orders) > most:
        raise ValueError(f"{len(orders)} orders; meter {most} at most")
    if reduce:
        slim = full_reduction({k: p.df for k, p in rels.items()}, edges)
        rels = {k: p.with_rows(slim[k]) for k, p in rels.items()}
    begun: dict[tuple[str, ...], tuple[PlacedFrame, float, int]] = {(k,): (p, 0.0, 0) for k, p in rels.items()}
    held = {k: p.df.count() for k, p in rels.items()}

    def same(first: tuple[str, ...]) -> tuple[str, ...]:
        """The prefix whose joins are those of ``first``: the first two relations meet as smaller and larger
        in whichever order they are named. Of equally large ones the first named is replicated."""
        a, b, *rest = first
        return first if held[a] <= held[b] else (b, a, *rest)

    def grown(first: tuple[str, ...]) -> tuple[PlacedFrame, float, int]:
        have, total, rounds = begun[first[:-1] if len(first) == 2 else same(first[:-1])]
        meter = CostMeter(topo, sized=False)
        joined = have.with_rows(_joined(have, rels[first[-1]], first[-1], set(first[:-1]), edges, meter))
        # whole results are only counted, and no later join starts from them
        joined = joined if len(first) == len(rels) else joined.with_rows(written(joined.df))
        return joined, total + meter.total(), rounds + meter.rounds()

    if len(rels) == 1:
        return [(o, 0.0, 0, held[o[0]]) for o in orders]
    with ThreadPoolExecutor(AT_ONCE) as pool:
        for n in range(2, len(rels) + 1):
            firsts = sorted({same(o[:n]) for o in orders})
            begun |= dict(zip(firsts, pool.map(grown, firsts), strict=True))
        rows = dict(zip(firsts, pool.map(lambda o: begun[o][0].df.count(), firsts), strict=True))
        out = [(o, *begun[same(o)][1:], rows[same(o)]) for o in orders]
    return sorted(out, key=lambda x: (x[1], x[0]))
