"""Products made by boxes: rows are numbered per key and sent to the boxes that need them.

A row's number comes from its place among its key's rows at its node and the layout's pieces
(which numbers the rows of a node have). Numbers fall into at most CELLS cells per key and side,
and a table of (key, cell) says which boxes meet a cell, so a row is compared with the boxes of
its cell, not with all. Boxes of many rows are cut into tiles by arithmetic on the numbers; no
list of tiles exists anywhere.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from toptree.operators import primitives
from toptree.operators.placement import NODE, PlacedFrame, tie
from toptree.plans.cost import ROUND, CostMeter, as_sends
from toptree.plans.fractions import Layout, Ways
from toptree.plans.packing import Box
from toptree.sources.tables import positioned

#: Most rows along one side of a box that one join group holds; larger boxes are tiled.
TILE = 1 << 12
#: Most cells that the numbers of one key and side fall into.
CELLS = 64
#: Most (box, cell) pairs that a plan broadcasts; more are joined by a shuffle.
MOST_ENTRIES = 2_000_000

#: Columns of rows on their way.
_INNER = ("_at", "_cell", "_from", "_home", "_own", "_roots", "_region")
_BOX = "array<struct<box:long,lo:long,hi:long,tiles:long,node:string>>"


@dataclass(frozen=True)
class Side:
    """Rows of one relation with their holder (_from), number (_at, from 0), cell and home."""

    rows: DataFrame
    lo: str
    hi: str
    levels: Mapping[object, int]


def _key_tuple(key: object) -> tuple:
    return key if isinstance(key, tuple) else (key,)


def _schema(p: PlacedFrame, on: Sequence[str], rest: str) -> T.StructType:
    return T.StructType([*p.df.select(*on).schema.fields, *T._parse_datatype_string(rest).fields])


def numbered(p: PlacedFrame, on: Sequence[str], ways: Ways | None, boxes: Sequence[Box], side: str) -> Side:
    """Rows with their numbers, and their home if the ways give one.

    Equal rows are told apart by where they lie in a written table, so that any number of them is
    spread over tasks.
    """
    lo, hi = f"{side}_lo", f"{side}_hi"
    most: dict[object, int] = {}
    for b in boxes:
        most[b.key] = max(most.get(b.key, 0), getattr(b, hi))
    levels = {k: max(0, (n - 1).bit_length() - (CELLS.bit_length() - 1)) for k, n in most.items()}
    rows = positioned(p.df.withColumnRenamed(NODE, "_from").withColumn("_tie", tie(p.df)))
    if ways is None:  # all rows of a key are numbered together
        rows, ways, place = rows.withColumn("_all", F.lit("")), {(k, ""): [(0, n, 0, None)] for k, n in most.items()}, "_all"
    else:
        place = "_from"
    group = [*on, place]
    rows = primitives.multi_number(rows, group, ["_tie"], total=sum(most.values()))
    table = [(*(_key_tuple(k) if on else ()), v, pieces, levels[k]) for (k, v), pieces in ways.items() if k in levels]
    schema = _schema(p, on, f"{place} string, _ways array<struct<lo:long,hi:long,start:long,home:string>>, _level int")
    pieces = p.df.sparkSession.createDataFrame(table, schema)  # a few pieces per key and node
    rows = rows.join(F.broadcast(pieces), group)
    rows = rows.withColumn("_way", F.get(F.filter("_ways", lambda w: (F.col("_rn") > w["lo"]) & (F.col("_rn") <= w["hi"])), F.lit(0)))
    rows = rows.withColumn("_at", F.col("_way.start") + F.col("_rn") - 1 - F.col("_way.lo")).withColumn("_home", F.col("_way.home"))
    rows = rows.withColumn("_cell", F.expr("shiftright(_at, _level)"))
    return Side(rows.drop("_tie", "_rn", "_ways", "_way", "_level", "_all"), lo, hi, levels)


def matched(side: Side, p: PlacedFrame, on: Sequence[str], boxes: Sequence[Box], rows: DataFrame | None = None, within: Mapping[int, str] | None = None) -> DataFrame:
    """``_mine``: the boxes that need the row. With ``within`` (box -> region), only those of the row's ``_region``."""
    spark = p.df.sparkSession
    other_lo, other_hi = ("s_lo", "s_hi") if side.lo == "r_lo" else ("r_lo", "r_hi")
    found: dict[tuple, list] = {}
    for b in boxes:
        lo, hi, level = getattr(b, side.lo), getattr(b, side.hi), side.levels[b.key]
        entry = (b.box, lo, hi, -(-(getattr(b, other_hi) - getattr(b, other_lo)) // TILE), b.node)
        for cell in range(lo >> level, ((hi - 1) >> level) + 1):
            found.setdefault((*(_key_tuple(b.key) if on else ()), *((within[b.box],) if within else ()), cell), []).append(entry)
    schema = _schema(p, on, ("_region string, " if within else "") + f"_cell long, _boxes {_BOX}")
    table = spark.createDataFrame([(*k, x) for k, x in found.items()], schema)
    few = sum(map(len, found.values())) <= MOST_ENTRIES
    rows = side.rows if rows is None else rows
    rows = rows.join(F.broadcast(table) if few else table, [*on, *(["_region"] if within else []), "_cell"])
    mine = F.filter("_boxes", lambda b: (F.col("_at") >= b["lo"]) & (F.col("_at") < b["hi"]))
    return rows.withColumn("_mine", mine).drop("_boxes")


def _dealt(rows: DataFrame, first: bool) -> DataFrame:
    """A copy per box, and per tile of the box along the other side."""
    rows = rows.withColumn("_b", F.explode("_mine"))
    own: Column = F.floor((F.col("_at") - F.col("_b.lo")) / TILE).cast("long")
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("_b.tiles") - 1))
    rows = rows.withColumn("_other", other).withColumn("_tile", own).withColumn("_box", F.col("_b.box"))
    rows = rows.withColumnsRenamed({"_tile": "_i", "_other": "_j"} if first else {"_tile": "_j", "_other": "_i"})
    rows = rows.withColumn(NODE, F.col("_b.node")) if first else rows
    return rows.drop("_mine", "_b", *_INNER)


def per_group(rows: DataFrame, by: Sequence[str], count: str) -> DataFrame:
    """One row for all rows that meet the same rows: the sums of their columns, and how many they are."""
    sums = (F.sum(f"`{c}`").alias(c) for c in rows.columns if c not in by)
    return rows.groupBy(*by).agg(F.count("*").alias(count), *sums)


def met(left: DataFrame, right: DataFrame, on: Sequence[str], counts: tuple[str, str] | None = None) -> DataFrame:
    """Every pair once: rows of the same tile of the same box. With ``counts``, a row per box instead,
    with the sums of either side (see ``per_group``); sums need no tiles."""
    if counts:
        a, b = (x.withColumn("_b", F.explode("_mine")).withColumn("_box", F.col("_b.box")) for x in (left, right))
        a = a.withColumn(NODE, F.col("_b.node")).drop("_mine", "_b", *_INNER)
        a, b = per_group(a, [*on, "_box", NODE], counts[0]), per_group(b.drop("_mine", "_b", *_INNER), [*on, "_box"], counts[1])
        return a.join(b, [*on, "_box"]).drop("_box")
    return _dealt(left, True).join(_dealt(right, False), [*on, "_box", "_i", "_j"]).drop("_box", "_i", "_j")


def sends_of(rows: DataFrame, to: Column, source: str = "_from") -> DataFrame:
    kept = [c for c in rows.columns if c != "_mine" and c not in _INNER]
    return as_sends(rows.select(*kept, F.col(source).alias("_from"), to.alias("_to")))


def hops_of(rows: DataFrame, hops: Sequence[tuple[int, Column, str]]) -> DataFrame:
    """The sends of several hops, (round, destinations, source) each, in one pass over the rows."""
    kept = [c for c in rows.columns if c != "_mine" and c not in _INNER]
    each = F.explode(F.array(*(F.struct(F.lit(i).alias("i"), F.col(source).alias("a"), to.alias("b")) for i, to, source in hops)))
    rows = rows.withColumn("_hop", each)
    return as_sends(rows.select(*kept, F.col("_hop.i").alias(ROUND), F.col("_hop.a").alias("_from"), F.col("_hop.b").alias("_to")))


def ship_boxes(r: PlacedFrame, s: PlacedFrame, on: Sequence[str], boxes: Sequence[Box], meter: CostMeter | None = None, name: str = "ship boxes", layout: Layout | None = None, held: Sequence[str] = (), counts: tuple[str, str] | None = None) -> DataFrame:
    """The join of the keys that ``boxes`` cover, each pair once, with ``_node`` where it is made.

    No pair outside a box is ever looked at. Without a layout, rows are numbered per key alone.
    Rows of R to nodes in ``held`` are not charged.
    """
    sides = []
    for p, side, ways in ((r, "r", layout and layout.r_ways), (s, "s", layout and layout.s_ways)):
        sides.append(matched(numbered(p, on, ways, boxes, side), p, on, boxes))
    if meter is not None:
        to = F.transform("_mine", lambda b: b["node"])
        meter.charge(name, sends_of(sides[0], F.array_except(to, F.array(*map(F.lit, held)).cast("array<string>"))).unionAll(sends_of(sides[1], to)))
    return met(*sides, on, counts)
