"""Distributed primitives: prefix scan, reduce by key, numbering, predecessor search, semi-join.

All are built on one idea: rows are cut into ranges of their order by splitters from a
deterministic sample; each range is scanned on its own; only range totals (a row per range) are
scanned in one place and carried back. No window ever runs over the whole table, and a key
with a large share of the rows is spread over ranges.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator, Sequence

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from toptree.sources.tables import written

#: Sampled rows per range when choosing splitters.
PER_RANGE = 20
#: Splitters compared one by one, and most ranges of a plan.
FANOUT, MOST_RANGES = 64, 1 << 15
#: Fewest rows of a range when the number of rows is known.
RANGE_ROWS = 100_000

OPS = {
    "sum": (F.sum, lambda a, b: F.coalesce(a + b, a, b)),
    "max": (F.max, lambda a, b: F.greatest(a, b)),
    "min": (F.min, lambda a, b: F.least(a, b)),
    "count": (F.count, lambda a, b: F.coalesce(a + b, a, b)),
    "product": (F.product, lambda a, b: F.coalesce(a * b, a, b)),
}


def splitters(df: DataFrame, order: Sequence[str], ranges: int, total: int | None = None) -> list[tuple]:
    """Up to ranges - 1 rows of the order that cut it into about equal ranges.

    The sample is drawn by a hash of the order columns, so every run and retry cuts alike; it
    holds about PER_RANGE * ranges rows, whatever the table. ``total`` saves counting the rows.
    """
    if ranges < 2:
        return []
    keys = df.select(*order)
    step = max(1, (keys.count() if total is None else total) // (PER_RANGE * ranges))
    # equal rows hash alike: drawn as one, they count once, so repeats cannot swell the sample
    drawn = keys.where(F.pmod(F.xxhash64(*order), F.lit(step)) == 0).distinct() if step > 1 else keys.distinct()
    sample = sorted((tuple(r) for r in drawn.collect()), key=_nulls_first)
    if len(sample) < 2:
        return []
    cuts = [sample[len(sample) * i // ranges] for i in range(1, ranges)]
    return [c for i, c in enumerate(cuts) if i == 0 or c != cuts[i - 1]]


def _nulls_first(row: tuple) -> tuple:
    return tuple((x is not None, x if x is not None else 0) for x in row)


def range_of(order: Sequence[str], cuts: Sequence[tuple], schema) -> Column:
    """Number of splitters at or below the row: its range.

    Up to FANOUT splitters are compared one by one in generated code. More go in two levels, so
    a row is compared with about twice the root of their number.
    """
    if not cuts:
        return F.lit(0)
    mine = F.struct(*(F.col(c).alias(c) for c in order))

    def edge(cut: tuple) -> Column:
        return F.struct(*(F.lit(x).cast(schema[c].dataType).alias(c) for c, x in zip(order, cut, strict=True)))

    def below(some: Sequence[tuple]) -> Column:
        out = F.lit(0)
        for cut in some:
            out = out + (mine >= edge(cut)).cast("int")
        return out

    if len(cuts) <= FANOUT:
        return below(cuts)
    step = math.ceil(math.sqrt(len(cuts)))
    runs = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    run = below([r[0] for r in runs[1:]])  # the run that the row falls in
    fine = F.get(F.array(*(F.array(*map(edge, r)) for r in runs)), run)
    return run * step + F.size(F.filter(fine, lambda e: mine >= e))


def _ranges(df: DataFrame, ranges: int | None, total: int | None = None) -> int:
    """As many ranges as shuffle partitions, within what a plan can hold and, if it is known, what the rows are worth."""
    most = min(MOST_RANGES, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return ranges or (most if total is None else min(most, 1 + total // RANGE_ROWS))


def prefix_scan(df: DataFrame, order: Sequence[str], value: str, op: str = "sum", out: str = "scan", ranges: int | None = None) -> DataFrame:
    """Each row with the inclusive scan of ``value`` over the total order of ``order``."""
    agg, join = OPS[op]
    cuts = splitters(df, order, _ranges(df, ranges))
    rows = df.withColumn("_range", range_of(order, cuts, df.schema))
    totals = rows.groupBy("_range").agg(agg(value).alias("_total"))
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)  # a row per range
    combine = F.sum if op in ("sum", "count") else agg
    carried = totals.select("_range", combine("_total").over(before).alias("_carry"))
    inside = Window.partitionBy("_range").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    scanned = rows.withColumn("_part", agg(value).over(inside)).join(F.broadcast(carried), "_range")
    return scanned.withColumn(out, join(F.col("_part"), F.col("_carry"))).drop("_range", "_part", "_carry")


def fold_scan(df: DataFrame, order: Sequence[str], value: str, combine: Callable, kind: str, key: Sequence[str] = (), out: str = "scan", ranges: int | None = None) -> DataFrame:
    """Each row with the inclusive scan of ``value`` by any associative function, over the order of
    ``order``; with ``key``, inside each key (a segmented scan). ``kind`` is the result's type.

    Ranges stream through Python in order, one running value at a time; a row per range (its last
    key and value, and whether it is of one key) is folded on the driver and carried back.
    """
    by = [*key, *order]
    rows = df.withColumn("_range", range_of(by, splitters(df, by, _ranges(df, ranges)), df.schema).cast("int"))
    rows = rows.repartition("_range").sortWithinPartitions("_range", *by)
    names = list(key)

    def inside(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        place, state = None, None
        for frame in frames:
            found = []
            for here, x in zip(zip(frame["_range"], *(frame[c] for c in names), strict=True), frame[value], strict=True):
                state = x if here != place else combine(state, x)
                place = here
                found.append(state)
            yield frame.assign(_part=found)

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    scanned = written(rows.mapInPandas(inside, f"{schema}, _part {kind}"))
    keys = F.struct(*names) if names else F.struct(F.lit(0).alias("_none"))
    ends = scanned.groupBy("_range").agg(F.max_by("_part", F.struct(*by)).alias("last"), F.min(keys).alias("lo"), F.max(keys).alias("hi"))
    carried: dict[int, tuple] = {}  # range -> (key, value) that its first key goes on from
    state = None
    for r in sorted(ends.collect(), key=lambda x: x["_range"]):  # a row per range
        if state is not None:
            carried[r["_range"]] = state
        one = r["lo"] == r["hi"] and state is not None and state[0] == tuple(r["hi"])
        state = (tuple(r["hi"]), combine(state[1], r["last"]) if one else r["last"])

    def across(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            found = []
            for r, *here, x in zip(frame["_range"], *(frame[c] for c in names), frame["_part"], strict=True):
                known = carried.get(r)
                found.append(combine(known[1], x) if known is not None and (not names or known[0] == tuple(here)) else x)
            yield frame.assign(**{out: found}).drop(columns=["_range", "_part"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    return scanned.mapInPandas(across, f"{schema}, {out} {kind}")


def multi_number(df: DataFrame, key: Sequence[str], order: Sequence[str], out: str = "_rn", ranges: int | None = None, total: int | None = None) -> DataFrame:
    """Rows of each key numbered 1..n in ``order``; the number of a key's last row is its count.

    Only a key that holds a splitter can spread over ranges, so offsets are a few rows per range.
    """
    by = [*key, *order]
    cuts = splitters(df, by, _ranges(df, ranges, total), total)
    rows = df.withColumn("_range", range_of(by, cuts, df.schema))
    inside = Window.partitionBy(*key, "_range").orderBy(*order)
    numbered = rows.withColumn(out, F.row_number().over(inside).cast("long"))
    return _with_offset(rows, numbered, key, cuts, F.count("*"), out).drop("_range")


def _with_offset(rows: DataFrame, scanned: DataFrame, key: Sequence[str], cuts: list[tuple], agg: Column, out: str, join=lambda a, b: a + F.coalesce(b, F.lit(0)), combine=F.sum) -> DataFrame:
    """Adds to ``out`` what earlier ranges of the same key hold."""
    if not cuts:
        return scanned
    spread = sorted({c[: len(key)] for c in cuts}, key=_nulls_first)
    schema = rows.select(*key).schema
    keys = rows.sparkSession.createDataFrame(spread, schema).toDF(*(f"_k{i}" for i in range(len(key))))
    same = [rows[c].eqNullSafe(keys[f"_k{i}"]) for i, c in enumerate(key)]
    held = rows.join(F.broadcast(keys), _all(same), "left_semi").groupBy(*key, "_range").agg(agg.alias("_n"))
    before = Window.partitionBy(*key).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = held.select(*(F.col(c).alias(f"_k{i}") for i, c in enumerate(key)), F.col("_range").alias("_kr"), combine("_n").over(before).alias("_before"))
    match = [scanned[c].eqNullSafe(offsets[f"_k{i}"]) for i, c in enumerate(key)] + [scanned["_range"] == offsets["_kr"]]
    rows_ = scanned.join(F.broadcast(offsets), _all(match), "left")
    return rows_.withColumn(out, join(F.col(out), F.col("_before"))).drop("_before", "_kr", *(f"_k{i}" for i in range(len(key))))


def _all(tests: Sequence[Column]) -> Column:
    out = tests[0]
    for t in tests[1:]:
        out = out & t
    return out


def reduce_by_key(df: DataFrame, key: Sequence[str], value: str, op: str = "sum", impl: str = "hash", order: Sequence[str] = (), out: str = "reduced", ranges: int | None = None) -> DataFrame:
    """key and the reduction of its values. ``scan``: a segmented scan whose last row per key is the
    answer; ``hash``: partial and final aggregation."""
    agg, join = OPS[op]
    if impl == "hash":
        return df.groupBy(*key).agg(agg(value).alias(out))
    if impl != "scan":
        raise ValueError(f"impl must be scan or hash, not {impl}")
    rows = df.withColumn("_tie", F.xxhash64(*(F.col(c) for c in df.columns)))
    by = [*key, *order, "_tie"]
    cuts = splitters(rows, by, _ranges(df, ranges))
    rows = rows.withColumn("_range", range_of(by, cuts, rows.schema))
    running = Window.partitionBy(*key, "_range").orderBy(*order, "_tie").rowsBetween(Window.unboundedPreceding, 0)
    scanned = rows.withColumn("_at", F.row_number().over(Window.partitionBy(*key, "_range").orderBy(*order, "_tie"))).withColumn(out, agg(value).over(running))
    last = scanned.withColumn("_last", F.max("_at").over(Window.partitionBy(*key, "_range"))).where("_at = _last")
    combine = F.sum if op in ("sum", "count") else agg
    full = _with_offset(rows, last, key, cuts, agg(value), out, join, combine)
    # first-of-key exchange: of the (at most one per range) partial answers of a key, the last stays
    latest = Window.partitionBy(*key).orderBy(F.col("_range").desc())
    return full.withColumn("_nth", F.row_number().over(latest)).where("_nth = 1").select(*key, out)


def multi_search(keys: DataFrame, key: str, queries: DataFrame, query: str, out: str = "pred", ranges: int | None = None) -> DataFrame:
    """Each query row with the largest key at or below it (null if none): a running maximum over both."""
    kind = keys.schema[key].dataType
    left = keys.where(F.col(key).isNotNull()).select(F.col(key).alias("_v"), F.lit(0).alias("_tag"), F.col(key).alias("_key"), F.lit(None).cast(queries.select(F.struct("*")).schema[0].dataType).alias("_row"))
    right = queries.select(F.col(query).cast(kind).alias("_v"), F.lit(1).alias("_tag"), F.lit(None).cast(kind).alias("_key"), F.struct("*").alias("_row"))
    both = left.unionAll(right)
    found = prefix_scan(both, ["_v", "_tag"], "_key", "max", out, ranges)
    return found.where("_tag = 1").select("_row.*", out)


def semi_join(left: DataFrame, right: DataFrame, on: str, impl: str = "builtin", anti: bool = False) -> DataFrame:
    """Rows of ``left`` with (or, anti, without) a partner; ``search`` keeps rows whose predecessor is their own key."""
    if impl == "builtin":
        return left.join(right.select(on), on, "left_anti" if anti else "left_semi")
    if impl != "search":
        raise ValueError(f"impl must be search or builtin, not {impl}")
    found = multi_search(right.select(on).distinct(), on, left, on, "_pred")
    hit = F.coalesce(F.col("_pred") == F.col(on), F.lit(False))
    return found.where(~hit if anti else hit).drop("_pred")
