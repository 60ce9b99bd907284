"""Join shapes beyond the equi-join, built so that no plan multiplies all pairs.

Range and as-of joins become equi-joins on cells or a running last value; everything else in
the relational surface is Spark's own.
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from toptree.operators import primitives


def join_with(left: DataFrame, right: DataFrame, on: Sequence[str], how: str = "inner", algorithm: str | None = None) -> DataFrame:
    """An equi-join, optionally by a named algorithm: broadcast, merge, shuffle_hash."""
    if algorithm not in (None, "broadcast", "merge", "shuffle_hash"):
        raise ValueError(f"unknown algorithm {algorithm}")
    return left.join(right.hint(algorithm) if algorithm else right, list(on), how)


def range_join(points: DataFrame, at: str, ranges: DataFrame, lo: str, hi: str, width: float) -> DataFrame:
    """Points with the half-open ranges [lo, hi) that hold them, by cells of ``width``."""
    cells = F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))
    dealt = ranges.withColumn("_cell", F.explode(cells))
    marked = points.withColumn("_cell", F.floor(F.col(at) / width))
    return marked.join(dealt, "_cell").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("_cell")


DIRECTIONS = ("backward", "forward", "nearest")


def _neighbour(left: DataFrame, right: DataFrame, by: str, at: str, back: bool, out: str) -> DataFrame:
    """Left rows with ``out``, the struct (at, v) of the right row of their key next to them in time.

    One union, cut into ranges of (key, time): each is scanned on its own, and of keys that spread
    over ranges the range's last (or first) hit is carried on, so a heavy key is no single task.
    """
    hit = right.select(F.struct(at, "v")).schema[0].dataType
    tag = 1 if back else 0  # right rows at a left row's own time count in both directions
    a = left.select(F.col(by).alias("_by"), F.col(at).alias("_time"), F.lit(tag).alias("_tag"), F.lit(None).cast(hit).alias("_hit"), F.struct("*").alias("_row"))
    b = right.select(F.col(by).alias("_by"), F.col(at).alias("_time"), F.lit(1 - tag).alias("_tag"), F.struct(at, "v").alias("_hit"), F.lit(None).cast(left.select(F.struct("*")).schema[0].dataType).alias("_row"))
    rows, order = a.unionAll(b), ["_by", "_time", "_tag"]
    cuts = primitives.splitters(rows, order, primitives._ranges(rows, None))
    rows = rows.withColumn("_range", primitives.range_of(order, cuts, rows.schema))
    inside = Window.partitionBy("_by", "_range").orderBy("_time", "_tag")
    inside = inside.rowsBetween(Window.unboundedPreceding, 0) if back else inside.rowsBetween(0, Window.unboundedFollowing)
    pick = F.last if back else F.first
    found = rows.withColumn(out, pick("_hit", ignorenulls=True).over(inside))
    if cuts:
        spread = rows.sparkSession.createDataFrame(sorted({(c[0],) for c in cuts}, key=str), rows.select("_by").schema)
        ends = rows.where("_hit IS NOT NULL").join(F.broadcast(spread), "_by", "left_semi").groupBy("_by", "_range").agg((F.max_by if back else F.min_by)("_hit", F.struct("_time", "_tag")).alias("_end"))
        held = rows.join(F.broadcast(spread), "_by", "left_semi").select("_by", "_range").distinct().join(ends, ["_by", "_range"], "left")
        near = Window.partitionBy("_by").orderBy("_range")  # a row per range
        near = near.rowsBetween(Window.unboundedPreceding, -1) if back else near.rowsBetween(1, Window.unboundedFollowing)
        carried = held.select("_by", "_range", pick("_end", ignorenulls=True).over(near).alias("_carry"))
        found = found.join(F.broadcast(carried), ["_by", "_range"], "left").withColumn(out, F.coalesce(out, "_carry"))
    return found.where(F.col("_row").isNotNull()).select("_row.*", out)


def as_of_join(left: DataFrame, right: DataFrame, by: str, at: str, value: str, out: str, direction: str = "backward") -> DataFrame:
    """Each left row with the value of the right row of its key that is the last at or before it
    (``backward``), the first at or after it (``forward``), or the closer of both (``nearest``; a
    tie goes backward). Of right rows at one time the largest value counts; null keys and times
    meet nothing.
    """
    if direction not in DIRECTIONS:
        raise ValueError(f"direction must be one of {DIRECTIONS}, not {direction}")
    known = right.where(F.col(by).isNotNull() & F.col(at).isNotNull() & F.col(value).isNotNull()).groupBy(by, at).agg(F.max(value).alias("v"))
    rows = left
    for name, back in (("_back", True), ("_ahead", False)):
        if direction in ("nearest", "backward" if back else "forward"):
            rows = _neighbour(rows, known, by, at, back, name)
    absent = F.col(by).isNull() | F.col(at).isNull()
    if direction != "nearest":
        hit = F.col("_back" if direction == "backward" else "_ahead")
        return rows.withColumn(out, F.when(~absent, hit["v"])).drop("_back", "_ahead")

    def apart(x: Column) -> Column:
        far = F.col(at) - x
        return F.abs(F.unix_micros(F.col(at).cast("timestamp")) - F.unix_micros(x.cast("timestamp"))) if "timestamp" in left.schema[at].dataType.simpleString() else F.abs(far)

    back, ahead = F.col("_back"), F.col("_ahead")
    closer = F.when(ahead.isNull() | (apart(back[at]) <= apart(ahead[at])), back["v"]).otherwise(ahead["v"])
    return rows.withColumn(out, F.when(~absent, closer)).drop("_back", "_ahead")


def interval_join(left: DataFrame, right: DataFrame, by: Sequence[str], a: str, b: str, seconds: int) -> DataFrame:
    """Pairs of one key whose timestamps differ by at most ``seconds``, right not before left.

    An equi-join on the key and cells of that length, so a heavy key is spread over its time.
    """
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    cell = lambda c: F.floor(micros(c) / F.lit(seconds * 1_000_000))
    starts = left.withColumn("_cell", F.explode(F.array(cell(a), cell(a) + 1)))
    met = starts.join(right.withColumn("_cell", cell(b)), [*by, "_cell"]).where((micros(b) >= micros(a)) & (micros(b) <= micros(a) + seconds * 1_000_000))
    return met.drop("_cell")


def top_per_group(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group; Spark limits groups before the shuffle."""
    ranked = df.withColumn("_nth", F.row_number().over(Window.partitionBy(*by).orderBy(*order)))
    return ranked.where(F.col("_nth") <= k).drop("_nth")


def hash_sample(df: DataFrame, columns: Sequence[str], one_in: int) -> DataFrame:
    """A sample that every run draws alike."""
    return df.where(F.pmod(F.xxhash64(*columns), F.lit(one_in)) == 0)


def stratified_sample(df: DataFrame, column: str, rates: Mapping[object, float], by: Sequence[str], seed: str = "") -> DataFrame:
    """Rows of each stratum at its own rate (0 if it has none), drawn by a hash of ``by``, alike in every run."""
    name = F.concat_ws(":", F.lit(seed), *(F.coalesce(F.col(c).cast("string"), F.lit("null")) for c in by))
    draw = F.conv(F.substring(F.md5(name.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))
    rate = F.lit(0.0)
    for stratum, x in rates.items():
        rate = F.when(F.col(column) == F.lit(stratum), F.lit(float(x))).otherwise(rate)
    return df.where(draw < rate)
