"""Mixing sources to target weights.

Sizes are words per text. The sources, by code point with null last, have weights that repeat
1, 2, 3, ...; together they share 100 % of all sizes in proportion to their weights, but no
target passes ``most`` times its source's size: what is over goes to the others by weight until
none is above. Rate = target / source size. Each document is taken floor(rate) times, and once
more by a draw that is seeded by its id and size and that succeeds with the probability of the
rate's fraction, so reruns agree and no document is taken more than ``most`` times.

Draws are stratified, so that few or very unequal documents come near their target too. A
source's documents fall into classes of like size (a dozen or less a doubling). The classes, in order, share the
source's expected number of extra copies by rounding a running sum that starts at a seeded
offset; a class gives its extra copies to its documents of smallest draw. A document's
probability stays the fraction, and the words a source takes differ from its target by about
one large document, not by the square root of their number.

Everything is DataFrame code. Source totals, classes and cells of draws are pre-aggregated
before the shuffle, so a source with most of the rows is a few rows per task; the cut of a
class is found by counts over CELLS cells of draws, then over CELLS parts of the cell that holds
it, then by a look into that part.
Tables of sources and classes are broadcast while they are small, so that texts are not shuffled;
beyond that they are joined by a shuffle that deals classes of many rows to several tasks. Orders
over sources are scanned in ranges. Null texts have size 0; sources of size 0 have target 0.
Repeated rows draw the same number. Columns other than doc_id, source and text are not read. An
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from toptree.llm import storage
from toptree.operators import primitives

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (1, 2, 3)
MOST = 3
SEED = "mix-1"
#: Cells of draws in which the cut of a class is looked for: so many, and as many in each.
CELLS = 64


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def _key(source: Column) -> Column:
    """The source as a name that is never null."""
    return F.when(source.isNull(), "n").otherwise(F.concat(F.lit("s"), source.cast("string")))


def targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """(source, source_size, target) from rows of (source, size).

    With sources ordered by cap / weight, if all before one are at their caps, the rest share
    what is left at ``level`` per unit of weight; the true level is the largest that its own
    source's cap allows.
    """
    by_source = storage.written(sizes.groupBy("source").agg(F.sum("size").alias("source_size")).withColumn("last", F.col("source").isNull()).withColumn("one", F.lit(1)))
    ranges = 1 if storage.small(by_source) else None
    table = primitives.prefix_scan(by_source, ["last", "source"], "one", "sum", "nth", ranges)
    table = table.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), ((F.col("nth") - 1) % len(weights) + 1).cast("int")))
    table = table.withColumn("cap", F.col("source_size") * most).withColumn("ratio", F.col("cap").cast("double") / F.col("weight"))
    table = primitives.prefix_scan(table, ["ratio", "nth"], "cap", "sum", "caps", ranges)
    table = storage.written(primitives.prefix_scan(table, ["ratio", "nth"], "weight", "sum", "heavy", ranges))
    words, weight = table.agg(F.coalesce(F.sum("source_size"), F.lit(0)), F.coalesce(F.sum("weight"), F.lit(0))).first()
    level = (F.lit(words) - (F.col("caps") - F.col("cap"))).cast("double") / (F.lit(weight) - F.col("heavy") + F.col("weight"))
    level = table.withColumn("level", level).agg(F.max(F.when(F.col("level") <= F.col("ratio"), F.col("level")))).first()[0]
    target = F.least(F.col("cap").cast("double"), F.col("weight") * F.lit(float(level or 0.0)))
    return table.select("source", "source_size", target.alias("target"))


def size_class(size: str) -> str:
    """SQL for the class of a size: the size itself below 16, then eight classes a doubling."""
    return f"CASE WHEN {size} < 16 THEN {size} ELSE length(bin({size})) * 8 + ((shiftright({size}, length(bin({size})) - 4)) & 7) END"


def _drawn(name: Column) -> Column:
    """A number from 0 up to 1 that is seeded by a name."""
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def draw(doc_id: Column, size: Column, seed: str = SEED) -> Column:
    return _drawn(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")), F.lit(":"), size.cast("string")))


def strata(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED) -> DataFrame:
    """(_mix_key, _mix_class, _n, _mix_size, _mix_target, _mix_times, _mix_cut) per source and class of sizes.

    Of ``sizes`` (see ``_sizes``), a document is taken _mix_times, and once more if its draw is at
    most _mix_cut.
    """
    rows = sizes.select("_mix_key", "_mix_class", F.col("_mix_draw").alias("draw")).withColumn("cell", F.floor(F.col("draw") * CELLS * CELLS).cast("int"))
    stratum = ["_mix_key", "_mix_class"]
    cells = storage.written(rows.groupBy(*stratum, "cell").agg(F.count("*").alias("n")))
    table = targets(sizes, weights, most).select(_key(F.col("source")).alias("_mix_key"), F.col("source_size").alias("_mix_size"), F.col("target").alias("_mix_target"))
    table = cells.groupBy(*stratum).agg(F.sum("n").alias("_n")).join(table, "_mix_key")
    rate = F.when(F.col("_mix_size") > 0, F.col("_mix_target") / F.col("_mix_size")).otherwise(F.lit(0.0))
    table = table.withColumn("_mix_times", F.floor(rate)).withColumn("part", rate - F.floor(rate))
    upto = F.sum("_n").over(Window.partitionBy("_mix_key").orderBy("_mix_class").rowsBetween(Window.unboundedPreceding, 0))  # a row per class
    start = _drawn(F.concat(F.lit(f"{seed}:"), F.col("_mix_key")))
    extra = lambda n: F.floor(n.cast("double") * F.col("part") + F.col("start"))
    table = table.withColumn("upto", upto).withColumn("start", start)
    table = storage.written(table.withColumn("extra", extra(F.col("upto")) - extra(F.col("upto") - F.col("_n"))).drop("upto", "start", "part"))

    few = storage.small(table)

    def holding(counts: DataFrame, wanted: DataFrame, by: list[str], cell: str) -> DataFrame:
        """Per group the cell that holds its ``place``-th smallest draw, and the place in that cell; CELLS rows a group."""
        inside = Window.partitionBy(*by).orderBy(cell).rowsBetween(Window.unboundedPreceding, 0)
        counted = counts.join(F.broadcast(wanted) if few else wanted, by).withColumn("upto", F.sum("n").over(inside))
        counted = counted.where("upto >= place AND upto - n < place")
        return counted.select(*by, cell, (F.col("place") - (F.col("upto") - F.col("n"))).alias("place"))

    wanted = table.where("extra > 0 AND extra < _n").select(*stratum, F.col("extra").alias("place"))
    cells = cells.withColumn("coarse", F.floor(F.col("cell") / CELLS).cast("int"))
    coarse = holding(cells.groupBy(*stratum, "coarse").agg(F.sum("n").alias("n")), wanted, stratum, "coarse")
    holding_ = holding(cells, coarse, [*stratum, "coarse"], "cell").drop("coarse")
    near = rows.join(F.broadcast(holding_) if few else holding_, [*stratum, "cell"])
    nth = F.row_number().over(Window.partitionBy(*stratum).orderBy("draw"))  # the rows of one cell
    cuts = near.withColumn("nth", nth).where("nth = place").select(*stratum, "draw")
    found = F.when(F.col("extra") == 0, -1.0).when(F.col("extra") == F.col("_n"), 2.0).otherwise(F.col("draw"))
    return storage.written(table.join(cuts, stratum, "left").select(*stratum, "_n", "_mix_size", "_mix_target", "_mix_times", found.alias("_mix_cut")))


def _marked(docs: DataFrame, size: Column, seed: str) -> DataFrame:
    """Documents with their size, draw, and the source and class that their stratum goes by."""
    rows = docs.withColumn("_mix_words", size).withColumn("_mix_draw", draw(F.col("doc_id"), F.col("_mix_words"), seed))
    return rows.withColumn("_mix_key", _key(F.col("source"))).withColumn("_mix_class", F.expr(size_class("_mix_words")).cast("int"))


def _sizes(docs: DataFrame, seed: str) -> DataFrame:
    rows = _marked(docs.select("doc_id", "source", "text"), n_words(F.col("text")), seed)
    return storage.written(rows.drop("text").withColumnRenamed("_mix_words", "size"))


def _copies() -> Column:
    return F.col("_mix_times") + F.when(F.col("_mix_draw") <= F.col("_mix_cut"), 1).otherwise(0)


def plan(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED) -> DataFrame:
    """doc_id, size, source_size, target and ``taken`` words of every document; texts are read once."""
    sizes = _sizes(docs, seed)
    rows = storage.attached(sizes, strata(sizes, weights, most, seed), ["_mix_key", "_mix_class"], "_n")
    taken = (_copies() * F.col("size")).cast("long").alias("taken")
    return rows.select("doc_id", "size", F.col("_mix_size").alias("source_size"), F.col("_mix_target").alias("target"), taken)


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED) -> DataFrame:
    """The rows of ``docs``, each as often as it is taken, with all their columns; texts are read twice."""
    table = strata(_sizes(docs, seed), weights, most, seed)
    rows = storage.attached(_marked(docs, n_words(F.col("text")), seed), table, ["_mix_key", "_mix_class"], "_n")
    return rows.withColumn("_mix_copy", F.explode(F.array_repeat(F.lit(1), _copies().cast("int")))).select(*(F.col(f"`{x}`") for x in docs.columns))


_DRAW_SQL = "('0x' || substr(md5({0}), 1, 13))::BIGINT::DOUBLE / 4503599627370496.0"
_CLASS_SQL = size_class("size").replace("shiftright(size, length(bin(size)) - 4)", "size >> (length(bin(size)) - 4)")
PLAN_SQL = rf"""
WITH sized AS (
  SELECT *, {_CLASS_SQL} AS class, CASE WHEN source IS NULL THEN 'n' ELSE 's' || source END AS key,
    {_DRAW_SQL.format(f"'{SEED}:' || coalesce(doc_id::VARCHAR, 'null') || ':' || size::VARCHAR")} AS draw
  FROM (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD}')), 0)::BIGINT AS size FROM documents)),
by_source AS (SELECT source, key, sum(size)::BIGINT AS source_size FROM sized GROUP BY source, key),
placed AS (
  SELECT *, row_number() OVER (ORDER BY source ASC NULLS LAST) AS nth FROM by_source),
capped AS (
  SELECT *, (nth - 1) % 3 + 1 AS weight, {MOST} * source_size AS cap, ({MOST} * source_size)::DOUBLE / ((nth - 1) % 3 + 1) AS ratio FROM placed),
levels AS (
  SELECT *, ((SELECT sum(source_size) FROM capped) - coalesce(sum(cap) OVER (ORDER BY ratio, nth ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
    / sum(weight) OVER (ORDER BY ratio, nth ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM capped),
targets AS (
  SELECT key, source_size, least(cap::DOUBLE, weight * coalesce((SELECT max(level) FROM levels WHERE level <= ratio), 0.0)) AS target FROM levels),
rates AS (SELECT *, CASE WHEN source_size > 0 THEN target / source_size ELSE 0.0 END AS rate, {_DRAW_SQL.format(f"'{SEED}:' || key")} AS start FROM targets),
classes AS (
  SELECT key, class, n, sum(n) OVER (PARTITION BY key ORDER BY class)::BIGINT AS upto FROM (SELECT key, class, count(*) AS n FROM sized GROUP BY key, class)),
extras AS (
  SELECT key, class, source_size, target, floor(rate) AS times,
    floor(upto::DOUBLE * (rate - floor(rate)) + start) - floor((upto - n)::DOUBLE * (rate - floor(rate)) + start) AS extra
  FROM classes JOIN rates USING (key)),
ranked AS (SELECT *, row_number() OVER (PARTITION BY key, class ORDER BY draw) AS nth FROM sized JOIN extras USING (key, class)),
cut AS (SELECT *, coalesce(max(draw) FILTER (nth <= extra) OVER (PARTITION BY key, class), -1.0) AS upto FROM ranked)
SELECT doc_id, size, source_size, target, (size * (times + CASE WHEN draw <= upto THEN 1 ELSE 0 END))::BIGINT AS taken FROM cut
"""
