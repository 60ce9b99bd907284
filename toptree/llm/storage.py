"""Tables that outlive the executors that made them.

An intermediate result is written as Parquet below ``spark.checkpoint.dir`` (a folder that the
whole cluster shares) and read back, so that its lineage ends there and a lost executor costs
only the tasks it was running.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.sources.tables import shared_folder

#: Rows of 8-byte ids up to which a table of ids may be broadcast (about 64 MB as a hash table).
BROADCAST_IDS = 2_000_000
#: The same for tables of a few numbers a row (about 60 MB).
BROADCAST_ROWS = 500_000


def written(df: DataFrame, *partition_by: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, read back with its own schema."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    writer = df.write.option("compression", "zstd")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    table = spark.read.schema(df.schema).parquet(path)
    table.written_at = path
    return table


@contextmanager
def rows_at_once(spark: SparkSession, most: int) -> Iterator[None]:
    """Tables written meanwhile send at most ``most`` rows a batch to Python and back; then the session is as it was."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, str(min(int(before), most) if int(before) > 0 else most))
    try:
        yield
    finally:
        spark.conf.set(name, before)


def discard(*tables: DataFrame) -> None:
    """Deletes tables made by ``written`` that nothing reads any more."""
    for table in tables:
        path = table.sparkSession._jvm.org.apache.hadoop.fs.Path(table.written_at)
        path.getFileSystem(table.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def small(table: DataFrame) -> bool:
    """Whether a table of a few numbers a row may be broadcast."""
    return table.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS


#: Rows of one key from which on its rows are dealt to several tasks.
HOT = 1_000


def attached(rows: DataFrame, table: DataFrame, key: str | list[str], count: str | None = None) -> DataFrame:
    """``rows`` joined with ``table`` (an inner join, one row a key in the table).

    The table is broadcast while it is small. Otherwise, with ``count``
    naming the table's column of how many rows each key has, keys of very many rows (HOT, or a ten
    thousandth of all, so there are ten thousand of them at most) are dealt to as many tasks as
    they are times over that; their row of the table is copied to each. No key is one task's
    main share.
    """
    if small(table):
        return rows.join(F.broadcast(table), key)
    if count is None:
        return rows.join(table, key)
    names = [key] if isinstance(key, str) else list(key)
    line = max(HOT, (table.agg(F.sum(count)).first()[0] or 0) // 10_000)
    hot = table.where(F.col(count) > line).select(*names, F.ceil(F.col(count) / line).cast("int").alias("_shares"))
    if hot.isEmpty():
        return rows.join(table, key)
    others = [F.col(f"`{c}`") for c in rows.columns if c not in names]
    dealt = rows.join(F.broadcast(hot), names, "left").withColumn("_share", F.pmod(F.xxhash64(*others), F.coalesce("_shares", F.lit(1))).cast("int")).drop("_shares")
    shares = F.when(F.col(count) > line, F.ceil(F.col(count) / line).cast("int")).otherwise(F.lit(1))
    copies = table.withColumn("_share", F.explode(F.sequence(F.lit(0), shares - 1)))
    return dealt.join(copies, [*names, "_share"]).drop("_share")


def only_ids(rows: DataFrame, ids: DataFrame, key: str) -> DataFrame:
    """Rows whose ``key`` is among ``ids`` (a table of distinct keys in a column of that name).

    The ids are broadcast while they are few enough to fit anywhere; beyond that both sides are
    shuffled. The answer is the same.
    """
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return rows.join(F.broadcast(ids) if few else ids, key, "left_semi")


def without(rows: DataFrame, ids: DataFrame, key: str) -> DataFrame:
    """Rows whose ``key`` is not among ``ids``, by the same choice as ``only_ids``."""
    few = ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return rows.join(F.broadcast(ids) if few else ids, key, "left_anti")
