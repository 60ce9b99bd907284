"""Sources and sinks: thin, validated wrappers that keep schemas explicit and scans prunable."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

FORMATS = ("parquet", "csv", "json", "orc", "text")


def read(spark: SparkSession, path: str | Sequence[str], fmt: str = "parquet", schema: T.StructType | str | None = None, merge: bool = False, **options) -> DataFrame:
    """A table by format. Without a schema it is read (parquet, orc) or inferred (csv, json)."""
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}, not {fmt}")
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    elif fmt == "csv":
        reader = reader.options(header=options.get("header", True), inferSchema=True)
    if merge:
        reader = reader.option("mergeSchema", "true")
    return reader.load(path if isinstance(path, str) else list(path))


def read_jdbc(spark: SparkSession, url: str, name: str, column: str, lower: int, upper: int, parts: int, **options) -> DataFrame:
    """A database table in ``parts`` ranges of a numeric column."""
    return spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=column, lowerBound=lower, upperBound=upper, numPartitions=parts, **options).load()


def from_rows(spark: SparkSession, rows: Sequence[tuple], schema: T.StructType | str) -> DataFrame:
    return spark.createDataFrame(list(rows), schema)


def numbers(spark: SparkSession, n: int, parts: int | None = None) -> DataFrame:
    return spark.range(0, n, 1, parts)


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", partition_by: Sequence[str] = (), **options) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}, not {fmt}")
    writer = df.write.format(fmt).mode(mode).options(**options)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: Sequence[str], mode: str = "error") -> None:
    """A managed table bucketed and sorted by its join columns: later joins on them need no exchange."""
    df.write.bucketBy(buckets, *by).sortBy(*by).mode(mode).saveAsTable(name)


def shared_folder(spark: SparkSession) -> str:
    """The folder the cluster shares for intermediate tables.

    Where none is set, one of our own, but only if driver and executors are one machine: on a
    cluster, executors would write to folders that nobody else can read.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the whole cluster shares")
        found = tempfile.mkdtemp(prefix="toptree-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def written(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, reread: what follows starts from files."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def positioned(df: DataFrame, column: str = "_tie") -> DataFrame:
    """``df`` written and reread, with a number per row in ``column`` that also depends on the row's
    file and place: equal rows differ, and a retried task reads the same numbers."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    rows = df.sparkSession.read.schema(df.schema).parquet(path)
    place = F.xxhash64(F.col(column), F.col("_metadata.file_name"), F.col("_metadata.row_index"))
    return rows.select(*(F.col(f"`{c}`") for c in df.columns if c != column), place.alias(column))


def write_and_reread(df: DataFrame, partition_by: str) -> DataFrame:
    """A round trip through a partitioned table; the partition column comes back as it was."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    write(df, path, partition_by=[partition_by])
    kind = df.schema[partition_by].dataType
    return spark.read.parquet(path).withColumn(partition_by, F.col(partition_by).cast(kind)).select(*df.columns)
