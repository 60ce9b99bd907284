"""Structured Streaming around the methods.

Sources are files with an explicit schema; event time is cast from a zone-less timestamp, which
watermarks do not take. State is bounded by watermarks, or by the number of nodes.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from toptree.operators.join import topo_join
from toptree.operators.placement import NODE, PlacedFrame, node_expr
from toptree.plans.topology import Topology
from toptree.sources.tables import shared_folder


def file_stream(spark: SparkSession, path: str, like: DataFrame, at: str | None = "ts", files_per_trigger: int = 1) -> DataFrame:
    """A Parquet stream with the schema of ``like``; ``at`` becomes a timestamp that watermarks accept."""
    rows = spark.readStream.schema(like.schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return rows.withColumn(at, F.col(at).cast("timestamp")) if at else rows


def drained(rows: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now and returns its result table: files that its batches
    write, none of it on the driver. Of a complete result, the last batch has all."""
    spark, folder = rows.sparkSession, f"{shared_folder(rows.sparkSession)}/drained-{uuid.uuid4().hex}"
    batches: list[str] = []

    def sink(batch: DataFrame, number: int) -> None:
        path = f"{folder}/{number}"
        batch.write.mode("overwrite").parquet(path)
        batches.append(path)

    query = rows.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    paths = batches[-1:] if mode == "complete" else list(dict.fromkeys(batches))
    return spark.read.schema(rows.schema).parquet(*paths) if paths else spark.createDataFrame([], rows.schema)


def tumbling(rows: DataFrame, at: str, size: str, late: str, *aggs) -> DataFrame:
    return rows.withWatermark(at, late).groupBy(F.window(at, size)).agg(*aggs)


def sliding(rows: DataFrame, at: str, size: str, slide: str, late: str, *aggs) -> DataFrame:
    return rows.withWatermark(at, late).groupBy(F.window(at, size, slide)).agg(*aggs)


def sessions(rows: DataFrame, at: str, gap: str, late: str, by: str, *aggs) -> DataFrame:
    return rows.withWatermark(at, late).groupBy(by, F.session_window(at, gap)).agg(*aggs)


def deduplicated(rows: DataFrame, keys: list[str], at: str, late: str) -> DataFrame:
    return rows.withWatermark(at, late).dropDuplicatesWithinWatermark(keys)


def interval_joined(left: DataFrame, right: DataFrame, by: str, left_at: str, right_at: str, within: str, late: str) -> DataFrame:
    """Two streams joined on a key and a bounded difference of time."""
    a, b = left.withWatermark(left_at, late).alias("a"), right.withWatermark(right_at, late).alias("b")
    test = F.expr(f"a.{by} = b.{by} AND b.{right_at} >= a.{left_at} AND b.{right_at} <= a.{left_at} + INTERVAL {within}")
    return a.join(b, test)


def placed_counts(rows: DataFrame, topo: Topology, bucket, weights: list[int]) -> DataFrame:
    """Running rows per node: the cardinality configuration of a stream (state: a number per node)."""
    return rows.withColumn(NODE, node_expr(bucket, weights, topo.compute_nodes)).groupBy(NODE).agg(F.count("*").alias("rows"))


def running_loads(rows: DataFrame, topo: Topology, bucket, weights: list[int], node: str) -> DataFrame:
    """A monitor of what gathering the stream so far on ``node`` would load each link with.

    A custom stateful operator: the state is one number per directed link; every update gives the
    new load and cost of the links on the way from the rows' holders. Rows are counted per holder
    batch by batch before the shuffle, so the operator sees a few numbers a link, not every row.
    """
    ways = {v: [f"{a}>{b}" for a, b in topo.path(v, node)] for v in topo.compute_nodes}
    width = {f"{a}>{b}": w for (a, b), w in topo.bandwidth.items()}

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            loads: dict[str, int] = {}
            for x in pc.value_counts(batch.column(0)).to_pylist():
                for link in ways[x["values"]]:
                    loads[link] = loads.get(link, 0) + x["counts"]
            yield pa.RecordBatch.from_arrays([pa.array(list(loads), pa.string()), pa.array(list(loads.values()), pa.int64())], ["link", "n"])

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        count = (state.get[0] if state.exists else 0) + sum(int(f["n"].sum()) for f in frames)
        state.update((count,))
        yield pd.DataFrame({"link": [key[0]], "rows": [count], "cost": [count / width[key[0]]]})

    held = rows.select(node_expr(bucket, weights, topo.compute_nodes).alias(NODE)).mapInArrow(counted, "link string, n long")
    return held.groupBy("link").applyInPandasWithState(update, "link string, rows long, cost double", "rows long", "update", GroupStateTimeout.NoTimeout)


class LateCounter:
    """Counts, batch by batch, the rows that lie behind the watermark when they come.

    ``counts`` has a row per batch: (batch, rows, late). The watermark is the latest time of the
    batches before, less ``late`` seconds. (The engine drops rows by the watermark of one batch
    earlier, so it may still take some that are counted here.)
    """

    def __init__(self, at: str, late: int):
        self.at, self.late, self.newest = at, late, None
        self.counts: list[tuple[int, int, int]] = []

    def __call__(self, batch: DataFrame, number: int) -> None:
        behind = F.lit(False) if self.newest is None else F.unix_millis(self.at) < self.newest - 1000 * self.late
        rows, late, newest = batch.agg(F.count("*"), F.count_if(behind), F.max(F.unix_millis(self.at))).first()
        self.counts.append((number, rows, late))
        if newest is not None:
            self.newest = newest if self.newest is None else max(newest, self.newest)

    def start(self, rows: DataFrame, where: str | None = None) -> StreamingQuery:
        return started(rows, self, where)


def started(rows: DataFrame, sink: Callable[[DataFrame, int], None], where: str | None = None) -> StreamingQuery:
    """Runs a stream over what is there now; ``where``, the checkpoint, lets a later start go on from there."""
    where = where or f"{shared_folder(rows.sparkSession)}/stream-{uuid.uuid4().hex}"
    return rows.writeStream.foreachBatch(sink).option("checkpointLocation", where).trigger(availableNow=True).start()


class BatchPlanner:
    """Joins each micro-batch with a static side by a plan that stays as it is until shares drift.

    The plan is the share of the stream's rows at each node; a batch is joined with the sizes that
    the plan says, not counted anew by the join. ``seen`` keeps the rows per node of the batches so
    far; when some node's share of them has moved by more than a factor of two, they become the
    plan, and ``replans`` counts that. A sink that overwrites by batch number makes restarts safe.
    """

    def __init__(self, static: PlacedFrame, on: list[str], place: Callable[[DataFrame], PlacedFrame], sink: Callable[[DataFrame, int], None]):
        self.static, self.on, self.place, self.sink = static, on, place, sink
        self.held = {x[NODE]: x["count"] for x in static.df.groupBy(NODE).count().collect()}  # a row per node
        self.seen: dict[str, int] = {}
        self.planned: dict[str, int] = {}
        self.replans = 0

    def __call__(self, batch: DataFrame, number: int) -> None:
        now = self.place(batch)
        counts = {x[NODE]: x["count"] for x in now.df.groupBy(NODE).count().collect()}  # a row per node
        for v, n in counts.items():
            self.seen[v] = self.seen.get(v, 0) + n
        if self._drifted():
            self.planned = dict(self.seen)
            self.replans += 1
        self.sink(topo_join(self.static, now, self.on, phi=self.sizes(sum(counts.values()))), number)

    def sizes(self, rows: int) -> dict[str, tuple[int, int]]:
        """Rows of both sides per node that a batch of so many rows is planned with."""
        total = sum(self.planned.values()) or 1
        return {v: (self.held.get(v, 0), rows * self.planned.get(v, 0) // total) for v in self.static.topo.compute_nodes}

    def _drifted(self) -> bool:
        total, before = sum(self.seen.values()), sum(self.planned.values())
        if not before:
            return bool(total)
        return any((x / total) > 2 * (self.planned.get(v, 0) / before) or (x / total) < 0.5 * (self.planned.get(v, 0) / before) for v, x in self.seen.items() if x * len(self.seen) >= total)

    def start(self, rows: DataFrame, where: str | None = None) -> StreamingQuery:
        return started(rows, self, where)


def stream_of_table(df: DataFrame, files: int = 3) -> str:
    """Writes a table as a folder of a few files, for a file stream to read; returns the folder."""
    path = f"{shared_folder(df.sparkSession)}/feed-{uuid.uuid4().hex}"
    df.repartition(files).write.parquet(path)
    return path
