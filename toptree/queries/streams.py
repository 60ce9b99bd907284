"""Streaming queries: drained to a memory table over what the files hold."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from toptree.operators.placement import place
from toptree.queries.common import K8, network, table
from toptree.queries.relational import _SESSION_SQL
from toptree.queries.workloads import Query
from toptree.streaming import streams as S

QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def _events(spark, sf, files: int = 2):
    rows = table(spark, sf, "events")
    return S.file_stream(spark, S.stream_of_table(rows, files), rows)


@query("SELECT epoch(date_trunc('hour', ts))::BIGINT AS start, count(*) AS n FROM events GROUP BY 1")
def st_tumble(spark, sf):
    rows = S.tumbling(_events(spark, sf), "ts", "1 hour", "1 hour", F.count("*").alias("n"))
    return S.drained(rows, "complete").select(F.unix_timestamp("window.start").alias("start"), "n")


@query("SELECT epoch(date_trunc('hour', ts) - INTERVAL (h) HOUR)::BIGINT AS start, count(*) AS n FROM events, (VALUES (0), (1)) t(h) GROUP BY 1")
def st_slide(spark, sf):
    rows = S.sliding(_events(spark, sf), "ts", "2 hours", "1 hour", "1 hour", F.count("*").alias("n"))
    return S.drained(rows, "complete").select(F.unix_timestamp("window.start").alias("start"), "n")


@query(_SESSION_SQL.replace("min(ts) AS start", "floor(epoch(min(ts)))::BIGINT AS start"))
def st_session(spark, sf):
    rows = S.sessions(_events(spark, sf), "ts", "30 minutes", "1 hour", "user_id", F.count("*").alias("n"))
    return S.drained(rows, "complete").select("user_id", F.unix_timestamp("session_window.start").alias("start"), "n")


@query("SELECT event_id, user_id FROM events")
def st_dedup(spark, sf):
    """Every event arrives twice; one of each stays."""
    rows = table(spark, sf, "events")
    twice = S.file_stream(spark, S.stream_of_table(rows.unionAll(rows), 1), rows)
    return S.drained(S.deduplicated(twice, ["event_id"], "ts", "100000 hours")).select("event_id", "user_id")


@query("SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_type = 'view' AND b.event_type = 'click'")
def st_join(spark, sf):
    rows = table(spark, sf, "events")
    views, clicks = (S.file_stream(spark, S.stream_of_table(rows.where(F.col("event_type") == kind), 1), rows) for kind in ("view", "click"))
    joined = S.interval_joined(views.withColumnRenamed("ts", "a_ts"), clicks.withColumnRenamed("ts", "b_ts"), "user_id", "a_ts", "b_ts", "1 HOUR", "100000 hours")
    return S.drained(joined.select(F.col("a.event_id").alias("first_id"), F.col("b.event_id").alias("second_id")))


@query("SELECT event_type AS type, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def st_static_join(spark, sf):
    known = table(spark, sf, "customer").selectExpr("c_custkey AS user_id")
    return S.drained(_events(spark, sf).join(known, "user_id").groupBy(F.col("event_type").alias("type")).agg(F.count("*").alias("n")), "complete")


_CUT, _NEXT = "TIMESTAMP '2024-01-16'", "TIMESTAMP '2024-01-20'"


def _late_feed(spark, sf):
    """The second half of the month in two files, the first half after it (the engine filters by the watermark of the batch before the last)."""
    rows = table(spark, sf, "events")
    cut, after = (F.expr(x.replace("TIMESTAMP", "TIMESTAMP_NTZ")) for x in (_CUT, _NEXT))
    ts = F.col("ts")
    path = S.stream_of_table(rows.where((ts >= cut) & (ts < after)), 1)
    for part in (ts >= after, ts < cut):
        rows.where(part).repartition(1).write.mode("append").parquet(path)
    return S.file_stream(spark, path, rows)


@query(f"SELECT epoch(h)::BIGINT AS start, n FROM (SELECT date_trunc('hour', ts) AS h, count(*) AS n FROM events WHERE ts >= {_CUT} GROUP BY 1) WHERE h + INTERVAL 1 HOUR <= (SELECT max(ts) FROM events)")
def st_late(spark, sf):
    """Rows behind the watermark are dropped: none of the first half, which comes last, changes a window."""
    counted = S.tumbling(_late_feed(spark, sf), "ts", "1 hour", "0 seconds", F.count("*").alias("n"))
    return S.drained(counted, "append").select(F.unix_timestamp("window.start").alias("start"), "n")


@query(f"SELECT 0::BIGINT AS batch, count(*) AS rows, 0::BIGINT AS late FROM events WHERE ts >= {_CUT} AND ts < {_NEXT} UNION ALL SELECT 1, count(*), 0 FROM events WHERE ts >= {_NEXT} UNION ALL SELECT 2, count(*), count(*) FROM events WHERE ts < {_CUT}")
def st_late_counted(spark, sf):
    """The dropped rows, counted batch by batch."""
    counter = S.LateCounter("ts", 0)
    counter.start(_late_feed(spark, sf)).awaitTermination()
    return spark.createDataFrame(counter.counts, "batch long, rows long, late long")


@query("SELECT CASE WHEN (event_id * 7) % 100 < 40 THEN 'c0' WHEN (event_id * 7) % 100 < 60 THEN 'c1' WHEN (event_id * 7) % 100 < 70 THEN 'c2' WHEN (event_id * 7) % 100 < 80 THEN 'c3' WHEN (event_id * 7) % 100 < 85 THEN 'c4' WHEN (event_id * 7) % 100 < 90 THEN 'c5' WHEN (event_id * 7) % 100 < 95 THEN 'c6' ELSE 'c7' END AS node, count(*) AS rows FROM events GROUP BY 1")
def st_placed_counts(spark, sf):
    rows = S.placed_counts(_events(spark, sf), network("star8"), F.col("event_id") * 7, list(K8))
    return S.drained(rows, "complete").withColumnRenamed("_node", "node")


@query("SELECT event_id, c_nationkey AS nation FROM events JOIN customer ON user_id = c_custkey")
def st_batch_join(spark, sf):
    """Each micro-batch joined with a placed static table by a frozen plan, written to files by batch number."""
    from toptree.sources.tables import shared_folder

    topo = network("star8")
    static = place(table(spark, sf, "customer").selectExpr("c_custkey AS user_id", "c_nationkey"), topo, F.expr("user_id * 3"), K8)
    out = f"{shared_folder(spark)}/joined-{uuid.uuid4().hex}"
    planner = S.BatchPlanner(static, ["user_id"], lambda b: place(b.select("user_id", "event_id"), topo, F.expr("event_id * 7"), K8), lambda df, n: df.write.mode("overwrite").parquet(f"{out}/batch={n}"))
    planner.start(_events(spark, sf)).awaitTermination()
    return spark.read.parquet(out).select("event_id", F.col("c_nationkey").alias("nation"))


@query("""WITH per AS (SELECT CASE WHEN (event_id * 7) % 100 < 40 THEN 'c0' WHEN (event_id * 7) % 100 < 60 THEN 'c1' WHEN (event_id * 7) % 100 < 70 THEN 'c2' WHEN (event_id * 7) % 100 < 80 THEN 'c3' WHEN (event_id * 7) % 100 < 85 THEN 'c4' WHEN (event_id * 7) % 100 < 90 THEN 'c5' WHEN (event_id * 7) % 100 < 95 THEN 'c6' ELSE 'c7' END AS node, count(*) AS n FROM events GROUP BY 1)
SELECT node || '>o' AS link, n AS rows FROM per WHERE node <> 'c7' UNION ALL SELECT 'o>c7', sum(n)::BIGINT FROM per WHERE node <> 'c7'""")
def st_link_loads(spark, sf):
    """Link loads of gathering the stream on one node, kept as state; the last update of each link."""
    rows = S.running_loads(_events(spark, sf), network("star8"), F.col("event_id") * 7, list(K8), "c7")
    return S.drained(rows, "update").groupBy("link").agg(F.max("rows").alias("rows"))
