"""Scans by any function, as-of joins, samples, tables, functions and streams, against plain Python."""

from __future__ import annotations

import datetime as dt
import random

import pytest
from pyspark.sql import functions as F

from toptree.functions import udx
from toptree.operators import primitives, relational
from toptree.operators.placement import conforms, place, sizes_of
from toptree.plans.topology import FIXTURES
from toptree.queries import workloads as W
from toptree.queries.common import K8
from toptree.sources import tables
from toptree.streaming import streams

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("ranges", [1, 5, 40])
def test_scan_by_any_function(spark, ranges):
    """Matrix products (associative, not commutative), over everything and inside keys that spread over ranges."""
    rng = random.Random(ranges)
    rows = [(rng.choice("aab"), i, [rng.randint(-2, 2) for _ in range(4)]) for i in range(200)]
    df = spark.createDataFrame(rows, "k string, o int, m array<int>")

    def product(x, y):
        a, b = [int(v) % 1009 for v in x], [int(v) % 1009 for v in y]
        return [(a[0] * b[0] + a[1] * b[2]) % 1009, (a[0] * b[1] + a[1] * b[3]) % 1009, (a[2] * b[0] + a[3] * b[2]) % 1009, (a[2] * b[1] + a[3] * b[3]) % 1009]

    want, state = {}, {}
    for k, o, m in rows:
        for name in ("", k):
            state[name] = product(state[name], m) if name in state else m
            want[name, o] = [v % 1009 for v in state[name]]
    whole = primitives.fold_scan(df, ["o"], "m", product, "array<int>", ranges=ranges).collect()
    assert {r["o"]: [v % 1009 for v in r["scan"]] for r in whole} == {o: want["", o] for _, o, _ in rows}
    keyed = primitives.fold_scan(df, ["o"], "m", product, "array<int>", ["k"], "s", ranges).collect()
    assert {r["o"]: [v % 1009 for v in r["s"]] for r in keyed} == {o: want[k, o] for k, o, _ in rows}
    assert primitives.fold_scan(df.limit(0), ["o"], "m", product, "array<int>").count() == 0


@pytest.mark.parametrize("direction", relational.DIRECTIONS)
def test_as_of(spark, direction, monkeypatch):
    """One key holds nearly all rows and spreads over ranges; ties, gaps, null keys and times."""
    monkeypatch.setattr(primitives, "_ranges", lambda *_: 9)
    rng = random.Random(3)
    left = [(i, rng.choice(["hot"] * 9 + ["cold", None]), rng.choice([*range(400), None])) for i in range(300)]
    right = [(rng.choice(["hot"] * 9 + ["cold", "lone", None]), rng.choice([*range(0, 400, 3), None]), rng.randint(0, 99)) for _ in range(150)]
    got = relational.as_of_join(spark.createDataFrame(left, "i int, k string, t int"), spark.createDataFrame(right, "k string, t int, v int"), "k", "t", "v", "hit", direction)
    for r in got.collect():
        own = [(t, v) for k, t, v in right if k is not None and k == r["k"] and t is not None and r["t"] is not None]
        back, ahead = [x for x in own if x[0] <= (r["t"] or 0)], [x for x in own if x[0] >= (r["t"] or 0)]
        b, a = max(back, default=None), min(ahead, key=lambda x: (x[0], -x[1]), default=None)
        if direction == "nearest":
            want = min([x for x in (b, a) if x], key=lambda x: (abs(x[0] - r["t"]), x is not b), default=None)
        else:
            want = b if direction == "backward" else a
        assert r["hit"] == (want[1] if want else None), r
    assert got.count() == len(left)


def test_interval_join(spark):
    base, rng = dt.datetime(2024, 1, 1), random.Random(1)
    left, right = ([(rng.choice(["a", "b"]), base + dt.timedelta(seconds=rng.randint(0, 2_000)), i) for i in range(80)] for _ in range(2))
    a, b = spark.createDataFrame(left, "k string, x timestamp_ntz, i int"), spark.createDataFrame(right, "k string, y timestamp_ntz, j int")
    got = relational.interval_join(a, b, ["k"], "x", "y", 60).select("i", "j").collect()
    assert sorted(map(tuple, got)) == sorted((i, j) for k, x, i in left for m, y, j in right if k == m and 0 <= (y - x).total_seconds() <= 60)


def test_stratified_sample(spark):
    rows = spark.range(30_000).withColumn("s", F.when(F.col("id") % 3 == 0, "a").when(F.col("id") % 3 == 1, "b"))
    found = relational.stratified_sample(rows, "s", {"a": 0.5, "b": 0.1}, ["id"])
    counts = {r["s"]: r["count"] for r in found.groupBy("s").count().collect()}
    assert set(counts) == {"a", "b"} and abs(counts["a"] - 5_000) < 300 and abs(counts["b"] - 1_000) < 200
    assert found.exceptAll(relational.stratified_sample(rows.repartition(7), "s", {"a": 0.5, "b": 0.1}, ["id"])).count() == 0


def test_bucketed_tables_join_without_exchange(spark):
    for name in ("bucketed_a", "bucketed_b"):
        tables.write_bucketed(spark.range(100).withColumn(name, F.col("id") * 2), name, 4, ["id"], "overwrite")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        joined = spark.table("bucketed_a").join(spark.table("bucketed_b"), "id")
        assert joined.count() == 100 and "Exchange hashpartitioning" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        for name in ("bucketed_a", "bucketed_b"):
            spark.sql(f"DROP TABLE {name}")


def test_shared_folder_must_be_shared(spark, monkeypatch):
    class Elsewhere:
        conf = type("Conf", (), {"get": staticmethod(lambda *_: None)})
        sparkContext = type("Context", (), {"master": "spark://far:7077", "getCheckpointDir": staticmethod(lambda: None)})

    with pytest.raises(ValueError, match="shares"):
        tables.shared_folder(Elsewhere())


def test_equal_rows_get_places_of_their_own(spark):
    rows = spark.range(1_000).select(F.lit(1).alias("k"), F.lit(7).cast("long").alias("_tie"))
    placed = tables.positioned(rows)
    assert placed.columns == ["k", "_tie"] and placed.select("_tie").distinct().count() == 1_000
    assert placed.exceptAll(placed).count() == 0


def test_sql_functions_and_views(spark):
    topo = FIXTURES["rack16"]()
    r, s = W.w3(spark, SF, "rack16", "K16")
    phi = sizes_of(r, s)
    assert conforms(r, s, phi)
    udx.register(spark, topo, phi)
    assert spark.sql("SELECT count(*) FROM tt_links").first()[0] == len(topo.bandwidth)
    assert spark.sql("SELECT count(*), sum(rows) FROM tt_blocks").first()[:] == (16, sum(map(sum, phi.values())))
    assert {x["strategy"] for x in spark.sql("SELECT * FROM tt_costs").collect()} == {"c_int", "broadcast", "gather"}
    assert spark.sql("SELECT * FROM tree_path('c0', 'c5') ORDER BY hop").collect()[0]["link_src"] == "c0"
    boxes = spark.sql("SELECT * FROM tree_boxes(10, 40)").collect()
    assert sum((b["r_hi"] - b["r_lo"]) * (b["s_hi"] - b["s_lo"]) for b in boxes) == 400
    assert spark.sql("SELECT square_type_map(2.5D, 2) AS m").first()["m"] == {1: 1, 2: 1}
    assert round(spark.sql("SELECT fold_product(x) FROM VALUES (1.5D), (2.0D), (3.0D) t(x)").first()[0], 9) == 9


def test_a_plan_stays_until_shares_drift(spark):
    """Batches like the first are joined by its plan; one from a single node makes a new plan. Results are whole throughout."""
    topo = FIXTURES["star8"]()
    static = place(spark.range(20).select(F.col("id").alias("k"), (F.col("id") * 3).alias("a")), topo, F.col("k") * 7, K8)
    out: list = []
    planner = streams.BatchPlanner(static, ["k"], lambda b: place(b, topo, F.col("at"), K8), lambda df, n: out.append(sorted(map(tuple, df.select("k", "i").collect()))))
    batches = [[(i % 25, i, i * 31) for i in range(200)], [(i % 25, i, i * 37) for i in range(150)], [(i % 25, i, 99) for i in range(3_000)]]
    replans, sizes = [], []
    for n, rows in enumerate(batches):
        planner(spark.createDataFrame(rows, "k long, i long, at long"), n)
        replans.append(planner.replans)
        sizes.append(planner.sizes(1000))
        assert out[n] == sorted((k, i) for k, i, _ in rows if k < 20)
    assert replans == [1, 1, 2] and sizes[0] == sizes[1] != sizes[2]


def test_a_stream_goes_on_where_it_stopped(spark, tmp_path):
    """Stopped after two files and started again with a third: every row once, state and results kept."""
    feed, out, where = f"{tmp_path}/feed", f"{tmp_path}/out", f"{tmp_path}/checkpoint"
    rows = spark.range(300).select(F.col("id"), F.timestamp_seconds(F.lit(1_700_000_000) + F.col("id")).alias("ts"))
    for part in (0, 1):
        rows.where(F.col("id") % 3 == part).coalesce(1).write.mode("append").parquet(feed)
    counter = streams.LateCounter("ts", 0)

    def sink(batch, n):
        counter(batch, n)
        batch.write.mode("overwrite").parquet(f"{out}/batch={n}")

    streams.started(streams.file_stream(spark, feed, rows), sink, where).awaitTermination()
    assert spark.read.parquet(out).count() == 200
    rows.where(F.col("id") % 3 == 2).coalesce(1).write.mode("append").parquet(feed)
    streams.started(streams.file_stream(spark, feed, rows), sink, where).awaitTermination()
    assert sorted(r["id"] for r in spark.read.parquet(out).select("id").collect()) == list(range(300))
    assert [n for n, _, _ in counter.counts] == [0, 1, 2] and sum(x for _, x, _ in counter.counts) == 300


def test_late_rows_are_counted(spark):
    at = lambda *seconds: spark.createDataFrame([(dt.datetime(2024, 1, 1) + dt.timedelta(seconds=s),) for s in seconds], "ts timestamp")
    counter = streams.LateCounter("ts", 10)
    for n, batch in enumerate([at(0, 100), at(89, 91, 200), at(), at(150, 189, 190)]):
        counter(batch, n)
    assert counter.counts == [(0, 2, 0), (1, 3, 1), (2, 0, 0), (3, 3, 2)]


def test_drained_results_are_files(spark, same_as_sql):
    """A stream's result table is not gathered on the driver."""
    from toptree.queries import streams

    sf = "/root/testdata/sf0.001"
    rows = streams.QUERIES["st_session"](spark, sf)
    assert rows.inputFiles()
    same_as_sql(rows, streams.ORACLE_SQL["st_session"], sf)
