"""Joins against plain joins as bags, meters against hand-made loads, plans against their promises."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from toptree.operators import baselines, blocksort, boxes, downstream, hard_cases, join, primitives
from toptree.operators.placement import place, place_by, sizes_of
from toptree.operators.redistribute import redistribute
from toptree.plans import cost, fractions
from toptree.plans.anatomy import anatomy
from toptree.plans.topology import FIXTURES, star
from toptree.queries import workloads as W

SF = "/root/testdata/sf0.001"


def exact(got, r, s, on):
    found = cost.audit_join(got, r.rows.join(s.rows, on).select(*[c for c in got.columns if c != "_node"]))
    assert found == {"missing": 0, "added": 0}


@pytest.mark.parametrize("strategy", ["auto", "general", "star", "replicate", "worst_case"])
def test_strategies_agree(spark, strategy):
    r, s = W.w3(spark, SF)
    exact(join.topo_join(r, s, ["k"], strategy=strategy), r, s, ["k"])


@pytest.mark.parametrize("options", [{"boundary_mode": "endpoint"}, {"routing": "staged"}, {"grouping": "printed"}, {"fractions": "proportional"}, {"slack": 2}, {"spray": "drawn"}])
def test_variants_agree(spark, options):
    r, s = W.w4(spark, SF)
    meter = cost.CostMeter(r.topo)
    exact(join.topo_join(r, s, ["k"], strategy="general", meter=meter, **options), r, s, ["k"])
    assert meter.rounds() == (5 if options.get("routing") == "staged" else 3 if options.get("spray") == "drawn" else 2)


@pytest.mark.parametrize("name", ["hash_join", "weighted_hash_join", "global_sort_join", "broadcast_join", "gather_join"])
def test_baselines_agree(spark, name):
    r, s = W.w4(spark, SF)
    exact(getattr(baselines, name)(r, s, ["k"]), r, s, ["k"])


def test_fused_routing_is_never_dearer(spark):
    r, s = W.w4(spark, SF)
    totals = {}
    for routing in ("fused", "staged"):
        meter = cost.CostMeter(r.topo)
        join.topo_join(r, s, ["k"], strategy="general", routing=routing, meter=meter)
        totals[routing] = sum(meter.cost_of(e) for e in meter.ledger if e["round"].startswith("boundary"))
    assert totals["fused"] <= totals["staged"] + 1e-9


def test_heavy_key_is_cheaper_than_hashing(spark):
    r, s = W.w4(spark, "/root/testdata/sf0.01")
    planned = W.metered(r, s, "general").total()
    assert planned < W.metered(r, s, "hash").total() and planned < W.metered(r, s, "gather").total()


def test_skew_workloads_read_whole_tables(spark):
    """Every part and lineitem row is a row of the inputs, and every pair is made, by brute force in pandas."""
    from toptree.plans import registry

    part, lines = (spark.read.parquet(f"{SF}/{t}.parquet").toPandas() for t in ("part", "lineitem"))
    for make in (W.w4, W.w6):
        assert [x.df.count() for x in make(spark, SF)] == [len(part), len(lines)]
    hot = lambda k: k.where(k % 10 >= 3, 0)
    pairs = part.assign(k=hot(part["p_partkey"])).merge(lines.assign(k=hot(lines["l_partkey"])), on="k")
    pairs = pairs.assign(w=pairs["p_partkey"] * pairs["l_orderkey"]).groupby("k")["w"].agg(["size", "sum"])
    want = {k: (n, w) for k, n, w in pairs.itertuples()}
    for name in ("w4_hotkey", "base_salted", "base_aqe_skew"):
        assert {r["k"]: (r["n"], r["weight"]) for r in registry.queries()[name](spark, SF).collect()} == want
    assert {r["k"]: r["n"] for r in registry.flagship(spark, SF).collect()} == {k: n for k, (n, _) in want.items()}
    sized = part.merge(lines, left_on="p_size", right_on="l_quantity").groupby("p_size")["p_partkey"].agg(["size", "sum"])
    assert {r["size"]: (r["n"], r["part_sum"]) for r in W.w6_heavy50(spark, SF).collect()} == {k: (n, x) for k, n, x in sized.itertuples()}


def test_the_driver_gets_a_bounded_sample(spark):
    """However often one row repeats, about PER_NODE rows a node are drawn, and the row's key is found to be heavy."""
    topo = FIXTURES["rack16"]()
    node = F.concat(F.lit("c"), F.col("id") % 16)
    r = place_by(spark.range(100).select(F.col("id").alias("k"), node.alias("at")), topo, "at")
    s = place_by(spark.range(400_000).select(F.lit(5).cast("long").alias("k"), node.alias("at")), topo, "at")
    r, s = (p.with_rows(p.df.drop("at")) for p in (r, s))
    plan = blocksort.BlockPlan((tuple(topo.leaf_order()),), {v: sum(x) for v, x in sizes_of(r, s).items()})
    left, right = blocksort.marked(r), blocksort.marked(s).withColumn("_block", F.lit(0))
    sample = blocksort.sample_rows(left, right, ["k"], plan, 400_100)
    assert sum(map(len, sample.rows)) <= blocksort.PER_NODE * 16 and sample.heavy == [(5,)]
    done = blocksort.block_sort_join(r, s, ["k"], plan)
    assert done.joined.count() == 0 and sum(x[1] for x in done.sizes[5,].values()) == 400_000
    joined = join.topo_join(r, s, ["k"], strategy="general")
    assert joined.count() == 400_000
    per_task = [x["count"] for x in joined.groupBy(F.spark_partition_id().alias("p")).count().collect()]
    assert max(per_task) <= 4 * sorted(per_task)[len(per_task) // 2]


def test_no_task_has_a_key_of_its_own(spark):
    """A key just short of spanning nodes goes to the boundary step, and partitions stay even."""
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "128")
    try:
        topo = FIXTURES["rack16"]()
        node = F.concat(F.lit("c"), F.col("id") % 16)
        r = place_by(spark.range(5_000).select(F.col("id").alias("k"), node.alias("at")), topo, "at")
        s = place_by(spark.range(160_000).select(F.when(F.col("id") % 1000 < 56, 7).otherwise(F.col("id") % 5000).alias("k"), node.alias("at")), topo, "at")
        r, s = (p.with_rows(p.df.drop("at")) for p in (r, s))
        plan = blocksort.BlockPlan((tuple(topo.leaf_order()),), {v: sum(x) for v, x in sizes_of(r, s).items()})
        done = blocksort.block_sort_join(r, s, ["k"], plan)
        assert (7,) in done.sizes
        left = blocksort.marked(s).withColumn("_block", F.lit(0))
        cuts = blocksort.cut_points(blocksort.sample_rows(blocksort.marked(r), left, ["k"], plan, 165_000), plan)
        keys = spark.createDataFrame(list(done.sizes), "k long")
        rows = blocksort.dealt(blocksort.weighted_range_sort(left, ["k"], plan, cuts), ["k"], keys, plan)
        sizes = sorted(x["count"] for x in rows.groupBy(F.spark_partition_id().alias("p")).count().collect())
        assert len(sizes) > 100 and sizes[-1] <= 4 * sizes[64]
        exact(join.topo_join(r, s, ["k"], strategy="general"), r, s, ["k"])
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)


def test_large_boxes_are_tiled_by_arithmetic(spark, monkeypatch):
    monkeypatch.setattr(boxes, "TILE", 7)
    monkeypatch.setattr(boxes, "CELLS", 4)
    r, s = W.w5(spark, SF)
    got = join.topo_cross(r, s)
    assert got.count() == r.df.count() * s.df.count() == got.distinct().count()
    r, s = W.w3(spark, SF)
    exact(join.topo_join(r, s, ["k"], strategy="general"), r, s, ["k"])


def test_product_costs_no_more_than_replicating(spark):
    r, s = W.w5(spark, "/root/testdata/sf0.01")
    meter = cost.CostMeter(r.topo)
    join.topo_cross(r, s, meter)
    assert meter.total() <= 1.1 * 80


def test_beta_nodes_of_a_star_take_part_in_boundary_keys(spark, monkeypatch):
    """A heavy key among nodes behind alpha links, with a share of it given to a node behind a beta link."""
    topo = star([8, 1, 1, 1])
    r = place_by(spark.createDataFrame([(1, i, f"c{1 + i % 3}") for i in range(60)], "k int, a int, at string"), topo, "at")
    s = place_by(spark.createDataFrame([(1, i, f"c{1 + i % 3}") for i in range(90)] + [(2, i, "c0") for i in range(400)], "k int, c int, at string"), topo, "at")
    r, s = (p.with_rows(p.df.drop("at")) for p in (r, s))
    monkeypatch.setattr(fractions, "search_fractions", lambda shape, sizes, *_: {b: {"c0": 0.5, "o": 0.5} for b in sizes})
    meter = cost.CostMeter(topo)
    got = join.topo_join(r, s, ["k"], strategy="star", meter=meter)
    exact(got, r, s, ["k"])
    assert got.where("_node = 'c0'").count() > 0 and meter.ledger[-1]["round"] == "boundary"


def test_redistribution_keeps_rows_in_their_trees(spark):
    """Staged: no link between alpha trees carries more rows of the longer side than its far side lacks."""
    r, s = W.w4(spark, SF)
    meter = cost.CostMeter(r.topo)
    got = join.topo_join(r, s, ["k"], strategy="general", routing="staged", fractions="proportional", meter=meter)
    exact(got, r, s, ["k"])
    moved = next(e for e in meter.ledger if e["round"] == "boundary redistribute")
    climbed = next(e for e in meter.ledger if e["round"] == "boundary climb")
    assert sum(x[0] for x in moved["loads"].values()) <= 0.1 * sum(x[0] for x in climbed["loads"].values()) + 20


def test_edge_inputs(spark):
    topo = star([1, 2, 4])
    make = lambda rows, cols: place_by(spark.createDataFrame(rows, cols), topo, "at").with_rows(spark.createDataFrame(rows, cols).withColumn("_node", F.col("at")).drop("at"))
    cases = {
        "empty": ([], [(1, 1, "c0")]),
        "one key": ([(5, i, "c0") for i in range(7)], [(5, i, f"c{i % 3}") for i in range(40)]),
        "all distinct": ([(i, i, f"c{i % 3}") for i in range(20)], [(i, i, f"c{(i + 1) % 3}") for i in range(60)]),
        "one node": ([(i % 3, i, "c1") for i in range(9)], [(i % 3, i, "c1") for i in range(30)]),
        "equal sizes": ([(i % 2, i, "c0") for i in range(10)], [(i % 2, i, "c2") for i in range(10)]),
        "null keys": ([(None, 1, "c0"), (1, 2, "c1")], [(None, 1, "c2"), (1, 3, "c2"), (1, 3, "c2")]),
        "larger side of a key in R": ([(1, i, "c0") for i in range(20)] + [(2, 0, "c1")], [(1, 7, "c2")] + [(2, i, "c1") for i in range(60)]),
    }
    for name, (a, b) in cases.items():
        r, s = make(a, "k int, a int, at string"), make(b, "k int, c int, at string")
        for strategy in ("auto", "general"):
            got = join.topo_join(r, s, ["k"], strategy=strategy)
            expected = r.rows.join(s.rows, "k").select("k", "a", "c")
            assert cost.audit_join(got, expected) == {"missing": 0, "added": 0}, (name, strategy)


def test_products_and_intersection(spark):
    r, s = W.w5(spark, SF)
    n = r.df.count() * s.df.count()
    for f in (join.topo_cross, baselines.grid_cross, baselines.square_cross):
        got = f(r, s)
        assert got.count() == n == got.select("s_suppkey", "p_partkey").distinct().count()


def test_metered_redistribution(spark):
    p = W._lineitem(spark, SF)
    meter = cost.CostMeter(p.topo)
    moved = redistribute(p, meter=meter)
    assert cost.audit_join(moved.rows, p.rows) == {"missing": 0, "added": 0}
    even = sorted(x["rows"] for x in W.holders(moved).collect())
    assert even[-1] - even[0] <= 1


def test_charging(spark):
    """One row sent to two leaves behind one link: once by multicast, twice by unicast."""
    topo = FIXTURES["rack16"]()
    sends = spark.createDataFrame([("c0", ["c4", "c5"], 10, 100)], "src string, dsts array<string>, rows long, bytes long")
    up = lambda charging: {(x["link_src"], x["link_dst"]): x["rows"] for x in cost.link_loads(sends, topo, charging).collect()}["r0", "core"]
    assert up("multicast") == 10 and up("unicast") == 20


def test_primitives_on_heavy_keys_and_nulls(spark):
    rows = spark.createDataFrame([(None if i % 5 == 0 else i % 2, i, float(i % 7)) for i in range(500)], "k int, o int, v double")
    got = primitives.multi_number(rows, ["k"], ["o"], "n", ranges=7)
    assert {(r["k"], r["n"]) for r in got.collect()} == {(k, n + 1) for k in (None, 0, 1) for n in range(100 if k is None else 200)}
    assert [r["m"] for r in primitives.prefix_scan(rows, ["o"], "v", "max", "m", ranges=5).orderBy("o").collect()] == [float(min(i, 6)) for i in range(500)]
    wide = primitives.multi_number(rows, ["k"], ["o"], "n", ranges=300)  # splitters in two levels
    assert sorted(map(str, wide.collect())) == sorted(map(str, got.collect()))
    cuts = primitives.splitters(rows, ["o"], 300)
    assert len(cuts) > primitives.FANOUT
    found = rows.withColumn("r", primitives.range_of(["o"], cuts, rows.schema)).collect()
    assert all(x["r"] == sum(x["o"] >= c[0] for c in cuts) for x in found)
    for op in ("sum", "max", "min", "count"):
        scan = {r["k"]: r["reduced"] for r in primitives.reduce_by_key(rows, ["k"], "v", op, "scan", ranges=6).collect()}
        assert scan == {r["k"]: r["reduced"] for r in primitives.reduce_by_key(rows, ["k"], "v", op, "hash").collect()}
    empty = rows.limit(0)
    assert primitives.multi_number(empty, ["k"], ["o"]).count() == 0 and primitives.prefix_scan(empty, ["o"], "v").count() == 0


def test_no_pair_plans(spark):
    """No product or nested loop on the row path of the planned joins."""
    for make in (W.w1, W.w4):
        stats = cost.physical_stats(join.topo_join(*make(spark, SF), ["k"], strategy="general"))
        assert stats["CartesianProduct"] == 0 and stats["BroadcastNestedLoopJoin"] == 0


def test_rows_that_shuffles_move(spark):
    """Both sides of the sort cross one exchange each: R once per block, S once."""
    r, s = W.w1(spark, SF)
    r_rows, s_rows = r.df.count(), s.df.count()
    moved = cost.shuffled(r.rows.hint("merge").join(s.rows.hint("merge"), "k"))
    assert moved["rows"] == r_rows + s_rows and moved["bytes"] > 0
    plan = blocksort.plan_blocks(anatomy(r.topo, sizes_of(r, s)), r_rows)
    done = blocksort.block_sort_join(r, s, ["k"], plan)
    kept = cost.shuffled(done.joined)
    assert kept["rows"] <= r_rows * len(plan.nodes) + s_rows


def test_adaptive_execution_splits_the_hot_key(spark):
    """The baseline that leaves skew to Spark really has its hot partition split."""
    settings = {"spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.adaptive.skewJoin.skewedPartitionThresholdInBytes": "1k", "spark.sql.adaptive.advisoryPartitionSizeInBytes": "1k", "spark.sql.adaptive.skewJoin.skewedPartitionFactor": "1.5", "spark.sql.adaptive.coalescePartitions.enabled": "false"}
    for k, v in settings.items():
        spark.conf.set(k, v)
    try:
        r, s = W.w4(spark, "/root/testdata/sf0.01")
        rows = r.rows.join(s.rows.repartition(6), "k")  # a split needs several map outputs
        rows._jdf.queryExecution().toRdd().count()
        assert "skew=true" in rows._jdf.queryExecution().executedPlan().toString()
    finally:
        for k in settings:
            spark.conf.unset(k)


def test_hard_inputs(spark):
    topo = FIXTURES["star8"]()
    phi = sizes_of(*W.w1(spark, SF, "star8", "U"))
    for out in (50, 5_000):
        r, s, facts = hard_cases.hard_intersection(spark, topo, phi, out, ("c7", "o"))
        n = r.join(s, "b").count()
        assert n == facts["out"] and out / 4 <= n <= 4 * out
    assert sum(x[0] for x in hard_cases.hard_worst_case(topo, 100, 300).values()) == 100


def test_reserved_names(spark):
    with pytest.raises(ValueError, match="reserved"):
        place(spark.range(3).withColumn("_x", F.lit(1)), FIXTURES["star8"](), F.col("id"))


def test_owner_filter(spark):
    from toptree.operators.placement import owner_filter

    rows = spark.createDataFrame([(1, None, "c1"), (1, None, "c0"), (1, None, "c0"), (2, "x", "c1")], "k int, v string, _node string")
    assert sorted(map(tuple, owner_filter(rows).collect()), key=str) == [(1, None, "c0"), (1, None, "c0"), (2, "x", "c1")]


@pytest.mark.parametrize("name", ["null_keys", "outer_left", "base_broadcast", "uniform_small_r"])
def test_copies_of_the_smaller_side_count_before_they_are_broadcast(spark, same_as_sql, name):
    """A side that is small by itself, with all its copies over the threshold: broadcast, they fill the driver."""
    sf = "/root/testdata/sf0.01"
    kept = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "100k")
    try:
        rows = W.QUERIES[name](spark, sf)
        assert cost.physical_stats(rows)["BroadcastHashJoin"] == 0
        same_as_sql(rows, W.ORACLE_SQL[name], sf)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", kept)


@pytest.mark.parametrize("name", ["outer_left", "base_broadcast", "uniform_small_r"])
def test_sides_that_files_show_as_small_are_not_broadcast(spark, same_as_sql, name):
    """Sizes are estimated from compressed files: columns of millions of rows lie below the threshold, and broadcast they fill the driver."""
    sf = "/root/testdata/sf0.01"
    rows = W.QUERIES[name](spark, sf)
    assert cost.physical_stats(rows)["BroadcastHashJoin"] == 0
    same_as_sql(rows, W.ORACLE_SQL[name], sf)
    assert cost.physical_stats(rows)["BroadcastHashJoin"] == 0


def test_copies_are_broadcast_only_if_counted_and_few(spark):
    r, s = W.w3(spark, SF)  # 10 rows, 8 nodes
    phi = sizes_of(r, s)
    for given, broadcast in ((None, 1), (phi, 0)):
        rows = join.topo_join(r, s, ["k"], strategy="replicate", phi=given)
        assert cost.physical_stats(rows)["BroadcastHashJoin"] == broadcast
        exact(rows, r, s, ["k"])


@pytest.mark.parametrize("name", ["w6_heavy50", "pair_shares"])
def test_sums_are_joined_without_their_pairs(spark, same_as_sql, name):
    """The join's operators give fewer rows than there are pairs: each side is summed up where it meets the other."""
    sf = "/root/testdata/sf0.01"
    rows = W.QUERIES[name](spark, sf)
    same_as_sql(rows, W.ORACLE_SQL[name], sf)
    plan = rows._jdf.queryExecution()
    plan.toRdd().count()
    made, stack = [], [plan.executedPlan()]
    while stack:
        node = stack.pop()
        kind = node.getClass().getSimpleName()
        if kind in ("SortMergeJoinExec", "BroadcastHashJoinExec", "ShuffledHashJoinExec"):
            made.append(node.metrics().apply("numOutputRows").value())
        stack += [node.executedPlan()] if kind == "AdaptiveSparkPlanExec" else [node.plan()] if kind.endswith("QueryStageExec") else []
        stack += [node.children().apply(i) for i in range(node.children().size())]
    pairs = rows.agg(F.sum("n")).first()[0]
    assert made and max(made) < pairs / 20


def test_sums_of_a_join_are_those_of_its_pairs(spark):
    """For either order of the sides and null keys. (Which rows of a key meet at which node differs between runs, how many does not.)"""
    r, s = W.w4(spark, SF)
    odd = s.with_rows(s.df.withColumn("k", F.when(F.col("l_orderkey") % 11 > 0, F.col("k"))))
    want = join.topo_join(r, odd, ["k"], strategy="general")
    for a, b, n, m in ((r, odd, "_r_rows", "_s_rows"), (odd, r, "_s_rows", "_r_rows")):
        got, pairs = join.topo_join_sums(a, b, ["k"]), F.sum(F.col(n) * F.col(m)).alias("n")
        values = got.groupBy("k").agg(pairs, F.sum(F.col("p_partkey") * F.col(m)).alias("x"), F.sum(F.col("l_orderkey") * F.col(n)).alias("y"))
        assert cost.audit_join(values, want.groupBy("k").agg(F.count("*").alias("n"), F.sum("p_partkey").alias("x"), F.sum("l_orderkey").alias("y"))) == {"missing": 0, "added": 0}
        assert cost.audit_join(got.groupBy("k", "_node").agg(pairs), want.groupBy("k", "_node").agg(F.count("*").alias("n"))) == {"missing": 0, "added": 0}


def test_many_pairs_of_small_sides_are_spread(spark, same_as_sql, monkeypatch):
    """Few bytes on either side, many pairs: tasks by the number of pairs, and keys of more than a task's in slices."""
    monkeypatch.setattr(join, "MOST_PAIRS", 100, raising=False)
    sf = "/root/testdata/sf0.01"
    rows = W.QUERIES["worst_case"](spark, sf)
    same_as_sql(rows, W.ORACLE_SQL["worst_case"], sf)
    assert rows.rdd.getNumPartitions() > 40


def test_meter_of_rows_alone_counts_the_same_rows(spark):
    """Without bytes, and several rounds at once, a meter counts what it counts round by round."""
    topo = W.network("star8")
    rows = spark.createDataFrame([("c0", ["c4", "c5", "c4"], 1), ("c0", ["c5", "c4"], 2), ("c1", ["c0"], 3), ("c2", ["c2"], 4)], "_from string, _to array<string>, x int")
    one, both = cost.CostMeter(topo), cost.CostMeter(topo, sized=False)
    one.charge("a", cost.as_sends(rows))
    one.charge("b", cost.as_sends(rows.where("x = 3")))
    tagged = rows.withColumn(cost.ROUND, F.lit(0)).unionAll(rows.where("x = 3").withColumn(cost.ROUND, F.lit(1)))
    both.charge_rounds(["a", "b", "none"], cost.as_sends(tagged))
    assert [{e: x[0] for e, x in y["loads"].items()} for y in both.ledger] == [{e: x[0] for e, x in y["loads"].items()} for y in one.ledger] + [{}]
    assert both.total() == one.total() > 0 and both.total("bytes") == 0 < one.total("bytes")


def test_strategies_cost_the_same_from_one_sort(spark):
    r, s = W.w3(spark, SF.replace("0.001", "0.01"))
    begun = W.begin(r, s)
    for strategy in W.STRATEGIES:
        alone, shared = W.metered(r, s, strategy), W.metered(r, s, strategy, begun)
        assert (alone.total(), alone.rounds()) == (shared.total(), shared.rounds()), strategy


def test_ranks_are_code_that_the_jvm_compiles(spark):
    """Methods beyond 8,000 bytes stay interpreted; comparisons of structs made longer ones."""
    r, s = W.w1(spark, SF.replace("0.001", "0.01"))
    done = W.begin(r, s).done
    source, left, right, _ = done.ranked
    for side in (left, right):
        found = side.groupBy("_from", "_rank").count()
        found.collect()  # adaptive plans have code once they have run
        stages = spark._jvm.org.apache.spark.sql.execution.debug.package.codegenStringSeq(found._jdf.queryExecution().executedPlan())
        assert max(stages.apply(i)._3().maxMethodCodeSize() for i in range(stages.size())) < 8000


def test_orders_that_begin_with_the_same_pair_share_its_joins(spark, monkeypatch):
    """Orders a, b, ... and b, a, ... are one plan; the last join of an order is counted and not written."""
    topo = W.network("star8")
    rows = {"a": spark.range(20).selectExpr("id AS x"), "b": spark.range(60).selectExpr("id % 20 AS x2", "id AS y"), "c": spark.range(240).selectExpr("id % 60 AS y2", "id AS z")}
    rels = {k: place(df, topo, F.col(df.columns[0]) * 7) for k, df in rows.items()}
    made, kept = [], []
    joined, written = downstream._joined, downstream.written
    monkeypatch.setattr(downstream, "_joined", lambda *x: made.append(x[2]) or joined(*x))
    monkeypatch.setattr(downstream, "written", lambda df: kept.append(1) or written(df))
    found = downstream.compare_orders(rels, [("a", "x", "b", "x2"), ("b", "y", "c", "y2")], reduce=False)
    assert {o: n for o, _, _, n in found} == dict.fromkeys([("a", "b", "c"), ("b", "a", "c"), ("b", "c", "a"), ("c", "b", "a")], 240)
    costs = {o: c for o, c, _, _ in found}
    assert costs["a", "b", "c"] == costs["b", "a", "c"] and costs["b", "c", "a"] == costs["c", "b", "a"]
    assert [x[1] for x in found] == sorted(costs.values())
    assert len(made) == 4 and len(kept) == 2
