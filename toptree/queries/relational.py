"""The relational surface around the methods, one query per operator."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from toptree.functions import udx
from toptree.operators import relational as R
from toptree.queries.common import cents, network, placed, table
from toptree.queries.workloads import Query
from toptree.sources.tables import numbers, write_and_reread

QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


@query("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1995-07-01'")
def op_scan_prune(spark, sf):
    return table(spark, sf, "lineitem").where("l_shipdate >= TIMESTAMP_NTZ '1995-01-01' AND l_shipdate < TIMESTAMP_NTZ '1995-07-01'").select("l_orderkey", "l_partkey")


@query("SELECT l_orderkey AS orderkey, l_linenumber AS line, CAST(ROUND(l_extendedprice * (1 - l_discount) * 100) AS BIGINT) AS net_cents FROM lineitem")
def op_project_expr(spark, sf):
    return table(spark, sf, "lineitem").selectExpr("l_orderkey AS orderkey", "l_linenumber AS line", "CAST(ROUND(l_extendedprice * (1 - l_discount) * 100) AS BIGINT) AS net_cents")


@query("SELECT p_partkey FROM part WHERE (p_size BETWEEN 5 AND 20 OR p_brand IN ('Brand#11', 'Brand#23')) AND NOT p_type LIKE 'S%' AND p_brand IS NOT DISTINCT FROM p_brand")
def op_filter_bool(spark, sf):
    c = F.col
    return table(spark, sf, "part").where((c("p_size").between(5, 20) | c("p_brand").isin("Brand#11", "Brand#23")) & ~c("p_type").like("S%") & c("p_brand").eqNullSafe(c("p_brand"))).select("p_partkey")


@query("SELECT n_name AS nation, count(*) AS n FROM nation JOIN customer ON n_nationkey = c_nationkey GROUP BY 1")
def op_join_bhj(spark, sf):
    nation = table(spark, sf, "nation").selectExpr("n_nationkey AS k", "n_name AS nation")  # 25 rows at any scale
    return R.join_with(table(spark, sf, "customer").selectExpr("c_nationkey AS k"), nation, ["k"], algorithm="broadcast").groupBy("nation").agg(F.count("*").alias("n"))


_OL = "SELECT o_orderpriority AS priority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def _orders_lines(spark, sf, algorithm):
    orders = table(spark, sf, "orders").selectExpr("o_orderkey AS k", "o_orderpriority AS priority")
    return R.join_with(table(spark, sf, "lineitem").selectExpr("l_orderkey AS k"), orders, ["k"], algorithm=algorithm).groupBy("priority").agg(F.count("*").alias("n"))


@query(_OL)
def op_join_shj(spark, sf):
    return _orders_lines(spark, sf, "shuffle_hash")


@query(_OL)
def op_join_smj(spark, sf):
    return _orders_lines(spark, sf, "merge")


@query("SELECT o_orderkey AS k, l_linenumber AS line FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey")
def op_join_left(spark, sf):
    return table(spark, sf, "orders").selectExpr("o_orderkey AS k").join(table(spark, sf, "lineitem").selectExpr("l_orderkey AS k", "l_linenumber AS line"), "k", "left")


@query("SELECT coalesce(o_orderkey, l_partkey) AS k, o_custkey AS cust, l_linenumber AS line FROM orders FULL JOIN lineitem ON o_orderkey = l_partkey * 11")
def op_join_full(spark, sf):
    """Orders without a partner and lines without one: parts' numbers, spread, as if they were orders'."""
    a = table(spark, sf, "orders").selectExpr("o_orderkey AS j", "o_orderkey", "o_custkey AS cust")
    b = table(spark, sf, "lineitem").selectExpr("l_partkey * 11 AS j", "l_partkey", "l_linenumber AS line")
    return a.join(b, "j", "full").select(F.coalesce("o_orderkey", "l_partkey").alias("k"), "cust", "line")


@query("SELECT o_orderkey AS k FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def op_join_semi(spark, sf):
    return table(spark, sf, "orders").selectExpr("o_orderkey AS k").join(table(spark, sf, "lineitem").selectExpr("l_orderkey AS k"), "k", "left_semi")


@query("SELECT o_orderkey AS k FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def op_join_anti(spark, sf):
    return table(spark, sf, "orders").selectExpr("o_orderkey AS k").join(table(spark, sf, "lineitem").selectExpr("l_orderkey AS k"), "k", "left_anti")


@query("SELECT s_suppkey AS suppkey, count(c_custkey) AS n FROM supplier LEFT JOIN customer ON s_acctbal < c_acctbal GROUP BY 1")
def op_join_theta(spark, sf):
    """Customers above each supplier's balance, counted by rank instead of by pairs."""
    both = table(spark, sf, "supplier").selectExpr("s_acctbal AS v", "0 AS tag", "s_suppkey AS suppkey").unionAll(table(spark, sf, "customer").selectExpr("c_acctbal AS v", "1 AS tag", "CAST(NULL AS BIGINT) AS suppkey"))
    from toptree.operators.primitives import prefix_scan

    total = table(spark, sf, "customer").where("c_acctbal IS NOT NULL").count()
    rows = prefix_scan(both.withColumn("after", -F.col("tag")), ["v", "after"], "tag", "sum", "upto")
    return rows.where("suppkey IS NOT NULL").select("suppkey", (F.lit(total) - F.col("upto")).alias("n"))


@query("SELECT event_id, b * 10 AS lo FROM events JOIN range(0, 10) t(b) ON value >= b * 10 AND value < b * 10 + 10")
def op_join_range(spark, sf):
    bands = numbers(spark, 10).selectExpr("id * 10 AS lo", "id * 10 + 10 AS hi")
    return R.range_join(table(spark, sf, "events").select("event_id", "value"), "value", bands, "lo", "hi", 10).select("event_id", "lo")


@query("""SELECT o_orderkey AS k, max(event_id) AS last_event FROM (SELECT o_orderkey, o_custkey, TIMESTAMP '2024-01-01' + INTERVAL (o_orderkey % 720) HOUR AS t0 FROM orders)
JOIN events ON user_id = o_custkey AND ts <= t0 AND ts = (SELECT max(e.ts) FROM events e WHERE e.user_id = o_custkey AND e.ts <= t0) GROUP BY 1""")
def op_join_asof(spark, sf):
    times = table(spark, sf, "orders").selectExpr("o_orderkey AS k", "o_custkey AS user_id", "TIMESTAMP_NTZ '2024-01-01' + make_interval(0, 0, 0, 0, o_orderkey % 720) AS ts")
    found = R.as_of_join(times, table(spark, sf, "events").select("user_id", "ts", "event_id"), "user_id", "ts", "event_id", "last_event")
    return found.where("last_event IS NOT NULL").select("k", "last_event")


@query("""WITH t AS (SELECT o_orderkey AS k, o_custkey, TIMESTAMP '2024-01-01' + INTERVAL (o_orderkey % 720) HOUR AS t0 FROM orders),
e AS (SELECT user_id, ts, max(event_id) AS id FROM events GROUP BY 1, 2),
b AS (SELECT k, e.ts, id, t0 FROM t ASOF LEFT JOIN e ON o_custkey = user_id AND t0 >= ts), f AS (SELECT k, e.ts, id, t0 FROM t ASOF LEFT JOIN e ON o_custkey = user_id AND t0 <= ts)
SELECT k, CASE WHEN f.id IS NULL OR epoch_us(b.t0) - epoch_us(b.ts) <= epoch_us(f.ts) - epoch_us(f.t0) THEN b.id ELSE f.id END AS event FROM b JOIN f USING (k)""")
def op_join_asof_nearest(spark, sf):
    times = table(spark, sf, "orders").selectExpr("o_orderkey AS k", "o_custkey AS user_id", "TIMESTAMP_NTZ '2024-01-01' + make_interval(0, 0, 0, 0, o_orderkey % 720) AS ts")
    return R.as_of_join(times, table(spark, sf, "events").select("user_id", "ts", "event_id"), "user_id", "ts", "event_id", "event", "nearest").select("k", "event")


@query("SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR AND a.event_id <> b.event_id")
def op_join_interval(spark, sf):
    e = table(spark, sf, "events")
    a, b = e.select("user_id", F.col("ts").alias("a"), F.col("event_id").alias("first_id")), e.select("user_id", F.col("ts").alias("b"), F.col("event_id").alias("second_id"))
    return R.interval_join(a, b, ["user_id"], "a", "b", 3600).where("first_id <> second_id").select("first_id", "second_id")


@query("SELECT k, line, partkey FROM (SELECT o_orderkey AS k, l_linenumber AS line, l_partkey AS partkey, row_number() OVER (PARTITION BY o_orderkey ORDER BY l_extendedprice DESC, l_partkey, l_linenumber) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey) WHERE n <= 2")
def op_join_lateral(spark, sf):
    lines = R.top_per_group(table(spark, sf, "lineitem"), ["l_orderkey"], [F.col("l_extendedprice").desc(), F.col("l_partkey"), F.col("l_linenumber")], 2)
    return table(spark, sf, "orders").selectExpr("o_orderkey AS k").join(lines.selectExpr("l_orderkey AS k", "l_linenumber AS line", "l_partkey AS partkey"), "k")


@query("SELECT r_name AS region, n_name AS nation FROM region CROSS JOIN nation")
def op_cross(spark, sf):
    return table(spark, sf, "region").select(F.col("r_name").alias("region")).crossJoin(table(spark, sf, "nation").select(F.col("n_name").alias("nation")))  # 5 x 25 at any scale


@query(f"SELECT l_returnflag AS flag, l_linestatus AS status, count(*) AS n, sum({cents('l_extendedprice')})::BIGINT AS cents, min(l_partkey) AS least, max(l_partkey) AS most, round(avg(l_quantity), 4) AS avg_qty FROM lineitem GROUP BY 1, 2")
def op_agg_basic(spark, sf):
    rows = table(spark, sf, "lineitem").withColumn("cents", F.expr(cents("l_extendedprice")))
    return rows.groupBy(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).agg(F.count("*").alias("n"), F.sum("cents").alias("cents"), F.min("l_partkey").alias("least"), F.max("l_partkey").alias("most"), F.round(F.avg("l_quantity"), 4).alias("avg_qty"))


@query("SELECT event_type AS type, count(DISTINCT user_id) AS users, count(*) FILTER (WHERE value > 50) AS high FROM events GROUP BY 1")
def op_agg_distinct(spark, sf):
    return table(spark, sf, "events").groupBy(F.col("event_type").alias("type")).agg(F.count_distinct("user_id").alias("users"), F.count_if(F.col("value") > 50).alias("high"))


def _grouped(how: str, sets: str) -> str:
    return f"SELECT c_mktsegment AS segment, c_nationkey AS nation, count(*) AS n FROM customer GROUP BY {how}{sets}"


def _customers(spark, sf):
    return table(spark, sf, "customer").select(F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation"))


@query(_grouped("ROLLUP", "(1, 2)"))
def op_rollup(spark, sf):
    return _customers(spark, sf).rollup("segment", "nation").agg(F.count("*").alias("n"))


@query(_grouped("CUBE", "(1, 2)"))
def op_cube(spark, sf):
    return _customers(spark, sf).cube("segment", "nation").agg(F.count("*").alias("n"))


@query(_grouped("GROUPING SETS", "((c_mktsegment), (c_nationkey), ())"))
def op_gsets(spark, sf):
    rows = _customers(spark, sf)
    c = F.col
    return rows.groupingSets([[c("segment")], [c("nation")], []], c("segment"), c("nation")).agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'view') AS view FROM events GROUP BY 1")
def op_pivot(spark, sf):
    rows = table(spark, sf, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1)))
    return rows.select("user_id", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view"))


@query("SELECT count(DISTINCT user_id) AS users, TRUE AS near, TRUE AS sketch_near, TRUE AS median_near FROM events")
def op_approx(spark, sf):
    """Approximate counts and a median, each within its error of the exact value."""
    rows = table(spark, sf, "events")
    users = F.count_distinct("user_id")
    found = rows.agg(users.alias("users"), F.approx_count_distinct("user_id", 0.02).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id")).alias("h"), F.percentile_approx("value", 0.5, 1000).alias("m"), F.count("*").alias("n"))
    below = rows.join(F.broadcast(found.select("m", "n")), F.lit(True)).agg((F.abs(F.count_if(F.col("value") <= F.col("m")) / F.first("n") - 0.5) <= 0.002).alias("median_near"))
    near = lambda c: F.abs(F.col(c) / F.col("users") - 1) <= 0.06
    return found.select("users", near("a").alias("near"), near("h").alias("sketch_near")).join(below, F.lit(True))


@query("""SELECT o_orderkey AS k, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(3) OVER w AS tile, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd
FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)""")
def op_win_rank(spark, sf):
    w = W.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
    return table(spark, sf, "orders").select(F.col("o_orderkey").alias("k"), F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(3).over(w).alias("tile"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("""SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second, last_value(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""")
def op_win_offset(spark, sf):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    every = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"), F.last("event_id").over(every).alias("last"))


@query(f"""SELECT event_id, sum({cents('value')}) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING)::BIGINT AS near,
count(*) OVER (PARTITION BY event_type ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS in_range FROM events""")
def op_win_frames(spark, sf):
    rows = table(spark, sf, "events").withColumn("c", F.expr(cents("value")))
    a, b = W.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 1), W.partitionBy("event_type").orderBy("event_id").rangeBetween(-100, 0)
    return rows.select("event_id", F.sum("c").over(a).alias("near"), F.count("*").over(b).alias("in_range"))


_PRICE = "ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey"


@query(f"SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem {_PRICE} LIMIT 20")
def op_topk(spark, sf):
    return table(spark, sf, "lineitem").orderBy(F.col("l_extendedprice").desc(), "l_orderkey", "l_linenumber", "l_partkey").limit(20).select("l_orderkey", "l_linenumber", "l_partkey")


@query("SELECT brand, partkey FROM (SELECT p_brand AS brand, p_partkey AS partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS n FROM part) WHERE n <= 3")
def op_topk_group(spark, sf):
    return R.top_per_group(table(spark, sf, "part"), ["p_brand"], [F.col("p_retailprice").desc(), F.col("p_partkey")], 3).selectExpr("p_brand AS brand", "p_partkey AS partkey")


@query("SELECT o_orderkey AS k FROM orders ORDER BY o_totalprice, o_orderkey LIMIT 10 OFFSET 5")
def op_sort_limit_offset(spark, sf):
    return table(spark, sf, "orders").orderBy("o_totalprice", "o_orderkey").offset(5).limit(10).selectExpr("o_orderkey AS k")


def _keys(spark, sf):
    return table(spark, sf, "orders").selectExpr("o_custkey AS k"), table(spark, sf, "customer").selectExpr("c_custkey AS k")


def _set_sql(word: str) -> str:
    return f"SELECT o_custkey AS k FROM orders {word} SELECT c_custkey FROM customer"


@query(_set_sql("UNION"))
def op_union(spark, sf):
    a, b = _keys(spark, sf)
    return a.union(b).distinct()


@query(_set_sql("UNION ALL"))
def op_union_all(spark, sf):
    a, b = _keys(spark, sf)
    return a.unionAll(b)


@query(_set_sql("INTERSECT"))
def op_intersect(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersect(b)


@query(_set_sql("INTERSECT ALL"))
def op_intersect_all(spark, sf):
    a, b = _keys(spark, sf)
    return a.intersectAll(b)


@query("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def op_except(spark, sf):
    a, b = _keys(spark, sf)
    return b.subtract(a)


@query(_set_sql("EXCEPT ALL"))
def op_except_all(spark, sf):
    a, b = _keys(spark, sf)
    return a.exceptAll(b)


@query("SELECT p_partkey AS k, upper(p_name) AS up, trim(p_brand) AS brand, substr(p_type, 1, 5) AS head, string_split(p_name, ' ')[1] AS first, regexp_replace(p_name, '[aeiou]', '', 'g') AS bare, length(p_name) AS n FROM part")
def op_str(spark, sf):
    c = F.col
    return table(spark, sf, "part").select(c("p_partkey").alias("k"), F.upper("p_name").alias("up"), F.trim("p_brand").alias("brand"), F.substring("p_type", 1, 5).alias("head"), F.get(F.split("p_name", " "), F.lit(0)).alias("first"), F.regexp_replace("p_name", "[aeiou]", "").alias("bare"), F.length("p_name").alias("n"))


@query("SELECT o_orderkey AS k, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS start, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))::INTEGER AS days, CAST(o_orderdate AS DATE) + 30 AS due FROM orders")
def op_date(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select(F.col("o_orderkey").alias("k"), F.year(d).alias("y"), F.month(d).alias("m"), F.to_date(F.date_trunc("month", d)).alias("start"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_add(d.cast("date"), 30).alias("due"))


@query("SELECT l_orderkey AS k, l_linenumber AS line, l_partkey AS part, ceil(log2(l_partkey + 1))::BIGINT AS cap, floor(sqrt(l_partkey))::BIGINT AS root, l_partkey % 7 AS md, (l_partkey & 12) AS bits, pow(2, l_linenumber)::BIGINT AS side FROM lineitem")
def op_math(spark, sf):
    p = F.col("l_partkey")
    return table(spark, sf, "lineitem").select(F.col("l_orderkey").alias("k"), F.col("l_linenumber").alias("line"), p.alias("part"), F.ceil(F.log2(p + 1)).alias("cap"), F.floor(F.sqrt(p)).alias("root"), F.pmod(p, F.lit(7)).alias("md"), p.bitwiseAND(12).alias("bits"), F.pow(F.lit(2), F.col("l_linenumber")).cast("long").alias("side"))


@query("SELECT c_custkey AS k, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'low' ELSE 'high' END AS kind, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment, greatest(c_nationkey, 10) AS hi, least(c_nationkey, 10) AS lo FROM customer")
def op_cond(spark, sf):
    c = F.col
    return table(spark, sf, "customer").select(c("c_custkey").alias("k"), F.when(c("c_acctbal") < 0, "debt").when(c("c_acctbal") < 5000, "low").otherwise("high").alias("kind"), F.coalesce(F.nullif(c("c_mktsegment"), F.lit("BUILDING")), F.lit("none")).alias("segment"), F.greatest(c("c_nationkey"), F.lit(10)).alias("hi"), F.least(c("c_nationkey"), F.lit(10)).alias("lo"))


@query("SELECT vec_id, len(embedding)::INTEGER AS n, list_sum(list_transform(embedding, lambda x: floor(x::DOUBLE * 1000)::BIGINT * floor(x::DOUBLE * 1000)::BIGINT))::BIGINT AS norm FROM embeddings")
def op_array(spark, sf):
    whole = F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000).cast("long"))
    return table(spark, sf, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.aggregate(F.transform(whole, lambda x: x * x), F.lit(0).cast("long"), lambda a, x: a + x).alias("norm"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type)::INTEGER AS kinds FROM events GROUP BY 1")
def op_map_struct(spark, sf):
    per = table(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))  # one entry per event type
    return maps.select("user_id", F.coalesce(F.element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).alias("kinds"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.coalesce(F.get_json_object("props", "$.k").cast("long"), F.from_json("props", "k long")["k"]).alias("k"))


@query("SELECT l_orderkey AS k, l_linenumber AS line, l_partkey AS part FROM lineitem WHERE l_orderkey % 10 = 3")
def op_sample_det(spark, sf):
    return table(spark, sf, "lineitem").where("l_orderkey % 10 = 3").selectExpr("l_orderkey AS k", "l_linenumber AS line", "l_partkey AS part")


@query("SELECT event_id, event_type AS type FROM events WHERE ('0x' || substr(md5('s:' || event_id), 1, 8))::BIGINT / 4294967296.0 < CASE event_type WHEN 'click' THEN 0.5 WHEN 'view' THEN 0.25 ELSE 0 END")
def op_sample_strat(spark, sf):
    """Half of the clicks, a quarter of the views, none of the others, alike in every run."""
    return R.stratified_sample(table(spark, sf, "events").select("event_id", F.col("event_type").alias("type")), "type", {"click": 0.5, "view": 0.25}, ["event_id"], "s")


@query("SELECT date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1")
def op_win_tumble(spark, sf):
    return table(spark, sf, "events").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


@query("SELECT start, count(*) AS n FROM (SELECT date_trunc('hour', ts) - INTERVAL (unnest([0, 1])) HOUR AS start FROM events) GROUP BY 1")
def op_win_slide(spark, sf):
    return table(spark, sf, "events").groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "n")


_SESSION_SQL = """SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s
FROM (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s"""


@query(_SESSION_SQL)
def op_win_session(spark, sf):
    return table(spark, sf, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


@query("SELECT p_partkey AS k, p_partkey // 4 AS cell, CASE WHEN (p_partkey * 11) % 100 < 40 THEN 'c0' WHEN (p_partkey * 11) % 100 < 60 THEN 'c1' WHEN (p_partkey * 11) % 100 < 70 THEN 'c2' WHEN (p_partkey * 11) % 100 < 80 THEN 'c3' WHEN (p_partkey * 11) % 100 < 85 THEN 'c4' WHEN (p_partkey * 11) % 100 < 90 THEN 'c5' WHEN (p_partkey * 11) % 100 < 95 THEN 'c6' ELSE 'c7' END AS node, (8 * p_size) // 64 + (8 * p_size) // 16 % 4 + (8 * p_size) // 4 % 4 + (8 * p_size) % 4 AS squares FROM part")
def op_udf(spark, sf):
    """Two functions that stay in generated code, and a pandas one: the squares that an area is cut into."""
    from toptree.queries.common import K8

    k = F.col("p_partkey")
    squares = F.aggregate(F.map_values(udx.square_type_map(F.col("p_size").cast("double"), F.lit(3))), F.lit(0).cast("long"), lambda a, x: a + x)
    return table(spark, sf, "part").select(k.alias("k"), udx.cell(k, 2).alias("cell"), udx.node_of(k * 11, K8, network("star8").compute_nodes).alias("node"), squares.alias("squares"))


@query("SELECT p_brand AS brand, round(product(1 + p_size / 1000.0), 6)::DOUBLE AS product FROM part GROUP BY 1")
def op_udaf(spark, sf):
    rows = table(spark, sf, "part").select(F.col("p_brand").alias("brand"), (1 + F.col("p_size") / 1000.0).alias("x"))
    return rows.groupBy("brand").agg(F.round(udx.fold_product("x"), 6).alias("product"))


_LINKS = ", ".join(f"('{u}', '{v}')" for u, v in network("rack16").bandwidth)
_NODES = ", ".join(f"('{v}')" for v in network("rack16").compute_nodes)


@query(f"""WITH RECURSIVE links(a, b) AS (VALUES {_LINKS}), nodes(v) AS (VALUES {_NODES}),
walk(src, node, came, hops) AS (SELECT v, v, '', []::STRUCT(a VARCHAR, b VARCHAR)[] FROM nodes WHERE v IN ('c0', 'c5')
  UNION ALL SELECT src, b, node, list_append(hops, {{'a': a, 'b': b}}) FROM walk JOIN links ON a = node WHERE b <> came)
SELECT src, node AS dst, hop::INTEGER AS hop, hops[hop + 1].a AS link_src, hops[hop + 1].b AS link_dst FROM (SELECT src, node, hops, unnest(range(0, len(hops))) AS hop FROM walk JOIN nodes ON v = node)""")
def op_udtf(spark, sf):
    topo = network("rack16")
    spark.udtf.register("tree_path", udx.tree_path_udtf(topo))
    pairs = spark.createDataFrame([(u, v) for u in ("c0", "c5") for v in topo.compute_nodes], "src string, dst string")
    return spark.sql("SELECT src, dst, hop, link_src, link_dst FROM {pairs}, LATERAL tree_path(src, dst)", pairs=pairs)


@query(f"""WITH RECURSIVE links(src, dst) AS (VALUES {_LINKS}), walk(node, came, depth) AS (
SELECT 'c0', '', 0 UNION ALL SELECT dst, node, depth + 1 FROM walk JOIN links ON src = node WHERE dst <> came) SELECT node, depth FROM walk""")
def op_recursive(spark, sf):
    network("rack16").to_frames(spark)["links"].createOrReplaceTempView("tt_links")
    return spark.sql("""WITH RECURSIVE walk(node, came, depth) AS (
      SELECT 'c0', '', 0 UNION ALL SELECT dst, node, depth + 1 FROM walk JOIN tt_links ON src = node WHERE dst <> came) SELECT node, depth FROM walk""")


@query("SELECT l_orderkey AS k, l_linenumber AS line, l_partkey AS part FROM lineitem")
def op_write_read(spark, sf):
    rows = placed(spark, sf, "lineitem", network("star8"), "K8", ["l_orderkey AS k", "l_linenumber AS line", "l_partkey AS part"]).df
    return write_and_reread(rows.withColumnRenamed("_node", "node"), "node").drop("node")
