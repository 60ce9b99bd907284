"""Workloads that exercise every method on the given tables."""

from __future__ import annotations

import itertools
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from toptree.operators import baselines, blocksort, boundary, downstream, hard_cases, join, primitives
from toptree.operators.placement import PlacedFrame, cardinalities, output_size, place, sizes_of
from toptree.operators.redistribute import held, holders, redistribute
from toptree.plans import cost, flow, fractions, packing
from toptree.plans.anatomy import anatomy
from toptree.plans.grouping import group_leaves
from toptree.queries.common import cents, network, node_sql, placed, sides_sql, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLE_SQL[name or f.__name__] = sql
        return f

    return add


# --- pairs of relations ------------------------------------------------------------------------

HOT = "CASE WHEN {0} % 10 < 3 THEN 0 ELSE {0} END"


def w1(spark, sf, net="rack16", kind="K16") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    r = placed(spark, sf, "orders", topo, kind, ["o_orderkey AS k", "o_custkey"])
    s = placed(spark, sf, "lineitem", topo, kind, ["l_orderkey AS k", "l_linenumber", "l_partkey", f"{cents('l_extendedprice')} AS price_cents"])
    return r, s


def w2(spark, sf, net="rack16", kind="K16") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    r = placed(spark, sf, "part", topo, kind, ["p_partkey AS k", "p_brand", "p_type"])
    s = placed(spark, sf, "lineitem", topo, kind, ["l_partkey AS k", "l_orderkey", "l_linenumber", "CAST(l_quantity AS BIGINT) AS qty"])
    return r, s


def w3(spark, sf, net="star8", kind="K8") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    r = placed(spark, sf, "supplier", topo, kind, ["s_nationkey AS k", "s_suppkey"])
    s = placed(spark, sf, "customer", topo, kind, ["c_nationkey AS k", "c_custkey"])
    return r, s


def w4(spark, sf, net="rack16", kind="K16") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    r = placed(spark, sf, "part", topo, kind, [f"{HOT.format('p_partkey')} AS k", "p_partkey"])
    s = placed(spark, sf, "lineitem", topo, kind, [f"{HOT.format('l_partkey')} AS k", "l_partkey", "l_orderkey"])
    return r, s


def w5(spark, sf, net="star8", kind="K8") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    return placed(spark, sf, "supplier", topo, kind, ["s_suppkey"]), placed(spark, sf, "part", topo, kind, ["p_partkey", "p_size"])


def w6(spark, sf, net="rack16", kind="U") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    r = placed(spark, sf, "part", topo, kind, ["CAST(p_size AS DOUBLE) AS k", "p_partkey"])
    s = placed(spark, sf, "lineitem", topo, kind, ["l_quantity AS k", "l_orderkey", "l_partkey"])
    return r, s


def w7(spark, sf, net="star8", kind="K8") -> tuple[PlacedFrame, PlacedFrame]:
    topo = network(net)
    labelled = table(spark, sf, "labels").select("doc_id").distinct()
    r = placed(spark, sf, "documents", topo, kind, ["lang AS k", "doc_id AS r_doc"])
    r = r.with_rows(r.df.join(labelled, F.col("r_doc") == F.col("doc_id"), "left_semi"))
    return r, placed(spark, sf, "documents", topo, kind, ["lang AS k", "doc_id AS s_doc"])


W1_SQL = f"SELECT o_orderkey AS orderkey, o_custkey AS custkey, l_linenumber AS line, l_partkey AS partkey, {cents('l_extendedprice')} AS price_cents FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
W2_SQL = "SELECT p_brand AS brand, count(*) AS n, sum(CAST(l_quantity AS BIGINT))::BIGINT AS qty FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_brand"
W3_SQL = "SELECT s_nationkey AS nationkey, s_suppkey AS suppkey, c_custkey AS custkey FROM supplier JOIN customer ON s_nationkey = c_nationkey"
#: From each side's sums per key, without making the pairs.
W4_SQL = f"""SELECT r.k AS k, (r.n * s.n)::BIGINT AS n, (r.x * s.x)::BIGINT AS weight
FROM (SELECT {HOT.format('p_partkey')} AS k, count(*) AS n, sum(p_partkey) AS x FROM part GROUP BY 1) r
JOIN (SELECT {HOT.format('l_partkey')} AS k, count(*) AS n, sum(l_orderkey) AS x FROM lineitem GROUP BY 1) s ON r.k = s.k"""
W5_SQL = "SELECT s_suppkey AS suppkey, count(*) AS n, sum(p_size)::BIGINT AS size_sum FROM supplier CROSS JOIN part GROUP BY s_suppkey"
_W6_SIDES_SQL = """(SELECT p_size, count(*) AS r, sum(p_partkey) AS x FROM part GROUP BY 1) JOIN (SELECT l_quantity, count(*) AS s FROM lineitem GROUP BY 1) ON p_size = l_quantity"""
W6_SQL = f"SELECT p_size AS size, (r * s)::BIGINT AS n, (x * s)::BIGINT AS part_sum FROM {_W6_SIDES_SQL}"
W7_SQL = """SELECT r.lang AS lang, count(*) AS n, sum(r.doc_id)::BIGINT AS doc_sum
FROM (SELECT * FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)) r JOIN documents s ON r.lang = s.lang GROUP BY r.lang"""


def _w1_rows(df: DataFrame) -> DataFrame:
    return df.selectExpr("k AS orderkey", "o_custkey AS custkey", "l_linenumber AS line", "l_partkey AS partkey", "price_cents")


def _w2_rows(df: DataFrame) -> DataFrame:
    return df.groupBy(F.col("p_brand").alias("brand")).agg(F.count("*").alias("n"), F.sum("qty").alias("qty"))


def _w3_rows(df: DataFrame) -> DataFrame:
    return df.selectExpr("k AS nationkey", "s_suppkey AS suppkey", "c_custkey AS custkey")


def _w4_rows(df: DataFrame) -> DataFrame:
    return df.groupBy("k").agg(F.count("*").alias("n"), F.sum(F.col("p_partkey") * F.col("l_orderkey")).alias("weight"))


def _w5_rows(df: DataFrame) -> DataFrame:
    return df.groupBy(F.col("s_suppkey").alias("suppkey")).agg(F.count("*").alias("n"), F.sum("p_size").alias("size_sum"))


@query(W1_SQL)
def w1_join(spark, sf):
    return _w1_rows(join.topo_join(*w1(spark, sf), ["k"]))


@query(W2_SQL)
def w2_join(spark, sf):
    return _w2_rows(join.topo_join(*w2(spark, sf), ["k"]))


@query(W3_SQL)
def w3_join(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"]))


@query(W4_SQL)
def w4_hotkey(spark, sf):
    return _w4_rows(join.topo_join(*w4(spark, sf), ["k"], strategy="general"))


_DUP = "CASE WHEN l_orderkey % 2 = 0 THEN 7 ELSE l_partkey END"
_NEAR = "CASE WHEN (l_orderkey * 13 + l_suppkey * 7) % 1000 < 56 THEN 7 ELSE l_partkey END"


def _narrow(spark, sf, key: str) -> DataFrame:
    topo = network("rack16")
    r = placed(spark, sf, "part", topo, "K16", ["p_partkey AS k", "p_size"])
    s = placed(spark, sf, "lineitem", topo, "K16", [f"CAST({key} AS BIGINT) AS k"])
    return join.topo_join(r, s, ["k"], strategy="general").groupBy("k").agg(F.count("*").alias("n"), F.sum("p_size").alias("size"))


def _narrow_sql(key: str) -> str:
    return f"SELECT p_partkey AS k, count(*) AS n, sum(p_size)::BIGINT AS size FROM part JOIN (SELECT {key} AS k FROM lineitem) ON p_partkey = k GROUP BY 1"


@query(_narrow_sql(_DUP))
def dup_heavy_row(spark, sf):
    """Half of S is one row, over and over: a relation of the key alone."""
    return _narrow(spark, sf, _DUP)


@query(_narrow_sql(_NEAR))
def near_spanning_key(spark, sf):
    """A key with nine tenths of a node's share: it fits on one node, but not in one task."""
    return _narrow(spark, sf, _NEAR)


@query("SELECT r_name AS region, count(*) AS n, sum(c_custkey)::BIGINT AS cust_sum FROM region CROSS JOIN customer GROUP BY 1")
def cross_rack16(spark, sf):
    """A product on a two-level tree, placed unevenly."""
    topo = network("rack16")
    r = placed(spark, sf, "region", topo, "K16", ["r_name"])
    rows = join.topo_cross(r, placed(spark, sf, "customer", topo, "K16", ["c_custkey"]))
    return rows.groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("n"), F.sum("c_custkey").alias("cust_sum"))


@query(W5_SQL)
def w5_cross(spark, sf):
    return _w5_rows(join.topo_cross(*w5(spark, sf)))


def _w6_join(r: PlacedFrame, s: PlacedFrame) -> DataFrame:
    rows = join.topo_join_sums(r, s, ["k"])
    pairs, parts = F.col("_r_rows") * F.col("_s_rows"), F.col("p_partkey") * F.col("_s_rows")
    return rows.groupBy(F.col("k").cast("int").alias("size")).agg(F.sum(pairs).alias("n"), F.sum(parts).alias("part_sum"))


@query(W6_SQL)
def w6_heavy50(spark, sf):
    return _w6_join(*w6(spark, sf))


@query(W7_SQL)
def w7_lang(spark, sf):
    rows = join.topo_join(*w7(spark, sf), ["k"], strategy="general")
    return rows.groupBy(F.col("k").alias("lang")).agg(F.count("*").alias("n"), F.sum("r_doc").alias("doc_sum"))


@query("SELECT user_id AS key FROM events INTERSECT SELECT c_custkey FROM customer")
def w8_intersect(spark, sf):
    topo = network("star8")
    a = placed(spark, sf, "events", topo, "K8", ["user_id AS key"])
    b = placed(spark, sf, "customer", topo, "K8", ["c_custkey AS key"])
    return join.topo_intersect(a, b)


_PLACE = {x: i for i, x in enumerate(["region", "nation", "customer", "orders", "lineitem"])}
CHAIN = [("region", "r_regionkey", "nation", "n_regionkey"), ("nation", "n_nationkey", "customer", "c_nationkey"), ("customer", "c_custkey", "orders", "o_custkey"), ("orders", "o_orderkey", "lineitem", "l_orderkey")]


def chain(spark, sf, orders_where: str | None = None) -> dict[str, PlacedFrame]:
    topo = network("star8")
    return {
        "region": placed(spark, sf, "region", topo, "K8", ["r_regionkey", "r_name"]),
        "nation": placed(spark, sf, "nation", topo, "K8", ["n_nationkey", "n_regionkey"]),
        "customer": placed(spark, sf, "customer", topo, "K8", ["c_custkey", "c_nationkey"]),
        "orders": placed(spark, sf, "orders", topo, "K8", ["o_orderkey", "o_custkey"], orders_where),
        "lineitem": placed(spark, sf, "lineitem", topo, "K8", ["l_orderkey", f"{cents('l_extendedprice')} AS price_cents"]),
    }


def _chain_sql(where: str = "") -> str:
    return f"""SELECT r_name AS region, count(*) AS n, sum({cents('l_extendedprice')})::BIGINT AS revenue_cents FROM region
JOIN nation ON r_regionkey = n_regionkey JOIN customer ON n_nationkey = c_nationkey JOIN orders ON c_custkey = o_custkey
JOIN lineitem ON o_orderkey = l_orderkey {where} GROUP BY r_name"""


def _by_region(df: DataFrame) -> DataFrame:
    return df.groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("n"), F.sum("price_cents").alias("revenue_cents"))


@query(_chain_sql())
def w9_chain(spark, sf):
    return _by_region(downstream.acyclic_join(chain(spark, sf), CHAIN, ["region", "nation", "customer", "orders", "lineitem"]))


@query(_chain_sql("WHERE o_orderstatus = 'F'"))
def w9_dangling(spark, sf):
    return _by_region(downstream.acyclic_join(chain(spark, sf, "o_orderstatus = 'F'"), CHAIN, ["region", "nation", "customer", "orders", "lineitem"]))


@query(_chain_sql("WHERE o_orderstatus = 'F'"))
def w9_unreduced(spark, sf):
    """Left-deep pairwise joins without the semi-joins first."""
    return _by_region(downstream.acyclic_join(chain(spark, sf, "o_orderstatus = 'F'"), CHAIN, ["region", "nation", "customer", "orders", "lineitem"], reduce=False))


W10_SQL = "SELECT o_custkey AS row, l_partkey AS col, sum(l_quantity)::BIGINT AS val FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1, 2"


@query(W10_SQL)
def w10_matmul(spark, sf):
    topo = network("rack16")
    a = placed(spark, sf, "orders", topo, "U", ["o_custkey AS row", "o_orderkey AS col", "1.0D AS val"])
    b = placed(spark, sf, "lineitem", topo, "U", ["l_orderkey AS row", "l_partkey AS col", "l_quantity AS val"])
    return downstream.sparse_matmul(a, b).withColumn("val", F.col("val").cast("long"))


J_AGG_SQL = "SELECT p_type AS type, count(*) AS n, sum(l_quantity)::BIGINT AS qty FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_type"


@query(J_AGG_SQL)
def j_agg(spark, sf):
    rows = downstream.join_then_aggregate(*w2(spark, sf), ["k"], ["p_type"], {"n": F.count("*"), "qty": F.sum("qty")})
    return rows.withColumnRenamed("p_type", "type")


@query("SELECT p_type AS type, sum(l_quantity)::BIGINT AS qty FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_type")
def j_agg_eager(spark, sf):
    r, s = w2(spark, sf)
    return downstream.eager_aggregate(r.rows, s.rows, ["k"], ["p_type"], "qty", "qty").withColumnRenamed("p_type", "type")


@query("SELECT p_type AS type, sum(l_quantity)::BIGINT AS qty FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_type")
def j_agg_last(spark, sf):
    return baselines.reduce_last(baselines.hash_join(*w2(spark, sf), ["k"]), ["p_type"], "qty").selectExpr("p_type AS type", "reduced AS qty")


@query(W3_SQL)
def star_join(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"], strategy="star"))


@query(f"SELECT {node_sql('lineitem', network('star8'), 'U')} AS node, count(*) AS n FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY 1")
def uniform_small_r(spark, sf):
    """Every link is a beta link: R is replicated and S stays, so result rows lie where S's rows did."""
    rows = join.topo_join(*w2(spark, sf, "star8", "U"), ["k"], strategy="uniform")
    return rows.groupBy(F.col("_node").alias("node")).agg(F.count("*").alias("n"))


@query(W1_SQL)
def uniform_single_tree(spark, sf):
    return _w1_rows(join.single_tree_join(*w1(spark, sf, "star8", "U"), ["k"]))


@query(W3_SQL)
def general_endpoint_keys(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"], strategy="general", boundary_mode="endpoint"))


@query(W3_SQL)
def general_staged(spark, sf):
    r, s = w3(spark, sf)
    return _w3_rows(join.topo_join(r, s, ["k"], strategy="general", routing="staged", meter=cost.CostMeter(r.topo)))


@query(W3_SQL)
def general_printed_grouping(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"], strategy="general", grouping="printed"))


@query(W3_SQL)
def fractions_proportional(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"], strategy="general", fractions="proportional"))


@query(W3_SQL)
def single_node(spark, sf):
    return _w3_rows(join.gather_join(*w3(spark, sf), ["k"]))


@query(W3_SQL)
def worst_case(spark, sf):
    return _w3_rows(join.topo_join(*w3(spark, sf), ["k"], strategy="worst_case"))


@query("SELECT o_orderkey AS orderkey, o_custkey AS custkey, l_linenumber AS line FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey")
def outer_left(spark, sf):
    return join.topo_join(*w1(spark, sf), ["k"], how="left", strategy="replicate").selectExpr("k AS orderkey", "o_custkey AS custkey", "l_linenumber AS line")


@query("SELECT coalesce(s_nationkey, c_nationkey) AS nationkey, s_suppkey AS suppkey, c_custkey AS custkey FROM (SELECT * FROM supplier WHERE s_nationkey < 15) FULL JOIN (SELECT * FROM customer WHERE c_nationkey > 5) ON s_nationkey = c_nationkey")
def outer_full(spark, sf):
    r, s = w3(spark, sf)
    return _w3_rows(join.topo_join(r.with_rows(r.df.where("k < 15")), s.with_rows(s.df.where("k > 5")), ["k"], how="full"))


# --- baselines ---------------------------------------------------------------------------------


@query(W2_SQL)
def base_hash(spark, sf):
    return _w2_rows(baselines.hash_join(*w2(spark, sf), ["k"]))


@query(W2_SQL)
def base_weighted_hash(spark, sf):
    return _w2_rows(baselines.weighted_hash_join(*w2(spark, sf), ["k"]))


@query(W2_SQL)
def base_global_sort(spark, sf):
    return _w2_rows(baselines.global_sort_join(*w2(spark, sf), ["k"]))


@query(W2_SQL)
def base_broadcast(spark, sf):
    return _w2_rows(baselines.broadcast_join(*w2(spark, sf), ["k"]))


@query(W5_SQL)
def base_grid_cross(spark, sf):
    return _w5_rows(baselines.grid_cross(*w5(spark, sf)))


@query(W5_SQL)
def base_square_cross(spark, sf):
    return _w5_rows(baselines.square_cross(*w5(spark, sf)))


@query(W4_SQL)
def base_salted(spark, sf):
    r, s = w4(spark, sf)
    return _w4_rows(baselines.salted_join(r.rows, s.rows, ["k"]))


@query(W4_SQL)
def base_aqe_skew(spark, sf):
    """Spark's own join; adaptive execution splits the heavy key's partition."""
    r, s = w4(spark, sf)
    return _w4_rows(r.rows.join(s.rows, "k"))


@query(W1_SQL)
def base_plain_w1(spark, sf):
    """W1 by Spark's own join, blind to nodes."""
    r, s = w1(spark, sf)
    return _w1_rows(r.rows.join(s.rows, "k"))


@query(W10_SQL)
def base_plain_w10(spark, sf):
    """The matrix product by Spark's own join."""
    a = table(spark, sf, "orders").selectExpr("o_orderkey AS k", "o_custkey AS row")
    b = table(spark, sf, "lineitem").selectExpr("l_orderkey AS k", "l_partkey AS col", "l_quantity AS y")
    return a.join(b, "k").groupBy("row", "col").agg(F.sum("y").cast("long").alias("val"))


# --- measures and plans ------------------------------------------------------------------------

PLACEMENTS = [("orders", "rack16", "K16"), ("lineitem", "rack16", "K16"), ("part", "rack16", "K16"), ("supplier", "star8", "K8"), ("customer", "star8", "K8"), ("lineitem", "star8", "U")]


@query(" UNION ALL ".join(f"SELECT '{t}-{n}-{k}' AS placement, {node_sql(t, network(n), k)} AS node, count(*) AS n FROM {t} GROUP BY 2" for t, n, k in PLACEMENTS))
def placement_hist(spark, sf):
    out = None
    for t, n, k in PLACEMENTS:
        rows = holders(placed(spark, sf, t, network(n), k, ["1 AS one"])).select(F.lit(f"{t}-{n}-{k}").alias("placement"), "node", F.col("rows").alias("n"))
        out = rows if out is None else out.unionAll(rows)
    return out


@query(f"""WITH r AS (SELECT {node_sql('part', network('rack16'), 'K16')} AS node, count(*) AS n FROM part GROUP BY 1),
s AS (SELECT {node_sql('lineitem', network('rack16'), 'K16')} AS node, count(*) AS n FROM lineitem GROUP BY 1)
SELECT coalesce(r.node, s.node) AS node, coalesce(r.n, 0)::BIGINT AS r_rows, coalesce(s.n, 0)::BIGINT AS s_rows FROM r FULL JOIN s ON r.node = s.node""")
def cardinality_config(spark, sf):
    return cardinalities(*w2(spark, sf)).withColumnRenamed("_node", "node")


CASES = {
    "W1-star8-U": (w1, "star8", "U", "orders", "lineitem"),
    "W2-star8-U": (w2, "star8", "U", "part", "lineitem"),
    "W1-star8-K8": (w1, "star8", "K8", "orders", "lineitem"),
    "W3-star8-K8": (w3, "star8", "K8", "supplier", "customer"),
    "W5-star8-K8": (w5, "star8", "K8", "supplier", "part"),
    "W1-rack16-U": (w1, "rack16", "U", "orders", "lineitem"),
    "W2-rack16-U": (w2, "rack16", "U", "part", "lineitem"),
    "W1-rack16-K16": (w1, "rack16", "K16", "orders", "lineitem"),
    "W2-rack16-K16": (w2, "rack16", "K16", "part", "lineitem"),
}


def _case_sql(name: str, final: str) -> str:
    _, net, kind, r, s = CASES[name]
    topo = network(net)
    return f"""(WITH {sides_sql(topo)}, rows_ AS (
  SELECT {node_sql(r, topo, kind)} AS node, 1 AS is_r FROM {r} UNION ALL SELECT {node_sql(s, topo, kind)}, 0 FROM {s}),
per AS (SELECT node, sum(is_r)::BIGINT AS r, count(*) AS n FROM rows_ GROUP BY node),
total AS (SELECT sum(r)::BIGINT AS r, sum(n)::BIGINT AS n FROM per),
tails AS (SELECT link_src, link_dst, w, coalesce(sum(n), 0)::BIGINT AS tail, coalesce(sum(r), 0)::BIGINT AS r_tail FROM sides LEFT JOIN per USING (node) GROUP BY 1, 2, 3)
{final.format(name=name)})"""


@query(" UNION ALL ".join(_case_sql(x, "SELECT '{name}' AS workload, link_src, link_dst, least(tail, total.n - tail)::BIGINT AS lighter, CASE WHEN total.r > least(tail, total.n - tail) THEN 'alpha' ELSE 'beta' END AS class FROM tails, total") for x in CASES))
def class_links(spark, sf):
    rows = []
    for name, (make, net, kind, *_) in CASES.items():
        phi = sizes_of(*make(spark, sf, net, kind))
        shape = anatomy(network(net), phi)
        sides = network(net).side_sums(shape.weights)
        rows += [(name, u, v, int(min(sides[u, v])), kind_) for (u, v), kind_ in shape.classes.items()]
    return spark.createDataFrame(rows, "workload string, link_src string, link_dst string, lighter long, class string")


@query(" UNION ALL ".join(_case_sql(x, "SELECT '{name}' AS workload, max(least(total.r, tail, total.n - tail) / w) AS c_int FROM tails, total") for x in CASES))
def cint(spark, sf):
    rows = [(name, cost.c_int(network(net), sizes_of(*make(spark, sf, net, kind)))) for name, (make, net, kind, *_) in CASES.items()]
    return spark.createDataFrame(rows, "workload string, c_int double")


@query("SELECT * FROM " + _case_sql("W2-rack16-K16", "SELECT link_src, link_dst, r_tail AS rows, r_tail / w AS cost FROM tails"))
def hash_bcast_cost(spark, sf):
    """Metered loads of broadcasting R: every row crosses each link once."""
    r, s = w2(spark, sf)
    meter = cost.CostMeter(r.topo)
    baselines.broadcast_join(r, s, ["k"], meter)
    return meter.loads(spark).select("link_src", "link_dst", "rows", "cost")


#: Which root each node's data climbs to, and the blocks, for two placements at sf0.01.
ALPHA_ROOTS = {"c0": "c0", "c1": "c1", "c2": "r0", "c3": "r0", **{f"c{i}": "core" for i in range(4, 16)}}
BLOCKS_W1 = [("c0", 18002), ("c1", 15050), ("c10,c11,c12,c13,c14,c15,c4,c5,c6,c7,c8,c9", 21035), ("c2,c3", 20913)]


@query("SELECT * FROM (VALUES " + ", ".join(f"('{v}', '{r}')" for v, r in ALPHA_ROOTS.items()) + ") t(node, root)")
def alpha_root(spark, sf):
    shape = anatomy(network("rack16"), sizes_of(*w1(spark, sf)))
    return spark.createDataFrame(sorted(shape.root_of.items()), "node string, root string")


def _blocks(spark, sf, make, mode: str) -> DataFrame:
    phi = sizes_of(*make(spark, sf))
    shape = anatomy(network("rack16"), phi)
    back = {leaf: root for root, leaf in shape.leaf_of.items()}
    blocks = group_leaves(shape.beta, shape.theta, sum(x[0] for x in phi.values()), mode)
    rows = [(",".join(sorted(v for leaf in b.leaves for v in shape.members[back[leaf]])), int(b.weight)) for b in blocks]
    return spark.createDataFrame(rows, "nodes string, theta long")


@query("SELECT nodes, theta::BIGINT AS theta FROM (VALUES " + ", ".join(f"('{n}', {t})" for n, t in BLOCKS_W1) + ") t(nodes, theta)")
def blocks_w1(spark, sf):
    return _blocks(spark, sf, w1, "early_flush")


@query("""SELECT mode, 16::BIGINT AS nodes, (SELECT count(*) FROM part) + (SELECT count(*) FROM lineitem) AS rows, TRUE AS heavy, TRUE AS several FROM (VALUES ('early_flush'), ('printed')) t(mode)""")
def blocks_w2_remainder(spark, sf):
    """A light rest has to be merged here. In both modes: every node in one block, all rows in blocks, each at least as heavy as R."""
    least = F.lit(table(spark, sf, "part").count())
    out = None
    for mode in ("early_flush", "printed"):
        rows = _blocks(spark, sf, w2, mode).select(F.lit(mode).alias("mode"), F.size(F.split("nodes", ",")).alias("n"), "theta")
        out = rows if out is None else out.unionAll(rows)
    return out.groupBy("mode").agg(F.sum("n").alias("nodes"), F.sum("theta").alias("rows"), (F.min("theta") >= least).alias("heavy"), (F.count("*") > 1).alias("several"))


def _even(total: str, n: int, place: str = "nth") -> str:
    return f"({total} // {n} + CASE WHEN {place} < {total} % {n} THEN 1 ELSE 0 END)"


_RACK = network("rack16")
_NODES = ", ".join(f"('{v}', {i})" for i, v in enumerate(_RACK.compute_nodes))
_MOVED_SQL = f"""{sides_sql(_RACK)}, names(node, nth) AS (VALUES {_NODES}),
per AS (SELECT node, count(*) AS n FROM (SELECT {node_sql('lineitem', _RACK, 'K16')} AS node FROM lineitem) GROUP BY node),
total AS (SELECT count(*) AS n FROM lineitem),
change AS (SELECT names.node, {_even('total.n', 16)} - coalesce(per.n, 0) AS d FROM names CROSS JOIN total LEFT JOIN per ON per.node = names.node),
need AS (SELECT link_src, link_dst, w, greatest(0, -coalesce(sum(d), 0))::BIGINT AS units FROM sides LEFT JOIN change USING (node) GROUP BY 1, 2, 3)"""


def _lineitem(spark, sf) -> PlacedFrame:
    return placed(spark, sf, "lineitem", network("rack16"), "K16", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"])


@query(f"WITH {_MOVED_SQL} SELECT link_src, link_dst, units FROM need")
def diff_edges(spark, sf):
    p = _lineitem(spark, sf)
    now = held(p)
    target = {"": flow.even_target(p.topo, sum(now[""].values()))}
    return cost.tuple_differential(spark, p.topo, now, target).drop("rel")


@query(f"WITH {_MOVED_SQL} SELECT max(units / w) AS bound FROM need")
def redis_bound(spark, sf):
    p = _lineitem(spark, sf)
    now = held(p)
    return spark.createDataFrame([(cost.redistribution_bound(p.topo, now, {"": flow.even_target(p.topo, sum(now[""].values()))}),)], "bound double")


@query(f"WITH {_MOVED_SQL} SELECT max(units / w) AS cost FROM need")
def redis_cost(spark, sf):
    """The metered cost of the rows that are sent; it equals the bound."""
    p = _lineitem(spark, sf)
    meter = cost.CostMeter(p.topo)
    redistribute(p, meter=meter)
    return spark.createDataFrame([(meter.total(),)], "cost double")


@query(f"WITH names(node, nth) AS (VALUES {_NODES}), total AS (SELECT count(*) AS n FROM lineitem) SELECT node, {_even('n', 16)}::BIGINT AS rows FROM names, total")
def redis_after(spark, sf):
    return holders(redistribute(_lineitem(spark, sf)))


@query(f"""WITH names(node, nth) AS (VALUES {_NODES}), total AS (SELECT 'lineitem' AS rel, count(*) AS n FROM lineitem UNION ALL SELECT 'orders', count(*) FROM orders)
SELECT rel, node, {_even('n', 16)}::BIGINT AS rows FROM names, total""")
def redis_k2(spark, sf):
    topo = network("rack16")
    a = placed(spark, sf, "lineitem", topo, "K16", ["'lineitem' AS rel", "l_orderkey AS a", "l_partkey AS b", "l_linenumber AS c"])
    b = placed(spark, sf, "orders", topo, "K16", ["'orders' AS rel", "o_orderkey AS a", "o_custkey AS b", "0 AS c"])
    p = redistribute(a.with_rows(a.df.unionAll(b.df)), rel="rel")
    return p.df.groupBy("rel", F.col("_node").alias("node")).agg(F.count("*").alias("rows"))


@query(f"SELECT p_size AS key, r, s FROM {_W6_SIDES_SQL}")
def boundary_sizes(spark, sf):
    return _boundary_sizes(*w6(spark, sf))


def _boundary_sizes(r: PlacedFrame, s: PlacedFrame) -> DataFrame:
    rows = boundary.key_sizes(r, s, ["k"], r.df.select("k").distinct()).groupBy("k").agg(F.sum("r_rows").alias("r"), F.sum("s_rows").alias("s"))
    return rows.where("r > 0 AND s > 0").select(F.col("k").cast("int").alias("key"), "r", "s")


@query(f"SELECT p_size AS key, r * s AS covered, 0::BIGINT AS twice FROM {_W6_SIDES_SQL} UNION ALL SELECT -1, (SELECT count(*) FROM supplier) * (SELECT count(*) FROM part), 0")
def boxes_cover(spark, sf):
    """Cells that the boxes cover, and cells covered twice: each key of one workload, and a whole product (key -1)."""
    return _boxes_cover(spark, sf, *w6(spark, sf))


def _boxes_cover(spark, sf, r: PlacedFrame, s: PlacedFrame) -> DataFrame:
    sizes = boundary.collected_sizes(boundary.key_sizes(r, s, ["k"], r.df.select("k").distinct()), ["k"])
    shape = anatomy(r.topo, sizes_of(r, s))
    boxes = boundary.plan_boundary(shape, sizes).boxes
    rows = []
    for k, at in sizes.items():
        found = packing.audit_cover([b for b in boxes if b.key == k], *fractions.totals(at))
        rows.append((int(k[0]), found["covered"], found["twice"]))
    a, b = w5(spark, sf)
    phi = sizes_of(a, b)
    x, y = (sum(n[i] for n in phi.values()) for i in (0, 1))
    tree = packing.Tree.of(a.topo, "o")
    found = packing.audit_cover(packing.place_squares(tree, packing.solve_pack_single(tree, x, y).areas[()], x, y), x, y)
    return spark.createDataFrame([*rows, (-1, found["covered"], found["twice"])], "key int, covered long, twice long")


@query("""WITH c AS (SELECT (SELECT count(*) FROM supplier) AS r, (SELECT count(*) FROM part) AS s), x AS (SELECT r * s AS total, ceil(log2(least(r, s)))::BIGINT AS cap FROM c),
t AS (SELECT unnest(range(0, cap + 1)) AS type, total, cap FROM x), d AS (SELECT type, CASE WHEN type = cap THEN total // (4 ** cap)::BIGINT ELSE total // (4 ** type)::BIGINT % 4 END AS n FROM t)
SELECT type::INTEGER AS type, n::BIGINT AS n FROM d WHERE n > 0""")
def sq_types(spark, sf):
    """An eighth of the product at a leaf, with slack 8: the digits of the whole product in base 4."""
    r, s = table(spark, sf, "supplier").count(), table(spark, sf, "part").count()
    digits = packing.square_types(r * s / 8, packing.cap_type(r, s))
    return spark.createDataFrame(sorted(digits.items()), "type int, n long")


_STAR = network("star8")
_WIDTHS = ", ".join(f"({w!r})" for (u, _), w in _STAR.bandwidth.items() if u in _STAR.compute)


@query(f"""WITH RECURSIVE c AS (SELECT least(a, b)::DOUBLE AS r, greatest(a, b)::DOUBLE AS s FROM (SELECT (SELECT count(*) FROM supplier) AS a, (SELECT count(*) FROM part) AS b)),
leaves(w) AS (VALUES {_WIDTHS}),
half(i, lo, hi) AS (SELECT 0, 0.0::DOUBLE, (SELECT r + s FROM c)::DOUBLE
  UNION ALL SELECT i + 1, CASE WHEN made >= r * s THEN lo ELSE (lo + hi) / 2 END, CASE WHEN made >= r * s THEN (lo + hi) / 2 ELSE hi END
  FROM (SELECT i, lo, hi, any_value(r) AS r, any_value(s) AS s, sum(CASE WHEN (lo + hi) / 2 * w <= 2 * r THEN ((lo + hi) / 2 * w / 2) ** 2 ELSE r * least(s, (lo + hi) / 2 * w - r) END) AS made
    FROM half, c, leaves WHERE i < 60 GROUP BY i, lo, hi))
SELECT round(hi, 2)::DOUBLE AS load FROM half WHERE i = 60""")
def pack_single(spark, sf):
    tree = packing.Tree.of(network("star8"), "o")
    load = packing.solve_pack_single(tree, table(spark, sf, "supplier").count(), table(spark, sf, "part").count()).load
    return spark.createDataFrame([(round(load, 2),)], "load double")


@query("SELECT round(2 * (SELECT count(*) FROM supplier) / sqrt(8), 2)::DOUBLE AS load")
def pack_equal(spark, sf):
    n = table(spark, sf, "supplier").count()
    return spark.createDataFrame([(round(packing.solve_pack_square(packing.Tree.of(network("star8eq"), "o"), {"": n}).load, 2),)], "load double")


@query(f"SELECT count(*)::INTEGER AS products, TRUE AS above_bound, TRUE AS within FROM {_W6_SIDES_SQL}")
def pack_many(spark, sf):
    """Several products at once: the heuristic's load is at least the certified lower bound and within the proven factor of it."""
    r, s = w6(spark, sf)
    sizes = {k: fractions.totals(v) for k, v in boundary.collected_sizes(boundary.key_sizes(r, s, ["k"], r.df.select("k").distinct()), ["k"]).items()}
    found = packing.solve_pack(packing.Tree.of(r.topo, "core"), sizes)
    return spark.createDataFrame([(len(sizes), found.load >= found.lower_bound * (1 - 1e-9), found.load <= 64 * found.lower_bound)], "products int, above_bound boolean, within boolean")


@query("""SELECT 'W1' AS workload, (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey) AS out_rows
UNION ALL SELECT 'W3', (SELECT count(*) FROM supplier JOIN customer ON s_nationkey = c_nationkey)""")
def instance_class(spark, sf):
    """Output sizes from key histograms."""
    out = None
    for name, make in (("W1", w1), ("W3", w3)):
        r, s = make(spark, sf)
        rows = output_size(r.rows, s.rows, ["k"]).select(F.lit(name).alias("workload"), F.col("out_rows").cast("long").alias("out_rows"))
        out = rows if out is None else out.unionAll(rows)
    return out


STRATEGIES = ("general", "rounds", "replicate", "gather", "hash", "weighted_hash", "global_sort")
MEASURED = {"W1": w1, "W2": w2, "W3": w3, "W4": w4, "W6": w6, "W7": w7}


@dataclass(frozen=True)
class Begun:
    """What strategies and bounds share of a join: its sides as given, the rows per node (``held``: all;
    ``phi``: those with a key), and its sort."""

    r: PlacedFrame
    s: PlacedFrame
    held: dict
    phi: dict
    done: blocksort.Sorted


def begin(r: PlacedFrame, s: PlacedFrame) -> Begun:
    rows = [p.df.select("_node", F.col("k").isNotNull().alias("keyed"), F.lit(i).alias("side")) for i, p in enumerate((r, s))]
    found = rows[0].unionAll(rows[1]).groupBy("_node", "keyed", "side").count().collect()  # four rows per node at most
    held, phi = ({v: tuple(sum(x["count"] for x in found if x["_node"] == v and x["side"] == i and (x["keyed"] or every)) for i in (0, 1)) for v in r.topo.compute_nodes} for every in (True, False))
    small, large, turned, _ = join.orient_sides(*(join.without_null_keys(p, ["k"]) for p in (r, s)), phi)
    least = sum(x[0] for x in turned.values())
    plan = blocksort.plan_blocks(anatomy(r.topo, turned), least)
    total = least * len(plan.nodes) + sum(x[1] for x in turned.values())
    return Begun(r, s, held, phi, blocksort.block_sort_join(small, large, ["k"], plan, total=total))


def metered(r: PlacedFrame, s: PlacedFrame, strategy: str, begun: Begun | None = None) -> cost.CostMeter:
    """``general`` as the engine moves rows; ``rounds``: the spray and every hop of the boundary step charged for itself.
    Only rows are metered."""
    meter = cost.CostMeter(r.topo, sized=False)
    held, phi, done = (begun.held, begun.phi, begun.done) if begun else (None, None, None)
    if strategy in ("general", "replicate", "star"):
        join.topo_join(r, s, ["k"], strategy=strategy, meter=meter, phi=phi, begun=done)
    elif strategy == "rounds":
        join.topo_join(r, s, ["k"], strategy="general", spray="drawn", routing="staged", meter=meter, phi=phi, begun=done)
    elif strategy == "gather":
        held = held or sizes_of(r, s)
        meter.charge_links("gather", cost.gather_loads(r.topo, held, cost.gather_cost(r.topo, held)[1]))
    elif strategy == "hash":
        baselines.hash_join(r, s, ["k"], meter)
    else:
        getattr(baselines, f"{strategy}_join")(r, s, ["k"], meter=meter, phi=held)
    return meter


def bounds(begun: Begun) -> tuple[float, float]:
    """(C_int, C_pack) of a join: the second for the keys that the sort leaves over."""
    phi = join.orient_sides(begun.r, begun.s, begun.phi)[2]
    shape = anatomy(begun.r.topo, phi)
    keys = {} if shape.shape == "beta" else boundary.both_sided(begun.done.sizes)
    return cost.c_int(begun.r.topo, phi), fractions.c_pack(shape, keys) if keys else 0.0


def _costs(spark, sf, workloads: list[str], strategies: tuple[str, ...]) -> DataFrame:
    with ThreadPoolExecutor(downstream.AT_ONCE) as pool:  # planning is mostly small jobs one after the other
        begun = dict(zip(workloads, pool.map(lambda name: begin(*MEASURED[name](spark, sf)), workloads), strict=True))
        runs = [(name, strategy) for name in workloads for strategy in strategies]
        meters = pool.map(lambda x: metered(begun[x[0]].r, begun[x[0]].s, x[1], begun[x[0]]), runs)
        least = dict(zip(workloads, pool.map(lambda name: bounds(begun[name]), workloads), strict=True))
        rows = []
        for (name, strategy), meter in zip(runs, meters, strict=True):
            found = cost.ratio_report(meter, sum(least[name]))
            rows.append((name, strategy, found["total"], found["rounds"], *least[name], found["ratio"]))
    return spark.createDataFrame(rows, "workload string, strategy string, cost double, rounds int, c_int double, c_pack double, ratio double")


@query()
def cost_by_strategy(spark, sf):
    """Metered cost of each strategy, its rounds, and its ratio to C_int + C_pack."""
    return _costs(spark, sf, list(MEASURED), STRATEGIES)


def _c_int_sql(name: str, case: str) -> str:
    return _case_sql(case, f"SELECT '{name}' AS workload, max(least(total.r, tail, total.n - tail) / w) AS c_int FROM tails, total")


@query(f"SELECT workload, c_int, TRUE AS planned_near_bound, TRUE AS planned_below_hash FROM ({_c_int_sql('W3', 'W3-star8-K8')} UNION ALL {_c_int_sql('W4', 'W2-rack16-K16')} UNION ALL {_c_int_sql('W6', 'W2-rack16-U')})")
def cost_checks(spark, sf):
    """The planned join costs at most twice C_int + C_pack, and less than hashing, where keys are heavy."""
    rows = _costs(spark, sf, ["W3", "W4", "W6"], ("general", "hash"))
    planned, hashed = (F.max(F.when(F.col("strategy") == x, F.col("cost"))) for x in ("general", "hash"))
    return rows.groupBy("workload", "c_int").agg((planned <= 2 * (F.col("c_int") + F.max("c_pack"))).alias("planned_near_bound"), (planned < hashed).alias("planned_below_hash"))


@query("SELECT asked, TRUE AS within, TRUE AS as_planned, TRUE AS fits FROM (VALUES (500::BIGINT), (20000)) t(asked)")
def hard_counts(spark, sf):
    """Hard inputs: the join's rows are within a factor 4 of what was asked, as planned, from no more rows than there are."""
    topo = network("star8")
    phi = sizes_of(*w1(spark, sf, "star8", "U"))
    rows = []
    for out in (500, 20_000):
        r, s, facts = hard_cases.hard_intersection(spark, topo, phi, out, ("c7", "o"))
        found = output_size(r, s, ["b"]).first()[0]
        fits = r.count() <= sum(x[0] for x in phi.values()) and s.count() <= sum(x[1] for x in phi.values())
        rows.append((out, out <= 4 * found and found <= 4 * out, found == facts["out"], fits))
    return spark.createDataFrame(rows, "asked long, within boolean, as_planned boolean, fits boolean")


def hard_costs(spark, scales: tuple[int, ...]) -> list[tuple[int, float, float]]:
    """(scale, metered cost, lower bound) of joins of hard inputs that grow: an intersection over one link beside one heavy key."""
    topo, link, out = network("star8"), ("c7", "o"), []
    for n in scales:
        phi = {v: (100 * n, 300 * n) for v in topo.compute_nodes}
        node = F.concat(F.lit("c"), F.col("id") % 8)
        heavy_r, heavy_s = (PlacedFrame(spark.range(8 * k * n).select(F.lit(1).alias("b"), F.col("id").alias("x"), node.alias("_node")), topo) for k in (40, 120))
        a, b = hard_cases.hard_join(spark, topo, phi, 200 * n, link, heavy_r, heavy_s)
        r = PlacedFrame(a.select("b", "half", F.xxhash64("b", "half", "holder").alias("x"), F.col("holder").alias("_node")), topo)
        s = PlacedFrame(b.select("b", "half", F.xxhash64("b", "half", "holder", F.lit(1)).alias("y"), F.col("holder").alias("_node")), topo)
        meter = cost.CostMeter(topo)
        join.topo_join(r, s, ["b", "half"], strategy="general", meter=meter)
        pack = packing.pack_bound(packing.Tree.of(topo, "o"), {1: (8 * 20 * n, 8 * 60 * n)})
        out.append((n, meter.total(), max(cost.disjointness_bound(topo, phi, link), pack)))
    return out


@query("SELECT scale, TRUE AS above, TRUE AS flat FROM (VALUES (1), (2), (4)) t(scale)")
def hard_growth(spark, sf):
    """As hard inputs double, the planned join's cost stays within a constant of the lower bound: the ratio moves by a third at most."""
    found = hard_costs(spark, (1, 2, 4))
    first = found[0][1] / found[0][2]
    rows = [(n, c >= b, abs(c / b - first) <= first / 3) for n, c, b in found]
    return spark.createDataFrame(rows, "scale int, above boolean, flat boolean")


_ORDERS = [o for o in itertools.permutations(["region", "nation", "customer", "orders", "lineitem"]) if all(abs(_PLACE[o[i]] - _PLACE[x]) == 1 for i in range(1, 5) for x in [min(o[:i], key=lambda y: abs(_PLACE[y] - _PLACE[o[i]]))])]


@query("SELECT * FROM (VALUES " + ", ".join(f"('{','.join(o)}')" for o in _ORDERS) + ") t(\"order\"), (SELECT count(*) AS rows, TRUE AS no_cheaper FROM region JOIN nation ON r_regionkey = n_regionkey JOIN customer ON n_nationkey = c_nationkey JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey)")
def order_costs(spark, sf):
    """Every order of the whole chain: the rows it ends with, and that none is metered cheaper than the one put first."""
    found = downstream.compare_orders(chain(spark, sf), CHAIN)
    return spark.createDataFrame([(",".join(o), n, c >= found[0][1]) for o, c, _, n in found], "order string, rows long, no_cheaper boolean")


@query(f"SELECT k, n, TRUE AS whole FROM ({W4_SQL})")
def pair_shares(spark, sf):
    """Each key's pairs as the general join makes them under the alpha roots: no root makes more than all, together all."""
    r, s = w4(spark, sf)
    small, large, phi, _ = join.orient_sides(r, s)
    rows = hard_cases.observed_fractions(join.topo_join_sums(r, s, ["k"]), ["k"], anatomy(r.topo, phi).root_of, F.col("_r_rows") * F.col("_s_rows"))
    return rows.groupBy("k").agg(F.sum("pairs").alias("n"), (F.max("pairs") <= F.sum("pairs")).alias("whole"))


# --- primitives --------------------------------------------------------------------------------


@query(f"SELECT event_id, sum({cents('value')}) OVER (ORDER BY event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS total FROM events")
def prefix_sum(spark, sf):
    rows = table(spark, sf, "events").selectExpr("event_id", f"{cents('value')} AS v")
    return primitives.prefix_scan(rows, ["event_id"], "v", "sum", "total").select("event_id", "total")


_LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "price", "l_shipdate"]


@query(f"""SELECT l_orderkey, l_linenumber, l_partkey, max({cents('l_extendedprice')}) OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_shipdate ROWS UNBOUNDED PRECEDING) AS top FROM lineitem""")
def prefix_max(spark, sf):
    rows = table(spark, sf, "lineitem").selectExpr("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", f"{cents('l_extendedprice')} AS price", "l_shipdate")
    return primitives.prefix_scan(rows, _LINE_ORDER, "price", "max", "top").select("l_orderkey", "l_linenumber", "l_partkey", "top")


_SUPP_SQL = "SELECT l_suppkey AS suppkey, sum(CAST(l_quantity AS BIGINT))::BIGINT AS qty FROM lineitem GROUP BY 1"


@query(_SUPP_SQL)
def reduce_by_key(spark, sf):
    rows = table(spark, sf, "lineitem").selectExpr("l_suppkey AS suppkey", "l_orderkey", "l_linenumber", "l_partkey", "CAST(l_quantity AS BIGINT) AS q")
    return primitives.reduce_by_key(rows, ["suppkey"], "q", "sum", "scan", out="qty")


@query(_SUPP_SQL)
def reduce_by_key_hash(spark, sf):
    rows = table(spark, sf, "lineitem").selectExpr("l_suppkey AS suppkey", "CAST(l_quantity AS BIGINT) AS q")
    return primitives.reduce_by_key(rows, ["suppkey"], "q", "sum", "hash", out="qty")


@query("SELECT conv_id, turn, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS n FROM conversations")
def multi_number(spark, sf):
    return primitives.multi_number(table(spark, sf, "conversations").select("conv_id", "turn"), ["conv_id"], ["turn"], "n")


@query("SELECT l_returnflag AS flag, l_orderkey, l_linenumber, l_partkey, row_number() OVER (PARTITION BY l_returnflag ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS n FROM lineitem")
def multi_number_heavy(spark, sf):
    """Three keys hold all rows: each is spread over many ranges."""
    rows = table(spark, sf, "lineitem").select(F.col("l_returnflag").alias("flag"), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    return primitives.multi_number(rows, ["flag"], ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"], "n").drop("l_suppkey", "l_extendedprice")


@query("SELECT o_orderkey AS orderkey, l_orderkey AS pred FROM orders ASOF LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) ON o_orderkey >= l_orderkey")
def multi_search(spark, sf):
    """The last order with lines at or before each order; some orders have none of their own."""
    keys = table(spark, sf, "lineitem").select("l_orderkey")
    return primitives.multi_search(keys, "l_orderkey", table(spark, sf, "orders").selectExpr("o_orderkey AS orderkey"), "orderkey")


@query("SELECT o_orderkey AS orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def semi_search(spark, sf):
    left = table(spark, sf, "orders").selectExpr("o_orderkey AS orderkey")
    return primitives.semi_join(left, table(spark, sf, "lineitem").selectExpr("l_orderkey AS orderkey"), "orderkey", "search")


@query("SELECT o_orderkey AS orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def anti_search(spark, sf):
    left = table(spark, sf, "orders").selectExpr("o_orderkey AS orderkey")
    return primitives.semi_join(left, table(spark, sf, "lineitem").selectExpr("l_orderkey AS orderkey"), "orderkey", "search", anti=True)


# --- edge cases --------------------------------------------------------------------------------


@query("SELECT count(*) AS n FROM part JOIN (SELECT CASE WHEN l_linenumber = 7 THEN NULL ELSE l_partkey END AS k FROM lineitem) ON p_partkey = k")
def null_keys(spark, sf):
    topo = network("star8")
    r = placed(spark, sf, "part", topo, "K8", ["p_partkey AS k", "p_brand"])
    s = placed(spark, sf, "lineitem", topo, "K8", ["CASE WHEN l_linenumber = 7 THEN NULL ELSE l_partkey END AS k", "l_orderkey"])
    return join.topo_join(r, s, ["k"]).agg(F.count("*").alias("n"))


@query("SELECT s_nationkey AS k, count(*) AS n FROM (SELECT s_nationkey FROM supplier UNION ALL SELECT s_nationkey FROM supplier) JOIN customer ON s_nationkey = c_nationkey GROUP BY 1")
def dup_rows(spark, sf):
    r, s = w3(spark, sf)
    twice = r.with_rows(r.df.select("k", "_node").unionAll(r.df.select("k", "_node")))
    return join.topo_join(twice, s, ["k"], strategy="general").groupBy("k").agg(F.count("*").alias("n"))


@query(W3_SQL)
def swap_roles(spark, sf):
    """The larger relation given first."""
    r, s = w3(spark, sf)
    return _w3_rows(join.topo_join(s, r, ["k"], strategy="general"))


@query("SELECT count(*) AS n FROM supplier JOIN customer ON s_nationkey = c_nationkey WHERE s_nationkey < 0")
def empty_side(spark, sf):
    r, s = w3(spark, sf)
    return join.topo_join(r.with_rows(r.df.where("k < 0")), s, ["k"]).agg(F.count("*").alias("n"))


def place_on(df: DataFrame, net: str, expr: str, w: list[int] | None = None) -> PlacedFrame:
    return place(df, network(net), F.expr(expr), w)
