"""Cost measures: loads of links, rounds, and the bounds they are compared with.

``link_loads`` is DataFrame code over sends (a row per source and destination set, at most a
few thousand); the rest are sums over the links of the tree, on the driver.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Mapping, Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from toptree.plans.topology import Link, Topology

Sizes = Mapping[str, tuple[int, int]]


#: Column with the number of the round that a send belongs to, where sends of several are charged at once.
ROUND = "_round"


def as_sends(rows: DataFrame, source: str = "_from", targets: str = "_to") -> DataFrame:
    """(src, dsts, rows, bytes) from rows with a holder and an array of destination nodes. Arrays are
    put in order when rows are counted, since Spark sorts them one by one outside generated code."""
    tag = [c for c in rows.columns if c == ROUND]
    values = [c for c in rows.columns if c not in (source, targets, *tag)]
    width = F.length(F.to_json(F.struct(*values))) if values else F.lit(0)
    found = rows.groupBy(*tag, F.col(source).alias("src"), F.col(targets).alias("to")).agg(F.count("*").alias("rows"), F.sum(width).cast("long").alias("bytes"))
    return found.groupBy(*tag, "src", F.array_sort(F.array_distinct("to")).alias("dsts")).agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes"))


def link_loads(sends: DataFrame, topo: Topology, charging: str = "multicast") -> DataFrame:
    """(link_src, link_dst, rows, bytes). Multicast: a row crosses a link once, however many of its
    destinations lie behind it; unicast: once per destination."""
    tag = [c for c in sends.columns if c == ROUND]
    paths = topo.path_frame(sends.sparkSession).select(F.col("src").alias("_s"), F.col("dst").alias("_d"), "link_src", "link_dst")
    sends = sends.groupBy(*tag, "src", "dsts").agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes"))
    ways = sends.withColumn("_group", F.struct("src", "dsts")).withColumn("_dst", F.explode("dsts"))
    ways = ways.join(F.broadcast(paths), (F.col("src") == F.col("_s")) & (F.col("_dst") == F.col("_d")))
    if charging == "multicast":
        ways = ways.groupBy(*tag, "_group", "link_src", "link_dst").agg(F.first("rows").alias("rows"), F.first("bytes").alias("bytes"))
    elif charging != "unicast":
        raise ValueError(f"charging must be multicast or unicast, not {charging}")
    return ways.groupBy(*tag, "link_src", "link_dst").agg(F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes"))


def link_cost(loads: DataFrame, topo: Topology, unit: str = "rows", f: Callable | None = None) -> DataFrame:
    """Loads with bandwidth and cost; f(load, bandwidth) defaults to their ratio."""
    links = topo.to_frames(loads.sparkSession)["links"].select(F.col("src").alias("link_src"), F.col("dst").alias("link_dst"), "w")
    f = f or (lambda x, w: x / w)
    return loads.join(F.broadcast(links), ["link_src", "link_dst"]).withColumn("cost", f(F.col(unit).cast("double"), F.col("w")))


def round_cost(loads: DataFrame, topo: Topology, unit: str = "rows") -> tuple[float, Link | None]:
    """(cost of the round, its most congested link; ties by name)."""
    worst = link_cost(loads, topo, unit).orderBy(F.col("cost").desc(), "link_src", "link_dst").first()
    return (worst["cost"], (worst["link_src"], worst["link_dst"])) if worst else (0.0, None)


@dataclass
class CostMeter:
    """A ledger of rounds. Each charge is one round; its sends are aggregated before they are read.

    ``sized=False`` counts rows only: bytes are the length of each row as text, and take most of the
    time of a charge. Bytes are 0 then.
    """

    topo: Topology
    charging: str = "multicast"
    ledger: list[dict] = field(default_factory=list)
    sized: bool = True

    def charge(self, name: str, sends: DataFrame) -> None:
        self.charge_rounds([name], sends.withColumn(ROUND, F.lit(0)))

    def charge_rounds(self, names: Sequence[str], sends: DataFrame) -> None:
        """A round per name, counted by one job; ROUND says which of them a send belongs to."""
        found = link_loads(sends, self.topo, self.charging)
        found = found if self.sized else found.select(ROUND, "link_src", "link_dst", "rows", F.lit(0).alias("bytes"))
        loads: list[dict] = [{} for _ in names]
        for r in found.collect():  # a row per link and round
            loads[r[ROUND]][r["link_src"], r["link_dst"]] = (r["rows"], r["bytes"])
        self.ledger += [{"round": name, "loads": x} for name, x in zip(names, loads, strict=True)]

    def charge_links(self, name: str, loads: Mapping[Link, float]) -> None:
        self.ledger.append({"round": name, "loads": {k: (v, v) for k, v in loads.items()}})

    def cost_of(self, entry: dict, unit: str = "rows") -> float:
        i = 0 if unit == "rows" else 1
        return max((x[i] / self.topo.bandwidth[link] for link, x in entry["loads"].items()), default=0.0)

    def total(self, unit: str = "rows") -> float:
        return sum(self.cost_of(e, unit) for e in self.ledger)

    def rounds(self) -> int:
        return len(self.ledger)

    def loads(self, spark) -> DataFrame:
        rows = [(e["round"], u, v, int(r), int(b), e["loads"][u, v][0] / self.topo.bandwidth[u, v]) for e in self.ledger for (u, v), (r, b) in sorted(e["loads"].items())]
        return spark.createDataFrame(rows, "round string, link_src string, link_dst string, rows long, bytes long, cost double")


def c_int(topo: Topology, phi: Sizes) -> float:
    """max over links of min(rows of R, rows on either side) / bandwidth."""
    r = sum(x[0] for x in phi.values())
    sides = topo.side_sums({v: sum(x) for v, x in phi.items()})
    return max((min(r, a, b) / topo.bandwidth[e] for e, (a, b) in sides.items()), default=0.0)


def broadcast_loads(topo: Topology, held: Mapping[str, int]) -> dict[Link, int]:
    """Rows over each link when every node's rows go to every other node (once per link)."""
    return {e: int(a) for e, (a, _) in topo.side_sums(held).items()}


def gather_loads(topo: Topology, phi: Sizes, node: str) -> dict[Link, int]:
    loads: dict[Link, int] = {}
    for v, x in phi.items():
        for e in topo.path(v, node):
            loads[e] = loads.get(e, 0) + sum(x)
    return loads


def worst(topo: Topology, loads: Mapping[Link, float]) -> float:
    return max((x / topo.bandwidth[e] for e, x in loads.items()), default=0.0)


def gather_cost(topo: Topology, phi: Sizes) -> tuple[float, str]:
    return min((worst(topo, gather_loads(topo, phi, v)), v) for v in topo.compute_nodes)


def hash_cost(topo: Topology, phi: Sizes) -> float:
    """Expected cost of sending every row to a uniformly drawn node."""
    n = len(topo.compute)
    rows = topo.side_sums({v: sum(x) for v, x in phi.items()})
    nodes = topo.side_sums(dict.fromkeys(topo.compute, 1))
    return worst(topo, {e: rows[e][0] * nodes[e][1] / n for e in rows})


def differential(topo: Topology, source: Mapping[str, int], target: Mapping[str, int]) -> dict[Link, int]:
    """Rows that have to cross each directed link: what its head side lacks."""
    now, then = topo.side_sums(source), topo.side_sums(target)
    return {e: max(0, then[e][1] - now[e][1]) for e in now}


def tuple_differential(spark, topo: Topology, source: Mapping[str, Mapping[str, int]], target: Mapping[str, Mapping[str, int]]) -> DataFrame:
    rows = [(rel, u, v, int(x)) for rel in source for (u, v), x in differential(topo, source[rel], target[rel]).items()]
    return spark.createDataFrame(rows, "rel string, link_src string, link_dst string, units long")


def redistribution_bound(topo: Topology, source: Mapping[str, Mapping[str, int]], target: Mapping[str, Mapping[str, int]]) -> float:
    total: dict[Link, float] = {}
    for rel in source:
        for e, x in differential(topo, source[rel], target[rel]).items():
            total[e] = total.get(e, 0) + x
    return worst(topo, total)


def latency_cost(rows: float, rate: float, latency: float, links: int = 1) -> float:
    """Seconds for ``rows`` units over a path of links: pipelined, so bandwidth counts once."""
    return latency * links + rows / rate


def ratio_report(meter: CostMeter, bound: float) -> dict[str, float]:
    return {"rounds": meter.rounds(), "total": meter.total(), "bound": bound, "ratio": meter.total() / bound if bound else 0.0}


def disjointness_bound(topo: Topology, phi: Sizes, link: Link) -> float:
    """min(a quarter of R's rows on the link's tail side, a quarter of S's on its head side) / bandwidth."""
    r, s = (topo.side_sums({v: x[i] for v, x in phi.items()})[link] for i in (0, 1))
    return min(r[0] // 4, s[1] // 4) / topo.bandwidth[link]


def audit_join(got: DataFrame, expected: DataFrame) -> dict[str, int]:
    """Rows missing from and added to the expected bag; both 0 when the join is exact."""
    names = expected.columns
    return {"missing": expected.exceptAll(got.select(*names)).count(), "added": got.select(*names).exceptAll(expected).count()}


def physical_stats(df: DataFrame) -> dict[str, int]:
    """Operators of the physical plan that move or multiply rows."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {name: len(re.findall(rf"\b{name}\b", text)) for name in ("Exchange", "BroadcastExchange", "SortMergeJoin", "BroadcastHashJoin", "CartesianProduct", "BroadcastNestedLoopJoin")}


def shuffled(df: DataFrame) -> dict[str, int]:
    """Runs ``df`` and returns what its exchanges really moved: rows and bytes written by shuffles, bytes broadcast."""
    plan = df._jdf.queryExecution()
    plan.toRdd().count()
    found = {"rows": 0, "bytes": 0, "broadcast": 0}

    def visit(node) -> None:
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return visit(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return visit(node.plan())
        metric = lambda key: node.metrics().apply(key).value() if node.metrics().contains(key) else 0
        if name == "ShuffleExchangeExec":
            found["rows"] += metric("shuffleRecordsWritten")
            found["bytes"] += metric("shuffleBytesWritten")
        elif name == "BroadcastExchangeExec":
            found["broadcast"] += metric("dataSize")
        children = node.children()
        for i in range(children.size()):
            visit(children.apply(i))

    visit(plan.executedPlan())
    return found
