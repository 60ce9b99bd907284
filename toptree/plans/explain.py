"""A join plan in words, for readers of logs and notebooks."""

from __future__ import annotations

from collections.abc import Mapping

from toptree.plans import cost
from toptree.plans.anatomy import anatomy
from toptree.plans.grouping import check_balance, group_leaves
from toptree.plans.topology import Topology


def explain_topology(topo: Topology, phi: Mapping[str, tuple[int, int]], mode: str = "early_flush") -> str:
    """Sizes, link classes, trees, blocks and the costs that need no run. R should be the smaller side."""
    r, s = (sum(x[i] for x in phi.values()) for i in (0, 1))
    shape = anatomy(topo, phi)
    links = sorted({tuple(sorted(e)) for e in topo.bandwidth})
    lines = [f"R {r} rows, S {s} rows on {len(topo.compute)} nodes; shape: {shape.shape}"]
    lines.append("beta links: " + (", ".join(f"{u}-{v}" for u, v in links if shape.classes[u, v] == "beta") or "none"))
    for root, nodes in sorted(shape.members.items()):
        lines.append(f"alpha tree at {root}: {', '.join(nodes)} ({sum(shape.weights.get(v, 0) for v in nodes)} rows)")
    blocks = group_leaves(shape.beta, shape.theta, r, mode) if shape.beta else []
    for b in blocks:
        lines.append(f"block {', '.join(b.leaves)}: {b.weight:.0f} rows" + (" (took in a light rest)" if b.merged_remainder else ""))
    if blocks:
        lines.append("balance: " + ", ".join(f"{k} {'yes' if v else 'no'}" for k, v in check_balance(shape.beta, shape.theta, blocks, r).items()))
    small = {v: x[0] for v, x in phi.items()}
    lines.append(f"C_int {cost.c_int(topo, phi):.1f}; replicate R {cost.worst(topo, cost.broadcast_loads(topo, small)):.1f}; gather {cost.gather_cost(topo, phi)[0]:.1f}; uniform hash {cost.hash_cost(topo, phi):.1f}")
    lines.append("auto: " + ("replicate R" if shape.shape == "beta" else f"sort in {len(blocks) or 1} block(s), boundary keys in boxes"))
    return "\n".join(lines)
