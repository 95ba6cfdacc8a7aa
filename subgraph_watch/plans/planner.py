"""Choice of algorithms from a few statistics. Every choice gives the same or a sound answer; only cost differs."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, functions as F

from ..operators.graph import KEYS, adjacency
from ..operators.pathtree import expand
from ..operators.signature import project, project_last_hop, project_walks


#: Mean degree from which the last-hop form is cheaper than enumerating; on the sparse baskets it took 6.1 s against 5.4 s.
LAST_HOP_DEGREE = 6.0


@dataclass(frozen=True)
class PlanChoice:
    """``projection``: last_hop, paths or walks; ``join``: cover or witness; ``temporal``: intervals or ticks."""

    projection: str
    join: str
    temporal: str


@dataclass(frozen=True)
class GraphFacts:
    edges: int
    mean_degree: float
    max_degree: int
    mean_life: float = 1.0


def facts(edges: DataFrame, keys: Sequence[str] = KEYS) -> GraphFacts:
    d = adjacency(edges, keys).groupBy(*keys, "a").agg(F.count(F.lit(1)).alias("d")).agg(F.sum("d"), F.avg("d"), F.max("d")).first()
    return GraphFacts(int(d[0] or 0) // 2, float(d[1] or 0), int(d[2] or 0))


def choose(f: GraphFacts, depth: int = 3, rule: str = "simple_vertex", path_budget: float | None = None) -> PlanChoice:
    """Exact counts, unless a budget is given and even pair-wise hops are beyond it: then walk counts (a stream may be over-counted). The
    cover join, which was fastest on sparse and dense streams alike (the witness join is there by
    name); interval algebra where edges live for long."""
    exact = "last_hop" if depth == 3 and rule == "simple_vertex" and f.mean_degree >= LAST_HOP_DEGREE else "paths"
    hops = f.edges * max(f.mean_degree, 1.0) ** (depth - 2 if exact == "last_hop" else depth - 1)
    return PlanChoice("walks" if path_budget is not None and hops > path_budget else exact, "cover", "intervals" if f.mean_life >= 8 else "ticks")


def signatures(edges: DataFrame, depth: int = 3, keys: Sequence[str] = KEYS, how: str = "paths", rule: str = "simple_vertex", edge_labels: bool = False) -> DataFrame:
    adj = adjacency(edges, keys)
    if how == "walks":
        return project_walks(adj, depth, keys)
    if how == "last_hop" and depth == 3 and rule == "simple_vertex" and not edge_labels:
        return project_last_hop(adj, keys)
    return project(expand(adj, depth, rule, keys), keys, edge_labels)


def hub_safe_signatures(edges: DataFrame, depth: int = 3, keys: Sequence[str] = KEYS, path_budget: int = 1_000_000) -> DataFrame:
    """Exact counts, but walk counts for roots whose walks outnumber ``path_budget``: more candidates, never a missed pair."""
    walks = project_walks(adjacency(edges, keys), depth, keys)
    hubs = walks.where(F.col("depth") == depth).groupBy(*keys, "root").agg(F.sum("cnt").alias("_w")).where(F.col("_w") > path_budget).select(*keys, "root")
    adj = adjacency(edges, keys)
    plain = adj.join(hubs.withColumnRenamed("root", "a"), [*keys, "a"], "left_anti")
    from ..operators.maintain import _expand_from

    return project(_expand_from(plain, adj, depth, keys), keys).unionByName(walks.join(hubs, [*keys, "root"], "left_semi"))
