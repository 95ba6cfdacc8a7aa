"""The experiments' cost side: seconds and work a tick of every method on dense, sparse and contact streams.

Run ``python -m subgraph_watch.plans.experiments [sf_dir] [joins]``; it prints one row a method and
workload, or with ``joins`` the joins alone by number of patterns and streams.
"""

from __future__ import annotations

import sys
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators import baselines, graph, joins
from ..session import local, session, settle
from ..sources import generate, tables
from . import workload
from .measures import per_tick
from .planner import choose, facts, signatures

S = ("stream_id", "t")


def workloads(spark: SparkSession, sf_dir: str, graphs: int = 10, ticks: int = 20, graph_size: int = 14) -> dict[str, tuple[DataFrame, DataFrame]]:
    """(snapshots, patterns) of the contact streams, and of streams grown from base graphs with dense and sparse coins."""
    contacts = settle(tables.proximity(spark, sf_dir))
    out = {"contacts": (contacts, local(workload.extract(contacts, 6, 25, keys=S)))}
    for name, (on, off) in (("dense", generate.DENSE), ("sparse", generate.SPARSE)):
        base, snapshots = generate.fragment_streams(spark, graphs, ticks, on, off, graph_size=graph_size)
        out[name] = (settle(snapshots), local(base))
    return out


def static_synthetic(spark: SparkSession, graphs: int = 10_000, patterns: int = 1_000, pattern_size: int = 10) -> tuple[DataFrame, DataFrame]:
    """The generated database and patterns of the same generator with smaller graphs, at the text's sizes."""
    db = generate.fragment_mix(spark, graphs, fragments=200, fragment_size=10, graph_size=50)
    return db, generate.fragment_mix(spark, patterns, fragments=200, fragment_size=10, graph_size=pattern_size)


def methods(edges: DataFrame, patterns: DataFrame, mined_size: int = 4) -> dict[str, Callable[[], DataFrame]]:
    """Each method from edges to candidate pairs; the baselines' indexes are made anew, as on a changing graph they must be."""
    adj, padj = graph.adjacency(edges, S), graph.adjacency(patterns)
    p = joins.prepare(signatures(patterns))
    how = choose(facts(edges, S)).projection

    def mined() -> DataFrame:
        index = settle(baselines.mine_fragments(edges, mined_size, keys=S))
        return baselines.fragment_filter(index, baselines.pattern_fragments(patterns, index), patterns, S)

    sig = lambda: signatures(edges, 3, S, how)
    return {
        "pairwise": lambda: joins.pairwise(sig(), p, S),
        "cover": lambda: joins.cover(sig(), p, S),
        "witness": lambda: joins.witness(sig(), p, S),
        "path index": lambda: baselines.feature_filter(baselines.path_index(adj, keys=S), baselines.path_index(padj), S, False),
        "fragments of 3": lambda: baselines.feature_filter(baselines.fragments3(adj, S), baselines.fragments3(padj), S, False),
        "mined fragments": mined,
    }


def costs(spark: SparkSession, sf_dir: str, skip: tuple[str, ...] = (), **sizes) -> Iterator[tuple[str, str, int, int, float, float]]:
    """(workload, method, ticks, candidates, share, seconds a tick); every method runs once before it is timed."""
    for name, (edges, patterns) in workloads(spark, sf_dir, **sizes).items():
        ticks = edges.select("t").distinct().count()
        pairs = edges.select(*S).distinct().count() * patterns.select("graph_id").distinct().count()
        for method, run in methods(edges, patterns).items():
            if method not in skip:
                found = run().count()
                yield name, method, ticks, found, round(found / max(1, pairs), 4), round(per_tick(run, ticks), 4)


def join_costs(spark: SparkSession, sf_dir: str, patterns: tuple[int, ...] = (5, 10, 25), streams: tuple[int, ...] = (3, 6, 10)) -> Iterator[tuple[str, str, str, int, int, float]]:
    """(workload, method, of, n, candidates, seconds a tick) of the joins alone, from ready signatures, by number of patterns and of streams."""
    for name, (edges, every) in workloads(spark, sf_dir).items():
        sig = settle(signatures(edges, 3, S))
        ticks = edges.select("t").distinct().count()
        for of, counts in (("patterns", patterns), ("streams", streams)):
            for n in counts:
                p = joins.prepare(signatures(every.where(F.col("graph_id") < (n if name != "contacts" else n + 1)) if of == "patterns" else every))
                mine = settle(sig.where(F.col("stream_id") < n)) if of == "streams" else sig
                for method in ("pairwise", "cover", "witness"):
                    run = lambda m=method, q=p, s=mine: joins.METHODS[m](s, q, S)
                    yield name, method, of, n, run().count(), round(per_tick(run, ticks), 4)


if __name__ == "__main__":
    spark_ = session("local[8]", partitions=8, memory="12g")
    spark_.sparkContext.setLogLevel("OFF")
    where = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    for row in (join_costs if "joins" in sys.argv[2:] else costs)(spark_, where):
        print(*row, sep=" | ", flush=True)
