"""Pattern extraction and the experiments' sweeps, as tables of counts."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window, functions as F

from ..functions.keyed import keyed
from ..operators.graph import KEYS, adjacency
from ..operators.joins import METHODS, prepare
from ..operators.packed import Packed
from ..session import local, settle, small
from .planner import signatures

def _head(size: int, n_keys: int):
    """The ``size`` edges of a graph that are nearest to its seed vertex, by keyed order within a distance; nothing if the vertex reaches fewer.

    Any head is connected: an edge's nearer end was reached by an edge before it.
    """

    def head(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        near: dict = {}
        for s, d in zip(g["src"], g["dst"]):
            near.setdefault(s, []).append(d)
            near.setdefault(d, []).append(s)
        ends = pd.concat([g[["_s", "src"]].set_axis(["k", "v"], axis=1), g[["_d", "dst"]].set_axis(["k", "v"], axis=1)])
        seed = ends.sort_values(["k", "v"])["v"].iloc[0]
        dist, rim = {seed: 0}, [seed]
        while rim:
            reached = []
            for v in rim:
                for w in near[v]:
                    if w not in dist:
                        dist[w] = dist[v] + 1
                        reached.append(w)
            rim = reached
        at = np.minimum(g["src"].map(dist), g["dst"].map(dist))
        g = g.assign(_at=at).dropna(subset=["_at"]).sort_values(["_at", "_e", "src", "dst"]).head(size)
        return g[list(g.columns[: n_keys + 5])] if len(g) == size else g.iloc[:0, : n_keys + 5]

    return head


def extract(edges: DataFrame, size: int, n: int, seed: int = 1, keys: Sequence[str] = KEYS) -> DataFrame:
    """``n`` connected sub-patterns of ``size`` edges, as edges with graph_id = pattern number from 1; each has a true host.

    Of the graphs whose keyed seed vertex reaches ``size`` edges, those of the lowest keys give the
    edges nearest to it. Graphs are looked at in that order, in growing portions, until ``n`` are
    found or none is left; so only a few graphs are ever searched.
    """
    sizes = edges.groupBy(*keys).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") >= size).select(*keys, keyed(seed + 1, *keys).alias("_k"))
    row = ["src", "dst", "src_label", "dst_label", "elabel"]
    schema = ", ".join(f"{c} {edges.schema[c].dataType.simpleString()}" for c in [*keys, *row])
    portion = 4 * n
    while True:
        some = small(sizes.orderBy("_k", *keys).limit(portion), portion)
        mine = edges.join(some.select(*keys), list(keys), "left_semi").select(*keys, *row, keyed(seed, *keys, "src").alias("_s"), keyed(seed, *keys, "dst").alias("_d"), keyed(seed, "src", "dst").alias("_e"))
        heads = local(mine.groupBy(*keys).applyInPandas(_head(size, len(keys)), schema), portion * size)
        full = heads.select(*keys).distinct()
        if full.count() >= n or some.count() < portion:
            break
        portion *= 8
    numbered = full.withColumn("_k", keyed(seed + 1, *keys)).withColumn("_p", F.row_number().over(Window.orderBy("_k", *keys)).cast("long")).where(F.col("_p") <= n)
    return heads.join(numbered.select(*keys, "_p"), list(keys)).select(F.col("_p").alias("graph_id"), *row)


def extract_packed(p: Packed, size: int, n: int, seed: int = 1, portion: int | None = None) -> DataFrame:
    """``extract`` from packed graphs: only the edges of the graphs that are looked at (``portion`` at first) are ever made."""
    keys = list(p.keys)
    ids, portion = p.ids.distinct(), portion or max(1000, 8 * n)
    while True:
        some = local(ids.orderBy(keyed(seed + 1, *keys), *keys).limit(portion), portion)
        found = local(extract(local(p.only(some)), size, n, seed, p.keys))
        if some.count() < portion or found.select("graph_id").distinct().count() >= n:
            return found
        portion *= 8


def extract_every(p: Packed, size: int, every: int = 50, seed: int = 1) -> DataFrame:
    """The pattern of each graph whose identifier ``every`` divides and whose seed reaches ``size`` edges, as edges with the graph's identifier."""
    key = p.keys[0]
    edges = p.only(p.ids.where(F.col(key) % every == 0).distinct())
    row = ["src", "dst", "src_label", "dst_label", "elabel"]
    mine = edges.select(key, *row, keyed(seed, key, "src").alias("_s"), keyed(seed, key, "dst").alias("_d"), keyed(seed, "src", "dst").alias("_e"))
    return mine.groupBy(key).applyInPandas(_head(size, 1), ", ".join(f"{c} {edges.schema[c].dataType.simpleString()}" for c in [key, *row])).withColumnRenamed(key, "graph_id")


def with_absent_label(patterns: DataFrame) -> DataFrame:
    """Patterns that nothing contains: the lowest vertex of each has a label that no data has."""
    low = patterns.groupBy("graph_id").agg(F.min("src").alias("_v"))
    fix = lambda c: F.when(F.col(c) == F.col("_v"), "~absent~").otherwise(F.col(f"{c}_label")).alias(f"{c}_label")
    return patterns.join(small(low), "graph_id").select("graph_id", "src", "dst", fix("src"), fix("dst"), "elabel")


def candidates(edges: DataFrame, patterns: DataFrame, method: str = "cover", depth: int = 3, keys: Sequence[str] = KEYS, rule: str = "simple_vertex", **options) -> DataFrame:
    """(keys, pattern_id) by the signature filter and the named join."""
    p = prepare(signatures(patterns, depth, rule=rule))
    return METHODS[method](signatures(edges, depth, keys, rule=rule), p, keys, **options)


def depth_sweep(edges: DataFrame, patterns: DataFrame, depths: Sequence[int] = (1, 2, 3, 4), keys: Sequence[str] = KEYS) -> DataFrame:
    """(depth, candidates, gain): how many pairs are left at each depth and how many the next one saves."""
    out = None
    for d in depths:
        one = candidates(edges, patterns, "cover", d, keys).agg(F.count(F.lit(1)).alias("candidates")).select(F.lit(d).alias("depth"), "candidates")
        out = one if out is None else out.unionByName(one)
    return gains(out)


def gains(counts: DataFrame) -> DataFrame:
    """Adds ``gain``: how many candidates the next depth saves."""
    return counts.withColumn("gain", F.col("candidates") - F.lead("candidates").over(Window.orderBy("depth")))  # one row a depth


def scale(edges: DataFrame, patterns: DataFrame, counts: Sequence[int], of: str, keys: Sequence[str]) -> DataFrame:
    """(n, candidates, comparisons): work of the cover join with the first n patterns, or the first n streams."""
    sig = settle(signatures(edges, 3, keys))
    out = None
    for n in counts:
        some = patterns.where(F.col("graph_id") <= n) if of == "patterns" else patterns
        mine = sig.where(F.col(keys[0]) < n) if of == "streams" else sig
        p = prepare(signatures(some, 3))
        row = METHODS["cover"](mine, p, keys).agg(F.count(F.lit(1)).alias("candidates")).crossJoin(work(mine, p, keys).agg(F.sum("encounters").alias("comparisons"))).select(F.lit(n).alias("n"), "candidates", F.coalesce("comparisons", F.lit(0)).alias("comparisons"))
        out = row if out is None else out.unionByName(row)
    return out


def work(sig: DataFrame, p, keys: Sequence[str]) -> DataFrame:
    """(keys, encounters): pattern entries met axis by axis in each graph, the cover join's work."""
    from ..operators.joins import fit

    e = p.entries.select("axis_id", F.col("root_label").alias("_l"), F.col("cnt").alias("_q"))
    return fit(sig, p, keys).join(p.side(e), "axis_id").where((F.col("_l") == F.col("root_label")) & (F.col("_q") <= F.col("cnt"))).groupBy(*keys).agg(F.count(F.lit(1)).alias("encounters"))
