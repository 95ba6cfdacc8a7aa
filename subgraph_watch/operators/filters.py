"""Containment filters of different strength: branches as a set or counted, subtrees, signatures by division."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from ..session import small
from .graph import KEYS
from .joins import Patterns, fit, roots


def branch(stream_branches: DataFrame, pattern_branches: DataFrame, keys: Sequence[str] = KEYS, counted: bool = True, pattern_key: str = "graph_id") -> DataFrame:
    """(keys, pattern_id): every pattern vertex has a stream vertex with all its label paths (``counted``: as often).

    Both sides hold all paths from the roots, prefixes too: a leaf of the pattern's tree may be an
    inner node of the stream's.
    """
    q = pattern_branches.select(F.col(pattern_key).alias("pattern_id"), F.col("root").alias("vid"), "labels", F.col("n").alias("_q"))
    size = q.groupBy("pattern_id", "vid").agg(F.count(F.lit(1)).alias("_need"))
    met = stream_branches.join(small(q), "labels")
    if counted:
        met = met.where("_q <= n")
    full = met.groupBy(*keys, "root", "pattern_id", "vid").agg(F.count(F.lit(1)).alias("_n")).join(small(size), ["pattern_id", "vid"]).where("_n = _need")
    total = size.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("_all"))
    return full.select(*keys, "pattern_id", "vid").distinct().groupBy(*keys, "pattern_id").agg(F.count(F.lit(1)).alias("_n")).join(small(total), "pattern_id").where("_n = _all").select(*keys, "pattern_id")


def by_division(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, pattern_id) by double negation: no vector of the pattern is without a vertex that lacks none of its entries."""
    enc = fit(sig, p, keys)
    met = roots(sig, keys).join(p.side(p.heads.select("sig_id", "root_label")), "root_label")
    needs = met.join(p.side(p.entries.select("sig_id", "axis_id", F.col("cnt").alias("_q"))), "sig_id")
    lacking = needs.join(enc.select(*keys, "root", "axis_id", "cnt"), [*keys, "root", "axis_id"], "left").where(F.coalesce("cnt", F.lit(0)) < F.col("_q")).select(*keys, "root", "sig_id")
    have = met.join(lacking, [*keys, "root", "sig_id"], "left_anti").select(*keys, "sig_id").distinct()
    pairs = sig.select(*keys).distinct().join(p.side(p.bridge.select("pattern_id").distinct()))
    lost = pairs.join(p.side(p.bridge.select("pattern_id", "sig_id")), "pattern_id").join(have, [*keys, "sig_id"], "left_anti").select(*keys, "pattern_id")
    return pairs.join(lost, [*keys, "pattern_id"], "left_anti")


Tree = tuple[str, list]


def grow(verts: list[list], labels: list[str]) -> dict[object, Tree]:
    """Root -> (label, children) from the paths of one graph."""
    nodes: dict[tuple, Tree] = {}
    for path, names in sorted(zip(map(tuple, verts), labels), key=lambda x: len(x[0])):
        parts = names.split(">")
        if len(path) == 2:
            nodes.setdefault(path[:1], (parts[0], []))
        node: Tree = (parts[-1], [])
        nodes[path] = node
        nodes[path[:-1]][1].append(node)
    return {k[0]: v for k, v in nodes.items() if len(k) == 1}


def embeds(small: Tree, large: Tree) -> bool:
    """Is ``small`` a subtree of ``large``, root on root? Children are matched by augmenting paths."""
    if small[0] != large[0] or len(small[1]) > len(large[1]):
        return False
    able = [[j for j, g in enumerate(large[1]) if embeds(q, g)] for q in small[1]]
    owner: dict[int, int] = {}

    def place(i: int, tried: set[int]) -> bool:
        for j in able[i]:
            if j not in tried:
                tried.add(j)
                if j not in owner or place(owner[j], tried):
                    owner[j] = i
                    return True
        return False

    return all(place(i, set()) for i in range(len(small[1])))


def subtree(paths: DataFrame, pattern_paths: DataFrame, candidates: DataFrame, keys: Sequence[str] = KEYS, pattern_key: str = "graph_id") -> DataFrame:
    """Pairs of ``candidates`` (keys, pattern_id) whose pattern trees all embed in some tree of the stream. For ablation."""
    trees = {pid: list(grow(list(g["verts"]), list(g["labels"])).values()) for pid, g in pattern_paths.select(F.col(pattern_key).alias("p"), "verts", "labels").toPandas().groupby("p")}
    names = list(keys)

    def check(key: tuple, cand: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        kept = []
        if len(cand) and len(own):
            have = list(grow([list(v) for v in own["verts"]], list(own["labels"])).values())
            kept = [r for r in cand.itertuples(index=False) if all(any(embeds(q, g) for g in have) for q in trees[r.pattern_id])]
        return pd.DataFrame(kept, columns=list(cand.columns))

    pairs = candidates.select(*names, "pattern_id").toDF(*names, "pattern_id")  # new columns: both sides may come from one frame
    return pairs.groupBy(*names).cogroup(paths.select(*names, "verts", "labels").groupBy(*names)).applyInPandas(check, pairs.schema)
