"""The exact answer, as ground truth only: it is never part of the answer path."""

from __future__ import annotations

from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from .graph import KEYS, adjacency

Edge = tuple[object, object, str, str]


def pattern_edges(edges: DataFrame, pattern_key: str = "graph_id") -> dict[object, list[Edge]]:
    """Pattern-sized data: the edges of each pattern, each edge but the first touching an earlier one where it can."""
    out: dict[object, list[Edge]] = {}
    for pid, rows in edges.select(F.col(pattern_key).alias("p"), "src", "dst", "src_label", "dst_label").orderBy("src", "dst").toPandas().groupby("p"):
        todo, done, known = [tuple(r)[1:] for r in rows.itertuples(index=False)], [], set()
        while todo:
            k = next((i for i, e in enumerate(todo) if e[0] in known or e[1] in known), 0)
            e = todo.pop(k)
            done.append(e)
            known |= {e[0], e[1]}
        out[pid] = done
    return out


def by_joins(pattern: list[Edge], adj: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Graphs that contain the connected pattern: one self-join for each pattern edge. For small patterns."""
    place: dict[object, str] = {}
    cur = None
    for x, y, xl, yl in pattern:
        if x not in place and y in place:
            x, y, xl, yl = y, x, yl, xl
        side = adj.where((F.col("a_label") == xl) & (F.col("b_label") == yl))
        if cur is None:
            place = {x: "v0", y: "v1"}
            cur = side.select(*keys, F.col("a").alias("v0"), F.col("b").alias("v1"))
        elif y in place:
            cur = cur.join(side.select(*keys, F.col("a").alias(place[x]), F.col("b").alias(place[y])), [*keys, place[x], place[y]], "left_semi")
        else:
            new = f"v{len(place)}"
            cur = cur.join(side.select(*keys, F.col("a").alias(place[x]), F.col("b").alias(new)), [*keys, place[x]])
            for old in place.values():
                cur = cur.where(F.col(new) != F.col(old))
            place[y] = new
    return cur.select(*keys).distinct()


def contains(pattern: list[Edge], edges: list[Edge]) -> bool:
    """Label-preserving injective embedding by backtracking, along edges of the pattern already reached."""
    label, near = {}, {}
    for a, b, al, bl in edges:
        label[a], label[b] = al, bl
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)

    def go(k: int, at: dict) -> bool:
        if k == len(pattern):
            return True
        x, y, xl, yl = pattern[k]
        if x not in at and y in at:
            x, y, xl, yl = y, x, yl, xl
        if x in at and y in at:
            return at[y] in near[at[x]] and go(k + 1, at)
        used = set(at.values())
        for v in [at[x]] if x in at else [v for v in label if label[v] == xl and v not in used]:
            for w in near[v]:
                if label[w] == yl and w not in used and w != v and go(k + 1, {**at, x: v, y: w}):
                    return True
        return False

    return go(0, {})


def verify(candidates: DataFrame, edges: DataFrame, patterns: DataFrame, keys: Sequence[str] = KEYS, pattern_key: str = "graph_id") -> DataFrame:
    """The pairs of ``candidates`` (keys, pattern_id) that really contain the pattern; graphs meet their candidates by cogroup."""
    wanted = pattern_edges(patterns, pattern_key)
    names = list(keys)

    def check(cand: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        rows = [tuple(r) for r in own[["src", "dst", "src_label", "dst_label"]].itertuples(index=False)]
        return cand[[contains(wanted[p], rows) for p in cand["pattern_id"]]] if len(cand) else cand

    pairs = candidates.select(*names, "pattern_id").toDF(*names, "pattern_id")  # new columns: both sides may come from one frame
    return pairs.groupBy(*names).cogroup(edges.select(*names, "src", "dst", "src_label", "dst_label").groupBy(*names)).applyInPandas(check, pairs.schema)


def exact_all(edges: DataFrame, patterns: DataFrame, keys: Sequence[str] = KEYS, pattern_key: str = "graph_id") -> DataFrame:
    """(keys, pattern_id) of all patterns by joins; patterns are few and each gives one branch of the plan."""
    adj = adjacency(edges, keys)
    out = None
    for pid, pe in pattern_edges(patterns, pattern_key).items():
        one = by_joins(pe, adj, keys).withColumn("pattern_id", F.lit(int(pid)).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out
