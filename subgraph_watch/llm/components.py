"""Connected components of an edge list, by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from .common import settle


def _stars(edges: DataFrame, large: bool) -> DataFrame:
    """Point the neighbours of each node at the least of them; ``large`` moves the larger neighbours, else the smaller."""
    if large:
        around = edges.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(edges.select(F.col("b").alias("u"), F.col("a").alias("v")))
    else:
        around = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    least = around.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
    linked = around.join(least, "u")
    moved = linked.where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b")) if large else linked.select(F.col("m").alias("a"), F.col("v").alias("b")).unionByName(least.select(F.col("m").alias("a"), F.col("u").alias("b")))
    return moved.where("a <> b").distinct()


def components(edges: DataFrame, most_rounds: int = 50) -> DataFrame:
    """(node, root): root is the least node of the component; nodes without an edge are absent.

    The rounds grow with the logarithm of the longest chain. Each ends in a reliable checkpoint.
    """
    cur = settle(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct())
    seen = None
    for _ in range(most_rounds):
        cur = settle(_stars(_stars(cur, True), False))
        now = cur.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first()
        if now == seen:
            return cur.select(F.col("b").alias("node"), F.col("a").alias("root")).unionByName(cur.select(F.col("a").alias("node"), F.col("a").alias("root")).distinct())
        seen = now
    raise RuntimeError(f"components have not settled in {most_rounds} rounds")
