"""Synthetic workloads from keyed numbers: the same rows on every engine, partitioning and retry."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions.keyed import keyed, uniform
from ..operators.graph import canonicalize, vertices_of

DENSE, SPARSE = (2000, 1500), (1000, 3000)


def coin_flip(spark: SparkSession, streams: int = 10, vertices: int = 12, ticks: int = 20, p_on: int = 2000, p_off: int = 1500, labels: int = 4, seed: int = 11) -> DataFrame:
    """Snapshots (stream_id, t, edges) of pairs that appear and vanish by coins; probabilities in 1/10000.

    One number a pair and tick decides: below ``p_on`` sets the pair, at or above 10000 - ``p_off``
    clears it, else it stays. The state at a tick is that of the last number that decided.
    """
    if p_on + p_off > 10000:
        raise ValueError("p_on + p_off > 10000")
    grid = spark.range(streams).select(F.col("id").alias("stream_id")).crossJoin(spark.range(vertices).select(F.col("id").alias("src"))).crossJoin(spark.range(vertices).select(F.col("id").alias("dst"))).where("src < dst").crossJoin(spark.range(ticks).select(F.col("id").alias("t")))
    x = uniform(seed, "stream_id", "src", "dst", "t")
    w = Window.partitionBy("stream_id", "src", "dst").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    on = grid.withColumn("_c", F.when(x < p_on, 1).when(x >= 10000 - p_off, 0)).withColumn("_s", F.last("_c", ignorenulls=True).over(w)).where("_s = 1")
    kind = lambda c: F.concat(F.lit("V"), (keyed(seed + 1, "stream_id", c) % labels).cast("string")).alias(f"{c}_label")
    return on.select("stream_id", "t", "src", "dst", kind("src"), kind("dst"), F.lit("-").alias("elabel"))


def _poisson(seed: int, mean: int, *keys: str) -> F.Column:
    """Poisson number by the inverse of its distribution function, tabulated as a plan-time constant."""
    x = uniform(seed, *keys)
    return F.size(F.filter(F.array(*[F.lit(c) for c in poisson_table(mean)]), lambda c: c <= x))


def poisson_table(mean: int) -> list[int]:
    """Ten thousand times the distribution function at 0, 1, 2, ..."""
    p, total, table = math.exp(-mean), 0.0, []
    for k in range(4 * mean + 20):
        total += p
        table.append(int(total * 10000))
        p *= mean / (k + 1)
    return table


def fragment_mix(spark: SparkSession, graphs: int = 100, fragments: int = 20, fragment_size: int = 10, graph_size: int = 50, labels: int = 4, edge_labels: int = 1, seed: int = 5) -> DataFrame:
    """Graphs made of shared random fragments until a Poisson size is reached (edges, about ``graph_size``).

    A fragment is a random recursive tree with a Poisson number of edges plus a closing edge for
    every fifth vertex; a graph takes fragments by keyed draws and joins each to the first by an edge.
    """
    frag = spark.range(fragments).select(F.col("id").alias("f")).withColumn("n", F.greatest(F.lit(1), _poisson(seed, fragment_size, "f")))
    v = frag.select("f", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("i")).withColumn("i", F.col("i").cast("long"))
    tree = v.select("f", (keyed(seed + 1, "f", "i") % F.col("i")).alias("p"), F.col("i").alias("q"))
    close = v.where("i % 5 = 4").select("f", (keyed(seed + 2, "f", "i") % (F.col("i") - 1)).alias("p"), F.col("i").alias("q"))
    fe = tree.unionByName(close).where("p <> q").distinct()
    g = spark.range(graphs).select(F.col("id").alias("graph_id")).withColumn("m", F.greatest(F.lit(1), F.ceil(_poisson(seed + 3, graph_size, "graph_id") / F.lit(fragment_size + 2)).cast("int")))
    slots = g.select("graph_id", F.explode(F.sequence(F.lit(0), F.col("m") - 1)).alias("slot")).withColumn("slot", F.col("slot").cast("long")).withColumn("f", keyed(seed + 4, "graph_id", "slot") % fragments)
    kind = lambda f, i: F.concat(F.lit("V"), (F.expr(f"{_k(seed + 5, f, i)}") % labels).cast("string"))
    inner = slots.join(fe, "f").select("graph_id", (F.col("slot") * 1000 + F.col("p")).alias("src"), (F.col("slot") * 1000 + F.col("q")).alias("dst"), kind("f", "p").alias("src_label"), kind("f", "q").alias("dst_label"), F.concat(F.lit("e"), (keyed(seed + 6, "f", "p", "q") % edge_labels).cast("string")).alias("elabel"))
    first = slots.where("slot = 0").select("graph_id", F.col("f").alias("f0"))
    joints = slots.where("slot > 0").join(first, "graph_id").withColumn("zero", F.lit(0).cast("long")).select("graph_id", F.lit(0).cast("long").alias("src"), (F.col("slot") * 1000).alias("dst"), kind("f0", "zero").alias("src_label"), kind("f", "zero").alias("dst_label"), F.lit("e0").alias("elabel"))
    return canonicalize(inner.unionByName(joints))


def _k(seed: int, *keys: str) -> str:
    from ..functions.keyed import keyed_sql

    return keyed_sql(seed, *keys)


def fragment_streams(spark: SparkSession, graphs: int = 70, ticks: int = 1000, p_on: int = 2000, p_off: int = 1500, fragments: int = 20, fragment_size: int = 10, graph_size: int = 40, labels: int = 4, seed: int = 5) -> tuple[DataFrame, DataFrame]:
    """(patterns, snapshots): base graphs of shared fragments, and a stream grown from each.

    A stream has the base graph's vertices and half as many more with random labels. Every pair of
    them appears and vanishes by coins from tick 1 on; at tick 0 it has the base graph's edges.
    """
    base = fragment_mix(spark, graphs, fragments, fragment_size, graph_size, labels, 1, seed)
    low = lambda c: F.col(c).cast("long")
    own = vertices_of(base).select("graph_id", low("vid").alias("vid"), "label")
    n = own.groupBy("graph_id").agg(F.count(F.lit(1)).alias("n"))
    more = n.select("graph_id", F.explode(F.sequence(F.lit(1), F.expr("n div 2"))).alias("i")).where("i >= 1").select("graph_id", (F.lit(1_000_000) + F.col("i")).cast("long").alias("vid"))
    every = own.unionByName(more.withColumn("label", F.concat(F.lit("V"), (keyed(seed + 7, "graph_id", "vid") % labels).cast("string"))))
    end = lambda c: every.select("graph_id", F.col("vid").alias(c), F.col("label").alias(f"{c}_label"))
    pairs = end("src").join(end("dst"), "graph_id").where("src < dst")
    start = pairs.join(base.select("graph_id", "src", "dst", F.lit(1).alias("_b")), ["graph_id", "src", "dst"], "left").withColumn("_b", F.coalesce("_b", F.lit(0)))
    grid = start.crossJoin(spark.range(ticks).select(F.col("id").alias("t")))
    x = uniform(seed + 8, "graph_id", "src", "dst", "t")
    coin = F.when(F.col("t") == 0, F.col("_b")).when(x < p_on, 1).when(x >= 10000 - p_off, 0)
    w = Window.partitionBy("graph_id", "src", "dst").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    on = grid.withColumn("_c", coin).withColumn("_s", F.last("_c", ignorenulls=True).over(w)).where("_s = 1")
    return base, on.select(F.col("graph_id").alias("stream_id"), "t", "src", "dst", "src_label", "dst_label", F.lit("e0").alias("elabel"))
