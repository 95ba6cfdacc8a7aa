"""Signatures: counts of tree edges by axis (depth, parent label, child label), in long sparse form."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, functions as F

from ..session import numbered, small
from .graph import KEYS

AXIS = ("depth", "lab1", "lab2")


def project(paths: DataFrame, keys: Sequence[str] = KEYS, edge_labels: bool = False) -> DataFrame:
    """(keys, root, root_label, depth, lab1, lab2, cnt): each path adds one to the axis of its last edge.

    ``edge_labels`` makes the edge's label part of the axis (in ``lab2``): stronger, still sound.
    """
    lab2 = F.concat_ws("|", "tail_label", "elabel") if edge_labels else F.col("tail_label")
    return paths.groupBy(*keys, "root", "root_label", "depth", F.col("prev_label").alias("lab1"), lab2.alias("lab2")).agg(F.count(F.lit(1)).alias("cnt"))


def project_last_hop(adj: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """The depth-3 signature (simple paths) without enumerating the third hop.

    Each vertex has one row with the histogram of its neighbours' labels and the neighbours. The
    two-hop paths of a (root, tail) pair are one row with the middles' labels; it meets the tail's
    row once and gives all its counts: the second hop, and the third as the tail's histogram for
    each path, less the neighbours that are already on the path (the middle, and an adjacent root).
    Rows are bounded by vertex pairs instead of by 3-hop paths.
    """
    step = adj.select(*keys, "a", "b", "a_label", "b_label")
    by_label = step.groupBy(*keys, "a", "a_label", "b_label").agg(F.count(F.lit(1)).alias("h"), F.collect_list("b").alias("bs"))
    vertex = by_label.groupBy(*keys, "a", "a_label").agg(F.collect_list(F.struct("b_label", "h")).alias("hist"), F.flatten(F.collect_list("bs")).alias("near"))
    one = by_label.select(*keys, F.col("a").alias("root"), F.col("a_label").alias("root_label"), F.lit(1).alias("depth"), F.col("a_label").alias("lab1"), F.col("b_label").alias("lab2"), F.col("h").alias("cnt"))
    # Both hops leave the middle, so the paths of a middle come from its row alone, without a join.
    out = step.groupBy(*keys, F.col("a").alias("mid"), F.col("a_label").alias("mid_label")).agg(F.collect_list(F.struct("b", "b_label")).alias("ends"))
    two = out.select(*keys, "mid_label", "ends", F.explode("ends").alias("_x")).select(*keys, "mid_label", F.col("_x.b").alias("root"), F.col("_x.b_label").alias("root_label"), F.explode("ends").alias("_y")).select(*keys, "root", "root_label", F.col("_y.b").alias("tail"), F.col("_y.b_label").alias("tail_label"), "mid_label").where("root <> tail")
    mids = two.groupBy(*keys, "root", "root_label", "tail", "tail_label", "mid_label").agg(F.count(F.lit(1)).alias("n"))
    pairs = mids.groupBy(*keys, "root", "root_label", "tail", "tail_label").agg(F.collect_list(F.struct("mid_label", "n")).alias("mids"), F.sum("n").alias("n"))
    met = pairs.join(vertex.select(*keys, F.col("a").alias("tail"), "hist", "near"), [*keys, "tail"])
    entry = lambda d, l1, l2, c: F.struct(F.lit(d).alias("depth"), l1.alias("lab1"), l2.alias("lab2"), c.alias("cnt"))
    tail, n = F.col("tail_label"), F.col("n")
    second = F.transform("mids", lambda m: entry(2, m["mid_label"], tail, m["n"]))
    third = F.transform("hist", lambda h: entry(3, tail, h["b_label"], n * h["h"]))
    middle = F.transform("mids", lambda m: entry(3, tail, m["mid_label"], -m["n"]))
    back = F.when(F.array_contains("near", F.col("root")), F.array(entry(3, tail, F.col("root_label"), -n))).otherwise(F.array().cast("array<struct<depth:int,lab1:string,lab2:string,cnt:bigint>>"))
    deep = met.select(*keys, "root", "root_label", F.explode(F.concat(second, third, middle, back)).alias("_e")).groupBy(*keys, "root", "root_label", "_e.depth", "_e.lab1", "_e.lab2").agg(F.sum("_e.cnt").alias("cnt")).where("cnt > 0")
    return one.unionByName(deep)


def project_walks(adj: DataFrame, depth: int = 3, keys: Sequence[str] = KEYS) -> DataFrame:
    """Walk counts by message passing: an upper bound of the path counts in O(depth * edges * roots).

    A stream may be over-counted and stay sound; patterns must keep exact path counts.
    """
    step = adj.select(*keys, F.col("a").alias("at"), F.col("b").alias("_b"), F.col("a_label").alias("lab1"), F.col("b_label").alias("lab2"))
    reach = adj.select(*keys, F.col("a").alias("root"), F.col("a_label").alias("root_label"), F.col("a").alias("at"), F.lit(1).cast("long").alias("n")).distinct()
    out = None
    for d in range(1, depth + 1):
        moved = reach.join(step, [*keys, "at"])
        level = moved.groupBy(*keys, "root", "root_label", F.lit(d).alias("depth"), "lab1", "lab2").agg(F.sum("n").alias("cnt"))
        out = level if out is None else out.unionByName(level)
        reach = moved.groupBy(*keys, "root", "root_label", F.col("_b").alias("at")).agg(F.sum("n").alias("n"))
    return out


def axes(sig: DataFrame) -> DataFrame:
    """(axis_id, depth, lab1, lab2): the dictionary, numbered from 1 in the order of the columns."""
    return numbered(sig.select(*AXIS).distinct(), AXIS, "axis_id").select(F.col("axis_id").cast("int").alias("axis_id"), *AXIS)


def encode(sig: DataFrame, dictionary: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, root, root_label, axis_id, cnt); axes that the dictionary lacks go, which is pruning when it is the patterns'."""
    return sig.join(small(dictionary), list(AXIS)).select(*keys, "root", "root_label", "axis_id", F.col("cnt").cast("long").alias("cnt"))


def prune(sig: DataFrame, pattern_sig: DataFrame) -> DataFrame:
    """Only entries on axes that some pattern uses."""
    return sig.join(small(pattern_sig.select(*AXIS).distinct()), list(AXIS), "left_semi")


def saturate(sig: DataFrame, pattern_sig: DataFrame) -> DataFrame:
    """Counts cut at the largest that any pattern has on the axis: no comparison changes."""
    cap = pattern_sig.groupBy(*AXIS).agg(F.max("cnt").alias("_cap"))
    return sig.join(small(cap), list(AXIS)).withColumn("cnt", F.least("cnt", "_cap")).drop("_cap")


def to_map(enc: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, root, root_label, sig, nnz, total): one row a vertex, a map axis -> count."""
    return enc.groupBy(*keys, "root", "root_label").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("axis_id", "cnt")))).alias("sig"), F.count(F.lit(1)).alias("nnz"), F.sum("cnt").alias("total"))


def to_dense(enc: DataFrame, dictionary: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, root, root_label, vec): an array over all axes of the dictionary, 0 where absent."""
    ids = dictionary.agg(F.sort_array(F.collect_list("axis_id")).alias("_ids"))
    rows = to_map(enc, keys).crossJoin(F.broadcast(ids))  # one row
    return rows.select(*keys, "root", "root_label", F.transform("_ids", lambda i: F.coalesce(F.try_element_at("sig", i), F.lit(0))).alias("vec"))
