"""Path trees: for every vertex, all paths of at most ``depth`` edges that leave it.

One row is one tree node, namely one path from the root. The depth is a plan-time constant, so the
whole expansion is a single plan of ``depth - 1`` joins on (graph, end of the path). Each join gives
the shorter paths again beside the longer ones, so no level is computed twice.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import DataFrame, functions as F

from ..session import small
from .graph import KEYS

RULES = ("simple_vertex", "simple_edge", "walk")


def expand(adj: DataFrame, depth: int = 3, rule: str = "simple_vertex", keys: Sequence[str] = KEYS, prefixes: DataFrame | None = None) -> DataFrame:
    """(keys, root, root_label, depth, verts, tail, prev_label, tail_label, elabel, labels).

    ``simple_vertex``: no vertex repeats; ``simple_edge``: no edge repeats; ``walk``: no rule.
    ``labels`` is the label path, joined by '>'. ``prefixes`` (labels) keeps only paths whose labels
    some pattern has: it tightens the filter and shrinks the trees, but ties them to the patterns.
    """
    if rule not in RULES:
        raise ValueError(rule)
    one = F.struct(F.col("b").alias("b"), F.col("a_label").alias("al"), F.col("b_label").alias("bl"), F.col("elabel").alias("el"))
    near = adj.groupBy(*keys, F.col("a").alias("tail")).agg(F.collect_list(one).alias("_near"))
    known = small(prefixes.select("labels").distinct()) if prefixes is not None else None
    paths = adj.select(
        *keys, F.col("a").alias("root"), F.col("a_label").alias("root_label"), F.lit(1).alias("depth"), F.array("a", "b").alias("verts"), F.col("b").alias("tail"),
        F.col("a_label").alias("prev_label"), F.col("b_label").alias("tail_label"), F.col("elabel"), F.concat_ws(">", "a_label", "b_label").alias("labels"),
    )
    if known is not None:
        paths = paths.join(known, "labels", "left_semi")
    itself = F.array(F.lit(None).cast(near.schema["_near"].dataType.elementType))
    new, stay = F.col("_x.b"), F.col("_x").isNull()
    for d in range(2, depth + 1):
        last = F.col("depth") == d - 1
        met = paths.join(near, [*keys, "tail"], "left").select(*paths.columns, F.explode(F.when(last & F.col("_near").isNotNull(), F.concat(itself, F.col("_near"))).otherwise(itself)).alias("_x"))
        if rule == "simple_vertex":
            met = met.where(stay | ~F.array_contains("verts", new))
        elif rule == "simple_edge":
            at = lambda i: F.element_at("verts", i)
            used = [((at(i) == F.col("tail")) & (at(i + 1) == new)) | ((at(i) == new) & (at(i + 1) == F.col("tail"))) for i in range(1, d)]
            met = met.where(F.when(stay, True).otherwise(~reduce(lambda x, y: x | y, used)))
        turn = lambda old, fresh: F.when(stay, F.col(old)).otherwise(fresh).alias(old)
        paths = met.select(
            *keys, "root", "root_label", turn("depth", F.lit(d)), turn("verts", F.array_append("verts", new)), turn("tail", new),
            turn("prev_label", F.col("_x.al")), turn("tail_label", F.col("_x.bl")), turn("elabel", F.col("_x.el")), turn("labels", F.concat_ws(">", "labels", "_x.bl")),
        )
        if known is not None:
            paths = paths.join(known, "labels", "left_semi")
    return paths


def branches(paths: DataFrame, keys: Sequence[str] = KEYS, maximal: bool = False) -> DataFrame:
    """(keys, root, root_label, labels, n): label paths from each root with how often they occur.

    ``maximal`` keeps root-to-leaf paths only; a stream's side must not be cut so, as a leaf of the
    pattern may be an inner node there.
    """
    p = paths
    if maximal:
        inner = paths.where("depth > 1").select(*keys, "root", F.slice("verts", 1, F.size("verts") - 1).alias("verts")).distinct()
        p = paths.join(inner, [*keys, "root", "verts"], "left_anti")
    return p.groupBy(*keys, "root", "root_label", "labels").agg(F.count(F.lit(1)).alias("n"))
