"""Labelled graphs: canonical edges, adjacency, subgraphs, changes, components, statistics.

Edges carry the labels of both ends, so that no step needs a second table. ``keys`` names the
columns that tell graphs apart.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, functions as F

from ..session import settle

KEYS = ("graph_id",)
ENDS = ("src", "dst", "src_label", "dst_label", "elabel")


def with_labels(vertices: DataFrame, edges: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Edges (keys, src, dst, elabel) joined with the labels of their ends; edges of unknown ends go."""
    end = lambda c: vertices.select(*keys, F.col("vid").alias(c), F.col("label").alias(f"{c}_label"))
    return edges.join(end("src"), [*keys, "src"]).join(end("dst"), [*keys, "dst"])


def canonicalize(edges: DataFrame, keys: Sequence[str] = KEYS, directed: bool = False) -> DataFrame:
    """Distinct edges without loops; undirected ones have src < dst. One shuffle."""
    e = edges.where("src <> dst and src_label is not null and dst_label is not null").withColumn("elabel", F.coalesce("elabel", F.lit("-"))) if "elabel" in edges.columns else edges.where("src <> dst and src_label is not null and dst_label is not null").withColumn("elabel", F.lit("-"))
    if not directed:
        turn = F.col("src") > F.col("dst")
        pick: dict[str, Column] = {a: F.when(turn, F.col(b)).otherwise(F.col(a)) for a, b in (("src", "dst"), ("dst", "src"), ("src_label", "dst_label"), ("dst_label", "src_label"))}
        e = e.select(*keys, *[pick[c].alias(c) for c in ENDS[:4]], "elabel")
    return e.select(*keys, *ENDS).distinct()


def adjacency(edges: DataFrame, keys: Sequence[str] = KEYS, directed: bool = False, extra: Sequence[str] = ()) -> DataFrame:
    """(keys, a, b, a_label, b_label, elabel): each edge from both ends, without a join."""
    way = lambda s, d: F.struct(F.col(s).alias("a"), F.col(d).alias("b"), F.col(f"{s}_label").alias("a_label"), F.col(f"{d}_label").alias("b_label"), F.col("elabel").alias("elabel"))
    both = F.array(way("src", "dst")) if directed else F.array(way("src", "dst"), way("dst", "src"))
    return edges.select(*keys, *extra, F.explode(both).alias("_w")).select(*keys, "_w.*", *extra)


def vertices_of(edges: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, vid, label) of the ends of all edges."""
    ends = F.array(*[F.struct(F.col(c).alias("vid"), F.col(f"{c}_label").alias("label")) for c in ("src", "dst")])
    return edges.select(*keys, F.explode(ends).alias("_e")).select(*keys, "_e.*").distinct()


def missing_edges(small: DataFrame, large: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Edges of ``small`` that ``large`` lacks; none: it is a subgraph."""
    return small.join(large, [*keys, *ENDS], "left_anti")


def is_subgraph(small: DataFrame, large: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, contained) of each graph of ``small``."""
    lost = missing_edges(small, large, keys).select(*keys).distinct().withColumn("_lost", F.lit(True))
    return small.select(*keys).distinct().join(lost, list(keys), "left").select(*keys, F.col("_lost").isNull().alias("contained"))


def induced(edges: DataFrame, keep: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Edges whose two ends are in ``keep`` (keys, vid)."""
    end = lambda c: keep.select(*keys, F.col("vid").alias(c))
    return edges.join(end("src"), [*keys, "src"], "left_semi").join(end("dst"), [*keys, "dst"], "left_semi")


def apply_changes(edges: DataFrame, changes: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Edges after one tick's changes: deletions first, then insertions; redundant ones do nothing."""
    c = changes.select(*keys, "op", F.col("u").alias("src"), F.col("v").alias("dst"), F.col("u_label").alias("src_label"), F.col("v_label").alias("dst_label"), "elabel")
    gone = c.where("op = 'del'").select(*keys, F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    new = canonicalize(c.where("op = 'ins'").drop("op"), keys)
    return edges.join(gone, [*keys, "src", "dst"], "left_anti").select(*keys, *ENDS).unionByName(new).distinct()


def expand_vertex_ops(edges: DataFrame, ops: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """Vertex operations as edge changes (keys, op, u, v, u_label, v_label, elabel).

    ``ops``: (keys, op, vid, label, to, to_label). An insertion names the vertex it is attached to;
    a deletion takes all edges of the vertex.
    """
    ins = ops.where("op = 'ins'").select(*keys, "op", F.least("vid", "to").alias("u"), F.greatest("vid", "to").alias("v"), F.when(F.col("vid") < F.col("to"), F.col("label")).otherwise(F.col("to_label")).alias("u_label"), F.when(F.col("vid") < F.col("to"), F.col("to_label")).otherwise(F.col("label")).alias("v_label"), F.lit("-").alias("elabel"))
    dead = ops.where("op = 'del'").select(*keys, "vid")
    adj = adjacency(edges, keys)
    cut = adj.join(dead, [F.col("a") == dead["vid"], *[adj[k] == dead[k] for k in keys]], "left_semi").select(*keys, F.lit("del").alias("op"), F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"), F.when(F.col("a") < F.col("b"), F.col("a_label")).otherwise(F.col("b_label")).alias("u_label"), F.when(F.col("a") < F.col("b"), F.col("b_label")).otherwise(F.col("a_label")).alias("v_label"), "elabel")
    return ins.unionByName(cut).distinct()


def components(edges: DataFrame, keys: Sequence[str] = KEYS, most_rounds: int = 64) -> DataFrame:
    """(keys, vid, component): the least vertex that each vertex reaches.

    Each vertex takes the least of its neighbours' components and of its component's own, so the
    rounds grow with the logarithm of a chain's length at best. Checkpoints cut the lineage. A
    digest of all rows tells when nothing moves, whatever the size of the identifiers.
    """
    adj = settle(adjacency(edges, keys).select(*keys, "a", "b"))
    cur = settle(adj.groupBy(*keys, F.col("a").alias("vid")).agg(F.least(F.col("a"), F.min("b")).alias("component")))
    digest = lambda df: df.agg(F.bit_xor(F.xxhash64(*keys, "vid", "component"))).first()[0]
    total = digest(cur)
    for _ in range(most_rounds):
        via = adj.join(cur.select(*keys, F.col("vid").alias("b"), "component"), [*keys, "b"]).groupBy(*keys, F.col("a").alias("vid")).agg(F.min("component").alias("_c"))
        hop = cur.join(via, [*keys, "vid"]).select(*keys, "vid", F.least("component", "_c").alias("component"))
        jump = cur.select(*keys, F.col("vid").alias("component"), F.col("component").alias("_c"))
        cur = settle(hop.join(jump, [*keys, "component"]).select(*keys, "vid", F.least("component", "_c").alias("component")))
        now = digest(cur)
        if now == total:
            return cur
        total = now
    raise RuntimeError("components have not settled")


def disconnected(edges: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, n_components) of graphs with more than one component."""
    return components(edges, keys).groupBy(*keys).agg(F.countDistinct("component").alias("n_components")).where("n_components > 1")


def stats(edges: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, n_vertices, n_edges, max_degree, n_labels) of each graph."""
    deg = adjacency(edges, keys).groupBy(*keys, "a", "a_label").agg(F.count(F.lit(1)).alias("d"))
    return deg.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_vertices"), (F.sum("d") / 2).cast("long").alias("n_edges"), F.max("d").alias("max_degree"), F.countDistinct("a_label").alias("n_labels"))
