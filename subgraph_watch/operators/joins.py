"""The join of streams with patterns: pairwise, cover (with its steps), witness (with its switches).

Patterns are small and are broadcast after a check of their number; stream rows are never
collected. All forms give the same pairs.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window, functions as F

from ..functions.covers import covers
from ..session import local, numbered, settle
from .early import early_stop
from .graph import KEYS
from .signature import AXIS, axes, encode, saturate, to_map

#: Distinct pattern signatures up to which the pattern side is broadcast; beyond, joins shuffle.
BROADCAST_SIGNATURES = 100_000


@dataclass
class Patterns:
    """Prepared patterns. ``heads``: (sig_id, root_label, nnz, total, sig); ``entries``: (sig_id, root_label, axis_id, cnt);
    ``bridge``: (pattern_id, sig_id, is_peak, visit_order, n_sigs, n_peaks); ``axes``: the dictionary."""

    heads: DataFrame
    entries: DataFrame
    bridge: DataFrame
    axes: DataFrame
    raw: DataFrame
    small: bool

    def side(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if self.small else df


def prepare(pattern_sig: DataFrame, vertices: DataFrame | None = None, order: str = "demand", pattern_key: str = "graph_id") -> Patterns:
    """Dictionary, distinct signatures, peaks and visiting order of the patterns' signatures.

    ``vertices`` (pattern key, vid, label) adds vertices without edges, whose signatures are empty.
    ``order``: ``demand`` (largest total first), ``rarity`` (fewest patterns share it) or ``vertex_id``.
    Equal signatures of one root label are one row before peaks are taken, or they would remove each other.
    """
    pattern_sig = local(pattern_sig)
    dictionary = local(axes(pattern_sig))
    raw = pattern_sig.withColumnRenamed(pattern_key, "pattern_id")
    enc = encode(raw, dictionary, ["pattern_id"])
    maps = to_map(enc, ["pattern_id"]).withColumnRenamed("root", "vid")
    if vertices is not None:
        lone = vertices.select(F.col(pattern_key).alias("pattern_id"), "vid", F.col("label").alias("root_label")).join(maps, ["pattern_id", "vid"], "left_anti")
        maps = maps.unionByName(lone.select("pattern_id", "vid", "root_label", F.expr("cast(map() as map<int,bigint>)").alias("sig"), F.lit(0).cast("long").alias("nnz"), F.lit(0).cast("long").alias("total")))
    keyed = maps.withColumn("_k", F.concat_ws("~", "root_label", F.to_json(F.map_entries("sig"))))
    ids = keyed.groupBy("_k").agg(F.first("root_label").alias("root_label"), F.first("sig").alias("sig"), F.first("nnz").alias("nnz"), F.first("total").alias("total"))
    heads = local(numbered(ids, ["_k"], "sig_id").withColumn("sig_id", F.col("sig_id").cast("int")))
    few = max(heads.count(), dictionary.count()) <= BROADCAST_SIGNATURES
    member = keyed.join(heads.select("_k", "sig_id"), "_k").groupBy("pattern_id", "sig_id").agg(F.min("vid").alias("vid"))
    full = member.join(heads.select("sig_id", "root_label", "sig", "nnz", "total"), "sig_id")
    above = full.select("pattern_id", F.col("root_label"), F.col("sig_id").alias("_o"), F.col("sig").alias("_os"))
    beaten = full.join(above, ["pattern_id", "root_label"]).where((F.col("_o") != F.col("sig_id")) & covers(F.col("_os"), F.col("sig"))).select("pattern_id", "sig_id").distinct().withColumn("_b", F.lit(True))
    shared = member.groupBy("sig_id").agg(F.count(F.lit(1)).alias("_shared"))
    ranked = full.join(beaten, ["pattern_id", "sig_id"], "left").join(shared, "sig_id").withColumn("is_peak", F.col("_b").isNull())
    by = {"demand": [F.col("total").desc(), F.col("nnz").desc(), F.col("vid")], "rarity": [F.col("_shared"), F.col("total").desc(), F.col("vid")], "vertex_id": [F.col("vid")]}[order]
    group = Window.partitionBy("pattern_id")
    bridge = local(
        ranked.select(
            "pattern_id", "sig_id", "is_peak",
            F.row_number().over(group.orderBy(F.col("is_peak").desc(), *by)).alias("visit_order"),
            F.count(F.lit(1)).over(group).alias("n_sigs"), F.sum(F.col("is_peak").cast("int")).over(group).alias("n_peaks"),
        )
    )
    entries = heads.select("sig_id", "root_label", F.explode("sig").alias("axis_id", "cnt"))
    return Patterns(heads.drop("_k"), entries, bridge, dictionary, raw, few)


def fit(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, cap: bool = True) -> DataFrame:
    """A stream's signature on the patterns' axes, cut at the patterns' largest counts."""
    return encode(saturate(sig, p.raw) if cap else sig, p.axes, keys)


def roots(sig: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    return sig.select(*keys, "root", "root_label").distinct()


def _answer(covered: DataFrame, p: Patterns, keys: Sequence[str], peaks: bool) -> DataFrame:
    """(keys, pattern_id) whose signatures (or peaks) are all in ``covered`` (keys, sig_id), distinct."""
    b = p.bridge.where("is_peak") if peaks else p.bridge
    need = "n_peaks" if peaks else "n_sigs"
    return covered.join(p.side(b.select("sig_id", "pattern_id", need)), "sig_id").groupBy(*keys, "pattern_id", need).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") == F.col(need)).select(*keys, "pattern_id")


def pairwise(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, keyed: bool = True) -> DataFrame:
    """Every pattern signature against every stream signature; ``keyed`` lets root labels meet by hash."""
    vec = roots(sig, keys).join(to_map(fit(sig, p, keys), keys), [*keys, "root", "root_label"], "left").select(*keys, "root_label", F.coalesce("sig", F.expr("cast(map() as map<int,bigint>)")).alias("have"))
    need = p.side(p.heads.select("sig_id", F.col("root_label").alias("_l"), F.col("sig").alias("need")))
    met = vec.join(need, F.col("root_label") == F.col("_l")) if keyed else vec.crossJoin(need).where(F.coalesce(F.col("root_label") == F.col("_l"), F.lit(False)))
    return _answer(met.where(covers(F.col("have"), F.col("need"))).select(*keys, "sig_id").distinct(), p, keys, peaks=False)


# --- cover join -------------------------------------------------------------------------------


def dense_entries(p: Patterns) -> DataFrame:
    """Entries of every vector on every axis, zeros too: what the worked example prints."""
    grid = p.heads.select("sig_id", "root_label", "sig").crossJoin(p.side(p.axes.select("axis_id")))
    return grid.select("sig_id", "root_label", "axis_id", F.coalesce(F.try_element_at("sig", "axis_id"), F.lit(0)).alias("cnt"))


def dense_stream(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """The stream's entries on every axis of the patterns, zeros too."""
    grid = roots(sig, keys).crossJoin(p.side(p.axes.select("axis_id")))
    return grid.join(fit(sig, p, keys, cap=False), [*keys, "root", "root_label", "axis_id"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))


def sorted_axes(p: Patterns, dense: bool = False) -> DataFrame:
    """(axis_id, list): the patterns' values on each axis in rising order; non-zero ones only, unless ``dense``."""
    e = dense_entries(p) if dense else p.entries
    return e.groupBy("axis_id").agg(F.sort_array(F.collect_list(F.struct("cnt", "sig_id"))).alias("list"))


def positions(enc: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, dense: bool = False) -> DataFrame:
    """(keys, root, axis_id, position): how many pattern values on the axis the vertex reaches."""
    return enc.join(p.side(sorted_axes(p, dense)), "axis_id").select(*keys, "root", "axis_id", F.size(F.filter("list", lambda x: x["cnt"] <= F.col("cnt"))).alias("position"))


def hits(enc: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, dense: bool = False) -> DataFrame:
    """(keys, root, sig_id, hits): on how many of the pattern vector's axes the vertex reaches it; met vectors only."""
    e = (dense_entries(p) if dense else p.entries).select("sig_id", F.col("root_label").alias("_l"), "axis_id", F.col("cnt").alias("_q"))
    met = enc.join(p.side(e), "axis_id").where((F.col("_q") <= F.col("cnt")) & (F.col("_l") == F.col("root_label")))
    return met.groupBy(*keys, "root", "sig_id").agg(F.count(F.lit(1)).alias("hits"))


def covered(hit: DataFrame, sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, sig_id): pattern vectors that some vertex covers; empty ones need only a vertex of their label."""
    full = hit.join(p.side(p.heads.select("sig_id", "nnz")), "sig_id").where("hits = nnz").select(*keys, "sig_id")
    empty = roots(sig, keys).join(p.side(p.heads.where("nnz = 0").select("sig_id", "root_label")), "root_label").select(*keys, "sig_id")
    return full.unionByName(empty).distinct()


def covered_bitmap(hit: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, bucket, covered): the covered vectors of each graph as bitmaps, which merge across partitions as they are.

    A bucket holds 32,768 vectors, so a graph has one row for that many.
    """
    full = hit.join(p.side(p.heads.select("sig_id", "nnz")), "sig_id").where("hits = nnz")
    return full.groupBy(*keys, F.bitmap_bucket_number("sig_id").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("sig_id")).alias("covered"))


def cover(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, peaks: bool = False, gate: bool = False, mode: str = "sparse") -> DataFrame:
    """Cover join: count hits axis by axis, then ask whether all of a pattern's vectors are covered.

    ``dense`` keeps a counter for every vertex and vector, as the worked example prints them;
    ``gate`` first drops vectors that exceed a stream's maximum; ``peaks`` counts peaks only.
    """
    if mode == "dense":
        every = p.axes.agg(F.count(F.lit(1)).alias("_all"))
        full = hits(dense_stream(sig, p, keys), p, keys, dense=True).crossJoin(F.broadcast(every)).where("hits = _all").select(*keys, "sig_id")
        lone = roots(sig, keys).join(p.side(p.heads.where("nnz = 0").select("sig_id", "root_label")), "root_label").select(*keys, "sig_id")
        return _answer(full.unionByName(lone).distinct(), p, keys, peaks)
    enc = fit(sig, p, keys)
    hit = hits(enc, p, keys)
    if gate:
        hit = hit.join(gate_passed(axis_stats(enc, keys), p, keys), [*keys, "sig_id"], "left_semi")
    return _answer(covered(hit, sig, p, keys), p, keys, peaks)


# --- witness join -----------------------------------------------------------------------------


def axis_stats(enc: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, axis_id, mx, card): largest value and number of vertices on each axis of a stream."""
    return enc.groupBy(*keys, "axis_id").agg(F.max("cnt").alias("mx"), F.count(F.lit(1)).alias("card"))


def gate_passed(stats: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, sig_id, best_axis): vectors that no axis maximum rules out, with their least crowded axis (ties: the lower axis)."""
    e = p.entries.select("sig_id", "axis_id", "cnt")
    met = stats.join(p.side(e), "axis_id").where("mx >= cnt").groupBy(*keys, "sig_id").agg(F.count(F.lit(1)).alias("_n"), F.min(F.struct("card", "axis_id")).alias("_b"))
    return met.join(p.side(p.heads.select("sig_id", "nnz")), "sig_id").where("_n = nnz").select(*keys, "sig_id", F.col("_b.axis_id").alias("best_axis"))


def _any_axis(stats: DataFrame, p: Patterns, keys: Sequence[str]) -> DataFrame:
    """The same without the gate: vectors whose every axis occurs in the stream at all."""
    return gate_passed(stats.withColumn("mx", F.lit(1 << 40).cast("long")), p, keys)


def _lowest_axis(passed: DataFrame, p: Patterns) -> DataFrame:
    low = p.entries.groupBy("sig_id").agg(F.min("axis_id").alias("_low"))
    return passed.join(p.side(low), "sig_id").withColumn("best_axis", F.col("_low")).drop("_low")


def witness_naive(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, pattern_id, sig_id): every pattern vector that no vertex of the stream covers."""
    have = covered(hits(fit(sig, p, keys), p, keys), sig, p, keys)
    graphs = sig.select(*keys).distinct()
    return graphs.join(p.side(p.bridge.select("pattern_id", "sig_id"))).join(have, [*keys, "sig_id"], "left_anti").select(*keys, "pattern_id", "sig_id")


def witness(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, peaks: bool = True, gate: bool = True, pick: str = "min_card", engine: str = "grouped", waves: int = 3) -> DataFrame:
    """Witness join: a pair dies with the first pattern vector that nothing covers.

    ``grouped`` brings each graph to one task, where pairs stop early (``early.py``); ``waves`` is for
    graphs too large for a task, or patterns too many to broadcast: its rounds are joins.
    """
    if engine == "grouped" and p.small:
        lone = roots(sig, keys) if p.heads.where("nnz = 0").limit(1).count() else None
        return early_stop(fit(sig, p, keys), p, keys, peaks, gate, pick == "min_card", lone)
    return witness_waves(sig, p, keys, peaks, gate, pick, waves)


def witness_waves(sig: DataFrame, p: Patterns, keys: Sequence[str] = KEYS, peaks: bool = True, gate: bool = True, pick: str = "min_card", waves: int = 3) -> DataFrame:
    """The witness join by joins. A wave tests one vector of each pair still alive, in visiting order,
    against the vertices on one axis only; after ``waves`` waves the rest is tested at once, so the
    plan stays bounded. Whole signatures are looked up only of vertices that reach the asked value."""
    enc = settle(fit(sig, p, keys))
    b = p.bridge.where("is_peak") if peaks else p.bridge
    need = "n_peaks" if peaks else "n_sigs"
    stats = axis_stats(enc, keys)
    passed = gate_passed(stats, p, keys) if gate else _any_axis(stats, p, keys)
    if pick != "min_card":
        passed = _lowest_axis(passed, p)
    empty = roots(sig, keys).join(p.side(p.heads.where("nnz = 0").select("sig_id", "root_label")), "root_label").select(*keys, "sig_id", F.lit(None).cast("int").alias("best_axis")).distinct()
    open_ = passed.unionByName(empty).join(p.side(b.select("sig_id", "pattern_id", "visit_order", need)), "sig_id")
    full = Window.partitionBy(*keys, "pattern_id")
    open_ = settle(open_.withColumn("_n", F.count(F.lit(1)).over(full)).where(F.col("_n") == F.col(need)).select(*keys, "pattern_id", "sig_id", "best_axis", "visit_order"))
    head = p.heads.select("sig_id", F.col("root_label").alias("_l"), F.col("sig").alias("need"))

    def tested(part: DataFrame) -> DataFrame:
        """(keys, sig_id) of ``part`` that a vertex covers."""
        ask = part.where("best_axis is not null").select(*keys, "sig_id", F.col("best_axis").alias("axis_id")).distinct().join(p.side(head), "sig_id")
        level = ask.join(enc.select(*keys, "axis_id", "root", "root_label", "cnt"), [*keys, "axis_id"]).where((F.col("_l") == F.col("root_label")) & (F.col("cnt") >= F.try_element_at("need", "axis_id")))
        asked = level.select(*keys, "root", "sig_id", "need")
        # Only entries of vertices that were reached are put together.
        mine = enc.join(asked.select(*keys, "root").distinct(), [*keys, "root"], "left_semi")
        vec = to_map(mine, keys).select(*keys, "root", F.col("sig").alias("have"))
        yes = asked.join(vec, [*keys, "root"]).where(covers(F.col("have"), F.col("need"))).select(*keys, "sig_id").distinct()
        return yes.unionByName(part.where("best_axis is null").select(*keys, "sig_id").distinct())

    alive = open_.select(*keys, "pattern_id").distinct()
    for r in range(1, waves + 1):
        mine = open_.where(F.col("visit_order") == r).join(alive, [*keys, "pattern_id"], "left_semi")
        dead = mine.join(tested(mine), [*keys, "sig_id"], "left_anti").select(*keys, "pattern_id")
        alive = settle(alive.join(dead, [*keys, "pattern_id"], "left_anti"))
    rest = open_.where(F.col("visit_order") > waves).join(alive, [*keys, "pattern_id"], "left_semi")
    dead = rest.join(tested(rest), [*keys, "sig_id"], "left_anti").select(*keys, "pattern_id").distinct()
    return alive.join(dead, [*keys, "pattern_id"], "left_anti")


METHODS = {"pairwise": pairwise, "cover": cover, "witness": witness}
