"""Accuracy, cost and space measures, as exact numerators and denominators with a rounded quotient."""

from __future__ import annotations

from collections.abc import Callable, Sequence
import time

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..operators.joins import Patterns, axis_stats, fit, gate_passed, hits


def ratio(num: Column, den: Column) -> Column:
    return F.round(num.cast("double") / F.when(den != 0, den), 6)


def candidate_share(cand: DataFrame, streams: DataFrame, patterns: DataFrame, keys: Sequence[str]) -> DataFrame:
    """(num, den, value): candidates over all (stream, tick, pattern) triples, ticks without candidates included."""
    n = cand.agg(F.count(F.lit(1)).alias("num"))
    d = streams.select(*keys).distinct().agg(F.count(F.lit(1)).alias("_s")).crossJoin(patterns.select("graph_id").distinct().agg(F.count(F.lit(1)).alias("_p")))
    return n.crossJoin(d).select("num", (F.col("_s") * F.col("_p")).alias("den")).withColumn("value", ratio(F.col("num"), F.col("den")))


def per_pattern(cand: DataFrame) -> DataFrame:
    """(pattern_id, candidates) of the patterns with any."""
    return cand.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("candidates"))


def accuracy(cand: DataFrame, truth: DataFrame, keys: Sequence[str]) -> DataFrame:
    """(candidates, exact, spurious, missed, precision, recall) of candidate pairs against the exact ones."""
    on = [*keys, "pattern_id"]
    both = cand.select(*on).distinct().withColumn("_c", F.lit(1)).join(truth.select(*on).distinct().withColumn("_t", F.lit(1)), on, "full_outer")
    n = lambda c: F.count(F.when(c, 1))
    c, t = F.col("_c").isNotNull(), F.col("_t").isNotNull()
    return both.agg(n(c).alias("candidates"), n(t).alias("exact"), n(c & ~t).alias("spurious"), n(t & ~c).alias("missed")).withColumn("precision", ratio(F.col("candidates") - F.col("spurious"), F.col("candidates"))).withColumn("recall", ratio(F.col("exact") - F.col("missed"), F.col("exact")))


def space(sig: DataFrame, p: Patterns, keys: Sequence[str]) -> DataFrame:
    """(axes, vectors, stream_vertices, list_entries, stream_entries, met, compact, dense): counters kept by the cover join."""
    enc = fit(sig, p, keys)
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    out = one(p.axes, "axes").crossJoin(one(p.heads, "vectors")).crossJoin(one(sig.select(*keys, "root").distinct(), "stream_vertices")).crossJoin(one(p.entries, "list_entries")).crossJoin(one(enc, "stream_entries")).crossJoin(one(hits(enc, p, keys), "met"))
    return out.withColumn("compact", F.col("list_entries") + F.col("stream_entries") + F.col("met")).withColumn("dense", (F.col("axes") + F.col("vectors")) * F.col("stream_vertices"))


def symbols(sig: DataFrame, p: Patterns, keys: Sequence[str]) -> DataFrame:
    """(L, Lbar, N, Nbar, M, Mbar): the quantities in the analytic costs."""
    enc = fit(sig, p, keys)
    per = enc.groupBy(*keys, "root").agg(F.count(F.lit(1)).alias("_a"))
    met = hits(enc, p, keys).groupBy(*keys, "root").agg(F.count(F.lit(1)).alias("_h"))
    best = gate_passed(axis_stats(enc, keys), p, keys).join(axis_stats(enc, keys).withColumnRenamed("axis_id", "best_axis"), [*keys, "best_axis"])
    a = sig.select("depth", "lab1", "lab2").distinct().agg(F.count(F.lit(1)).alias("L"))
    b = per.agg(F.round(F.avg("_a"), 6).alias("Lbar"))
    c = p.bridge.agg(F.count(F.lit(1)).alias("N"))
    d = met.agg(F.round(F.avg("_h"), 6).alias("Nbar"))
    e = sig.select(*keys, "root").distinct().agg(F.count(F.lit(1)).alias("M"))
    f = best.agg(F.round(F.avg("card"), 6).alias("Mbar"))
    return a.crossJoin(b).crossJoin(c).crossJoin(d).crossJoin(e).crossJoin(f)


def approximate_symbols(sig: DataFrame, p: Patterns, keys: Sequence[str]) -> DataFrame:
    """(L, M): distinct axes and stream vertices by sketches, for sizes at which exact counts are not worth a shuffle."""
    return sig.agg(F.approx_count_distinct(F.xxhash64("depth", "lab1", "lab2")).alias("L"), F.approx_count_distinct(F.xxhash64(*keys, "root")).alias("M"))


def pruning(sig: DataFrame, p: Patterns, keys: Sequence[str]) -> DataFrame:
    """(pairs, after_gate, vectors, peaks): pairs that the gate leaves, and how many vectors are peaks."""
    enc = fit(sig, p, keys)
    open_ = gate_passed(axis_stats(enc, keys), p, keys).join(p.side(p.bridge.where("is_peak").select("sig_id", "pattern_id", "n_peaks")), "sig_id").groupBy(*keys, "pattern_id", "n_peaks").agg(F.count(F.lit(1)).alias("_n")).where("_n = n_peaks")
    pairs = sig.select(*keys).distinct().agg(F.count(F.lit(1)).alias("_s")).crossJoin(p.bridge.agg(F.countDistinct("pattern_id").alias("_p"))).select((F.col("_s") * F.col("_p")).alias("pairs"))
    return pairs.crossJoin(open_.agg(F.count(F.lit(1)).alias("after_gate"))).crossJoin(p.bridge.agg(F.count(F.lit(1)).alias("vectors"), F.sum(F.col("is_peak").cast("long")).alias("peaks")))


def index_size(index: DataFrame) -> DataFrame:
    """(features, postings) of a baseline's index."""
    return index.agg(F.countDistinct("feature").alias("features"), F.count(F.lit(1)).alias("postings"))


def per_tick(run: Callable[[], DataFrame], ticks: int) -> float:
    """Seconds a tick that running the plan to its end takes."""
    t = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - t) / max(1, ticks)


def report(measures: DataFrame, by: Sequence[str] = ("workload", "method", "param")) -> DataFrame:
    """Totals of ``num`` over all combinations of the named columns, with the grouping level."""
    return measures.cube(*by).agg(F.sum("num").alias("num"), F.grouping_id().alias("level"))


def moving_mean(ticks: DataFrame, value: str, width: int = 5, keys: Sequence[str] = ("stream_id",)) -> DataFrame:
    w = Window.partitionBy(*keys).orderBy("t").rowsBetween(-(width - 1), 0)
    return ticks.withColumn("mean", F.round(F.avg(value).over(w), 6))


def top_patterns(cand: DataFrame, k: int = 10) -> DataFrame:
    """The ``k`` patterns with most candidates."""
    return per_pattern(cand).orderBy(F.col("candidates").desc(), "pattern_id").limit(k)


def only_in(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of one candidate set that another lacks."""
    return a.select(*b.columns).exceptAll(b)
