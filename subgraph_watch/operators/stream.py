"""Graph streams as change logs, snapshots and validity intervals.

In one tick deletions come before insertions, so a pair with both is present afterwards.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from ..functions.keyed import keyed
from ..model import FOREVER

PAIR = ("stream_id", "src", "dst")
_FORM = ("src_label", "dst_label", "elabel")


def _per_tick(changes: DataFrame) -> DataFrame:
    """One effective operation for each pair and tick, with src < dst."""
    low = F.col("u") < F.col("v")
    c = changes.where("u <> v").select(
        "stream_id", "t", "op", F.least("u", "v").alias("src"), F.greatest("u", "v").alias("dst"),
        F.when(low, F.col("u_label")).otherwise(F.col("v_label")).alias("src_label"),
        F.when(low, F.col("v_label")).otherwise(F.col("u_label")).alias("dst_label"), "elabel",
    )
    return c.groupBy(*PAIR, "t").agg(F.max("op").alias("op"), *[F.max_by(x, "op").alias(x) for x in _FORM])


def snapshot(changes: DataFrame, t: int) -> DataFrame:
    """(stream_id, src, dst, labels) of every stream after tick ``t``."""
    last = Window.partitionBy(*PAIR).orderBy(F.col("t").desc())
    return _per_tick(changes).where(F.col("t") <= t).withColumn("_r", F.row_number().over(last)).where("_r = 1 and op = 'ins'").select(*PAIR, *_FORM)


def intervals(changes: DataFrame) -> DataFrame:
    """(stream_id, src, dst, labels, valid_from, valid_to): half-open spans of presence; redundant operations merge."""
    w = Window.partitionBy(*PAIR).orderBy("t")
    turns = _per_tick(changes).withColumn("_was", F.coalesce(F.lag("op").over(w), F.lit("del"))).where("op <> _was")
    spans = turns.withColumn("valid_to", F.coalesce(F.lead("t").over(w), F.lit(FOREVER)))
    return spans.where("op = 'ins'").select(*PAIR, *_FORM, F.col("t").alias("valid_from"), "valid_to")


def diff(snapshots: DataFrame) -> DataFrame:
    """Change log of consecutive snapshots (stream_id, t, src, dst, labels): what begins at t, and what is gone at t."""
    w = Window.partitionBy(*PAIR).orderBy("t")
    s = snapshots.withColumn("_before", F.lag("t").over(w)).withColumn("_after", F.lead("t").over(w))
    ops = F.array(
        F.struct(F.lit("ins").alias("op"), F.col("t").alias("t"), (F.col("_before").isNull() | (F.col("_before") < F.col("t") - 1)).alias("real")),
        F.struct(F.lit("del").alias("op"), (F.col("t") + 1).alias("t"), (F.col("_after").isNull() | (F.col("_after") > F.col("t") + 1)).alias("real")),
    )
    rows = s.select("stream_id", "src", "dst", *_FORM, F.explode(ops).alias("_o")).where("_o.real")
    return rows.select("stream_id", "_o.t", "_o.op", F.col("src").alias("u"), F.col("dst").alias("v"), F.col("src_label").alias("u_label"), F.col("dst_label").alias("v_label"), "elabel")


def by_bucket(spans: DataFrame, width: int, last: int, name: str = "_bucket") -> DataFrame:
    """A row of ``spans`` for each bucket of ``width`` ticks, up to tick ``last``, in which it is valid."""
    end = F.least(F.col("valid_to") - 1, F.lit(last))
    return spans.where(F.col("valid_from") <= last).withColumn(name, F.explode(F.sequence(F.floor(F.col("valid_from") / width), F.floor(end / width))))


def asof(spans: DataFrame, ticks: DataFrame, width: int = 64) -> DataFrame:
    """Edges of every stream at each of the given ticks (stream_id, t): a range join over buckets of ``width`` ticks."""
    last = ticks.agg(F.max("t")).first()[0]
    if last is None:
        return ticks.join(spans, "stream_id").where("false").select("stream_id", "t", "src", "dst", *_FORM)
    asked = ticks.select("stream_id", "t", F.floor(F.col("t") / width).alias("_bucket"))
    return asked.join(by_bucket(spans, width, int(last)), ["stream_id", "_bucket"]).where("valid_from <= t and t < valid_to").select("stream_id", "t", "src", "dst", *_FORM)


def reorder(snapshots: DataFrame, copies: int, seed: int = 7) -> DataFrame:
    """``copies`` streams that have one series' snapshots (t, edges) in keyed random orders."""
    return reordered(snapshots, copies, seed).join(snapshots, "t").drop("t").withColumnRenamed("_new", "t")


def reordered(snapshots: DataFrame, copies: int, seed: int = 7) -> DataFrame:
    """(t, stream_id, _new): where each of the series' ticks stands in each copy."""
    ticks = snapshots.select("t").distinct().crossJoin(snapshots.sparkSession.range(copies).withColumnRenamed("id", "stream_id"))
    w = Window.partitionBy("stream_id").orderBy(keyed(seed, "stream_id", "t"), "t")
    return ticks.withColumn("_new", F.row_number().over(w).cast("long") - 1)
