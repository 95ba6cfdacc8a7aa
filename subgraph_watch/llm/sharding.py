"""Operator 2, sharding: best-fit-decreasing packing of indivisible groups into fixed-capacity shards.

Groups of one size are interchangeable, and so are shards with one remaining capacity. The packing
therefore runs over the histogram of sizes, which has at most ``capacity / unit`` entries however
many groups there are, and handles whole runs of equal groups and equal shards in a step. The
result is that of packing group by group. What comes back is a plan of (size, ranks, shards); the
groups take their ranks and their shards in Spark.
"""

from __future__ import annotations

from bisect import bisect_left, insort

import pandas as pd
from pyspark.sql import Column, DataFrame, Window, functions as F

from .common import n_bytes, narrow, settle

#: Salts that spread the ranking of one very common size over tasks.
SALTS = 256
#: Ranks of a size that meet their plan rows together.
RANKS = 4096


class CapacityTree:
    """Ordered remaining capacities with the shards that have them, as a tree of bounded leaves."""

    LEAF = 256

    def __init__(self) -> None:
        self.leaves: list[list[int]] = []
        self.tops: list[int] = []
        self.runs: dict[int, list[tuple[int, int]]] = {}

    def add(self, capacity: int, first: int, count: int) -> None:
        """Shards [first, first + count) have ``capacity`` left."""
        if capacity in self.runs:
            insort(self.runs[capacity], (first, count))
            return
        self.runs[capacity] = [(first, count)]
        if not self.leaves:
            self.leaves, self.tops = [[capacity]], [capacity]
            return
        k = min(bisect_left(self.tops, capacity), len(self.tops) - 1)
        leaf = self.leaves[k]
        insort(leaf, capacity)
        if len(leaf) > self.LEAF:
            half = len(leaf) // 2
            self.leaves[k : k + 1] = [leaf[:half], leaf[half:]]
            self.tops[k : k + 1] = [leaf[half - 1], leaf[-1]]
        else:
            self.tops[k] = leaf[-1]

    def tightest(self, size: int) -> int | None:
        """The least capacity that is at least ``size``."""
        k = bisect_left(self.tops, size)
        if k == len(self.tops):
            return None
        leaf = self.leaves[k]
        return leaf[bisect_left(leaf, size)]

    def pop_run(self, capacity: int, most: int) -> tuple[int, int]:
        """Take up to ``most`` shards, those of the lowest numbers in a row, out of ``capacity``."""
        runs = self.runs[capacity]
        first, count = runs[0]
        taken = min(count, most)
        if taken < count:
            runs[0] = (first + taken, count - taken)
        else:
            runs.pop(0)
        if not runs:
            del self.runs[capacity]
            k = bisect_left(self.tops, capacity)
            leaf = self.leaves[k]
            leaf.pop(bisect_left(leaf, capacity))
            if leaf:
                self.tops[k] = leaf[-1]
            else:
                del self.leaves[k], self.tops[k]
        return first, taken


def pack(histogram: list[tuple[int, int]], capacity: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Best-fit-decreasing over (size, number of groups): plan rows and the number of shards.

    A plan row (size, rank, count, shard, per) sends the groups of ``size`` with ranks
    [rank, rank + count) to shards from ``shard`` on, ``per`` to each. A group above the capacity
    gets a shard to itself.
    """
    tree, plan, opened = CapacityTree(), [], 0
    for size, count in sorted(histogram, reverse=True):
        rank = 0
        while count:
            room = tree.tightest(size)
            fresh = room is None
            room = max(capacity, size) if fresh else room
            per = min(room // size, count) if size else count
            if fresh:
                first, taken = opened, max(1, count // per)
                opened += taken
            else:
                first, taken = tree.pop_run(room, max(1, count // per))
            plan.append((size, rank, taken * per, first, per))
            tree.add(room - per * size, first, taken)
            rank, count = rank + taken * per, count - taken * per
    return plan, opened


def _buckets(plan: DataFrame) -> DataFrame:
    """A plan row for each ``RANKS`` ranks that it covers. Two explosions, so that no array grows with the number of groups."""
    wide = RANKS * RANKS
    first, last = F.col("_from"), F.col("_from") + F.col("_count") - 1
    cut = lambda width: F.sequence(F.floor(first / width), F.floor(last / width))
    big = plan.withColumn("_w", F.explode(cut(wide)))
    low, high = F.greatest(F.floor(first / RANKS), F.col("_w") * RANKS), F.least(F.floor(last / RANKS), F.col("_w") * RANKS + RANKS - 1)
    return big.withColumn("_bucket", F.explode(F.sequence(low, high))).drop("_w")


def pack_groups(groups: DataFrame, capacity: int) -> DataFrame:
    """(group_id, size) -> (group_id, size, shard_id); ``groups`` has one row a group.

    The driver sees one row for each distinct size up to the capacity. Larger groups are counted
    only; each gets a shard of its own after the others.
    """
    spark = groups.sparkSession
    g = groups.select("group_id", "size", F.least("size", F.lit(capacity + 1)).alias("_class"), F.pmod(F.xxhash64("group_id"), F.lit(SALTS)).alias("_salt"))
    counts = settle(g.groupBy("_class", "_salt").agg(F.count(F.lit(1)).alias("_n")))
    before = Window.partitionBy("_class").orderBy("_salt").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    got = counts.groupBy("_class").agg(F.sum("_n").alias("n")).toArrow()
    sizes = dict(zip(got["_class"].to_pylist(), got["n"].to_pylist()))
    over = sizes.pop(capacity + 1, 0)
    plan, opened = pack(list(sizes.items()), capacity)
    if over:
        plan.append((capacity + 1, 0, over, opened, 1))
    table = pd.DataFrame(plan, columns=["_class", "_from", "_count", "_shard", "_per"]).astype("int64")
    placed = _buckets(spark.createDataFrame(table if plan else [], "_class long, _from long, _count long, _shard long, _per long"))
    within = Window.partitionBy("_class", "_salt").orderBy("group_id")
    ranked = g.withColumn("_k", F.row_number().over(within)).join(offsets.select("_class", "_salt", "_before"), ["_class", "_salt"]).select("group_id", "size", "_class", (F.col("_before") + F.col("_k") - 1).alias("_rank"))
    met = ranked.withColumn("_bucket", F.floor(F.col("_rank") / RANKS)).join(placed, ["_class", "_bucket"]).where((F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_from") + F.col("_count")))
    return met.select("group_id", "size", (F.col("_shard") + F.floor((F.col("_rank") - F.col("_from")) / F.col("_per"))).alias("shard_id"))


def content_group(text: Column, ident: Column) -> Column:
    """Group of a document: that of its content, so that copies of a text never part."""
    return F.when(text.isNull(), F.xxhash64(F.lit("row"), ident)).otherwise(F.xxhash64(text))


def shard_documents(docs: DataFrame, capacity: int, unit: int = 1, id_col: str = "doc_id", text_col: str = "text", group_col: str | None = None) -> DataFrame:
    """(doc_id, group_id, group_bytes, shard_id) for every row of ``docs``.

    A group is a value of ``group_col``, or by default all copies of one text; it is never split.
    Sizes are bytes of text, rounded up to ``unit`` (which bounds the histogram and keeps shards
    within capacity). Null and empty texts have size 0 and are placed too. A group larger than the
    capacity gets its own shard. Repeated rows each count and share a shard. Empty input: no rows.
    """
    cols = [id_col, text_col] + ([group_col] if group_col else [])
    d = narrow(docs, *cols)
    group = F.xxhash64(F.col("_2")) if group_col else content_group(F.col("_1"), F.col("_0"))
    slim = settle(d.select(F.col("_0").alias("doc_id"), group.alias("group_id"), n_bytes(F.col("_1")).alias("_b")))
    unit_col = F.lit(int(unit))
    groups = settle(slim.groupBy("group_id").agg(F.sum("_b").alias("_b")).select("group_id", (F.ceil(F.col("_b") / unit_col) * unit_col).cast("long").alias("size")))
    return slim.join(pack_groups(groups, capacity), "group_id").select("doc_id", "group_id", F.col("size").alias("group_bytes"), "shard_id")
