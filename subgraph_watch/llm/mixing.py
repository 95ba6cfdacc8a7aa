"""Operator 5, mixing sources to target weights by Sainte-Laguë apportionment.

The seats of the mixture are blocks of equal tokens. Each source with a weight has one; the others go
by the highest quotients weight / (2k + 1), as long as the source has blocks. A source that runs out
leaves its seats to the next quotients, so the weights are met as far as the supply goes, and no
source stops another or vanishes. A source's blocks are cut from a seeded permutation of its
documents, so taking its first blocks is a seeded draw without replacement.

The mixture is dealt out in shards of about ``SEATS`` blocks. After the j-th of S shards a source has
given its quota times j / S, rounded: again an apportionment by Sainte-Laguë, with what is left over
carried from shard to shard.

Quotas follow from one threshold on the quotients, found over the distinct token totals of sources.
The permutation is the order of md5(seed:identifier). Running token sums are taken in two levels
(hash bucket, then rows of a bucket), so a hot source is not one task.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window, functions as F

from .common import few, narrow, settle, unused

BLOCK_TOKENS, SEATS, SEED, TEMPER = 1024, 256, 17, 0.7
#: Blocks of the mixture, of all blocks there are.
PERCENT = 80
WORD = "[^ \\t\\n\\r\\f]+"


def order_key(ident, seed: int):
    return F.md5(F.concat(F.lit(f"{seed}:"), ident.cast("string")).cast("binary"))


def seats_above(weight: np.ndarray, supply: np.ndarray, limit: float) -> np.ndarray:
    """How many seats beyond the first have a quotient above ``limit``, at most as many as there are blocks."""
    most = np.maximum(supply - 1, 0)
    c = np.minimum(most, np.maximum(0, np.floor((weight / limit - 1) / 2))).astype(np.int64)
    up, down = (c < most) & (weight / (2 * c + 3) > limit), (c > 0) & ~(weight / (2 * c + 1) > limit)
    return np.where(up, c + 1, np.where(down, c - 1, c))


def threshold(weight: np.ndarray, supply: np.ndarray, times: np.ndarray, seats: int) -> tuple[float, int]:
    """(least quotient above which at most ``seats`` seats lie, seats left for quotients equal to it); (0, 0): all blocks have a seat.

    Row k stands for ``times[k]`` sources of one weight and supply. Bisection over the floating-point numbers themselves, so it is exact.
    """
    total = lambda i: int((seats_above(weight, supply, float(np.int64(i).view(np.float64))) * times).sum())
    if not len(weight) or int((np.maximum(supply - 1, 0) * times).sum()) <= seats:
        return 0.0, 0
    low, high = 0, int(np.float64(weight.max()).view(np.int64))
    with np.errstate(over="ignore"):
        while high - low > 1:
            mid = (low + high) // 2
            low, high = (low, mid) if total(mid) <= seats else (mid, high)
        return float(np.int64(high).view(np.float64)), seats - total(high)


def source_blocks(docs: DataFrame, id_col: str, text_col: str, source_col: str, block_tokens: int, seed: int) -> DataFrame:
    """(doc_id, source, n_tokens, _key, block_id): every document with its place in its source."""
    d = narrow(docs, id_col, text_col, source_col).where("_0 is not null")
    one = (
        d.select(F.col("_0").alias("doc_id"), F.coalesce(F.col("_2").cast("string"), F.lit("")).alias("source"), F.coalesce(F.regexp_count("_1", F.lit(WORD)), F.lit(0)).cast("long").alias("_n"))
        .groupBy("source", "doc_id")
        .agg(F.sum("_n").alias("n_tokens"))
        .withColumn("_key", order_key(F.col("doc_id"), seed))
        .withColumn("_bucket", F.substring("_key", 1, 3))
    )
    one = settle(one)
    level = Window.partitionBy("source").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = one.groupBy("source", "_bucket").agg(F.sum("n_tokens").alias("_t")).select("source", "_bucket", F.coalesce(F.sum("_t").over(level), F.lit(0)).alias("_base"))
    inside = Window.partitionBy("source", "_bucket").orderBy("_key", "doc_id").rowsBetween(Window.unboundedPreceding, -1)
    placed = one.withColumn("_in", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0))).join(buckets, ["source", "_bucket"])
    return placed.select("doc_id", "source", "n_tokens", "_key", F.floor((F.col("_base") + F.col("_in")) / F.lit(block_tokens)).cast("long").alias("block_id"))


def quotas(totals: DataFrame, percent: int) -> DataFrame:
    """(source, quota, all_blocks) from (source, supply, weight): the seats of each source and of the whole mixture.

    ``percent`` of all blocks of sources with a positive weight, and one for each of them at least.
    Ties go to the source that sorts first. The driver sees distinct (weight, supply), of which
    there are at most about the root of the number of tokens, however many sources there are.
    """
    have = totals.where("weight > 0")
    h = have.groupBy("weight", "supply").agg(F.count(F.lit(1)).alias("times")).toArrow()
    weight, supply, times = h["weight"].to_numpy().astype(np.float64), h["supply"].to_numpy().astype(np.int64), h["times"].to_numpy().astype(np.int64)
    sources = int(times.sum())
    total = max(int((supply * times).sum()) * percent // 100, sources)
    limit, rest = threshold(weight, supply, times, total - sources)
    if limit == 0.0:
        return have.select("source", F.col("supply").alias("quota"), F.lit(total).cast("long").alias("all_blocks"))
    t, w, most = F.lit(limit), F.col("weight"), F.col("supply") - 1
    above = lambda k: w / (2 * k + 1) > t
    c0 = F.least(most, F.greatest(F.lit(0).cast("long"), F.floor((w / t - 1) / 2)))
    c = F.when((c0 < most) & above(c0 + 1), c0 + 1).when((c0 > 0) & ~above(c0), c0 - 1).otherwise(c0)
    counted = have.select("source", "supply", "weight", c.alias("_c"))
    tied = counted.where((F.col("_c") < most) & (w / (2 * F.col("_c") + 3) == t)).orderBy("source").limit(rest).select("source", F.lit(1).alias("_one")) if rest else counted.limit(0).select("source", F.lit(1).alias("_one"))
    return counted.join(tied, "source", "left").select("source", (F.col("_c") + 1 + F.coalesce("_one", F.lit(0))).cast("long").alias("quota"), F.lit(total).cast("long").alias("all_blocks"))


def shard_of(block: Column, quota: Column, shards: Column) -> Column:
    """Shard of a source's ``block``: where its place among the quota falls in the mixture."""
    return F.floor((2 * block + 1) * shards / (2 * quota)).cast("long")


def mix_sources(docs: DataFrame, weights: dict[str, float] | None = None, block_tokens: int = BLOCK_TOKENS, seats: int = SEATS, seed: int = SEED, temper: float = TEMPER, percent: int = PERCENT, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The documents of the mixture: (doc_id, source, n_tokens, block_id, shard_id).

    ``weights`` gives target shares by source (none or 0: nothing of it); without it they are token
    counts to the power ``temper``. Tokens are blank-separated words. A document belongs to the
    block in which it begins; blocks that a long one goes on to fill hold no other. Null
    identifiers are left out; a null source is the source ''; null or empty text has no tokens and
    follows its neighbours; rows that repeat an identifier within a source are one document. Empty
    input gives no rows.
    """
    blocks = settle(source_blocks(docs, id_col, text_col, source_col, block_tokens, seed))
    totals = blocks.groupBy("source").agg(F.sum("n_tokens").alias("_t")).select("source", F.greatest(F.lit(1).cast("long"), F.ceil(F.col("_t") / F.lit(block_tokens))).alias("supply"), F.pow(F.greatest("_t", F.lit(1)).cast("double"), F.lit(temper)).alias("weight"))
    if weights is not None:
        given = docs.sparkSession.createDataFrame([(k, float(v)) for k, v in weights.items()], "source string, given double")
        totals = totals.join(given, "source", "left").select("source", "supply", F.coalesce("given", F.lit(0.0)).alias("weight"))
    plan = few(settle(quotas(settle(totals), percent)))
    mixed = blocks.join(plan, "source").where(F.col("block_id") < F.col("quota"))
    return mixed.select("doc_id", "source", "n_tokens", "block_id", shard_of(F.col("block_id"), F.col("quota"), F.ceil(F.col("all_blocks") / F.lit(seats))).alias("shard_id"))


def keep_mixed(docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", seed: int = SEED, **kw) -> DataFrame:
    """Rows of ``docs`` that ``mix_sources`` draws, with all their columns.

    What a source gives is a head of its seeded order, so the rows are picked by one cut-off key a
    source and no text is shuffled, unless there are too many sources to broadcast.
    """
    chosen = mix_sources(docs, id_col=id_col, source_col=source_col, seed=seed, **kw)
    s, c = unused(docs, "_s", "_cut")
    cut = few(settle(chosen.groupBy(F.col("source").alias(s)).agg(F.max(F.struct(order_key(F.col("doc_id"), seed).alias("k"), F.col("doc_id").alias("i"))).alias(c))))
    here = F.struct(order_key(F.col(f"`{id_col}`"), seed).alias("k"), F.col(f"`{id_col}`").alias("i"))
    cond = (F.coalesce(F.col(f"`{source_col}`").cast("string"), F.lit("")) == F.col(s)) & F.col(f"`{id_col}`").isNotNull() & (here <= F.col(c))
    return docs.join(cut, cond, "left_semi")


ORACLE_SQL = rf"""
WITH d AS (SELECT coalesce(source, '') AS source, doc_id, CAST(sum(coalesce(len(regexp_extract_all(text, '[^ \t\n\r\f]+')), 0)) AS BIGINT) AS n_tokens
           FROM documents WHERE doc_id IS NOT NULL GROUP BY 1, 2),
b AS (SELECT *, CAST(floor(coalesce(sum(n_tokens) OVER (PARTITION BY source ORDER BY md5('{SEED}:' || doc_id), doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) / {BLOCK_TOKENS}) AS BIGINT) AS block_id FROM d),
s AS (SELECT source, pow(CAST(greatest(sum(n_tokens), 1) AS DOUBLE), {TEMPER}) AS w, CAST(greatest(1, ceil(sum(n_tokens) / CAST({BLOCK_TOKENS} AS DOUBLE))) AS BIGINT) AS blocks FROM b GROUP BY 1),
n AS (SELECT greatest(CAST(floor(sum(blocks) * {PERCENT} / 100) AS BIGINT), count(*)) AS total FROM s),
seat AS (SELECT source, row_number() OVER (ORDER BY k = 0 DESC, w / (2 * k + 1) DESC, source) AS r FROM (SELECT source, w, unnest(range(blocks)) AS k FROM s)),
q AS (SELECT source, count(*) AS quota FROM seat, n WHERE r <= total GROUP BY 1)
SELECT doc_id, source, n_tokens, block_id, CAST(floor((2 * block_id + 1) * ceil(total / CAST({SEATS} AS DOUBLE)) / (2 * quota)) AS BIGINT) AS shard_id
FROM b JOIN q USING (source), n WHERE block_id < quota
"""
