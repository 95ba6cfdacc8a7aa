"""Operator 1, exact dedup by content sort.

Rows are range-partitioned by sampled splitters, sorted externally by their normalised bytes, and
each row is compared in full with its neighbours; of equal rows the smallest identifier stays.

The splitters are drawn over (first 64 bytes, hash of all bytes) instead of whole texts. They stay
small whatever the texts are, and a head that many texts share is cut by the hash, so it makes no
hot partition. The comparison itself is over all bytes, so no hash collision merges two texts. The
sorted rows are read one by one and compared with the group before them, so a text with very many
copies costs time, not memory.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .common import narrow, unused

#: Bytes of the text that take part in the splitters.
SPLITTER_BYTES = 64
BLANK_RUN = "[ \\t\\n\\r\\f]+"


def normalised(text: Column) -> Column:
    """Each run of blanks as one space, none at either end; case and all else unchanged."""
    return F.trim(F.regexp_replace(text, BLANK_RUN, " "))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", normalise: bool = True) -> DataFrame:
    """The kept document of each group of equal texts: (doc_id, n_copies).

    Null text: such a row equals only rows of the same identifier. Empty and blank texts are equal
    to each other. Repeated rows count as copies. A null identifier is kept only if its group has
    no other. Empty input gives no rows. Other columns of ``docs`` are ignored, whatever their names.
    """
    d = narrow(docs, id_col, text_col).select("_0", (normalised(F.col("_1")) if normalise else F.col("_1")).alias("_t"))
    head = F.coalesce(F.substring(F.col("_t").cast("binary"), 1, SPLITTER_BYTES), F.lit("").cast("binary"))
    lone = F.when(F.col("_t").isNull(), F.col("_0"))
    keyed = d.select("_0", "_t", head.alias("_head"), F.when(F.col("_t").isNull(), F.xxhash64("_0")).otherwise(F.xxhash64("_t")).alias("_h"), lone.alias("_lone"))
    # A least struct can't be kept in a hash table's row, so both halves of the aggregation read the sorted rows one after the other.
    least = F.min(F.struct(F.col("_0").isNull().alias("none"), F.col("_0").alias("id")))
    groups = keyed.repartitionByRange("_head", "_h").groupBy("_head", "_h", "_t", "_lone").agg(least.alias("_least"), F.count(F.lit(1)).alias("n_copies"))
    return groups.select(F.col("_least.id").alias("doc_id"), "n_copies")


def keep_first_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` whose identifier ``exact_dedup`` keeps, with all their columns."""
    (mark,) = unused(docs, "_kept")
    kept = exact_dedup(docs, id_col, text_col).select(F.col("doc_id").alias(mark)).distinct()
    return docs.join(kept, F.col(f"`{id_col}`").eqNullSafe(F.col(mark)), "left_semi")


ORACLE_SQL = r"""
SELECT min(doc_id) AS doc_id, CAST(count(*) AS BIGINT) AS n_copies
FROM (SELECT doc_id, trim(regexp_replace(text, '[ \t\n\r\f]+', ' ', 'g'), ' ') AS t FROM documents)
GROUP BY t, CASE WHEN t IS NULL THEN doc_id END
"""
