"""Component-wise cover of sparse signatures held as maps axis -> count."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession, functions as F


def covers(have: Column, need: Column) -> Column:
    """Is every entry of ``need`` at most the entry of ``have`` (absent: 0)? An empty ``need`` is covered."""
    return F.forall(F.map_entries(need), lambda e: F.coalesce(F.try_element_at(have, e["key"]), F.lit(0)) >= e["value"])


def register(spark: SparkSession) -> None:
    """``sig_covers(have, need)`` for SQL users."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION sig_covers(have MAP<INT,BIGINT>, need MAP<INT,BIGINT>) RETURNS BOOLEAN "
        "RETURN forall(map_entries(need), e -> coalesce(try_element_at(have, e.key), 0L) >= e.value)"
    )
