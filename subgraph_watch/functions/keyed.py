"""Deterministic keyed numbers as SQL text that Spark and DuckDB evaluate alike.

A linear congruential step per key, kept below 2**31, so BIGINT never overflows. Neighbouring keys
would give a lattice; a last step that multiplies the number by a part of itself breaks it up.
"""

from __future__ import annotations

from pyspark.sql import Column, functions as F

M = 2147483648


def keyed_sql(seed: int, *keys: str) -> str:
    """SQL of a number in [0, 2**31) from integer expressions."""
    x = f"CAST({int(seed) % M} AS BIGINT)"
    for k in keys:
        x = f"((({x} + ((CAST({k} AS BIGINT) % {M}) + {M}) % {M}) % {M}) * 1103515245 + 12345) % {M}"
    return x


def scrambled_sql(x: str) -> str:
    """v -> v * (v's middle bits) + v's high bits."""
    return f"(({x}) * (CAST(floor(({x}) / 8192) AS BIGINT) % 32749 + 1) + CAST(floor(({x}) / 32768) AS BIGINT)) % {M}"


def uniform_sql(seed: int, *keys: str) -> str:
    """SQL of an integer in [0, 10000)."""
    return f"CAST(floor(({scrambled_sql(keyed_sql(seed, *keys))}) * 10000 / {M}) AS BIGINT)"


def keyed(seed: int, *keys: str) -> Column:
    return F.expr(keyed_sql(seed, *keys))


def uniform(seed: int, *keys: str) -> Column:
    return F.expr(uniform_sql(seed, *keys))
