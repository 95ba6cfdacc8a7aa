"""Skyline operators over plain columns."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F


def peaks_of(points: np.ndarray) -> np.ndarray:
    """Indices of the rows of ``points`` that no other row exceeds (at least as large everywhere, larger somewhere); equal rows stay.

    Rows are taken by falling sum, so whatever exceeds a row comes before it, and a row is compared with peaks only.
    """
    order = np.argsort(-points.sum(axis=1), kind="stable")
    kept = np.zeros((0, points.shape[1]))
    out: list[int] = []
    for k in order:
        x = points[k]
        if not ((kept >= x).all(axis=1) & (kept > x).any(axis=1)).any():
            kept = np.vstack([kept, x])
            out.append(int(k))
    return np.asarray(out, np.int64)


def _local(points: DataFrame, sign: float) -> DataFrame:
    """The peaks of each task's distinct points: the skyline of all is among them."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            held = t if held is None else pa.concat_tables([held, t])
            xs = np.column_stack([np.asarray(c.to_numpy(), np.float64) for c in held.columns]) * sign
            held = held.take(pa.array(peaks_of(xs)))
        if held is not None:
            yield from held.combine_chunks().to_batches()

    return points.mapInArrow(scan, points.schema)


def mono(df: DataFrame, cols: Sequence[str], sense: str = "min", group: Sequence[str] = ()) -> DataFrame:
    """Rows that no other row beats: at least as good in all ``cols`` and better in one. Equal rows stay.

    Without ``group``, each task keeps the best of its own points first, and only those meet; numbers only.
    """
    if not group:
        points = df.select(*cols).where(reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in cols])).distinct()
        best = _local(_local(points, -1.0 if sense == "min" else 1.0).coalesce(1), -1.0 if sense == "min" else 1.0)
        lost = df.where(reduce(lambda a, b: a | b, [F.col(c).isNull() for c in cols]))
        return df.join(best, list(cols), "left_semi").unionByName(lost)
    other = df.select(*[F.col(g).alias(f"_g{i}") for i, g in enumerate(group)], *[F.col(c).alias(f"_o{i}") for i, c in enumerate(cols)]).distinct()
    good = [(F.col(f"_o{i}") <= F.col(c)) if sense == "min" else (F.col(f"_o{i}") >= F.col(c)) for i, c in enumerate(cols)]
    better = [(F.col(f"_o{i}") < F.col(c)) if sense == "min" else (F.col(f"_o{i}") > F.col(c)) for i, c in enumerate(cols)]
    same = [F.col(f"_g{i}") == F.col(g) for i, g in enumerate(group)]
    return df.join(other, reduce(lambda a, b: a & b, [*same, *good, reduce(lambda a, b: a | b, better)]), "left_anti")


def bi(df: DataFrame, reference: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Rows of ``df`` that no row of ``reference`` covers (at least as large in all ``cols``).

    Whatever a reference covers, a peak of the references covers: only those meet the rows.
    """
    points = reference.select(*cols).where(reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in cols])).distinct()
    tops = _local(_local(points, 1.0).coalesce(1), 1.0).select(*[F.col(c).alias(f"_r{i}") for i, c in enumerate(cols)])
    return df.join(tops, reduce(lambda a, b: a & b, [F.col(f"_r{i}") >= F.col(c) for i, c in enumerate(cols)]), "left_anti")
