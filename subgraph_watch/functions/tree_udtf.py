"""A table function that expands the paths of one small graph, for pattern-sized data and interactive use."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

NAME = "expand_paths"


@udtf(returnType="root bigint, depth int, labels string")
class ExpandPaths:
    """Paths of at most ``depth`` edges without repeated vertices, from arrays of ends and labels."""

    def eval(self, src, dst, src_label, dst_label, depth: int) -> Iterator[tuple[int, int, str]]:
        near: dict[int, set[int]] = {}
        label: dict[int, str] = {}
        for a, b, la, lb in zip(src or [], dst or [], src_label or [], dst_label or []):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
            label[a], label[b] = la, lb
        for root in sorted(near):
            level = [(root,)]
            for d in range(1, depth + 1):
                level = [(*p, v) for p in level for v in sorted(near[p[-1]]) if v not in p]
                for p in level:
                    yield root, d, ">".join(label[v] for v in p)


def register(spark: SparkSession) -> None:
    spark.udtf.register(NAME, ExpandPaths)
