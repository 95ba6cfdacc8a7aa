"""The front for users: one object for a set of patterns, with static, per-tick, all-time and SQL forms."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame

from ..functions.covers import register
from ..operators.joins import METHODS, Patterns, axis_stats, fit, prepare
from ..operators.maintain import watch_all
from ..operators.stream import intervals, snapshot
from ..operators.signature import to_map
from ..session import settle
from .planner import choose, facts, signatures


class Watch:
    """Patterns (edges with graph_id) watched against graphs and graph streams."""

    def __init__(self, patterns: DataFrame, depth: int = 3, method: str | None = None, vertices: DataFrame | None = None, order: str = "demand") -> None:
        self.depth, self.method = depth, method
        self.prepared: Patterns = prepare(signatures(patterns, depth), vertices, order)

    def search(self, edges: DataFrame, keys: Sequence[str] = ("graph_id",)) -> DataFrame:
        """(keys, pattern_id): candidate pairs of a graph database, or of snapshots with keys (stream_id, t)."""
        choice = choose(facts(edges, keys), self.depth) if self.method is None else None
        how = choice.projection if choice else "paths"
        return METHODS[self.method or choice.join](signatures(edges, self.depth, keys, how), self.prepared, keys)

    def at(self, changes: DataFrame, t: int) -> DataFrame:
        """Candidate pairs of every stream after tick ``t`` of a change log."""
        return self.search(snapshot(changes, t), ("stream_id",))

    def always(self, changes: DataFrame) -> DataFrame:
        """(stream_id, pattern_id, valid_from, valid_to) over the whole change log."""
        return watch_all(intervals(changes), self.prepared, self.depth)

    def sql(self, edges: DataFrame, query: str, keys: Sequence[str] = ("graph_id",)) -> DataFrame:
        """Run SQL over the views ``stream_sig``, ``pattern_sig``, ``pattern_bridge``, ``axis_stats`` and ``candidates``; ``sig_covers`` is known.

        ``peaks`` and the like are a WHERE on ``pattern_bridge``.
        """
        spark = edges.sparkSession
        register(spark)
        enc = settle(fit(signatures(edges, self.depth, keys), self.prepared, keys))
        views = {"stream_sig": to_map(enc, keys), "pattern_sig": self.prepared.heads, "pattern_bridge": self.prepared.bridge, "axis_stats": axis_stats(enc, keys), "candidates": self.search(edges, keys)}
        for name, df in views.items():
            df.createOrReplaceTempView(name)
        return spark.sql(query)
