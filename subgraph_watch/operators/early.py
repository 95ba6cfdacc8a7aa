"""The witness join's own engine: graph by graph, a pair ends with the first pattern vector that nothing covers.

One exchange brings a graph's entries together. Whole stretches of graphs then go through arrays at
once: axis maxima rule vectors out, and the vectors of the pairs still alive are tested in visiting
order, each against the vertices on its least crowded axis only. Nothing is written between the
rounds, and a round looks at nothing of pairs that have ended.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

#: Entries of a stretch; a larger graph is a stretch of its own.
STRETCH = 400_000
TRACE = "wave int, alive long, tested long, compared long, died long"


@dataclass
class Vectors:
    """Pattern vectors and each pattern's vectors in visiting order, as plain values."""

    labels: list[str]
    label: np.ndarray  # of each vector, as a place in ``labels``
    need: list[tuple[np.ndarray, np.ndarray]]  # axes and least counts
    patterns: list[int]
    order: list[list[int]]  # vectors of each pattern
    width: int  # axes + 1

    @staticmethod
    def of(p, peaks: bool) -> Vectors:
        heads = {r["sig_id"]: r for r in p.heads.collect()}
        place = {s: k for k, s in enumerate(sorted(heads))}
        labels = sorted({r["root_label"] for r in heads.values()})
        at = {x: k for k, x in enumerate(labels)}
        need = []
        for s in sorted(heads):
            items = sorted(heads[s]["sig"].items())
            need.append((np.array([a for a, _ in items], np.int64), np.array([c for _, c in items], np.int64)))
        members: dict[int, list[int]] = {}
        for r in p.bridge.orderBy("pattern_id", "visit_order").collect():
            if r["is_peak"] or not peaks:
                members.setdefault(r["pattern_id"], []).append(place[r["sig_id"]])
        top = p.axes.agg(F.max("axis_id")).first()[0] or 0
        return Vectors(labels, np.array([at[heads[s]["root_label"]] for s in sorted(heads)]), need, sorted(members), [members[k] for k in sorted(members)], int(top) + 1)


def reaching(counts: np.ndarray, axes: np.ndarray, least: np.ndarray, known: dict[tuple[int, int], np.ndarray]) -> np.ndarray:
    """Which columns of ``counts`` [axis, column] have at least ``least`` on all ``axes``; vectors share the answers for one axis, in ``known``."""
    out = np.ones(counts.shape[1], bool)
    for a, c in zip(axes.tolist(), least.tolist()):
        if (a, c) not in known:
            known[a, c] = counts[a] >= c
        out &= known[a, c]
    return out


@dataclass
class Stretch:
    """Entries of some graphs, sorted by graph and vertex; ``graph`` and ``vertex`` count from 0. Axis 0 is every vertex's, with count 0."""

    graph: np.ndarray
    vertex: np.ndarray
    label: np.ndarray
    axis: np.ndarray
    count: np.ndarray
    v: Vectors
    gate: bool
    least_crowded: bool
    trace: list[tuple[int, int, int, int, int]] = field(default_factory=list)

    def __post_init__(self) -> None:
        width = self.v.width
        self.graphs = int(self.graph[-1]) + 1
        cell = self.graph * width + self.axis
        order = np.argsort(cell, kind="stable")
        cell = cell[order]
        first = np.flatnonzero(np.diff(cell, prepend=-1))
        self.largest = np.full(self.graphs * width, -1, np.int64)
        self.crowd = np.zeros(self.graphs * width, np.int64)
        self.begin = np.zeros(self.graphs * width, np.int64)
        self.largest[cell[first]] = np.maximum.reduceat(self.count[order], first)
        self.tops = np.ascontiguousarray(self.largest.reshape(self.graphs, width).T)
        self.crowd[cell[first]] = np.diff(first, append=len(cell))
        self.begin[cell[first]] = first
        self.row = order
        key = self.vertex * width + self.axis
        by_key = np.argsort(key, kind="stable")
        self.key, self.value = key[by_key], self.count[by_key]
        self.reach: dict[tuple[int, int], np.ndarray] = {}
        self.known: dict[int, np.ndarray] = {}  # vector -> 1 covered, 0 not, -1 not asked, for each graph
        self.compared = 0

    def possible(self, sig: int) -> np.ndarray:
        """Graphs in which no axis maximum rules the vector out (without the gate: that have all its axes)."""
        axes, least = self.v.need[sig]
        return reaching(self.tops, axes, least if self.gate else np.zeros_like(least), self.reach)

    def covered(self, sig: int, graphs: np.ndarray) -> np.ndarray:
        """Which of ``graphs`` have a vertex that covers the vector; asked once for each graph."""
        known = self.known.setdefault(sig, np.full(self.graphs, -1, np.int8))
        ask = np.unique(graphs[known[graphs] < 0])
        if len(ask):
            axes, least = self.v.need[sig]
            known[ask] = 0
            if not len(axes):
                axes, least = np.zeros(1, np.int64), np.zeros(1, np.int64)
            cells = ask[:, None] * self.v.width + axes[None, :]
            best = self.crowd[cells].argmin(axis=1) if self.least_crowded else np.zeros(len(ask), np.int64)
            cell = cells[np.arange(len(ask)), best]
            size = self.crowd[cell]
            rows = self.row[np.repeat(self.begin[cell] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))]
            self.compared += len(rows)
            rows = rows[(self.label[rows] == self.v.label[sig]) & (self.count[rows] >= np.repeat(least[best], size))]
            for a, c in zip(axes, least):
                at = np.searchsorted(self.key, self.vertex[rows] * self.v.width + a)
                at = np.minimum(at, len(self.key) - 1)
                rows = rows[(self.key[at] == self.vertex[rows] * self.v.width + a) & (self.value[at] >= c)]
            known[self.graph[rows]] = 1
        return known[graphs] == 1

    def pairs(self) -> list[tuple[np.ndarray, int]]:
        """(graphs, pattern) that are left, after rounds of one vector a pair."""
        can = {sig: self.possible(sig) for sig in {s for sigs in self.v.order for s in sigs}}
        alive = [np.flatnonzero(np.logical_and.reduce([can[s] for s in sigs])) for sigs in self.v.order]
        left = sum(map(len, alive))
        self.trace.append((0, self.graphs * len(alive), self.graphs * len(alive), 0, self.graphs * len(alive) - left))
        for wave in range(max(map(len, self.v.order), default=0)):
            self.compared, before, tested = 0, sum(map(len, alive)), 0
            for k, sigs in enumerate(self.v.order):
                if wave < len(sigs) and len(alive[k]):
                    tested += len(alive[k])
                    alive[k] = alive[k][self.covered(sigs[wave], alive[k])]
            self.trace.append((wave + 1, before, tested, self.compared, before - sum(map(len, alive))))
        return [(g, pattern) for g, pattern in zip(alive, self.v.patterns) if len(g)]


def _stretches(batches: Iterator[pa.RecordBatch], n_keys: int, most: int | None = None) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Whole graphs of a sorted task, (rows, number of each row's graph from 0), in stretches of ``most`` rows."""
    most = most or STRETCH
    held: list[pa.RecordBatch] = []
    size = 0

    def numbers(t: pa.Table) -> np.ndarray:
        step = np.zeros(t.num_rows, bool)
        for k in range(n_keys):
            c = t.column(k).combine_chunks()
            c = c if isinstance(c, pa.Array) else c.chunk(0)
            other = pc.fill_null(pc.not_equal(c.slice(1), c.slice(0, len(c) - 1)), False)
            nulls = np.asarray(c.is_null())
            step[1:] |= np.asarray(other) | (nulls[1:] != nulls[:-1])
        return np.cumsum(step)

    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        size += batch.num_rows
        if size >= most:
            t = pa.Table.from_batches(held)
            graph = numbers(t)
            cut = int(np.searchsorted(graph, graph[-1]))
            if cut:
                yield t.slice(0, cut), graph[:cut]
                held, size = t.slice(cut).combine_chunks().to_batches(), t.num_rows - cut
    if held:
        t = pa.Table.from_batches(held)
        yield t, numbers(t)


def _engine(enc: DataFrame, p, keys: Sequence[str], peaks: bool, gate: bool, least_crowded: bool, emit, schema: str, empty: DataFrame | None) -> DataFrame:
    vectors = enc.sparkSession.sparkContext.broadcast(Vectors.of(p, peaks))
    n = len(keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vectors.value
        labels = pa.array(v.labels, pa.string())
        for t, graph in _stretches(batches, n):
            root = t.column(n).to_numpy()
            vertex = np.cumsum(np.concatenate([[False], (np.diff(graph) > 0) | (root[1:] != root[:-1])]))
            label = pc.fill_null(pc.index_in(t.column(n + 1), value_set=labels), -1).to_numpy()
            s = Stretch(graph, vertex, label, t.column(n + 2).to_numpy().astype(np.int64), t.column(n + 3).to_numpy(), v, gate, least_crowded)
            yield from emit(t, s)

    rows = enc.select(*keys, "root", "root_label", "axis_id", "cnt")
    if empty is not None:
        rows = rows.unionByName(empty.select(*keys, "root", "root_label", F.lit(0).cast("int").alias("axis_id"), F.lit(0).cast("long").alias("cnt")))
    return rows.repartition(*keys).sortWithinPartitions(*keys, "root").mapInArrow(run, schema)


def early_stop(enc: DataFrame, p, keys: Sequence[str], peaks: bool = True, gate: bool = True, least_crowded: bool = True, empty: DataFrame | None = None) -> DataFrame:
    """(keys, pattern_id) from encoded entries. ``empty``: all vertices (keys, root, root_label), where patterns have vectors without entries."""
    n = len(keys)

    def emit(t: pa.Table, s: Stretch) -> Iterator[pa.RecordBatch]:
        first = np.searchsorted(s.graph, np.arange(s.graphs))
        for graphs, pattern in s.pairs():
            at = pa.array(first[graphs])
            cols = [t.column(k).take(at).combine_chunks() for k in range(n)]
            yield pa.record_batch([*cols, pa.array(np.full(len(graphs), pattern, np.int64))], names=[*keys, "pattern_id"])

    types = [f"{k} {enc.schema[k].dataType.simpleString()}" for k in keys]
    return _engine(enc, p, keys, peaks, gate, least_crowded, emit, ", ".join([*types, "pattern_id long"]), empty)


def early_stop_trace(enc: DataFrame, p, keys: Sequence[str], peaks: bool = True, gate: bool = True, least_crowded: bool = True) -> DataFrame:
    """(wave, alive, tested, compared, died): pairs before each round, vectors asked, vertices compared, pairs ended. Round 0 is the gate."""

    def emit(t: pa.Table, s: Stretch) -> Iterator[pa.RecordBatch]:
        s.pairs()
        yield pa.record_batch([pa.array([r[0] for r in s.trace], pa.int32()), *[pa.array([r[k] for r in s.trace], pa.int64()) for k in range(1, 5)]], names=["wave", "alive", "tested", "compared", "died"])

    sums = [F.sum(c).alias(c) for c in ("alive", "tested", "compared", "died")]
    return _engine(enc, p, keys, peaks, gate, least_crowded, emit, TRACE, None).groupBy("wave").agg(*sums)
