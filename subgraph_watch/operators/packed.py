"""Whole graphs in arrays: what the searches need of a graph, from its packed rows, behind one exchange.

A packed table has few rows a graph (for baskets: the order and its lines), from which the tasks make
the edges themselves. So neither edges nor paths nor signatures are written or shuffled: a task goes
through whole graphs in stretches and returns answers. Every graph is read and every path counted.
A vertex has one label.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from . import early
from .graph import KEYS

#: Packed rows of a stretch; a larger graph is a stretch of its own.
STRETCH = 50_000
#: Walks of the full depth that are followed at a time.
PATHS = 4_000_000.0
#: Walks of a graph from which counting by matrices is thought of.
WALKS = 8_000
#: Buckets of graphs by which packed rows go through their exchange.
BUCKETS = 512
#: Bytes of rows that are put into buckets, or sorted from a bucket, at a time.
BUCKET_BYTES = 32_000_000


@dataclass
class Packed:
    """``rows`` (keys and whatever ``edges`` reads); ``edges``: (rows, number of each row's graph) -> Edges; ``only``: canonical edges of the graphs named by a small frame; ``ids``: keys of all graphs, and maybe of some without edges."""

    rows: DataFrame
    keys: Sequence[str]
    edges: Callable[[pa.Table, np.ndarray], Edges]
    only: Callable[[DataFrame], DataFrame]
    ids: DataFrame


@dataclass
class Edges:
    """Edges of some graphs: graph numbers, ends, labels of the ends as places in ``names``; repeated edges and both directions are allowed."""

    graph: np.ndarray
    src: np.ndarray
    dst: np.ndarray
    src_label: np.ndarray
    dst_label: np.ndarray
    names: list[str]


def distinct(x: np.ndarray) -> np.ndarray:
    """Sorted without repeats."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


class Graphs:
    """Adjacency of some graphs. Vertices are numbered through all graphs in the order of (graph, identifier)."""

    def __init__(self, e: Edges, graphs: int, known: dict[str, int] | None = None) -> None:
        ok = (e.src != e.dst) & (e.src_label >= 0) & (e.dst_label >= 0)
        graph, src, dst = e.graph[ok].astype(np.int64), e.src[ok], e.dst[ok]
        ids = np.concatenate([src, dst])
        low, high = (int(ids.min()), int(ids.max())) if len(ids) else (0, 0)
        if (high - low + 1) * max(graphs, 1) >= 1 << 62:
            values, place = np.unique(ids, return_inverse=True)
            src, dst, low, high = place[: len(src)], place[len(src) :], 0, len(values)
        else:
            values = None
        span = high - low + 1
        a, b = graph * span + (src - low), graph * span + (dst - low)
        keys = distinct(np.concatenate([a, b]))
        u, v = np.searchsorted(keys, a), np.searchsorted(keys, b)
        self.graphs, self.n = graphs, len(keys)
        self.graph = (keys // span).astype(np.int64)
        self.vid = keys % span + low if values is None else values[keys % span]
        # Labels: 0 for those that ``known`` lacks; without ``known``, all have a number of their own.
        self.names = e.names
        self.name = np.zeros(self.n, np.int64)
        self.name[u], self.name[v] = e.src_label[ok], e.dst_label[ok]
        self.use(known)
        pair = distinct(np.minimum(u, v) * max(self.n, 1) + np.maximum(u, v))
        self.src, self.dst = pair // max(self.n, 1), pair % max(self.n, 1)
        both = distinct(np.concatenate([pair, self.dst * self.n + self.src]))
        self.a, self.b = (both // max(self.n, 1)).astype(np.int32), (both % max(self.n, 1)).astype(np.int32)
        self.deg = np.bincount(self.a, minlength=self.n)
        self.begin = np.cumsum(self.deg) - self.deg

    def use(self, known: dict[str, int] | None) -> Graphs:
        code = np.array([known.get(x, 0) if known is not None else k + 1 for k, x in enumerate(self.names)] or [0], np.int64)
        self.label = code[self.name]
        return self

    def walks(self, depth: int) -> np.ndarray:
        """Walks of ``depth`` edges from each vertex."""
        walks = self.deg.astype(float)
        for _ in range(1, depth):
            walks = np.bincount(self.a, walks[self.b], self.n)
        return walks

    def roots(self, depth: int, keep: np.ndarray | None = None) -> list[np.ndarray]:
        """Vertices (of ``keep``) in portions from which about ``PATHS`` walks of ``depth`` edges start; a vertex of more is a portion of its own."""
        at = np.arange(self.n) if keep is None else np.flatnonzero(keep)
        return np.split(at, distinct((np.cumsum(self.walks(depth)[at]) // PATHS).searchsorted(np.arange(1, self.walks(depth)[at].sum() // PATHS + 1))))

    def paths(self, depth: int, roots: np.ndarray | None = None) -> Iterator[list[np.ndarray]]:
        """For each length up to ``depth``: the vertices of all simple paths (that start in ``roots``), column by column."""
        if roots is None:
            cols = [self.a, self.b]
        else:
            n = self.deg[roots]
            at = np.arange(int(n.sum())) + np.repeat(self.begin[roots] - (np.cumsum(n) - n), n)
            cols = [self.a[at], self.b[at]]
        yield cols
        for _ in range(1, depth):
            tail = cols[-1]
            n = self.deg[tail]
            at = np.repeat(np.arange(len(tail)), n)
            new = self.b[np.arange(int(n.sum())) + np.repeat(self.begin[tail] - (np.cumsum(n) - n), n)]
            fresh = np.ones(len(new), bool)
            for c in cols[:-1]:
                fresh &= c[at] != new
            at, new = at[fresh], new[fresh]
            cols = [*[c[at] for c in cols], new]
            yield cols

    def entries(self, table: np.ndarray, depth: int, least: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(vertex, axis, count) of each portion of vertices and depth, by vertex and axis; ``table[depth, label, label]`` is the axis, 0 for none. ``least``: without entries that no vector of the vertex's label can ask for."""
        width = int(table.max()) + 1
        dense = self._dense(depth)
        for x in dense.tolist():
            yield from self._counted(x, table, depth, least)
        keep = ~np.isin(self.graph, dense) if len(dense) else None
        for d, cols in ((d, cols) for roots in self.roots(depth, keep) for d, cols in enumerate(self.paths(depth, roots), 1)):
            axis = table[d, self.label[cols[-2]], self.label[cols[-1]]]
            ok = axis > 0 if least is None else least[self.label[cols[0]], axis] > 0
            key = np.sort(cols[0][ok].astype(np.int64) * width + axis[ok])
            first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.zeros(0, np.int64)
            vertex, axis, count = key[first] // width, key[first] % width, np.diff(first, append=len(key))
            if least is not None:
                ok = count >= least[self.label[vertex], axis]
                vertex, axis, count = vertex[ok], axis[ok], count[ok]
            yield vertex, axis, count

    def _dense(self, depth: int) -> np.ndarray:
        """Graphs with so many walks for their vertices and labels that matrices count their paths sooner."""
        if depth > 3 or not self.n:
            return np.zeros(0, np.int64)
        n = np.bincount(self.graph, minlength=self.graphs).astype(float)
        many = int(self.label.max()) + 1
        labels = np.bincount(distinct(self.graph * many + self.label) // many, minlength=self.graphs)
        walks = np.bincount(self.graph, self.walks(depth), self.graphs)
        return np.flatnonzero((walks > WALKS) & (walks > 2 * n * labels**2) & (walks > n**3 / 100) & (n**2 + n * labels**2 < PATHS))

    def _counted(self, x: int, table: np.ndarray, depth: int, least: np.ndarray | None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """``entries`` of one graph for depths to 3, without its paths: walks by labels, less those that return to a vertex."""
        lo, hi = np.searchsorted(self.graph, (x, x + 1))
        n, label = hi - lo, self.label[lo:hi]
        rows = slice(*np.searchsorted(self.a, (lo, hi)))
        near = np.zeros((n, n))
        near[self.a[rows] - lo, self.b[rows] - lo] = 1
        own = distinct(label[label > 0])
        is_ = (label[:, None] == own[None, :]).astype(float)
        deg = near @ is_  # neighbours of each label
        step = (is_[:, :, None] * deg[:, None, :]).reshape(n, -1)
        counts = [step.reshape(n, len(own), len(own))]
        if depth > 1:
            counts.append((near @ step).reshape(n, len(own), len(own)) - deg[:, :, None] * is_[:, None, :])
        if depth > 2:
            two = near @ near
            np.fill_diagonal(two, 0)
            counts.append((two @ step).reshape(n, len(own), len(own)) - counts[1].transpose(0, 2, 1) - ((two * near) @ is_)[:, :, None] * is_[:, None, :])
        for d, c in enumerate(counts, 1):
            axes = table[d, own[:, None], own[None, :]]
            ask = np.broadcast_to(1, (n, *axes.shape)) if least is None else least[label[:, None, None], axes[None]]
            v, i, j = np.nonzero((c >= ask) & (ask > 0) & (c > 0) & (axes > 0))
            vertex, axis = v + lo, axes[i, j]
            order = np.lexsort((axis, vertex))
            yield vertex[order], axis[order], np.rint(c[v, i, j][order]).astype(np.int64)

    def edges_of(self, graphs: np.ndarray) -> dict[int, list[tuple]]:
        """(identifier, identifier, label, label) of the edges of each of ``graphs``; labels need to be known."""
        at = self.graph[self.src]
        lo, hi = np.searchsorted(at, graphs), np.searchsorted(at, graphs, "right")
        own = lambda x, k: x[lo[k] : hi[k]]
        return {int(g): list(zip(self.vid[own(self.src, k)].tolist(), self.vid[own(self.dst, k)].tolist(), self.label[own(self.src, k)].tolist(), self.label[own(self.dst, k)].tolist())) for k, g in enumerate(graphs)}


@dataclass
class Wanted:
    """Patterns as plain values: ``table[depth, label, label]`` gives the axis, ``least[label, axis]`` the least count that a vector of the root label asks for (0: none asks)."""

    v: early.Vectors
    known: dict[str, int]
    table: np.ndarray
    depth: int
    root: np.ndarray  # label of each vector, as in ``known``
    all: list[list[int]]  # vectors of each pattern, peaks or not
    least: np.ndarray

    @staticmethod
    def of(patterns: DataFrame, peaks: bool = True, depth: int = 3) -> Wanted:
        """From pattern-sized edges with graph_id. Equal vectors of one root label are one; the order of visits is peaks, then totals, axes, vertices."""
        rows = patterns.select("graph_id", "src", "dst", "src_label", "dst_label").collect()
        ids = sorted({r[0] for r in rows})
        at = {x: k for k, x in enumerate(ids)}
        names = sorted({x for r in rows for x in r[3:5]})
        known = {x: k for k, x in enumerate(names, 1)}
        col = lambda f: np.array([f(r) for r in rows], np.int64)
        g = Graphs(Edges(col(lambda r: at[r[0]]), col(lambda r: r[1]), col(lambda r: r[2]), col(lambda r: known[r[3]] - 1), col(lambda r: known[r[4]] - 1), names), len(ids), known)
        table = np.zeros((depth + 1, len(names) + 1, len(names) + 1), np.int64)
        for d, cols in enumerate(g.paths(depth), 1):
            table[d, g.label[cols[-2]], g.label[cols[-1]]] = 1
        table[table > 0] = np.arange(1, int(table.sum()) + 1)
        width = int(table.max()) + 1
        vectors: list[dict[int, int]] = [{} for _ in range(g.n)]
        for vertex, axis, count in g.entries(table, depth):
            for x, a, c in zip(vertex.tolist(), axis.tolist(), count.tolist()):
                vectors[x][a] = c
        number: dict[tuple, int] = {}
        members: list[dict[int, int]] = [{} for _ in ids]  # vector -> its first vertex
        for x, have in enumerate(vectors):
            key = (int(g.label[x]), *sorted(have.items()))
            members[g.graph[x]].setdefault(number.setdefault(key, len(number)), x)
        keys = list(number)
        sets = [dict(k[1:]) for k in keys]
        covers = lambda o, s: keys[o][0] == keys[s][0] and all(sets[o].get(a, 0) >= c for a, c in sets[s].items())
        order, every = [], []
        for own in members:
            beaten = {s for s in own if any(o != s and covers(o, s) for o in own)}
            visit = sorted(own, key=lambda s: (s in beaten, -sum(sets[s].values()), -len(sets[s]), own[s]))
            every.append(visit)
            order.append([s for s in visit if s not in beaten or not peaks])
        least = np.zeros((len(names) + 1, width), np.int64)
        for k in keys:
            for a, c in k[1:]:
                least[k[0], a] = min(least[k[0], a] or c, c)
        labels = sorted({names[k[0] - 1] for k in keys})
        need = [(np.array([a for a, _ in k[1:]], np.int64), np.array([c for _, c in k[1:]], np.int64)) for k in keys]
        v = early.Vectors(labels, np.array([labels.index(names[k[0] - 1]) for k in keys], np.int64), need, ids, order, width)
        return Wanted(v, known, table, depth, np.array([k[0] for k in keys], np.int64), every, least)


def answer(have: np.ndarray, w: Wanted, order: list[list[int]]) -> list[tuple[np.ndarray, int]]:
    """(graphs, pattern) from ``have`` [vector, graph]."""
    out = [(np.flatnonzero(have[sigs].all(axis=0)), p) for sigs, p in zip(order, w.v.patterns)]
    return [x for x in out if len(x[0])]


def _of_label(g: Graphs, label: int) -> tuple[np.ndarray, np.ndarray]:
    """The vertices of a label, and each vertex's place among them."""
    mine = np.flatnonzero(g.label == label)
    place = np.full(g.n, -1, np.int64)
    place[mine] = np.arange(len(mine))
    return mine, place


def by_cover(g: Graphs, e: tuple[np.ndarray, np.ndarray, np.ndarray], w: Wanted, peaks: bool = False, gate: bool = False) -> list[tuple[np.ndarray, int]]:
    """Cover join: a counter for every vertex and vector of one root label, raised axis by axis; an axis is in rising order of the counts."""
    vertex, axis, count = e
    have = np.zeros((len(w.v.need), g.graphs), bool)
    if gate:
        largest = np.zeros(w.v.width * g.graphs, np.int64)
        np.maximum.at(largest, axis * g.graphs + g.graph[vertex], count)
        largest, reach = largest.reshape(w.v.width, g.graphs), {}
        open_ = np.array([early.reaching(largest, a, c, reach) for a, c in w.v.need]).reshape(len(w.v.need), g.graphs)
    top = int(count.max()) + 1 if len(count) else 1
    rows = np.argsort((g.label[vertex] * w.v.width + axis) * top + count)
    vertex, cell, count = vertex[rows], (g.label[vertex] * w.v.width + axis)[rows], count[rows]
    for label in np.unique(w.root):
        mine, place = _of_label(g, label)
        where = place[vertex[slice(*np.searchsorted(cell, (label * w.v.width, (label + 1) * w.v.width)))]]
        base = np.searchsorted(cell, label * w.v.width)
        sigs = np.flatnonzero(w.root == label)
        hits = np.zeros((len(sigs), len(mine)), np.int16)
        for k, s in enumerate(sigs):
            for a, c in zip(*w.v.need[s]):
                lo, hi = np.searchsorted(cell, (label * w.v.width + a, label * w.v.width + a + 1))
                hits[k, where[lo - base + np.searchsorted(count[lo:hi], c) : hi - base]] += 1
            have[s, g.graph[mine[hits[k] == len(w.v.need[s][0])]]] = True
    if gate:
        have &= open_
    return answer(have, w, w.v.order if peaks else w.all)


def by_dense_cover(g: Graphs, e: tuple[np.ndarray, np.ndarray, np.ndarray], w: Wanted) -> list[tuple[np.ndarray, int]]:
    """Cover join with a counter for every vertex and vector over all axes, zeros too."""
    vertex, axis, count = e
    have = np.zeros((len(w.v.need), g.graphs), bool)
    for label in np.unique(w.root):
        mine, place = _of_label(g, label)
        sigs = np.flatnonzero(w.root == label)
        need = np.zeros((w.v.width, len(sigs)), np.int64)
        for k, s in enumerate(sigs):
            need[w.v.need[s][0], k] = w.v.need[s][1]
        rows = np.flatnonzero(place[vertex] >= 0)
        rows = rows[np.argsort(axis[rows], kind="stable")]
        begin = np.searchsorted(axis[rows], np.arange(w.v.width + 1))
        hits = np.zeros((len(sigs), len(mine)), np.int32)
        for a in range(1, w.v.width):
            own = np.zeros(len(mine), np.int64)
            at = rows[begin[a] : begin[a + 1]]
            own[place[vertex[at]]] = count[at]
            hits += need[a][:, None] <= own[None, :]
        for k, s in enumerate(sigs):
            have[s, g.graph[mine[hits[k] == w.v.width - 1]]] = True
    return answer(have, w, w.all)


def by_pairs(g: Graphs, e: tuple[np.ndarray, np.ndarray, np.ndarray], w: Wanted) -> list[tuple[np.ndarray, int]]:
    """Pairwise join: every pattern vector against every vertex of its root label."""
    vertex, axis, count = e
    have = np.zeros((len(w.v.need), g.graphs), bool)
    for label in np.unique(w.root):
        mine, place = _of_label(g, label)
        rows = place[vertex] >= 0
        own = np.zeros((w.v.width, len(mine)), np.int32)
        own[axis[rows], place[vertex[rows]]] = count[rows]
        reach: dict[tuple[int, int], np.ndarray] = {}
        for s in np.flatnonzero(w.root == label):
            have[s, g.graph[mine[early.reaching(own, *w.v.need[s], reach)]]] = True
    return answer(have, w, w.all)


def by_witness(g: Graphs, e: tuple[np.ndarray, np.ndarray, np.ndarray], w: Wanted) -> list[tuple[np.ndarray, int]]:
    """Witness join, on the early-stop engine."""
    vertex, axis, count = e
    if not len(vertex):
        return []
    at = np.unique(g.graph[vertex])  # graphs with entries, which the engine counts from 0
    label = np.full(len(w.known) + 1, -1, np.int64)
    label[w.root] = w.v.label
    s = early.Stretch(np.searchsorted(at, g.graph[vertex]), vertex, label[g.label[vertex]], axis, count, w.v, True, True)
    return [(at[graphs], p) for graphs, p in s.pairs()]


JOINS = {"pairwise": by_pairs, "cover": by_cover, "cover_dense": by_dense_cover, "cover_peaks_gate": lambda g, e, w: by_cover(g, e, w, True, True), "witness": by_witness}


def whole(g: Graphs, w: Wanted | Many) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The entries of all depths, by vertex."""
    parts = list(g.entries(w.table, w.depth, w.least))
    vertex, axis, count = (np.concatenate([p[k] for p in parts]) for k in range(3))
    order = np.argsort(vertex, kind="stable")
    return vertex[order], axis[order], count[order]


class Features:
    """Label paths and fragments of 3 edges of the patterns, for the two index baselines."""

    def __init__(self, patterns: DataFrame, most: int = 4) -> None:
        rows = patterns.select("graph_id", "src", "dst", "src_label", "dst_label").collect()
        ids, names = sorted({r[0] for r in rows}), sorted({x for r in rows for x in r[3:5]})
        self.known = {x: k for k, x in enumerate(names, 1)}
        self.base, self.most = len(names) + 1, most
        if self.base ** (most + 1) >= 1 << 63:
            raise ValueError("too many labels for path codes")
        col = lambda f: np.array([f(r) for r in rows], np.int64)
        g = Graphs(Edges(col(lambda r: ids.index(r[0])), col(lambda r: r[1]), col(lambda r: r[2]), col(lambda r: self.known[r[3]] - 1), col(lambda r: self.known[r[4]] - 1), names), len(ids), self.known)
        self.codes = distinct(np.concatenate([self._codes(cols, g)[0] for cols in g.paths(most)]))
        self.short = self.codes < self.base**4  # paths of up to 3 edges
        self.paths = self.counts(g)
        tri = self._triangles(g)[0]
        self.tri_codes = distinct(tri)
        self.tri = self.has_triangles(g)
        self.star: list[set[tuple]] = [set() for _ in ids]
        for x in range(g.n):
            near = g.label[g.b[g.begin[x] : g.begin[x] + g.deg[x]]].tolist()
            self.star[g.graph[x]] |= {(int(g.label[x]), *sorted(three)) for three in combinations(near, 3)}

    def _codes(self, cols: list[np.ndarray], g: Graphs) -> tuple[np.ndarray, np.ndarray]:
        """(code, graph) of the paths all of whose labels patterns have."""
        code, ok = np.zeros(len(cols[0]), np.int64), np.ones(len(cols[0]), bool)
        for c in cols:
            ok &= g.label[c] > 0
            code = code * self.base + g.label[c]
        return code[ok], g.graph[cols[0][ok]]

    def _of(self, codes: np.ndarray, code: np.ndarray, graph: np.ndarray, graphs: int) -> np.ndarray:
        if not len(codes):
            return np.zeros((graphs, 0), np.int64)
        at = np.minimum(np.searchsorted(codes, code), len(codes) - 1)
        ok = codes[at] == code
        return np.bincount(graph[ok] * len(codes) + at[ok], minlength=graphs * len(codes)).reshape(graphs, len(codes))

    def counts(self, g: Graphs) -> np.ndarray:
        """[graph, path]: how often each of the patterns' label paths occurs."""
        return sum((self._of(self.codes, *self._codes(cols, g), g.graphs) for roots in g.roots(self.most) for cols in g.paths(self.most, roots)), np.zeros((g.graphs, len(self.codes)), np.int64))

    def _triangles(self, g: Graphs) -> tuple[np.ndarray, np.ndarray]:
        *_, (a, b, c) = g.paths(2)
        ok = (a < b) & (b < c)
        a, b, c = a[ok].astype(np.int64), b[ok], c[ok]
        both = g.a.astype(np.int64) * g.n + g.b
        at = np.minimum(np.searchsorted(both, a * g.n + c), max(len(both) - 1, 0))
        ok = both[at] == a * g.n + c if len(both) else np.zeros(0, bool)
        labels = np.sort(np.stack([g.label[a[ok]], g.label[b[ok]], g.label[c[ok]]]), axis=0)
        return (labels[0] * self.base + labels[1]) * self.base + labels[2], g.graph[a[ok]]

    def has_triangles(self, g: Graphs) -> np.ndarray:
        return self._of(self.tri_codes, *self._triangles(g), g.graphs) > 0

    def answers(self, g: Graphs) -> dict[str, int]:
        """Candidates of each baseline."""
        n = self.counts(g)
        tri = self.has_triangles(g)
        near = np.bincount(g.a.astype(np.int64) * self.base + g.label[g.b], minlength=g.n * self.base).reshape(g.n, self.base)
        starred = {}
        for star in set().union(*self.star):
            mine = np.flatnonzero(g.label == star[0])
            for x in set(star[1:]):
                mine = mine[near[mine, x] >= star[1:].count(x)]
            starred[star] = np.zeros(g.graphs, bool)
            starred[star][g.graph[mine]] = True
        out = {"path_index": 0, "path_index_counts": 0, "fragments3": 0}
        for k, need in enumerate(self.paths):
            own = need > 0
            out["path_index"] += int((n[:, own] > 0).all(axis=1).sum())
            out["path_index_counts"] += int((n[:, own] >= need[own]).all(axis=1).sum())
            keep = (n[:, own & self.short] > 0).all(axis=1) & tri[:, self.tri[k]].all(axis=1)
            for star in self.star[k]:
                keep &= starred[star]
            out["fragments3"] += int(keep.sum())
        return out


def _hashed(t: pa.RecordBatch | pa.Table, n_keys: int) -> np.ndarray:
    """A hash of each row's keys, which are integers."""
    h = np.zeros(t.num_rows, np.uint64)
    for k in range(n_keys):
        x = np.asarray(pc.fill_null(t.column(k), 0))
        h = (h ^ x.astype(np.int64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return h


def _bundles(batches: Iterator[pa.RecordBatch], n_keys: int) -> Iterator[pa.RecordBatch]:
    """(bucket, size, bundle): the rows of each bucket in compressed columns, so that an exchange writes a fraction of the rows."""
    held: list[pa.RecordBatch] = []
    size = 0

    def bundles() -> pa.RecordBatch:
        rows = pa.Table.from_batches(held)
        bucket = (_hashed(rows, n_keys) % np.uint64(BUCKETS)).astype(np.uint16)
        order = np.argsort(bucket, kind="stable")
        (rows,) = rows.take(pa.array(order)).combine_chunks().to_batches()
        bucket = bucket[order]
        first = np.flatnonzero(np.diff(bucket.astype(np.int32), prepend=-1))
        raw = [rows.slice(lo, hi - lo).serialize() for lo, hi in zip(first, [*first[1:], len(bucket)])]
        return pa.record_batch([pa.array(bucket[first].astype(np.int32)), pa.array([x.size for x in raw], pa.int64()), pa.array([pa.compress(x, "zstd", asbytes=True) for x in raw], pa.binary())], names=["bucket", "size", "bundle"])

    for batch in batches:
        if batch.num_rows:
            held.append(batch)
            size += batch.nbytes
        if size >= BUCKET_BYTES:
            yield bundles()
            held, size = [], 0
    if held:
        yield bundles()


def _unbundled(batches: Iterator[pa.RecordBatch], schema: pa.Schema, n_keys: int, least: int) -> Iterator[pa.RecordBatch]:
    """The rows of whole buckets, sorted by their keys; a large bucket goes in parts of its graphs."""

    def ordered(t: pa.Table) -> Iterator[pa.RecordBatch]:
        keys = [x for k in range(n_keys) for x in (pc.is_null(t.column(k)).to_numpy(), pc.fill_null(t.column(k), 0).to_numpy())]
        yield from t.take(pa.array(np.lexsort(keys[::-1]))).combine_chunks().to_batches(max_chunksize=10_000)

    def rows(bundles: list[tuple[int, bytes]], part: int = 0, parts: int = 1) -> pa.Table:
        tables = (pa.ipc.read_record_batch(pa.decompress(x, size, "zstd"), schema) for size, x in bundles)
        return pa.Table.from_batches([t if parts == 1 else t.filter(pa.array(_hashed(t, n_keys) // np.uint64(BUCKETS) % np.uint64(parts) == part)) for t in tables], schema)

    def buckets() -> Iterator[list[tuple[int, bytes]]]:
        last, own = None, []
        for batch in batches:
            for bucket, size, x in zip(*(batch.column(k).to_pylist() for k in range(3))):
                if bucket != last and own:
                    yield own
                    own = []
                last = bucket
                own.append((size, x))
        if own:
            yield own

    held: list[pa.Table] = []
    for own in buckets():
        parts = -(-sum(size for size, _ in own) // BUCKET_BYTES)
        if parts > 1:
            for part in range(parts):
                yield from ordered(rows(own, part, parts))
            continue
        held.append(rows(own))
        if sum(t.num_rows for t in held) >= least:
            yield from ordered(pa.concat_tables(held))
            held = []
    if held:
        yield from ordered(pa.concat_tables(held))


def over(p: Packed, emit: Callable[[pa.Table, np.ndarray, Graphs], Iterator[pa.RecordBatch]], schema: str, known: Callable[[], dict[str, int]] | None = None, stretch: int = STRETCH) -> DataFrame:
    """``emit`` (rows, first row of each graph, Graphs) over all graphs, in whole stretches of ``stretch`` rows."""
    keys, make = list(p.keys), p.edges
    rows = p.rows.select(*keys, *[c for c in p.rows.columns if c not in keys])
    form = rows.limit(0).toArrow().schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        labels = known() if known else None
        for t, graph in early._stretches(_unbundled(batches, form, len(keys), stretch), len(keys), stretch):
            graphs = int(graph[-1]) + 1
            yield from emit(t, np.searchsorted(graph, np.arange(graphs)), Graphs(make(t, graph), graphs, labels))

    bundles = rows.mapInArrow(lambda batches: _bundles(batches, len(keys)), "bucket int, size long, bundle binary")
    # A bundle is small for the work in it: the number is named, so that the tasks aren't made fewer by bytes.
    return bundles.repartition(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), "bucket").sortWithinPartitions("bucket").mapInArrow(run, schema)


def _keyed(t: pa.Table, at: np.ndarray, n_keys: int) -> list[pa.Array]:
    return [t.column(k).take(pa.array(at)).combine_chunks() for k in range(n_keys)]


def key_types(p: Packed) -> list[str]:
    return [f"{k} {p.rows.schema[k].dataType.simpleString()}" for k in p.keys]


def search(p: Packed, patterns: DataFrame, method: str = "cover", check: Callable | None = None) -> DataFrame:
    """(keys, pattern_id) by the named join of graphs with pattern-sized edges. ``check`` (Graphs, pairs, Wanted) -> pairs looks at the candidates again."""
    names = list(p.keys)
    shared = p.rows.sparkSession.sparkContext.broadcast(Wanted.of(patterns, method in ("witness", "cover_peaks_gate")))

    def emit(t: pa.Table, first: np.ndarray, g: Graphs) -> Iterator[pa.RecordBatch]:
        w = shared.value
        found = JOINS[method](g, whole(g, w), w)
        for graphs, pattern in check(g, found, w) if check else found:
            yield pa.record_batch([*_keyed(t, first[graphs], len(names)), pa.array(np.full(len(graphs), pattern, np.int64))], names=[*names, "pattern_id"])

    return over(p, emit, ", ".join([*key_types(p), "pattern_id long"]), lambda: shared.value.known)


def tally(p: Packed, wanted: dict[object, Wanted | Many], features: Features | None = None, name: str = "tag", kind: str = "int") -> DataFrame:
    """(name, candidates): candidates of the cover join for each set of patterns, and of each baseline of ``features``, in one pass."""
    from .many import Many, graphs_at_once

    tags = [*wanted, *(["path_index", "path_index_counts", "fragments3"] if features else [])]
    shared = p.rows.sparkSession.sparkContext.broadcast((wanted, features))

    def emit(t: pa.Table, first: np.ndarray, g: Graphs) -> Iterator[pa.RecordBatch]:
        sets, more = shared.value
        n = {}
        for tag, w in sets.items():
            g.use(w.known)
            n[tag] = w.pairs(g) if isinstance(w, Many) else sum(len(graphs) for graphs, _ in by_cover(g, whole(g, w), w))
        n |= more.answers(g.use(more.known)) if more else {}
        yield pa.record_batch([pa.array(list(n), pa.string() if kind == "string" else pa.int32()), pa.array(list(n.values()), pa.int64())], names=[name, "n"])

    many = [w for w in wanted.values() if isinstance(w, Many)]
    found = over(p, emit, f"{name} {kind}, n long", stretch=min(4 * STRETCH, graphs_at_once(many)) if many else STRETCH).groupBy(name).agg(F.sum("n").alias("n"))
    every = p.rows.sparkSession.createDataFrame([(x,) for x in tags], f"{name} {kind}").coalesce(1)
    return every.join(F.broadcast(found), name, "left").select(name, F.coalesce("n", F.lit(0)).alias("candidates"))


def join_work(sets: dict[float, tuple[Packed, Wanted]], name: str) -> DataFrame:
    """(name, n_edges, candidates, cover_work, witness_probes) of each set; all read the same rows, in one pass."""
    base = next(iter(sets.values()))[0]
    shared = base.rows.sparkSession.sparkContext.broadcast({tag: (p.edges, w) for tag, (p, w) in sets.items()})
    fields = ["n_edges", "candidates", "cover_work", "witness_probes"]
    schema = ", ".join([f"{name} double", *[f"{c} long" for c in fields]])

    def emit(t: pa.Table, first: np.ndarray, none: Graphs) -> Iterator[pa.RecordBatch]:
        graph = np.repeat(np.arange(len(first)), np.diff(first, append=t.num_rows))
        out = []
        for tag, (edges, w) in shared.value.items():
            g = Graphs(edges(t, graph), len(first), w.known)
            parts = [*g.entries(w.table, w.depth), *[(np.zeros(0, np.int64),) * 3]]
            vertex, axis, count = (np.concatenate([p[k] for p in parts]) for k in range(3))
            width, top = w.v.width, int(count.max(initial=0)) + 1
            key = np.sort((g.label[vertex] * width + axis) * top + count)
            largest = np.zeros(len(first) * width, np.int64)
            np.maximum.at(largest, g.graph[vertex] * width + axis, count)
            largest = largest.reshape(len(first), width)
            work = probes = 0
            for label, (axes, least) in zip(w.root.tolist(), w.v.need):
                cell = (label * width + axes) * top
                work += int((np.searchsorted(key, cell + top) - np.searchsorted(key, cell + np.minimum(least, top))).sum())
                probes += int((largest[:, axes] >= least).all(axis=1).sum())
            out.append((tag, len(g.src), sum(len(x) for x, _ in by_cover(g, (vertex, axis, count), w)), work, probes))
        yield pa.record_batch([pa.array([float(r[0]) for r in out]), *[pa.array([r[k] for r in out], pa.int64()) for k in range(1, 5)]], names=[name, *fields])

    empty = np.zeros(0, np.int64)
    bare = Packed(base.rows, base.keys, lambda t, graph: Edges(*[empty] * 5, []), base.only, base.ids)
    found = over(bare, emit, schema).groupBy(name).agg(*[F.sum(c).alias(c) for c in fields])
    every = base.rows.sparkSession.createDataFrame([(float(x),) for x in sets], f"{name} double").coalesce(1)
    return every.join(F.broadcast(found), name, "left").select(name, *[F.coalesce(c, F.lit(0)).alias(c) for c in fields])


def contained(patterns: DataFrame) -> Callable:
    """A check for ``search``: the graph really has the pattern."""
    from .exact import contains, pattern_edges

    edges = pattern_edges(patterns)

    def check(g: Graphs, found: list[tuple[np.ndarray, int]], w: Wanted) -> Iterator[tuple[np.ndarray, int]]:
        own = g.edges_of(np.unique(np.concatenate([graphs for graphs, _ in found]))) if found else {}
        for graphs, pattern in found:
            form = [(a, b, w.known[la], w.known[lb]) for a, b, la, lb in edges[pattern]]
            yield graphs[[contains(form, own[x]) for x in graphs.tolist()]], pattern

    return check


def trees_embed(patterns: DataFrame, depth: int = 3) -> Callable:
    """A check for ``search``: every tree of the pattern embeds in some tree of the graph. Equal trees are compared once."""
    from .exact import pattern_edges
    from .filters import embeds

    edges = pattern_edges(patterns)

    def trees(own: list[tuple]) -> set:
        near, label = {}, {}
        for a, b, la, lb in own:
            near.setdefault(a, []).append(b)
            near.setdefault(b, []).append(a)
            label[a], label[b] = la, lb

        def grow(path: tuple) -> tuple:
            return label[path[-1]], tuple(sorted(grow((*path, x)) for x in near[path[-1]] if x not in path)) if len(path) <= depth else ()

        return {grow((x,)) for x in label}

    def check(g: Graphs, found: list[tuple[np.ndarray, int]], w: Wanted) -> Iterator[tuple[np.ndarray, int]]:
        own = {x: trees(es) for x, es in g.edges_of(np.unique(np.concatenate([graphs for graphs, _ in found]))).items()} if found else {}
        memo: dict[tuple, bool] = {}

        def fits(small: tuple, large: tuple) -> bool:
            if small[0] != large[0]:
                return False
            if (small, large) not in memo:
                memo[small, large] = embeds(small, large)
            return memo[small, large]

        for graphs, pattern in found:
            form = trees([(a, b, w.known[la], w.known[lb]) for a, b, la, lb in edges[pattern]])
            yield graphs[[all(any(fits(q, t) for t in own[x]) for q in form) for x in graphs.tolist()]], pattern

    return check


def axes(p: Packed, depth: int = 3) -> DataFrame:
    """(depth, lab1, lab2): the axes that some vertex has."""

    def emit(t: pa.Table, first: np.ndarray, g: Graphs) -> Iterator[pa.RecordBatch]:
        many = len(g.names) + 1
        for d, cols in enumerate(g.paths(depth), 1):
            pair = distinct(g.label[cols[-2]] * many + g.label[cols[-1]])
            name = lambda x: pa.array([g.names[k - 1] for k in x.tolist()], pa.string())
            yield pa.record_batch([pa.array(np.full(len(pair), d, np.int32)), name(pair // many), name(pair % many)], names=["depth", "lab1", "lab2"])

    return over(p, emit, "depth int, lab1 string, lab2 string").distinct()
