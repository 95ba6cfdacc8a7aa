"""Very many patterns at once: how many pairs the cover join leaves, over bitmaps with a bit a graph.

Every demand of a pattern's vector (root label, axis, least count) is a bitmap of the graphs whose
vertex meets it, one for each place that a vertex of the label has in its graph. A vector is the
conjunction of its demands in a place, the disjunction over the places; a pattern the conjunction of
its vectors. Equal vectors, and patterns of equal vectors, are worked out once.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .packed import Edges, Graphs, distinct, whole

#: Vectors, or patterns, worked on at a time.
CHUNK = 1024


def _lists(row: np.ndarray, value: np.ndarray, rows: int) -> np.ndarray:
    """A line of values for each row, filled up with -1; ``row`` rises."""
    n = np.bincount(row, minlength=rows)
    out = np.full((rows, int(n.max(initial=0))), -1, np.int32)
    out[row, np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)] = value
    return out


def _all_of(bits: np.ndarray, lists: np.ndarray) -> np.ndarray:
    """The conjunction of the bitmaps of each list; longer lists come first."""
    out = bits[lists[:, 0]]
    for k in range(1, lists.shape[1]):
        n = int((lists[:, k] >= 0).sum())
        if not n:
            break
        out[:n] &= bits[lists[:n, k]]
    return out


@dataclass
class Many:
    """Patterns as arrays; the first five are read as those of ``packed.Wanted``."""

    known: dict[str, int]
    table: np.ndarray
    depth: int
    least: np.ndarray
    width: int
    top: int
    demands: np.ndarray  # (label * width + axis) * top + count, rising
    needs: np.ndarray  # demands of each vector
    root: np.ndarray  # label of each vector, rising; within a label, longer lists come first
    sets: np.ndarray  # vectors of each pattern, longer lists first
    weight: np.ndarray  # patterns that are alike

    @staticmethod
    def of(patterns: pa.Table, depth: int = 3) -> Many:
        """From edges with graph_id."""
        ids, graph = np.unique(patterns.column("graph_id").to_numpy(), return_inverse=True)
        ends = pc.dictionary_encode(pa.concat_arrays([c for n in ("src_label", "dst_label") for c in patterns.column(n).chunks] or [pa.array([], pa.string())]))
        names = ends.dictionary.to_pylist()
        code = pc.fill_null(ends.indices, -1).to_numpy(zero_copy_only=False)
        known = {x: k for k, x in enumerate(names, 1)}
        g = Graphs(Edges(graph, patterns.column("src").to_numpy(), patterns.column("dst").to_numpy(), code[: len(graph)], code[len(graph) :], names), len(ids), known)
        table = np.zeros((depth + 1, len(names) + 1, len(names) + 1), np.int64)
        for d, cols in enumerate(g.paths(depth), 1):
            table[d, g.label[cols[-2]], g.label[cols[-1]]] = 1
        table[table > 0] = np.arange(1, int(table.sum()) + 1)
        width = int(table.max()) + 1
        parts = list(g.entries(table, depth))
        vertex, axis, count = (np.concatenate([p[k] for p in parts]) for k in range(3))
        order = np.lexsort((axis, vertex))
        vertex, axis, count = vertex[order], axis[order], count[order]
        top = int(count.max(initial=0)) + 1
        demand = (g.label[vertex] * width + axis) * top + count
        demands = distinct(demand)
        needs, which = np.unique(_lists(vertex, np.searchsorted(demands, demand), g.n), axis=0, return_inverse=True)
        root = demands[needs[:, 0]] // (width * top) if len(needs) else np.zeros(0, np.int64)
        place = np.lexsort((-(needs >= 0).sum(axis=1), root))
        rank = np.empty(len(place), np.int64)
        rank[place] = np.arange(len(place))
        pair = distinct(g.graph * max(len(needs), 1) + rank[which.reshape(-1)])
        sets, weight = np.unique(_lists(pair // max(len(needs), 1), pair % max(len(needs), 1), len(ids)), axis=0, return_counts=True)
        long = np.argsort(-(sets >= 0).sum(axis=1), kind="stable")
        least = np.zeros((len(names) + 1, width), np.int64)
        cell = demands // top
        first = np.flatnonzero(np.diff(cell, prepend=-1))  # the least count of each label and axis
        least.reshape(-1)[cell[first]] = demands[first] % top
        return Many(known, table, depth, least, width, top, demands, needs[place], root[place], sets[long], weight[long])

    def pairs(self, g: Graphs) -> int:
        """Pairs of a graph and a pattern all of whose vectors vertices of the graph cover. Labels of ``g`` are as in ``known``."""
        if not len(self.sets) or not g.n:
            return 0
        vertex, axis, count = whole(g, self)
        # Graphs of many vertices first, so that later places of a label are short bitmaps.
        place = np.empty(g.graphs, np.int64)
        place[np.argsort(-np.bincount(g.graph, minlength=g.graphs), kind="stable")] = np.arange(g.graphs)
        cell = (g.label[vertex] * self.width + axis) * self.top
        lo = np.searchsorted(self.demands, cell)
        met = np.searchsorted(self.demands, cell + np.minimum(count, self.top - 1), "right") - lo
        of = np.repeat(np.arange(len(vertex)), met)
        demand = np.arange(len(of)) + np.repeat(lo - (np.cumsum(met) - met), met)
        order = np.argsort(demand, kind="stable")
        of, demand = of[order], demand[order]
        bit, label = place[g.graph[vertex[of]]], self.demands[demand] // (self.width * self.top)
        rank = np.zeros(g.n, np.int64)  # place of a vertex among those of its label in its graph
        by = np.lexsort((g.label, g.graph))
        group = g.graph[by] * (len(self.known) + 1) + g.label[by]
        begin = np.flatnonzero(np.diff(group, prepend=-1))
        rank[by] = np.arange(g.n) - np.repeat(begin, np.diff(begin, append=g.n))
        slot = rank[vertex[of]]
        have = np.zeros((len(self.needs), -(-g.graphs // 8)), np.uint8)
        for x in np.unique(label):
            mine = slice(*np.searchsorted(label, (x, x + 1)))
            low, high = np.searchsorted(self.demands, (x * self.width * self.top, (x + 1) * self.width * self.top))
            vectors = slice(*np.searchsorted(self.root, (x, x + 1)))
            for s in range(int(slot[mine].max()) + 1):
                rows = np.flatnonzero(slot[mine] == s) + mine.start
                if not len(rows):
                    continue
                wide = int(bit[rows].max()) // 8 + 1
                flags = np.zeros((high - low, wide * 8), bool)
                flags[demand[rows] - low, bit[rows]] = True
                bits = np.packbits(flags, axis=1)
                for k in range(vectors.start, vectors.stop, CHUNK):
                    some = slice(k, min(k + CHUNK, vectors.stop))
                    need = self.needs[some]
                    have[some, :wide] |= _all_of(bits, np.where(need >= 0, need - low, -1))
        n = 0
        for k in range(0, len(self.sets), CHUNK):
            n += int(np.bitwise_count(_all_of(have, self.sets[k : k + CHUNK])).sum(axis=1, dtype=np.int64) @ self.weight[k : k + CHUNK])
        return n


#: Bytes of the vectors' bitmaps of a stretch.
BITMAPS = 100_000_000


def graphs_at_once(sets: list[Many]) -> int:
    """Graphs whose bitmaps keep within ``BITMAPS``."""
    return max(64, BITMAPS * 8 // max([len(m.needs) for m in sets] + [1]))
