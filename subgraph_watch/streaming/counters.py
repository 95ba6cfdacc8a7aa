"""The counters of the cover join and the statistics of the witness join, kept up for one changing stream.

A vertex has a place on each list of pattern values (one list an axis and root label, in rising
order): how many of them it reaches. When the vertex moves, only the values between its old and its
new place are met; they move its hits, those the number of vertices that cover a pattern vector, and
those the number of covered vectors of a pattern. A list also knows how many vertices stand at each
place, so its maximum and its size follow from a few numbers.
"""

from __future__ import annotations

from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterable, MutableMapping

from ..operators.joins import Patterns

METHODS = ("cover", "witness")


class Rules:
    """The prepared patterns as plain values: pattern-sized, so they travel with the task."""

    def __init__(self, p: Patterns) -> None:
        axis = {r["axis_id"]: f"{r['depth']}|{r['lab1']}|{r['lab2']}" for r in p.axes.collect()}
        heads = {r["sig_id"]: (r["root_label"], {axis[a]: int(c) for a, c in r["sig"].items()}) for r in p.heads.collect()}
        values: dict[tuple[str, str], list[tuple[int, int]]] = defaultdict(list)
        for sig, (label, need) in heads.items():
            for a, c in need.items():
                values[label, a].append((c, sig))
        names = sorted(values)
        self.lists = [sorted(values[n]) for n in names]
        self.counts = [[c for c, _ in rows] for rows in self.lists]
        #: root label -> axis -> list
        self.of: dict[str, dict[str, int]] = defaultdict(dict)
        for k, (label, a) in enumerate(names):
            self.of[label][a] = k
        self.nnz = {sig: len(need) for sig, (_, need) in heads.items()}
        #: vector -> [(list, least place that reaches its value)]
        self.need = {sig: [(self.of[label][a], bisect_right(self.counts[self.of[label][a]], c - 1) + 1) for a, c in need.items()] for sig, (label, need) in heads.items()}
        #: label -> vectors that any vertex of the label covers
        self.free: dict[str, list[int]] = defaultdict(list)
        for sig, (label, need) in heads.items():
            if not need:
                self.free[label].append(sig)
        self.patterns: dict[int, list[int]] = defaultdict(list)
        self.peaks: dict[int, list[int]] = defaultdict(list)
        self.users: dict[int, list[int]] = defaultdict(list)
        for r in p.bridge.orderBy("pattern_id", "visit_order").collect():
            pid, sig = int(r["pattern_id"]), r["sig_id"]
            self.patterns[pid].append(sig)
            self.users[sig].append(pid)
            if r["is_peak"]:
                self.peaks[pid].append(sig)
        self.free_label = {sig: label for label, sigs in self.free.items() for sig in sigs}
        #: list -> patterns with a peak that asks for it
        self.askers: dict[int, set[int]] = defaultdict(set)
        for pid, sigs in self.peaks.items():
            for sig in sigs:
                for k, _ in self.need[sig]:
                    self.askers[k].add(pid)

    def places(self, label: str, sig: dict[str, int]) -> dict[int, int]:
        """List -> place of a vertex with the signature ``sig``; places at 0 are left out."""
        mine = self.of.get(label, {})
        out = {mine[a]: bisect_right(self.counts[mine[a]], c) for a, c in sig.items() if a in mine}
        return {k: n for k, n in out.items() if n}


class Store:
    """The maps that the counters live in; those of a state store have the same methods.

    ``vertices``: vertex -> [label, neighbours with labels, places, hits]; ``coverers``: vector -> covering vertices;
    ``covered``: pattern -> covered vectors; ``lists``: list -> [vertices at each place, the vertices];
    ``labels``: label -> vertices.
    """

    def __init__(self, vertices: MutableMapping | None = None, coverers: MutableMapping | None = None, covered: MutableMapping | None = None, lists: MutableMapping | None = None, labels: MutableMapping | None = None) -> None:
        self.vertices = {} if vertices is None else vertices
        self.coverers = {} if coverers is None else coverers
        self.covered = {} if covered is None else covered
        self.lists = {} if lists is None else lists
        self.labels = {} if labels is None else labels


class Stream:
    """One stream's graph with the counters of ``method``; everything lives in ``store``."""

    def __init__(self, rules: Rules, depth: int, store: Store | None = None, method: str = "cover", found: Iterable[int] = ()) -> None:
        if method not in METHODS:
            raise ValueError(method)
        self.rules, self.depth, self.method = rules, depth, method
        self.store = store or Store()
        self.found = set(found)
        self.asked: set[int] = set()  # patterns whose answer may have moved
        self.compared = 0  # entries met (cover) or vertices compared (witness)

    # --- the graph

    def near(self, v: int) -> dict[int, str]:
        mine = self.store.vertices.get(v)
        return mine[1] if mine else {}

    def _around(self, ends: set[int]) -> set[int]:
        seen, rim = set(ends), set(ends)
        for _ in range(self.depth - 1):
            rim = {w for v in rim for w in self.near(v)} - seen
            seen |= rim
        return seen

    def _signature(self, root: int) -> dict[str, int]:
        """Axis -> number of simple paths of at most ``depth`` edges from ``root`` that end with it."""
        out: dict[str, int] = defaultdict(int)
        label = self.store.vertices[root][0]
        walk = [((root,), label)]
        for d in range(1, self.depth + 1):
            longer = []
            for path, last in walk:
                for b, lab in self.near(path[-1]).items():
                    if b not in path:
                        out[f"{d}|{last}|{lab}"] += 1
                        longer.append(((*path, b), lab))
            walk = longer
        return out

    def _relabel(self, v: int, label: str) -> set[int]:
        """Give ``v`` its label; the vertices that must be looked at again when it has another one."""
        mine = self.store.vertices.get(v)
        if mine is None:
            self.store.vertices[v] = [label, {}, {}, {}]
        elif mine[0] != label:
            self._move(v, {})
            self.store.vertices[v] = [label, mine[1], {}, {}]
            for w in mine[1]:
                other = self.store.vertices[w]
                self.store.vertices[w] = [other[0], other[1] | {v: label}, other[2], other[3]]
            return self._around({v})
        return set()

    def _join(self, u: int, v: int, on: bool) -> None:
        for a, b in ((u, v), (v, u)):
            label, near, places, hits = self.store.vertices[a]
            near = {w: x for w, x in near.items() if w != b} | ({b: self.store.vertices[b][0]} if on else {})
            self.store.vertices[a] = [label, near, places, hits]

    def apply(self, ops: Iterable[tuple[str, int, int, str, str]], kept: set[tuple[int, int]] = frozenset()) -> set[tuple[int, int]]:
        """A tick's changes, or a part of them: deletions, then insertions. Pairs of ``kept``, inserted earlier in the tick, aren't deleted.

        Gives the pairs inserted. Only vertices within ``depth`` - 1 edges of a change, before or after it, are looked at again.
        """
        gone, born = set(), {}
        for op, u, v, lu, lv in ops:
            if u == v:
                continue
            if op == "del":
                gone.add((min(u, v), max(u, v)))
            else:
                born[min(u, v), max(u, v)] = (lu, lv) if u < v else (lv, lu)
        gone = {(u, v) for u, v in gone - born.keys() - set(kept) if v in self.near(u)}
        new = {e: labels for e, labels in born.items() if e[1] not in self.near(e[0])}
        again = self._around({v for e in gone | new.keys() for v in e})
        for (u, v), (lu, lv) in born.items():
            again |= self._relabel(u, lu) | self._relabel(v, lv)
        for e in gone:
            self._join(*e, on=False)
        for e in new:
            self._join(*e, on=True)
        again |= self._around({v for e in gone | new.keys() for v in e})
        for v in again:
            mine = self.store.vertices.get(v)
            if mine is None:
                continue
            self._move(v, self.rules.places(mine[0], self._signature(v)) if mine[1] else {}, present=bool(mine[1]))
        return set(born)

    # --- the counters

    def _move(self, v: int, new: dict[int, int], present: bool = False) -> None:
        """Vertex ``v`` takes the places ``new``; without edges (not ``present``) it leaves the stream."""
        label, near, old, hits = self.store.vertices[v]
        rules, store, hits = self.rules, self.store, dict(hits)
        was = bool(hits.pop(-1, 0))  # did it count as a vertex of its label
        if was != present:
            n = store.labels.get(label, 0) + (1 if present else -1)
            store.labels[label] = n
            for sig in rules.free.get(label, ()):
                self._cover(sig, 1 if present else -1)
        for k in old.keys() | new.keys():
            a, b = old.get(k, 0), new.get(k, 0)
            if a == b:
                continue
            if self.method == "cover":
                for _, sig in rules.lists[k][min(a, b) : max(a, b)]:
                    self.compared += 1
                    before = hits.get(sig, 0)
                    hits[sig] = after = before + (1 if b > a else -1)
                    if rules.nnz[sig] in (before, after):
                        self._cover(sig, 1 if after > before else -1)
                    if not after:
                        del hits[sig]
            else:
                at, who = store.lists.get(k, ({}, ()))
                at, who = dict(at), set(who)
                for place, step in ((a, -1), (b, 1)):
                    if place:
                        at[place] = at.get(place, 0) + step
                        if not at[place]:
                            del at[place]
                who = (who | {v}) if b else (who - {v})
                store.lists[k] = (at, tuple(sorted(who)))
                self.asked |= rules.askers[k]
        if present:
            hits[-1] = 1
        if present or near:
            store.vertices[v] = [label, near, new, hits]
        else:
            del store.vertices[v]

    def _cover(self, sig: int, step: int) -> None:
        """One vertex more or less covers ``sig``."""
        n = self.store.coverers.get(sig, 0)
        self.store.coverers[sig] = n + step
        if (n == 0) != (n + step == 0):
            for pid in self.rules.users[sig]:
                self.store.covered[pid] = self.store.covered.get(pid, 0) + (1 if n == 0 else -1)
                self.asked.add(pid)

    # --- the answer

    def _has_cover(self, sig: int) -> bool:
        """Witness join: axis maxima first, then the vertices on the least crowded axis."""
        need = self.rules.need[sig]
        if not need:
            return self.store.labels.get(self.rules.free_label[sig], 0) > 0
        rows = []
        for k, place in need:
            at, who = self.store.lists.get(k, ({}, ()))
            if not at or max(at) < place:
                return False
            rows.append((len(who), k, who))
        for v in min(rows)[2]:
            self.compared += 1
            mine = self.store.vertices[v][2]
            if all(mine.get(k, 0) >= place for k, place in need):
                return True
        return False

    def close(self) -> tuple[set[int], set[int]]:
        """(patterns that begin, that end) to be candidates since the last call; only patterns that something moved are asked."""
        rules, asked = self.rules, self.asked
        if self.method == "witness":
            now = {pid for pid in asked if all(map(self._has_cover, rules.peaks[pid]))}
        else:
            now = {pid for pid in asked if self.store.covered.get(pid, 0) == len(rules.patterns[pid])}
        begins, ends = now - self.found, (self.found & asked) - now
        self.found = (self.found - ends) | begins
        self.asked = set()
        return begins, ends
