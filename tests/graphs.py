"""Small random graphs and brute-force versions that the tests hold the engine against."""

import random
from collections import Counter

EDGE = "graph_id long, src long, dst long, src_label string, dst_label string, elabel string"


def random_graph(rng, vertices, edges, labels="AB"):
    label = {v: rng.choice(labels) for v in range(vertices)}
    pairs = {tuple(sorted(rng.sample(range(vertices), 2))) for _ in range(edges)}
    return [(a, b, label[a], label[b]) for a, b in sorted(pairs)]


def sub_pattern(rng, graph, size):
    """A connected part of ``graph`` of at most ``size`` edges."""
    got = [rng.choice(graph)]
    while len(got) < size:
        ends = {v for e in got for v in e[:2]}
        more = [e for e in graph if e not in got and (e[0] in ends or e[1] in ends)]
        if not more:
            break
        got.append(rng.choice(more))
    return got


def rows(graphs):
    return [(i, a, b, la, lb, "-") for i, g in enumerate(graphs) for a, b, la, lb in g]


def frame(spark, graphs):
    return spark.createDataFrame(rows(graphs), EDGE).coalesce(1)  # one task: the tests of the queries cover the exchanges


def near(graph):
    n, label = {}, {}
    for a, b, la, lb in graph:
        n.setdefault(a, set()).add(b)
        n.setdefault(b, set()).add(a)
        label[a], label[b] = la, lb
    return n, label


def signature(graph, root, depth, rule="simple_vertex"):
    n, label = near(graph)
    out = Counter()

    def go(path, edges):
        if len(path) > depth:
            return
        for b in n[path[-1]]:
            e = frozenset((path[-1], b))
            if rule == "simple_vertex" and b in path or rule == "simple_edge" and e in edges:
                continue
            out[len(path), label[path[-1]], label[b]] += 1
            go([*path, b], edges | {e})

    go([root], frozenset())
    return out


def candidates(graphs, patterns, depth=3, rule="simple_vertex"):
    """Pairs by the definition: every pattern vertex is covered by a stream vertex of its label."""
    found = set()
    for gi, g in enumerate(graphs):
        ng, lg = near(g)
        sg = [(lg[v], signature(g, v, depth, rule)) for v in ng]
        for pi, p in enumerate(patterns):
            np_, lp = near(p)
            if all(any(l == lp[u] and all(s[a] >= c for a, c in signature(p, u, depth, rule).items()) for l, s in sg) for u in np_):
                found.add((gi, pi))
    return found


def cases(seed=1, n=12, labels="AB"):
    rng = random.Random(seed)
    graphs = [random_graph(rng, rng.randint(5, 9), rng.randint(6, 14), labels) for _ in range(n)]
    patterns = [sub_pattern(rng, rng.choice(graphs), rng.randint(1, 6)) for _ in range(5)] + [random_graph(rng, 4, 4, labels) for _ in range(4)]
    return graphs, patterns
