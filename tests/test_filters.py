"""Path trees, signatures, joins, filters and baselines against brute force on random graphs."""

import random

import pytest

from pyspark.sql import functions as F

from subgraph_watch.operators import baselines, early, exact, filters, graph, joins, pathtree, signature, stream
from subgraph_watch.plans import measures, workload
from subgraph_watch.plans.api import Watch
from subgraph_watch.plans.planner import GraphFacts, choose, hub_safe_signatures, signatures
from subgraph_watch.session import settle

from . import graphs as gr


@pytest.fixture(scope="module")
def data(spark):
    graphs, patterns = gr.cases()
    return graphs, patterns, gr.frame(spark, graphs).cache(), gr.frame(spark, patterns).cache()


def pairs(df):
    return {(r["graph_id"], r["pattern_id"]) for r in df.collect()}


def truth(graphs, patterns):
    wanted = []
    for p in patterns:
        todo, done, known = list(p), [], set()
        while todo:
            k = next((i for i, e in enumerate(todo) if e[0] in known or e[1] in known), 0)
            done.append(todo.pop(k))
            known |= set(done[-1][:2])
        wanted.append(done)
    return {(i, j) for i, g in enumerate(graphs) for j, p in enumerate(wanted) if exact.contains(p, g)}


@pytest.mark.parametrize("rule", pathtree.RULES)
def test_signatures_follow_the_path_rule(spark, data, rule):
    graphs, _, e, _ = data
    got = {}
    for r in signature.project(pathtree.expand(graph.adjacency(e), 3, rule)).collect():
        got.setdefault((r["graph_id"], r["root"]), {})[r["depth"], r["lab1"], r["lab2"]] = r["cnt"]
    for (g, v), s in got.items():
        assert s == dict(gr.signature(graphs[g], v, 3, rule))


def test_last_hop_and_walks(data):
    _, _, e, _ = data
    adj = graph.adjacency(e)
    cols = ["graph_id", "root", "root_label", "depth", "lab1", "lab2", "cnt"]
    full = signature.project(pathtree.expand(adj, 3)).select(*cols)
    last = signature.project_last_hop(adj).select(*cols)
    assert full.exceptAll(last).count() == 0 and last.exceptAll(full).count() == 0
    walk = signature.project_walks(adj, 3).withColumnRenamed("cnt", "w")
    assert full.join(walk, cols[:-1], "left").where("w is null or w < cnt").count() == 0
    mixed = hub_safe_signatures(e, 3, path_budget=20).withColumnRenamed("cnt", "h")
    assert full.join(mixed, cols[:-1], "left").where("h is null or h < cnt").count() == 0


def test_methods_agree_and_miss_nothing(data):
    graphs, patterns, e, q = data
    want = gr.candidates(graphs, patterns)
    assert truth(graphs, patterns) <= want
    for order in ("demand", "rarity", "vertex_id"):
        p = joins.prepare(signatures(q), order=order)
        s = signatures(e)
        assert pairs(joins.witness(s, p)) == want
    runs = {
        "pairwise": joins.pairwise(s, p), "crossed": joins.pairwise(s, p, keyed=False), "cover": joins.cover(s, p), "dense": joins.cover(s, p, mode="dense"), "gated": joins.cover(s, p, gate=True, peaks=True),
        "division": filters.by_division(s, p), "witness all": joins.witness(s, p, peaks=False, gate=False, pick="first", waves=1),
    }
    for name, df in runs.items():
        assert pairs(df) == want, name
    lost = {(r["graph_id"], r["pattern_id"]) for r in joins.witness_naive(s, p).collect()}
    assert lost == {(i, j) for i in range(len(graphs)) for j in range(len(patterns))} - want


def test_strength_chain_and_baselines(data):
    graphs, patterns, e, q = data
    real = truth(graphs, patterns)
    sig = gr.candidates(graphs, patterns)
    trees = lambda x: pathtree.expand(graph.adjacency(x), 3)
    multi = pairs(filters.branch(pathtree.branches(trees(e)), pathtree.branches(trees(q))))
    some = pairs(filters.branch(pathtree.branches(trees(e)), pathtree.branches(trees(q)), counted=False))
    every = e.select("graph_id").distinct().crossJoin(q.select(F.col("graph_id").alias("pattern_id")).distinct())
    sub = pairs(filters.subtree(trees(e), trees(q), every))
    assert real <= sub <= multi <= sig and multi <= some
    assert pairs(exact.verify(every, e, q)) == real == pairs(exact.exact_all(e, q))
    adj, qadj = graph.adjacency(e), graph.adjacency(q)
    for index in (lambda a: baselines.path_index(a), lambda a: baselines.path_index(a, buckets=8), baselines.fragments3):
        assert real <= pairs(baselines.feature_filter(index(adj), index(qadj)))
    for gamma in (None, 1.2):
        mined = baselines.mine_fragments(e, 4, gamma=gamma)
        assert real <= pairs(baselines.fragment_filter(mined, baselines.mine_fragments(q, 4, support=lambda _: 1), q))
    acc = measures.accuracy(joins.cover(signatures(e), joins.prepare(signatures(q))), exact.exact_all(e, q), ["graph_id"]).first()
    assert acc["missed"] == 0 and acc["recall"] == 1.0 and acc["candidates"] == len(sig)


def test_depth_only_removes_candidates(data):
    graphs, patterns, e, q = data
    sweep = workload.depth_sweep(e, q).orderBy("depth").collect()
    assert [r["candidates"] for r in sweep] == [len(gr.candidates(graphs, patterns, d)) for d in (1, 2, 3, 4)]
    assert all(r["gain"] is None or r["gain"] >= 0 for r in sweep)


def test_spurious_triangle_in_a_hexagon(spark):
    ring = [(i, (i + 1) % 6) for i in range(6)]
    label = "ABCABC"
    hexagon = [(min(a, b), max(a, b), label[min(a, b)], label[max(a, b)]) for a, b in ring]
    triangle = [(0, 1, "A", "B"), (0, 2, "A", "C"), (1, 2, "B", "C")]
    e, q = gr.frame(spark, [hexagon]), gr.frame(spark, [triangle])
    for depth in (2, 3, 4):
        assert workload.candidates(e, q, depth=depth).count() == 1
    assert exact.exact_all(e, q).count() == 0


def test_lone_vertices_absent_labels_and_equal_vectors(spark, data):
    graphs, _, e, q = data
    lone = spark.createDataFrame([(0, 5, "A"), (1, 6, "Z")], "graph_id long, vid long, label string")
    none = signatures(q.where("graph_id < 0"))
    p = joins.prepare(none, vertices=lone)
    has = {(i, 0) for i, g in enumerate(graphs) if "A" in {x for r in g for x in r[2:]}}
    for join in joins.METHODS.values():
        assert pairs(join(signatures(e), p)) == has
    assert workload.candidates(e, workload.with_absent_label(q)).count() == 0
    square = [(0, 1, "A", "A"), (1, 2, "A", "A"), (2, 3, "A", "A"), (0, 3, "A", "A")]
    b = joins.prepare(signatures(gr.frame(spark, [square]))).bridge.collect()
    assert len(b) == 1 and b[0]["is_peak"]


def test_empty_sides(spark, data):
    _, _, e, q = data
    nothing = e.where("false")
    for method in joins.METHODS:
        assert workload.candidates(nothing, q, method).count() == 0
        assert workload.candidates(e, q.where("false"), method).count() == 0


def test_prefix_guided_and_edge_labels_stay_sound(data):
    graphs, patterns, e, q = data
    real = truth(graphs, patterns)
    known = pathtree.expand(graph.adjacency(q), 3)
    cut = signature.project(pathtree.expand(graph.adjacency(e), 3, prefixes=known))
    guided = pairs(joins.cover(cut, joins.prepare(signature.project(known))))
    assert real <= guided <= gr.candidates(graphs, patterns)
    labelled = joins.cover(signatures(e, edge_labels=True), joins.prepare(signatures(q, edge_labels=True)))
    assert pairs(labelled) == gr.candidates(graphs, patterns)


def test_extraction_has_a_host(data):
    graphs, _, e, _ = data
    got = workload.extract(e, 4, 6)
    sizes = got.groupBy("graph_id").count().collect()
    assert len(sizes) == 6 and all(r["count"] == 4 for r in sizes)
    assert {r["pattern_id"] for r in exact.exact_all(e, got).collect()} == {r["graph_id"] for r in sizes}


def test_canonical_codes():
    rng = random.Random(3)
    for _ in range(60):
        g = gr.random_graph(rng, 6, 7)
        vs = sorted({v for e in g for v in e[:2]})
        move = dict(zip(vs, rng.sample(vs, len(vs))))
        label = {v: l for e in g for v, l in ((e[0], e[2]), (e[1], e[3]))}
        one = baselines.canonical_code([e[:2] for e in g], label)
        two = baselines.canonical_code([(move[a], move[b]) for a, b, *_ in g], {move[v]: l for v, l in label.items()})
        assert one == two
        other = dict(label)
        other[vs[0]] = "Z"
        assert baselines.canonical_code([e[:2] for e in g], other) != one


def test_watch_and_sql_front(data):
    graphs, patterns, e, q = data
    w = Watch(q)
    want = gr.candidates(graphs, patterns)
    assert pairs(w.search(e)) == want
    assert w.sql(e, "select count(*) c from candidates").first()["c"] == len(want)
    met = w.sql(e, "select distinct s.graph_id, p.sig_id from stream_sig s join pattern_sig p on s.root_label = p.root_label where sig_covers(s.sig, p.sig)")
    assert met.count() > 0
    assert choose(GraphFacts(10, 8.0, 9)).join == "cover" and choose(GraphFacts(10, 2.0, 3)).projection == "paths"
    assert choose(GraphFacts(10**9, 1e6, 10**7), path_budget=1e12).projection == "walks" and choose(GraphFacts(10**9, 1e6, 10**7)).projection == "last_hop"


def test_table_function_and_bitmaps(spark, data):
    graphs, _, e, q = data
    from subgraph_watch.functions import tree_udtf

    tree_udtf.register(spark)
    e.groupBy("graph_id").agg(*[F.collect_list(c).alias(c) for c in ("src", "dst", "src_label", "dst_label")]).createOrReplaceTempView("small")
    got = spark.sql("select graph_id, root, depth, labels from small, lateral expand_paths(src, dst, src_label, dst_label, 3)")
    want = pathtree.expand(graph.adjacency(e), 3).select("graph_id", "root", "depth", "labels")
    assert got.exceptAll(want).count() == 0 and want.exceptAll(got).count() == 0
    p = joins.prepare(signatures(q))
    s = signatures(e)
    hit = joins.hits(joins.fit(s, p), p)
    bits = joins.covered_bitmap(hit, p).select("graph_id", F.bitmap_count("covered").alias("n"))
    plain = joins.covered(hit, s, p).groupBy("graph_id").agg(F.count(F.lit(1)).alias("n"))
    assert sorted(map(tuple, bits.collect())) == sorted(map(tuple, plain.collect()))
    near = measures.approximate_symbols(s, p, ["graph_id"]).first()
    assert near["M"] > 0 and near["L"] > 0


# --- engines, mining and small operators -------------------------------------------------------


def test_early_stop_equals_waves_and_its_trace_adds_up(data):
    graphs, patterns, e, q = data
    s, p = signatures(e), joins.prepare(signatures(q))
    want = {(g, k) for g, k in gr.candidates(graphs, patterns)}
    for options in ({}, {"engine": "waves", "waves": 1}, {"peaks": False}, {"gate": False}, {"pick": "first"}):
        assert {tuple(r) for r in joins.witness(s, p, **options).collect()} == want, options
    for gate in (True, False):
        rows = sorted(early.early_stop_trace(joins.fit(s, p), p, ("graph_id",), gate=gate).collect())
        have = s.select("graph_id").distinct().count()
        assert rows[0]["alive"] == have * len(patterns) and sum(r["died"] for r in rows) == have * len(patterns) - len(want)
        assert all(a["alive"] - a["died"] == b["alive"] for a, b in zip(rows, rows[1:]))


def test_stretches_are_whole_graphs(data, monkeypatch):
    graphs, patterns, e, q = data
    p = joins.prepare(signatures(q))
    rows = joins.fit(signatures(e), p).select("graph_id", "root", "root_label", "axis_id", "cnt").orderBy("graph_id", "root").toArrow()
    monkeypatch.setattr(early, "STRETCH", 7)
    got = list(early._stretches(iter(rows.to_batches(max_chunksize=5)), 1))
    assert sum(t.num_rows for t, _ in got) == rows.num_rows and len(got) > 3
    ids = [set(t["graph_id"].to_pylist()) for t, _ in got]
    assert sum(map(len, ids)) == len(set().union(*ids))
    assert all(n.max() + 1 == len(i) for (_, n), i in zip(got, ids))


def connected_subsets(graph, most):
    level = {frozenset([k]) for k in range(len(graph))}
    for _ in range(most):
        yield from level
        level = {s | {k} for s in level for k, e in enumerate(graph) if k not in s and {e[0], e[1]} & {v for j in s for v in graph[j][:2]}}


def naive_index(graphs, most, least, gamma=None):
    """Fragment -> graphs, level by level; a fragment counts when a part of one edge less is frequent."""
    have = {}
    for gi, g in enumerate(graphs):
        for s in connected_subsets(g, most):
            es = [g[k] for k in s]
            code = baselines.canonical_code([x[:2] for x in es], {v: lab for a, b, la, lb in es for v, lab in ((a, la), (b, lb))})
            have.setdefault((len(s), code), set()).add(gi)
    return {code: ids for (size, code), ids in have.items() if len(ids) >= least(size)}


def test_mined_index_against_all_fragments(spark):
    graphs, patterns = gr.cases(seed=4, n=9)
    e, q = gr.frame(spark, graphs), gr.frame(spark, patterns)
    least = lambda size: {1: 1, 2: 2, 3: 3, 4: 4}[size]
    index = settle(baselines.mine_fragments(e, 4, support=least))
    got = {}
    for r in index.collect():
        got.setdefault(r["feature"], set()).add(r["graph_id"])
    want = naive_index(graphs, 4, least)
    # Level-wise growth finds a fragment through any frequent part of one edge less; with rising supports all parts of a frequent one are frequent.
    assert got == want
    pf = baselines.pattern_fragments(q, index)
    held = {}
    for r in pf.collect():
        held.setdefault(r["graph_id"], set()).add(r["feature"])
    every = [set(naive_index([p], 4, lambda _: 1)) & set(want) for p in patterns]
    assert held == {k: v for k, v in enumerate(every) if v}
    pairs = {(g, k) for g in range(len(graphs)) for k, need in enumerate(every) if all(g in want[f] for f in need)}
    assert {tuple(r) for r in baselines.fragment_filter(index, pf, q).select("graph_id", "pattern_id").collect()} == pairs
    fewer = {r["feature"] for r in baselines.mine_fragments(e, 4, support=least, gamma=1.5).collect()}
    assert fewer < set(want) and {f for f in want if f.count("-") == 1} <= fewer


def test_components_of_large_identifiers(spark):
    big = 10**18
    rows = [(k // 4, big + 3 * k, big + 3 * k + 1, "A", "B", "-") for k in range(40)] + [(9, -big, big, "A", "B", "-")]
    got = {(r["graph_id"], r["vid"]): r["component"] for r in graph.components(spark.createDataFrame(rows, gr.EDGE)).collect()}
    assert all(got[g, b] == got[g, a] == a for g, a, b, *_ in rows)


def test_asof_buckets(spark):
    spans = spark.createDataFrame([(1, 0, 1, "A", "B", "-", 0, 5), (1, 1, 2, "B", "A", "-", 3, 1 << 40), (2, 0, 1, "A", "B", "-", 200, 300)], "stream_id long, src long, dst long, src_label string, dst_label string, elabel string, valid_from long, valid_to long")
    ticks = spark.createDataFrame([(1, 0), (1, 4), (1, 5), (1, 1000), (2, 199), (2, 299), (3, 1)], "stream_id long, t long")
    got = {(r["stream_id"], r["t"], r["src"]) for r in stream.asof(spans, ticks, 8).collect()}
    assert got == {(1, 0, 0), (1, 4, 0), (1, 4, 1), (1, 5, 1), (1, 1000, 1), (2, 299, 0)}
    assert stream.asof(spans, ticks.where("false")).count() == 0


def test_dense_form_and_maximal_branches(spark):
    g = [(0, 1, "A", "B"), (1, 2, "B", "C")]
    s = signatures(gr.frame(spark, [g]), 2)
    ax = signature.axes(s)
    order = [(r["depth"], r["lab1"], r["lab2"]) for r in ax.orderBy("axis_id").collect()]
    got = {r["root"]: r["vec"] for r in signature.to_dense(signature.encode(s, ax), ax).collect()}
    for v in range(3):
        want = gr.signature(g, v, 2)
        assert got[v] == [want.get(a, 0) for a in order]
    b = pathtree.branches(pathtree.expand(graph.adjacency(gr.frame(spark, [g])), 2), maximal=True)
    assert {(r["root"], r["labels"]) for r in b.collect()} == {(0, "A>B>C"), (1, "B>A"), (1, "B>C"), (2, "C>B>A")}


def test_numbers_do_not_depend_on_the_size_limit(spark):
    from subgraph_watch.session import numbered

    df = spark.createDataFrame([(k * 7919 % 1000,) for k in range(1000)], "x long")
    for limit in (10, 10_000):
        assert all(r["n"] == r["x"] + 1 for r in numbered(df, ["x"], "n", limit).collect())
