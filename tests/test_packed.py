"""Packed graphs: edges, signatures and joins in the tasks, against the Spark forms and brute force."""

import os

import duckdb
import numpy as np
import pyarrow as pa
import pytest

import __spark_entry__ as entry
from subgraph_watch import queries, session
from subgraph_watch.operators import baselines, early, exact, filters, graph, joins, many, mined, packed, pathtree
from subgraph_watch.plans import workload
from subgraph_watch.plans.planner import signatures
from subgraph_watch.session import settle
from subgraph_watch.sources import tables

from . import graphs as gr

D = "/root/testdata/sf0.001"
with_tables = pytest.mark.skipif(not os.path.isdir(D), reason="no test tables")


def plain(spark, graphs):
    """Any edges as packed rows: a row an edge."""
    e = gr.frame(spark, graphs)

    def edges(t, graph):
        names = sorted(set(t.column("src_label").to_pylist() + t.column("dst_label").to_pylist()))
        code = lambda c: np.array([names.index(x) for x in t.column(c).to_pylist()])
        return packed.Edges(graph, t.column("src").to_numpy(), t.column("dst").to_numpy(), code("src_label"), code("dst_label"), names)

    return packed.Packed(e, ("graph_id",), edges, lambda some: e.join(some, "graph_id", "left_semi"), e.select("graph_id").distinct())


def pairs(df):
    return sorted((r["graph_id"], r["pattern_id"]) for r in df.collect())


@pytest.mark.parametrize("method", packed.JOINS)
def test_packed_joins_equal_brute_force(spark, method):
    graphs, patterns = gr.cases(seed=6)
    assert pairs(packed.search(plain(spark, graphs), gr.frame(spark, patterns), method)) == sorted(gr.candidates(graphs, patterns))


def test_identifiers_of_any_size():
    big = 1 << 61
    g = packed.Graphs(packed.Edges(np.array([0, 0, 1]), np.array([-big, big, -big]), np.array([big, 5, 5]), np.array([0, 1, 0]), np.array([1, 0, 0]), ["A", "B"]), 2)
    assert list(zip(g.graph[g.src], g.vid[g.src], g.vid[g.dst])) == [(0, -big, big), (0, 5, big), (1, -big, 5)]


@with_tables
@pytest.mark.parametrize("name", ["basket_cover_sparse", "basket_witness", "basket_pairwise_keyed", "basket_cover_peaks_gate", "axes"])
def test_basket_edges_are_never_written(spark, monkeypatch, name):
    """The edges of all graphs used to be checkpointed, and paths and signatures shuffled."""
    monkeypatch.setattr(queries, "settle", lambda df: pytest.fail("writes all edges"))
    plan = entry.queries()[name](spark, D)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("RepartitionByExpression") == (name != "axes") and "verts" not in plan


@with_tables
def test_the_exchange_writes_bundles_not_rows(spark, monkeypatch):
    """A row an order and a line used to be written, and spilled again where partitions are few: 2.4 GB for half a GB of tables."""
    plan = entry.queries()["basket_cover_peaks_gate"](spark, D)._jdf.queryExecution().optimizedPlan().toString()
    exchange = next(x for x in plan.split("\n") if "RepartitionByExpression" in x)
    assert "[bucket#" in exchange and plan.count("MapInArrow") == 2
    rows = tables.basket_packed(spark, D).rows.toArrow()
    monkeypatch.setattr(packed, "BUCKETS", 16)  # of a few hundred rows each
    assert sum(len(x.as_py()) for b in packed._bundles(iter(rows.to_batches()), 1) for x in b.column(2)) < rows.nbytes / 2


@pytest.mark.parametrize("bucket_bytes,least", [(1 << 40, 1), (1 << 40, 1 << 40), (3_000, 1), (3_000, 50)])
def test_bundles_keep_every_row_of_whole_graphs(monkeypatch, bucket_bytes, least):
    """With few bytes at a time, buckets go in parts; keys may be null, negative and of any size."""
    monkeypatch.setattr(packed, "BUCKETS", 3)
    monkeypatch.setattr(packed, "BUCKET_BYTES", bucket_bytes)
    rng = np.random.default_rng(5)
    keys = [None, 0, 1, -1, 7, (1 << 62) + 1, -(1 << 62)]
    own = [(keys[a], keys[b], int(x), None if x % 5 == 0 else f"L{x % 3}", [0.5] * int(x % 4)) for a, b, x in rng.integers(0, [7, 7, 1000], (3000, 3))]
    t = pa.table({"a": pa.array([r[0] for r in own], pa.int64()), "b": pa.array([r[1] for r in own], pa.int64()), "x": pa.array([r[2] for r in own], pa.int64()), "l": pa.array([r[3] for r in own], pa.string()), "v": pa.array([r[4] for r in own], pa.list_(pa.float32()))})
    made = pa.Table.from_batches(packed._bundles(iter(t.to_batches(max_chunksize=40)), 2)).sort_by("bucket")
    out = pa.Table.from_batches(packed._unbundled(iter(made.to_batches(max_chunksize=4)), t.schema, 2, least))
    got = [(r["a"], r["b"], r["x"], r["l"], r["v"]) for r in out.to_pylist()]
    assert sorted(map(repr, got)) == sorted(map(repr, own))
    at = [r[:2] for r in got]
    assert sum(x != y for x, y in zip(at, at[1:])) + 1 == len(set(at)) == 49  # a graph's rows stand together


@with_tables
def test_lines_are_not_shuffled_for_their_parts(spark, monkeypatch):
    """Lines used to be shuffled by part, and orders by customer, before they met by order."""
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        rows = tables.basket_packed(spark, D).rows
        plan = rows._jdf.queryExecution().executedPlan().toString()
        assert "hashpartitioning" not in plan and "SortMergeJoin" not in plan
        monkeypatch.setattr(tables, "narrow", lambda df: session.narrow(df, 10))  # too many for a broadcast
        other = tables.basket_packed(spark, D).rows
        assert "hashpartitioning" in other._jdf.queryExecution().executedPlan().toString()
        assert sorted(map(repr, rows.collect())) == sorted(map(repr, other.collect()))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_vectors_share_the_answers_of_an_axis():
    """Each vector used to gather the maxima of all its axes anew in every graph."""
    counts = np.random.default_rng(2).integers(-1, 4, (6, 50))
    known: dict = {}
    for axes, least in ([1, 4], [2, 1]), ([4, 5], [1, 0]), ([], []):
        a, c = np.array(axes, np.int64), np.array(least, np.int64)
        assert (early.reaching(counts, a, c, known) == (counts[a] >= c[:, None]).all(axis=0)).all()
    assert set(known) == {(1, 2), (4, 1), (5, 0)}


@with_tables
@pytest.mark.parametrize("name", ["exact_verified", "cand_subtree", "depth_sweep", "static_effect"])
def test_basket_searches_write_no_edges(spark, monkeypatch, name):
    monkeypatch.setattr(queries, "settle", lambda df: pytest.fail("writes all edges"))
    assert "verts" not in entry.queries()[name](spark, D)._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("check", ["contained", "trees_embed"])
def test_checks_and_counts_equal_the_spark_forms(spark, check):
    graphs, patterns = gr.cases(seed=8, n=8)
    e, q = gr.frame(spark, graphs), gr.frame(spark, patterns)
    cand = joins.cover(signatures(e), joins.prepare(signatures(q)))
    want = exact.verify(cand, e, q) if check == "contained" else filters.subtree(pathtree.expand(graph.adjacency(e), 3), pathtree.expand(graph.adjacency(q), 3), cand)
    assert pairs(packed.search(plain(spark, graphs), q, check=getattr(packed, check)(q))) == pairs(want)
    if check == "contained":
        got = packed.tally(plain(spark, graphs), {"signature": packed.Wanted.of(q, False)}, packed.Features(q), "method", "string")
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, queries._effect(e, q, ("graph_id",)).collect()))


def test_similar_pairs_keep_the_buckets_of_the_sql(spark, tmp_path, monkeypatch):
    """2,100 vectors and more used to fall into other buckets than the SQL's 16."""
    rng = np.random.default_rng(3)
    x = rng.normal(size=(2400, 8)).astype(np.float32)
    x[7] = 0
    spark.createDataFrame([(k, v.tolist(), k % 3) for k, v in enumerate(x)], "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(tables, "BLOCK_VECTORS", 40)
    want = {}
    for g in range(16):
        y = x[g::16].astype(float)
        norm = np.sqrt((y * y).sum(axis=1))
        want[g] = int(np.triu(y @ y.T >= 0.3 * norm[:, None] * norm[None, :], 1).sum())
    assert {r["graph_id"]: r["n"] for r in queries.QUERIES["similarity_density"](spark, str(tmp_path)).collect()} == want


@pytest.mark.parametrize("block", [1024, 7, 2])
def test_similar_pairs_of_any_vectors_are_the_same_in_any_blocks(spark, tmp_path, monkeypatch, block):
    """The number of blocks follows the table's size; vectors of unlike lengths, or with nulls, used to break off or to be counted by the block that they fell into."""
    rng = np.random.default_rng(4)
    rows = [(int(k) - 100, [None if x > 1.2 else 0.0 if x < -1.2 else float(x) for x in rng.normal(size=int(rng.integers(0, 6)))]) for k in range(400)]
    rows += [(500, None), (516, [None]), (532, [0.0, None]), (548, [None, 0.0]), (564, [0.0]), (580, [float("nan")]), (596, [float("inf"), 1.0]), (612, [1.0]), (612, [2.0])]
    spark.createDataFrame([(k, v, 1) for k, v in rows], "vec_id long, embedding array<float>, label int").coalesce(1).write.parquet(f"{tmp_path}/embeddings.parquet")
    monkeypatch.setattr(tables, "BLOCK_VECTORS", block)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    want = {int(r[0]): int(r[1]) for r in con.execute(queries.ORACLES["similarity_density"]).fetchall()}
    assert {r["graph_id"]: r["n"] for r in queries.QUERIES["similarity_density"](spark, str(tmp_path)).collect()} == want and len(want) > 16


def test_very_many_patterns_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(many, "CHUNK", 3)
    graphs, patterns = gr.cases(seed=6)
    want = len(gr.candidates(graphs, patterns))
    twice = [*patterns, *patterns]
    got = packed.tally(plain(spark, graphs), {1: many.Many.of(gr.frame(spark, patterns).toArrow()), 2: many.Many.of(gr.frame(spark, twice).toArrow())})
    assert {r["tag"]: r["candidates"] for r in got.collect()} == {1: want, 2: 2 * want}


@with_tables
def test_depth_sweep_takes_a_pattern_from_every_graph_of_its_set(spark, monkeypatch):
    """It used to stop at 40 patterns."""
    monkeypatch.setattr(queries, "EVERY", 10)
    g = tables.basket_packed(spark, D)
    p = workload.extract_every(g, queries.B_SIZE, 10)
    sizes = tables.basket(spark, D).where("graph_id % 10 = 0").groupBy("graph_id").count().where("count >= 5")
    assert sizes.count() > 100 and p.select("graph_id").distinct().count() == sizes.count()
    want = packed.tally(g, {n: packed.Wanted.of(p, False, n) for n in (1, 2)}, name="depth").collect()
    got = {r["depth"]: r["candidates"] for r in queries.QUERIES["depth_sweep"](spark, D).collect()}
    assert {r["depth"]: r["candidates"] for r in want} == {n: got[n] for n in (1, 2)}


@pytest.mark.parametrize("gamma,at_once", [(None, 1_000_000), (1.5, 1_000_000), (None, 3)])
def test_mined_index_of_given_patterns_equals_that_of_all_fragments(spark, monkeypatch, gamma, at_once):
    """With few embeddings at once, graphs are parted and searched one by one."""
    monkeypatch.setattr(mined, "EMBEDDINGS", at_once)
    graphs, patterns = gr.cases(seed=9, n=10)
    e, q = gr.frame(spark, graphs), gr.frame(spark, patterns)
    index = settle(baselines.mine_fragments(e, 5, 0.7, gamma=gamma))
    want = baselines.fragment_filter(index, baselines.pattern_fragments(q, index), q)
    found = pairs(mined.search(plain(spark, graphs), q, 5, 0.7, gamma))
    assert found == pairs(want) and 0 < len(found) < len(graphs) * len(patterns)


@with_tables
@pytest.mark.parametrize("name", ["fragmined_filter", "fragmined_discriminative"])
def test_mining_writes_no_embeddings(spark, monkeypatch, name):
    """Every embedding of every fragment used to be checkpointed, level by level."""
    monkeypatch.setattr(baselines, "settle", lambda df: pytest.fail("writes embeddings"))
    assert entry.queries()[name](spark, D).count()


@with_tables
def test_discriminative_fragments_of_baskets_equal_mining_everything(spark):
    """On real orders; both passes over them used to write a row an order and a line."""
    g = tables.basket_packed(spark, D)
    some = settle(g.ids.orderBy("graph_id").limit(60))
    e = settle(tables.basket(spark, D, some))
    q = settle(workload.extract(e, 4, 6))
    index = settle(baselines.mine_fragments(e, 3, 0.2, gamma=2.0))
    want = baselines.fragment_filter(index, baselines.pattern_fragments(q, index), q)
    few = packed.Packed(g.rows.join(some, "graph_id", "left_semi"), g.keys, g.edges, g.only, some)
    found = mined.search(few, q, 3, 0.2, 2.0)
    assert pairs(found) == pairs(want) and pairs(want)
    assert "RepartitionByExpression [bucket#" in found._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize("gamma", [None, 1.5])
def test_mined_index_goes_through_the_graphs_once(spark, monkeypatch, gamma):
    """The answer used to go through all graphs again after the counting. An edge that no graph has is not in the index, so no graph needs it."""
    calls = []
    monkeypatch.setattr(mined, "over", lambda *a, **k: calls.append(1) or packed.over(*a, **k))
    monkeypatch.setattr(mined, "PAIRS", 5, raising=False)
    monkeypatch.setattr(mined, "LOOKUP", 0, raising=False)
    graphs, patterns = gr.cases(seed=9, n=10)
    a, _, la, _ = graphs[0][0]
    graphs[0].append((a, 99, la, "C"))  # the only one
    patterns += [[(0, 1, la, "C")], [*patterns[0], (patterns[0][0][0], 99, patterns[0][0][2], "D")]]
    e, q = gr.frame(spark, graphs), gr.frame(spark, patterns)
    index = settle(baselines.mine_fragments(e, 5, 0.7, gamma=gamma))
    want = pairs(baselines.fragment_filter(index, baselines.pattern_fragments(q, index), q))
    assert (0, 9) in want and (1, 9) not in want
    none = len(patterns)
    found = mined.search(plain(spark, graphs), gr.frame(spark, [*patterns, [(0, 1, la, "D")]]), 5, 0.7, gamma)
    assert pairs(found) == sorted([*want, *((g, none) for g in range(len(graphs)))]) and len(calls) == 1
    found.collect()
    assert "ReusedExchange" in found._jdf.queryExecution().executedPlan().toString()


@with_tables
@pytest.mark.parametrize("name", ["cand_cover_dense", "stream_effect"])
def test_contact_searches_write_no_edges(spark, monkeypatch, name):
    """Edges and signatures of all ticks used to be checkpointed, and the dense grid shuffled."""
    monkeypatch.setattr(queries, "settle", lambda df: pytest.fail("writes all edges"))
    assert "verts" not in entry.queries()[name](spark, D)._jdf.queryExecution().optimizedPlan().toString()


@with_tables
def test_packed_contacts_are_the_edges(spark):
    g = tables.proximity_packed(spark, D)

    def emit(t, first, own):
        rows = [(t.column(0)[first[k]].as_py(), t.column(1)[first[k]].as_py(), *e) for k in range(own.graphs) for e in own.edges_of(np.array([k]))[k]]
        yield pa.record_batch([pa.array([r[c] for r in rows], pa.int64()) for c in range(4)], names=["stream_id", "t", "src", "dst"])

    got = packed.over(g, emit, "stream_id long, t long, src long, dst long").collect()
    want = tables.proximity(spark, D).select("stream_id", "t", "src", "dst").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want)) and want


def test_paths_by_ranges_of_roots(spark, monkeypatch):
    """Paths of a whole stretch used to be held at once."""
    graphs, patterns = gr.cases(seed=7)
    want = sorted(gr.candidates(graphs, patterns))
    monkeypatch.setattr(packed, "PATHS", 50.0)
    q = gr.frame(spark, patterns)
    w = packed.Wanted.of(q, False)
    rows = gr.rows(graphs)
    names = sorted({x for r in rows for x in r[3:5]})
    g = packed.Graphs(packed.Edges(*[np.array([r[c] for r in rows]) for c in range(3)], *[np.array([names.index(r[c]) for r in rows]) for c in (3, 4)], names), len(graphs), w.known)
    assert len(g.roots(3)) > 10
    for join in (packed.by_cover, packed.by_dense_cover, packed.by_pairs):
        assert sorted((int(x), p) for at, p in join(g, packed.whole(g, w), w) for x in at) == want
    f = packed.Features(q)
    few = f.answers(g.use(f.known))
    g.use(w.known)
    listed = [sorted(zip(*(x.tolist() for x in packed.whole(g, w)))) for _ in (monkeypatch.setattr(packed, "WALKS", 0), monkeypatch.setattr(packed, "WALKS", 1 << 60))]
    monkeypatch.setattr(packed, "PATHS", 1e9)
    monkeypatch.setattr(packed, "WALKS", 0)
    assert len(g._dense(3)) > 3 and sorted(zip(*(x.tolist() for x in packed.whole(g, w)))) == listed[0] == listed[1]
    g.use(f.known)
    monkeypatch.setattr(packed, "PATHS", 1e9)
    assert few == f.answers(g)


@with_tables
def test_density_cross_is_the_joins_work_and_writes_nothing(spark, monkeypatch):
    """Edges and signatures of each limit used to be checkpointed, and every path of dense buckets followed."""
    e = settle(tables.similarity(spark, D, 0.1))
    p = joins.prepare(signatures(workload.extract(e, 4, 10)))
    s = settle(signatures(e))
    gate = joins.gate_passed(joins.axis_stats(joins.fit(s, p)), p)
    want = (0.1, e.count(), joins.cover(s, p).count(), workload.work(s, p, ("graph_id",)).agg({"encounters": "sum"}).first()[0], gate.count())
    monkeypatch.setattr(queries, "settle", lambda df: pytest.fail("writes all edges"))
    assert want in [tuple(r) for r in queries.QUERIES["density_cross"](spark, D).collect()]


def test_similar_edges_at_the_limit():
    rng = np.random.default_rng(4)
    x = rng.integers(-1, 2, size=(40, 6)).astype(np.float32)  # many products are exactly 0
    t = pa.table({"graph_id": pa.array([k // 20 for k in range(40)]), "vec_id": pa.array(range(40)), "embedding": pa.array(x.tolist(), pa.list_(pa.float32())), "label": pa.array(["1"] * 39 + [None])})
    e = tables._similar_edges(t, np.arange(40) // 20, 0.0)
    want = {(i, j) for i in range(40) for j in range(i + 1, 40) if i // 20 == j // 20 and float(x[i] @ x[j]) >= 0}
    assert set(zip(e.src.tolist(), e.dst.tolist())) == want and len(e.src) == len(want) and set(e.dst_label[e.dst == 39]) == {-1}
