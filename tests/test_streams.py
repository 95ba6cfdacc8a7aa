"""Change logs, snapshots, intervals, incremental upkeep and the streaming monitor against recomputation."""

import random

import pytest

from subgraph_watch.model import CHANGE
from subgraph_watch.operators import graph, joins, maintain, stream
from subgraph_watch.plans.api import Watch
from subgraph_watch.plans.planner import signatures
from subgraph_watch.session import settle
from subgraph_watch.sources import files, generate
from subgraph_watch.streaming import monitor

from . import graphs as gr

TICKS, K = 12, ("stream_id",)


def change_rows(seed=5):
    """Random operations, redundant and interleaved ones included."""
    rng = random.Random(seed)
    out = []
    for s in (1, 2):
        for t in range(TICKS):
            for _ in range(rng.randint(0, 4)):
                u, v = rng.sample(range(7), 2)
                out.append((s, t, rng.choice(["ins", "ins", "del"]), u, v, "AB"[u % 2], "AB"[v % 2], "-"))
    return out


def states(rows):
    """(stream, t) -> set of edges, deletions before insertions."""
    out = {}
    for s in (1, 2):
        now = set()
        for t in range(TICKS):
            ops = [(op, (min(u, v), max(u, v))) for s2, t2, op, u, v, *_ in rows if (s2, t2) == (s, t)]
            now = (now - {e for op, e in ops if op == "del"}) | {e for op, e in ops if op == "ins"}
            out[s, t] = set(now)
    return out


@pytest.fixture(scope="module")
def log(spark):
    rows = change_rows()
    return rows, states(rows), spark.createDataFrame(rows, CHANGE).coalesce(1).cache()


def triples(g):
    return [(a, b, "AB"[a % 2], "AB"[b % 2]) for a, b in sorted(g)]


PATTERNS = [[(0, 1, "A", "B"), (1, 2, "B", "A")], [(0, 1, "A", "B"), (1, 2, "B", "A"), (2, 3, "A", "B")], [(0, 1, "A", "A"), (1, 2, "A", "A"), (0, 2, "A", "A")], [(1, 3, "B", "B")]]


def wanted(st):
    return {(s, t, p) for (s, t), g in st.items() if g for _, p in gr.candidates([triples(g)], PATTERNS)}


def test_snapshots_intervals_and_changes(log):
    rows, st, df = log
    spans = stream.intervals(df).collect()
    for (s, t), g in st.items():
        assert {(r["src"], r["dst"]) for r in spans if r["stream_id"] == s and r["valid_from"] <= t < r["valid_to"]} == g
    for t in (3, 11):
        assert {(r["stream_id"], r["src"], r["dst"]) for r in stream.snapshot(df, t).collect()} == {(s, *e) for (s, t2), g in st.items() if t2 == t for e in g}
    step = graph.apply_changes(stream.snapshot(df, 5), df.where("t = 6"), K)
    assert {(r["stream_id"], r["src"], r["dst"]) for r in step.collect()} == {(s, *e) for (s, t), g in st.items() if t == 6 for e in g}


def test_diff_is_the_inverse_of_snapshots(spark, log):
    _, st, _ = log
    snaps = spark.createDataFrame([(s, t, *e, "A", "B", "-") for (s, t), g in st.items() for e in g], "stream_id long, t long, src long, dst long, src_label string, dst_label string, elabel string")
    back = stream.intervals(stream.diff(snaps)).collect()
    for (s, t), g in st.items():
        assert {(r["src"], r["dst"]) for r in back if r["stream_id"] == s and r["valid_from"] <= t < r["valid_to"]} == g


def test_all_ticks_at_once(spark, log):
    _, st, df = log
    p = joins.prepare(signatures(gr.frame(spark, PATTERNS)))
    spans = maintain.watch_all(stream.intervals(df), p).collect()
    got = {(s, t, r["pattern_id"]) for r in spans for s, t in st if r["stream_id"] == s and r["valid_from"] <= t < r["valid_to"]}
    assert got == wanted(st)
    at = {(r["stream_id"], r["pattern_id"]) for r in Watch(gr.frame(spark, PATTERNS)).at(df, 7).collect()}
    assert at == {(s, p) for s, t, p in wanted(st) if t == 7}


def test_refresh_equals_recomputation(log):
    _, _, df = log
    row = ["stream_id", "root", "root_label", "depth", "lab1", "lab2", "cnt"]
    for t in (8,):
        old, new = settle(stream.snapshot(df, t - 1)), settle(stream.snapshot(df, t))
        fresh = signatures(new, 3, K).select(*row)
        kept, moved = maintain.refresh(old, new, signatures(old, 3, K), 3, K)
        kept = kept.select(*row)
        assert fresh.exceptAll(kept).count() == 0 and kept.exceptAll(fresh).count() == 0
        assert moved.where("old_cnt = new_cnt").count() == 0


def test_moved_hits_equal_recounted_hits(spark, log):
    _, _, df = log
    p = joins.prepare(signatures(gr.frame(spark, PATTERNS)))
    old, new = settle(stream.snapshot(df, 7)), settle(stream.snapshot(df, 8))
    s0, s1 = settle(signatures(old, 3, K)), settle(signatures(new, 3, K))
    _, moved = maintain.refresh(old, new, s0, 3, K)
    count = lambda s: joins.hits(joins.fit(s, p, K, cap=False), p, K)
    got = maintain.apply_moved(count(s0), maintain.moved_hits(moved, p, K), K)
    cols = ["stream_id", "root", "sig_id", "hits"]
    assert sorted(map(tuple, got.select(*cols).collect())) == sorted(map(tuple, count(s1).select(*cols).collect()))


def test_insert_then_delete_changes_nothing(spark, log):
    _, _, df = log
    before = stream.snapshot(df, TICKS)
    extra = spark.createDataFrame([(1, TICKS + 1, "ins", 50, 51, "A", "B", "-"), (1, TICKS + 2, "del", 51, 50, "B", "A", "-")], CHANGE)
    after = stream.snapshot(df.unionByName(extra), TICKS + 2)
    assert before.exceptAll(after).count() == 0 and after.exceptAll(before).count() == 0


def test_vertex_operations_components_and_statistics(spark):
    e = gr.frame(spark, [[(0, 1, "A", "B"), (1, 2, "B", "A"), (5, 6, "A", "A")]])
    ops = spark.createDataFrame([(0, "del", 1, "B", 0, ""), (0, "ins", 9, "B", 2, "A")], "graph_id long, op string, vid long, label string, to long, to_label string")
    got = {(r["op"], r["u"], r["v"]) for r in graph.expand_vertex_ops(e, ops).collect()}
    assert got == {("del", 0, 1), ("del", 1, 2), ("ins", 2, 9)}
    assert {(r["vid"], r["component"]) for r in graph.components(e).collect()} == {(0, 0), (1, 0), (2, 0), (5, 5), (6, 5)}
    assert [r["n_components"] for r in graph.disconnected(e).collect()] == [2]
    assert tuple(graph.stats(e).first()) == (0, 5, 3, 2, 2)


def test_coin_flip_keeps_its_density(spark):
    for on, off in (generate.DENSE, generate.SPARSE):
        n = generate.coin_flip(spark, 6, 12, 80, on, off).where("t >= 20").count()
        assert abs(n / (6 * 66 * 60) - on / (on + off)) < 0.08


def test_replay_equals_recomputation(spark, log):
    _, st, df = log
    p = joins.prepare(signatures(gr.frame(spark, PATTERNS)))
    for method in ("cover", "witness"):
        spans = monitor.replay(df, p, method=method).collect()
        got = {(s, t, r["pattern_id"]) for r in spans for s, t in st if r["stream_id"] == s and r["valid_from"] <= t < r["valid_to"]}
        assert got == wanted(st), method


def test_cover_counters_from_moved_entries(spark, log):
    _, st, df = log
    p = joins.prepare(signatures(gr.frame(spark, PATTERNS)))
    count = lambda s: joins.hits(joins.fit(s, p, K, cap=False), p, K)
    old = settle(stream.snapshot(df, 6))
    sig = settle(signatures(old, 3, K))
    state = maintain.cover_state(count(sig), p, K)
    on = {(s, q) for s, t, q in wanted(st) if t == 6}
    for t in (7, 8):
        new = settle(stream.snapshot(df, t))
        sig, moved = maintain.refresh(old, new, sig, 3, K)
        sig = settle(sig.select(*K, "root", "root_label", "depth", "lab1", "lab2", "cnt"))
        state, events = maintain.cover_incremental(state, moved, p, K)
        for r in events.collect():
            (on.add if r["op"] == "enter" else on.remove)((r["stream_id"], r["pattern_id"]))
        assert on == {(s, q) for s, t2, q in wanted(st) if t2 == t}
        old = new
    fresh = maintain.cover_state(count(sig), p, K)
    for name, cols in (("hits", ["stream_id", "root", "sig_id", "hits"]), ("coverers", ["stream_id", "sig_id", "coverers"]), ("covered", ["stream_id", "pattern_id", "covered"])):
        assert sorted(map(tuple, getattr(state, name).select(*cols).collect())) == sorted(map(tuple, getattr(fresh, name).select(*cols).collect())), name


def run_monitor(spark, path, p, ckpt, method="cover"):
    q = monitor.write_events(monitor.watch(files.change_stream(spark, path, files_per_batch=1), p, method=method), f"{ckpt}-out", ckpt, available_now=True)
    q.awaitTermination(240)
    return [tuple(r) for r in spark.read.parquet(f"{ckpt}-out").select("stream_id", "t", "part", "pattern_id", "op").collect()]


def seen(events):
    got = set()
    for s in (1, 2):
        on = set()
        for t in range(TICKS):
            for *_, pid, op in sorted(e for e in events if e[0] == s and e[1] == t):
                (on.add if op == "enter" else on.discard)(pid)
            got |= {(s, t, pid) for pid in on}
    return got


@pytest.mark.parametrize("method", ["cover", "witness"])
def test_streaming_monitor_equals_the_batch_form(spark, log, tmp_path, method):
    rows, st, df = log
    p = joins.prepare(signatures(gr.frame(spark, PATTERNS)))
    path, ckpt = str(tmp_path / "in"), str(tmp_path / "ckpt")
    half = TICKS // 2
    df.where(f"t < {half}").coalesce(1).write.parquet(path)
    run_monitor(spark, path, p, ckpt, method)
    # After a restart tick ``half`` comes in two batches, insertions first; then the rest, with duplicates and late changes of closed ticks.
    for part in (df.where(f"t = {half} and op = 'ins'"), df.where(f"t = {half} and op = 'del'")):
        part.coalesce(1).write.mode("append").parquet(path)
        run_monitor(spark, path, p, ckpt, method)
    df.where(f"t > {half}").unionByName(df.where(f"t > {half}")).unionByName(spark.createDataFrame([(1, 0, "ins", 90, 91, "A", "B", "-")], CHANGE)).coalesce(1).write.mode("append").parquet(path)
    assert seen(run_monitor(spark, path, p, ckpt, method)) == wanted(st)


def test_contacts_in_windows(spark, tmp_path):
    import datetime as dt

    at = lambda m: dt.datetime(2024, 1, 1, 0, m)
    rows = [(1, at(0), 1, 2, "A", "B"), (1, at(3), 1, 2, "A", "B"), (1, at(20), 1, 2, "A", "B")]
    path = str(tmp_path / "c")
    spark.createDataFrame(rows, "stream_id long, ts timestamp, u long, v long, u_label string, v_label string").write.parquet(path)
    for kind, slide, count in (("tumbling", None, 2), ("sliding", "5 minutes", 4), ("session", None, 2)):
        src = spark.readStream.schema(spark.read.parquet(path).schema).parquet(path)
        q = monitor.from_contacts(src, "10 minutes", kind, slide).writeStream.format("memory").queryName(f"c_{kind}").outputMode("complete").trigger(availableNow=True).start()
        q.awaitTermination(120)
        assert spark.table(f"c_{kind}").count() == count


def test_duplicates_and_lifetimes_in_streams(spark, tmp_path):
    import datetime as dt

    at = lambda m: dt.datetime(2024, 1, 1, m // 60, m % 60)
    rows = [(1, 0, "ins", 1, 2, at(0)), (1, 0, "ins", 1, 2, at(1)), (1, 5, "del", 1, 2, at(30)), (1, 6, "ins", 3, 4, at(31))]
    schema = "stream_id long, t long, op string, u long, v long, ts timestamp"
    path = str(tmp_path / "ops")
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(path)
    feed = lambda: spark.readStream.schema(schema).parquet(path)

    def run(df, name):
        q = df.writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination(120)
        return spark.table(name).collect()

    assert len(run(monitor.distinct_changes(feed()), "distinct_ops")) == 3
    got = run(monitor.lifetimes(feed().where("op = 'ins' and t = 0 and minute(ts) = 0"), feed().where("op = 'del'")), "lives")
    assert [(r["u"], r["v"], r["begins"], r["ends"]) for r in got] == [(1, 2, at(0), at(30))]
