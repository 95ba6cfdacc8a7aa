"""The small example of two axes: four pattern vectors against four stream vectors."""

import pytest

from subgraph_watch.operators import joins, skyline

PATTERN = {1: (1, 1), 2: (0, 3), 3: (2, 3), 4: (3, 1)}
STREAM = {"a": (2, 2), "b": (1, 3), "c": (2, 3), "d": (3, 2)}
SIG = "graph_id long, root long, root_label string, depth int, lab1 string, lab2 string, cnt long"


def sig(spark, vectors):
    rows = [(1, v, "A", 1, "A", x, c) for v, vec in vectors.items() for x, c in zip("CB", vec) if c]
    return spark.createDataFrame(rows, SIG)


@pytest.fixture(scope="module")
def sides(spark):
    g = sig(spark, {ord(k): v for k, v in STREAM.items()})
    p = joins.prepare(sig(spark, PATTERN))
    axis = {r["axis_id"]: r["lab2"] for r in p.axes.collect()}
    number = {r["sig_id"]: next(k for k, v in PATTERN.items() if {axis[a]: c for a, c in r["sig"].items()} == {x: c for x, c in zip("CB", v) if c}) for r in p.heads.collect()}
    return g, p, axis, number


def test_positions_count_zero_valued_vectors_in_dense_mode(sides):
    g, p, axis, _ = sides
    got = {(chr(r["root"]), axis[r["axis_id"]]): r["position"] for r in joins.positions(joins.dense_stream(g, p), p, dense=True).collect()}
    want = {"a": (3, 2), "b": (2, 4), "c": (3, 4), "d": (4, 2)}
    assert got == {(k, x): n for k, v in want.items() for x, n in zip("CB", v)}


def dense_hits(g, p, number):
    out = {}
    for r in joins.hits(joins.dense_stream(g, p), p, dense=True).collect():
        out.setdefault(chr(r["root"]), [0] * 4)[number[r["sig_id"]] - 1] = r["hits"]
    return out


def test_hits(sides):
    g, p, _, number = sides
    assert dense_hits(g, p, number) == {"a": [2, 1, 1, 1], "b": [2, 2, 1, 1], "c": [2, 2, 2, 1], "d": [2, 1, 1, 2]}


def test_move_of_b_covers_nothing_but_the_pair_stays(spark, sides):
    _, p, _, number = sides
    moved = sig(spark, {ord(k): v for k, v in (STREAM | {"b": (0, 2)}).items()})
    assert dense_hits(moved, p, number)["b"] == [1, 1, 0, 1]
    for name, join in joins.METHODS.items():
        assert [tuple(r) for r in join(moved, p).collect()] == [(1, 1)], name


def test_all_vectors_are_covered(sides):
    g, p, _, number = sides
    got = {number[r["sig_id"]] for r in joins.covered(joins.hits(joins.fit(g, p), p), g, p).collect()}
    assert got == {1, 2, 3, 4}


def test_peaks_and_axis_statistics(sides):
    g, p, axis, number = sides
    assert {number[r["sig_id"]] for r in p.bridge.where("is_peak").collect()} == {3, 4}
    assert {axis[r["axis_id"]]: (r["mx"], r["card"]) for r in joins.axis_stats(joins.fit(g, p)).collect()} == {"C": (3, 4), "B": (3, 4)}


def test_skylines_of_plain_columns(spark):
    q = spark.createDataFrame([(k, *v) for k, v in PATTERN.items()], "k int, x int, y int")
    s = spark.createDataFrame([(k, *v) for k, v in STREAM.items()], "k string, x int, y int")
    assert {r["k"] for r in skyline.mono(q, ["x", "y"], "max").collect()} == {3, 4}
    assert {r["k"] for r in skyline.mono(q, ["x", "y"]).collect()} == {1, 2}
    assert skyline.bi(q, s, ["x", "y"]).count() == 0
    assert {r["k"] for r in skyline.bi(q, s.where("k in ('a', 'b')"), ["x", "y"]).collect()} == {3, 4}
