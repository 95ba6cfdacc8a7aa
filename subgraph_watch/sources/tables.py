"""The given tables as graphs and graph streams.

Each function returns canonical edges (keys, src, dst, src_label, dst_label, elabel) or changes.
Vertices of several kinds in one graph get ``key * 8 + kind`` as identifier.
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..operators.graph import canonicalize
from ..operators.packed import Edges, Packed
from ..session import narrow, small

#: Events that a tick of the proximity stream holds on average; the tick's width follows from it.
EVENTS_PER_TICK = 100
SPAN_SECONDS = 8_640_000
STREAMS = 25


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def seconds(ts) -> F.Column:
    """Whole seconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return F.expr(f"timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', CAST({ts} AS TIMESTAMP_NTZ))")


def basket(spark: SparkSession, sf_dir: str, some: DataFrame | None = None) -> DataFrame:
    """One graph an order: customer - order - parts - suppliers - regions. ``some`` (graph_id), small: these orders only."""
    t = lambda n: read(spark, sf_dir, n)
    orders = t("orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    if some is not None:
        orders = orders.join(F.broadcast(some.select(F.col("graph_id").alias("o_orderkey"))), "o_orderkey", "left_semi")
        lines = lines.join(F.broadcast(some.select(F.col("graph_id").alias("l_orderkey"))), "l_orderkey", "left_semi")
    lines = lines.distinct()
    items = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(t("part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    region = t("supplier").select("s_suppkey", "s_nationkey").join(t("nation").select("n_nationkey", "n_regionkey"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_regionkey", "r_name")
    items = items.join(region, F.col("l_suppkey") == F.col("s_suppkey"))
    own = orders.join(t("customer").select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))

    edge = lambda a, b, al, bl: F.struct(F.expr(a).alias("src"), F.expr(b).alias("dst"), F.expr(al).alias("src_label"), F.expr(bl).alias("dst_label"))
    each = F.array(
        edge("o_orderkey * 8 + 1", "l_partkey * 8 + 2", "o_orderpriority", "p_type"),
        edge("l_partkey * 8 + 2", "l_suppkey * 8 + 3", "p_type", "'SUPP'"),
        edge("l_suppkey * 8 + 3", "CAST(r_regionkey AS BIGINT) * 8 + 4", "'SUPP'", "r_name"),
    )
    of = lambda df, edges: df.select(F.col("o_orderkey").alias("graph_id"), F.explode(edges).alias("_e")).select("graph_id", "_e.*")
    return canonicalize(of(own, F.array(edge("c_custkey * 8", "o_orderkey * 8 + 1", "c_mktsegment", "o_orderpriority"))).unionByName(of(items, each)))


def _basket_edges(t: pa.Table, graph: np.ndarray) -> Edges:
    """Edges from an order's row (customer) and its lines' rows (part, supplier, region); lines of no order give none."""
    x, y, region = (t.column(c).to_numpy() for c in ("x", "y", "region"))
    order = np.asarray(t.column("is_order").combine_chunks())
    own = pc.is_valid(t.column("l1")).to_numpy() & pc.is_valid(t.column("l2")).to_numpy()
    both = pc.dictionary_encode(pa.concat_arrays([c for n in ("l1", "l2") for c in t.column(n).chunks]))
    names = [*both.dictionary.to_pylist(), "SUPP"]
    code = pc.fill_null(both.indices, -1).to_numpy()
    l1, l2, supp = code[: len(x)], code[len(x) :], np.full(len(x), len(names) - 1)
    at = np.full(int(graph[-1]) + 1 if len(graph) else 0, -1)
    at[graph[order]] = np.flatnonzero(order)
    line = ~order & (at[graph] >= 0)
    key = t.column("graph_id").to_numpy() * 8 + 1
    kinds = [(order & own, x * 8, key, l1, l2), (line, key, x * 8 + 2, l2[at[graph]], l1), (line, x * 8 + 2, y * 8 + 3, l1, supp), (line, y * 8 + 3, region * 8 + 4, supp, l2)]
    return Edges(*[np.concatenate([(graph, *k[1:])[c][k[0]] for k in kinds]) for c in range(5)], names)


def basket_packed(spark: SparkSession, sf_dir: str) -> Packed:
    """``basket`` as a row an order (customer, its segment, priority) and a row a line (part, supplier, region, type, region's name)."""
    t = lambda n: read(spark, sf_dir, n)
    region = t("supplier").select("s_suppkey", "s_nationkey").join(F.broadcast(t("nation").select("n_nationkey", "n_regionkey")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", "r_regionkey", "r_name")
    lines = t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey").where("l_orderkey is not null").join(narrow(t("part").select("p_partkey", "p_type")), F.col("l_partkey") == F.col("p_partkey")).join(small(region), F.col("l_suppkey") == F.col("s_suppkey"))
    lines = lines.select(F.col("l_orderkey").alias("graph_id"), F.lit(False).alias("is_order"), F.col("l_partkey").alias("x"), F.col("l_suppkey").alias("y"), F.col("r_regionkey").cast("int").alias("region"), F.col("p_type").alias("l1"), F.col("r_name").alias("l2"))
    orders = t("orders").where("o_orderkey is not null").join(narrow(t("customer").select("c_custkey", "c_mktsegment")), F.col("o_custkey") == F.col("c_custkey"), "left")
    orders = orders.select(F.col("o_orderkey").alias("graph_id"), F.lit(True).alias("is_order"), F.coalesce("c_custkey", F.lit(0)).alias("x"), F.lit(0).cast("long").alias("y"), F.lit(0).alias("region"), F.when(F.col("c_custkey").isNotNull(), F.col("c_mktsegment")).alias("l1"), F.col("o_orderpriority").alias("l2"))
    ids = t("orders").select(F.col("o_orderkey").alias("graph_id")).where("graph_id is not null")
    return Packed(orders.unionByName(lines), ("graph_id",), _basket_edges, lambda some: basket(spark, sf_dir, some), ids)


def tick_width(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row (width): seconds of a tick at which it holds ``EVENTS_PER_TICK`` events on average."""
    return read(spark, sf_dir, "events").agg(F.greatest(F.lit(60).cast("long"), F.expr(f"({SPAN_SECONDS} * {EVENTS_PER_TICK}) div greatest(count(1), 1)")).alias("width"))


def _seen(spark: SparkSession, sf_dir: str, streams: int) -> DataFrame:
    """(stream_id, k, t, user_id): users who touch a key within a tick, maybe repeated."""
    ev = read(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"), seconds("ts").alias("s"))
    return ev.crossJoin(F.broadcast(tick_width(spark, sf_dir))).where("k is not null and user_id is not null").select((F.col("k") % streams).alias("stream_id"), "k", F.expr("s div width").alias("t"), "user_id")  # one row


def proximity(spark: SparkSession, sf_dir: str, streams: int = STREAMS, some: DataFrame | None = None) -> DataFrame:
    """Snapshots (stream_id, t, edges): users who touch the same key within a tick are near each other. ``some`` (stream_id, t), small: these snapshots only."""
    seen = _seen(spark, sf_dir, streams)
    if some is not None:
        seen = seen.join(F.broadcast(some.select("stream_id", "t")), ["stream_id", "t"], "left_semi")
    seen = seen.distinct()
    a, b = (seen.select("stream_id", "k", "t", F.col("user_id").alias(c)) for c in ("src", "dst"))
    near = a.join(b, ["stream_id", "k", "t"]).where("src < dst")
    kind = lambda c: F.concat(F.lit("U"), (F.col(c) % 10).cast("string")).alias(f"{c}_label")
    return canonicalize(near.select("stream_id", "t", "src", "dst", kind("src"), kind("dst")), ("stream_id", "t"))


def _near_edges(t: pa.Table, graph: np.ndarray) -> Edges:
    """Edges between the users of each key in a snapshot."""
    k, user = t.column("k").to_numpy(), t.column("user_id").to_numpy()
    order = np.lexsort((user, k, graph))
    graph, k, user = graph[order], k[order], user[order]
    new = np.ones(len(k), bool)
    new[1:] = (graph[1:] != graph[:-1]) | (k[1:] != k[:-1])
    first = new.copy()
    first[1:] |= user[1:] != user[:-1]
    graph, user, group = graph[first], user[first], np.cumsum(new)[first]
    later = np.searchsorted(group, group, "right") - np.arange(len(group)) - 1  # users after this one at the key
    src = np.repeat(np.arange(len(group)), later)
    dst = src + 1 + np.arange(len(src)) - np.repeat(np.cumsum(later) - later, later)
    kind = np.fmod(user, 10) + 9
    return Edges(graph[src], user[src], user[dst], kind[src], kind[dst], [f"U{x}" for x in range(-9, 10)])


def proximity_packed(spark: SparkSession, sf_dir: str, streams: int = STREAMS) -> Packed:
    """``proximity`` as a row an event."""
    rows = _seen(spark, sf_dir, streams).select("stream_id", "t", "k", "user_id")
    return Packed(rows, ("stream_id", "t"), _near_edges, lambda some: proximity(spark, sf_dir, streams, some), rows.select("stream_id", "t"))


def dialogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Changes: a conversation's turns are inserted one by one, each joined to the turn before."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    c = read(spark, sf_dir, "conversations").select("conv_id", "turn", "role").distinct().withColumn("_t", F.lag("turn").over(w)).withColumn("_r", F.lag("role").over(w)).where("_t is not null and _t <> turn")
    return c.select(F.col("conv_id").alias("stream_id"), F.col("turn").alias("t"), F.lit("ins").alias("op"), F.col("_t").alias("u"), F.col("turn").alias("v"), F.col("_r").alias("u_label"), F.col("role").alias("v_label"), F.lit("-").alias("elabel"))


def _token_edges(df: DataFrame, ident: str, hard: bool) -> DataFrame:
    words = df.select(F.col(ident).alias("graph_id"), F.filter(F.split(F.lower("text"), "[^\\p{L}]+"), lambda x: F.length(x) > 0).alias("w")).where("size(w) > 1")
    pairs = words.select("graph_id", F.explode(F.arrays_zip(F.slice("w", F.lit(1), F.size("w") - 1).alias("x"), F.slice("w", F.lit(2), F.size("w") - 1).alias("y"))).alias("p"))
    e = pairs.select("graph_id", F.least("p.x", "p.y").alias("x"), F.greatest("p.x", "p.y").alias("y")).where("x <> y").distinct()
    label = (lambda c: F.substring(c, 1, 1)) if hard else F.col
    return e.select("graph_id", F.xxhash64("x").alias("src"), F.xxhash64("y").alias("dst"), label("x").alias("src_label"), label("y").alias("dst_label"), "x", "y")


def word(spark: SparkSession, sf_dir: str, table: str = "documents", hard: bool = False) -> DataFrame:
    """Token graphs: distinct tokens, an edge where two are adjacent somewhere; label the token (``hard``: its first letter)."""
    return canonicalize(_token_edges(read(spark, sf_dir, table), "doc_id" if table == "documents" else "item_id", hard))


#: Vectors of a similarity graph on average, once there are more than 16 graphs of them.
BUCKET_VECTORS = 128


def similarity(spark: SparkSession, sf_dir: str, tau: float = 0.3, some: DataFrame | None = None) -> DataFrame:
    """Vectors in buckets of their identifier; an edge where the cosine is at least ``tau``: the density knob.

    The buckets grow in number with the table, so their size and the work a vector stay as they are.
    ``some`` (graph_id), small: these buckets only.
    """
    buckets = max(16, read(spark, sf_dir, "embeddings").count() // BUCKET_VECTORS)
    norm = F.sqrt(F.aggregate("embedding", F.lit(0.0).cast("double"), lambda s, x: s + x.cast("double") * x.cast("double")))
    v = read(spark, sf_dir, "embeddings").select((F.col("vec_id") % buckets).alias("graph_id"), "vec_id", "embedding", F.col("label").cast("string").alias("label"), norm.alias("n"))
    v = v if some is None else v.join(F.broadcast(some.select("graph_id")), "graph_id", "left_semi")
    a = v.select("graph_id", F.col("vec_id").alias("src"), F.col("embedding").alias("ea"), F.col("label").alias("src_label"), F.col("n").alias("na"))
    b = v.select("graph_id", F.col("vec_id").alias("dst"), F.col("embedding").alias("eb"), F.col("label").alias("dst_label"), F.col("n").alias("nb"))
    dot = F.aggregate(F.zip_with("ea", "eb", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0).cast("double"), lambda s, x: s + x)
    return canonicalize(a.join(b, "graph_id").where("src < dst").where(dot >= F.lit(tau) * F.col("na") * F.col("nb")).drop("ea", "eb", "na", "nb"))


def _similar_edges(t: pa.Table, graph: np.ndarray, tau: float) -> Edges:
    """Edges between the vectors of a bucket, by matrix products; pairs near the limit are summed again, term by term in order."""
    ids, lists, both = t.column("vec_id").to_numpy(), t.column("embedding").combine_chunks(), pc.dictionary_encode(t.column("label").combine_chunks())
    code, x, size = pc.fill_null(both.indices, -1).to_numpy(zero_copy_only=False), lists.flatten().to_numpy().astype(np.float64), lists.value_lengths().to_numpy()
    begin = np.cumsum(size) - size
    order = np.lexsort((ids, size, graph))  # vectors of unlike lengths aren't compared
    first = np.flatnonzero(np.diff(graph[order], prepend=-1) | np.diff(size[order], prepend=-1))
    src, dst = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for lo, hi in zip(first, [*first[1:], len(order)]):
        rows = order[lo:hi]
        m = x[begin[rows][:, None] + np.arange(size[rows[0]])]
        if not m.shape[1]:
            continue
        norm = np.sqrt(np.cumsum(m * m, axis=1)[:, -1])
        dot, limit, slack = m @ m.T, (tau * norm)[:, None] * norm[None, :], 1e-12 * norm[:, None] * norm[None, :]
        pair = ids[rows][:, None] < ids[rows][None, :]
        sure = pair & (dot > limit + slack)
        i, j = np.nonzero(pair & ~sure & ~(dot < limit - slack))
        again = np.cumsum(m[i] * m[j], axis=1)[:, -1]
        ok = (again >= limit[i, j]) | np.isnan(again)
        sure[i[ok], j[ok]] = True
        i, j = np.nonzero(sure)
        src.append(rows[i])
        dst.append(rows[j])
    a, b = np.concatenate(src), np.concatenate(dst)
    return Edges(graph[a], ids[a], ids[b], code[a], code[b], both.dictionary.to_pylist())


def similarity_packed(spark: SparkSession, sf_dir: str, tau: float) -> Packed:
    """``similarity`` as a row a vector."""
    every = read(spark, sf_dir, "embeddings")
    buckets = max(16, every.count() // BUCKET_VECTORS)
    rows = every.where("vec_id is not null and embedding is not null and forall(embedding, x -> x is not null)").select((F.col("vec_id") % buckets).alias("graph_id"), "vec_id", "embedding", F.col("label").cast("string").alias("label"))
    return Packed(rows, ("graph_id",), partial(_similar_edges, tau=tau), lambda some: similarity(spark, sf_dir, tau, some), rows.select("graph_id"))


#: Vectors of a block; pairs are counted block by block.
BLOCK_VECTORS = 1024


def similar_pairs(spark: SparkSession, sf_dir: str, tau: float, buckets: int) -> DataFrame:
    """(graph_id, n): pairs of vectors with a cosine of at least ``tau`` in each of ``buckets`` buckets of the identifier; buckets without any have no row.

    A bucket's vectors are cut into blocks and every two blocks meet in a task: their products are one
    matrix of single precision, and those near the limit are summed again in double, term by term in order.
    Terms that one of two vectors hasn't, or has as null, don't count; pairs without any term are none. So the
    result doesn't depend on the number of blocks, which follows the largest bucket.
    """
    read_ = read(spark, sf_dir, "embeddings").where("vec_id is not null and exists(embedding, x -> x is not null)")
    most = read_.groupBy(F.pmod("vec_id", F.lit(buckets))).count().agg(F.max("count")).first()[0] or 1
    blocks = max(1, -(-most // BLOCK_VECTORS))
    v = read_.select((F.col("vec_id") % buckets).alias("graph_id"), "vec_id", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("k"), F.col("embedding"))
    packs = v.groupBy("graph_id", "k").agg(F.collect_list("vec_id").alias("ids"), F.collect_list(F.size("embedding")).alias("size"), F.flatten(F.collect_list("embedding")).alias("x"))
    left, right = (packs.select("graph_id", F.col("k").alias(f"k{s}"), F.col("ids").alias(f"ids{s}"), F.col("size").alias(f"size{s}"), F.col("x").alias(f"x{s}")) for s in "ab")
    tiles = left.join(right.hint("shuffle_hash"), "graph_id").where("ka <= kb")

    def matrix(x: pa.Array, size: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Vectors as rows, with zeros where they have no value; where they have one."""
        there = np.arange(width) < size[:, None]
        m = np.zeros(there.shape)
        m[there] = pc.fill_null(x, 0).to_numpy(zero_copy_only=False)
        there[there] = x.is_valid().to_numpy(zero_copy_only=False)
        return m, there

    def count(batches):
        for batch in batches:
            t = pa.table(batch)
            got = []
            for g, ka, kb, ia, ib, sa, sb, xa, xb in zip(*(t.column(c) for c in ("graph_id", "ka", "kb", "idsa", "idsb", "sizea", "sizeb", "xa", "xb"))):
                same, (ia, ib, sa, sb) = ka.as_py() == kb.as_py(), (x.values.to_numpy() for x in (ia, ib, sa, sb))
                (a, in_a), (b, in_b) = (matrix(x.values, size, int(max(sa.max(), sb.max()))) for x, size in ((xa, sa), (xb, sb)))
                na, nb = (np.sqrt(np.cumsum(m * m, axis=1)[:, -1]) for m in (a, b))
                if np.all((na > 0) & np.isfinite(na)) and np.all((nb > 0) & np.isfinite(nb)):
                    dot = (a / na[:, None]).astype(np.float32) @ (b / nb[:, None]).astype(np.float32).T
                    sure, maybe = dot >= np.float32(tau + 1e-4), dot >= np.float32(tau - 1e-4)
                else:
                    sure, maybe = np.zeros((len(ia), len(ib)), bool), np.ones((len(ia), len(ib)), bool)
                if same:
                    pair = ia[:, None] < ib[None, :]
                    sure, maybe = sure & pair, maybe & pair
                n = int(np.count_nonzero(sure))
                i, j = np.nonzero(maybe & ~sure)
                for lo in range(0, len(i), 100_000):
                    r, c = i[lo : lo + 100_000], j[lo : lo + 100_000]
                    both = in_a[r] & in_b[c]
                    dot, turn = np.cumsum(np.where(both, a[r] * b[c], 0), axis=1)[:, -1], ia[r] > ib[c]
                    limit = tau * np.where(turn, nb[c], na[r]) * np.where(turn, na[r], nb[c])
                    n += int((both.any(axis=1) & ((dot >= limit) | np.isnan(dot))).sum())
                got.append((g.as_py(), n))
            yield pa.record_batch([pa.array([x for x, _ in got], pa.int64()), pa.array([n for _, n in got], pa.int64())], names=["graph_id", "n"])

    return tiles.mapInArrow(count, "graph_id long, n long").groupBy("graph_id").agg(F.sum("n").alias("n")).where("n > 0")


def name_key(name: F.Column) -> F.Column:
    """A number for a name: the first 60 bits of its md5."""
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 15), 16, 10).cast("long")


def link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages and the targets of their links; one graph a host."""
    p = read(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), F.lit(1))).alias("target"))
    e = p.where("host <> ''").select(name_key(F.col("host")).alias("graph_id"), name_key(F.concat(F.lit("page "), F.col("page_id").cast("string"))).alias("src"), name_key(F.col("target")).alias("dst"), F.regexp_extract("host", "\\.([a-z]+)$", 1).alias("src_label"), F.concat(F.lit("to-"), F.substring(F.regexp_replace("target", "^[a-z]+://", ""), 1, 1)).alias("dst_label"))
    return canonicalize(e)


def shipping(spark: SparkSession, sf_dir: str, keep_ticks: int = 3) -> DataFrame:
    """Changes: supplier - part edges of a nation, inserted in the month of shipping, deleted ``keep_ticks`` months later."""
    ship = read(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", F.expr("(year(l_shipdate) - 1990) * 12 + month(l_shipdate)").cast("long").alias("t")).distinct()
    s = read(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_nationkey").cast("long").alias("stream_id"))
    p = read(spark, sf_dir, "part").select("p_partkey", "p_type")
    e = ship.join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))
    ops = F.array(F.struct(F.lit("ins").alias("op"), F.col("t").alias("t")), F.struct(F.lit("del").alias("op"), (F.col("t") + keep_ticks).alias("t")))
    return e.withColumn("_o", F.explode(ops)).select("stream_id", "_o.t", "_o.op", (F.col("l_suppkey") * 8 + 3).alias("u"), (F.col("l_partkey") * 8 + 2).alias("v"), F.lit("SUPP").alias("u_label"), F.col("p_type").alias("v_label"), F.lit("-").alias("elabel"))
