"""SQL that says what the queries must return, composed of named parts for DuckDB.

It shares no plan with the engine: paths are unrolled self-joins, candidates a relational division.
"""

from __future__ import annotations

from collections.abc import Sequence

from .functions.keyed import keyed_sql, uniform_sql
from .sources.generate import poisson_table
from .sources.tables import EVENTS_PER_TICK, SPAN_SECONDS, STREAMS

ENDS = "src, dst, src_label, dst_label, elabel"
G, S = ("graph_id",), ("stream_id", "t")

BASKET = [
    ("li", "SELECT DISTINCT l_orderkey, l_partkey, l_suppkey FROM lineitem"),
    ("it", "SELECT o_orderkey, o_orderpriority, l_partkey, p_type, l_suppkey, r_regionkey, r_name FROM li JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"),
    ("raw", "SELECT o_orderkey AS graph_id, c_custkey * 8 AS x, o_orderkey * 8 + 1 AS y, c_mktsegment AS xl, o_orderpriority AS yl FROM orders JOIN customer ON o_custkey = c_custkey UNION ALL SELECT o_orderkey, o_orderkey * 8 + 1, l_partkey * 8 + 2, o_orderpriority, p_type FROM it UNION ALL SELECT o_orderkey, l_partkey * 8 + 2, l_suppkey * 8 + 3, p_type, 'SUPP' FROM it UNION ALL SELECT o_orderkey, l_suppkey * 8 + 3, CAST(r_regionkey AS BIGINT) * 8 + 4, 'SUPP', r_name FROM it"),
    ("e", "SELECT DISTINCT graph_id, least(x, y) AS src, greatest(x, y) AS dst, CASE WHEN x < y THEN xl ELSE yl END AS src_label, CASE WHEN x < y THEN yl ELSE xl END AS dst_label, '-' AS elabel FROM raw WHERE x <> y"),
]
PROXIMITY = [
    ("wd", f"SELECT greatest(60, CAST(floor({SPAN_SECONDS} * {EVENTS_PER_TICK} / greatest(count(*), 1)) AS BIGINT)) AS width FROM events"),
    ("ev", f"SELECT DISTINCT CAST(json_extract_string(props, '$.k') AS BIGINT) % {STREAMS} AS stream_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(floor(floor(epoch(ts)) / width) AS BIGINT) AS t, user_id FROM events, wd WHERE user_id IS NOT NULL"),
    ("e", "SELECT DISTINCT x.stream_id, x.t, x.user_id AS src, y.user_id AS dst, 'U' || (x.user_id % 10) AS src_label, 'U' || (y.user_id % 10) AS dst_label, '-' AS elabel FROM ev x JOIN ev y ON x.stream_id = y.stream_id AND x.k = y.k AND x.t = y.t AND x.user_id < y.user_id"),
]
SHIPPING = [
    ("sh", "SELECT DISTINCT l_partkey, l_suppkey, CAST((year(l_shipdate) - 1990) * 12 + month(l_shipdate) AS BIGINT) AS t FROM lineitem"),
    ("c0", "SELECT CAST(s_nationkey AS BIGINT) AS stream_id, t, l_suppkey * 8 + 3 AS u, l_partkey * 8 + 2 AS v, p_type FROM sh JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey"),
    ("c", "SELECT stream_id, t, 'ins' AS op, least(u, v) AS src, greatest(u, v) AS dst, CASE WHEN u < v THEN 'SUPP' ELSE p_type END AS src_label, CASE WHEN u < v THEN p_type ELSE 'SUPP' END AS dst_label FROM c0 UNION SELECT stream_id, t + 3, 'del', least(u, v), greatest(u, v), CASE WHEN u < v THEN 'SUPP' ELSE p_type END, CASE WHEN u < v THEN p_type ELSE 'SUPP' END FROM c0"),
    ("ct", "SELECT stream_id, src, dst, src_label, dst_label, t, max(op) AS op FROM c GROUP BY ALL"),
]

Part = tuple[str, str]


def with_(parts: Sequence[Part], final: str, recursive: bool = False) -> str:
    seen, out = set(), []
    for name, body in parts:
        if name not in seen:
            seen.add(name)
            out.append(f"{name} AS ({body})")
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(out) + "\n" + final


def k(keys: Sequence[str], alias: str = "") -> str:
    return ", ".join(f"{alias + '.' if alias else ''}{c}" for c in keys)


def on(keys: Sequence[str], a: str, b: str) -> str:
    return " AND ".join(f"{a}.{c} = {b}.{c}" for c in keys)


def adj(edges: str, keys: Sequence[str]) -> str:
    return f"SELECT {k(keys)}, src AS a, dst AS b, src_label AS a_label, dst_label AS b_label, elabel FROM {edges} UNION ALL SELECT {k(keys)}, dst, src, dst_label, src_label, elabel FROM {edges}"


def paths(name: str, a: str, keys: Sequence[str], depth: int, rule: str = "simple_vertex") -> list[Part]:
    """Parts {name}1..{name}depth and {name}, with vertices v0..v3 as columns."""
    parts = [(f"{name}1", f"SELECT {k(keys)}, a AS v0, b AS v1, a_label AS root_label, a_label AS lab1, b_label AS lab2, elabel, a_label || '>' || b_label AS labels FROM {a}")]
    for d in range(2, depth + 1):
        old = ", ".join(f"p.v{i}" for i in range(d))
        if rule == "simple_vertex":
            rest = " AND " + " AND ".join(f"x.b <> p.v{i}" for i in range(d))
        elif rule == "simple_edge":
            rest = "".join(f" AND NOT (least(x.a, x.b) = least(p.v{i}, p.v{i + 1}) AND greatest(x.a, x.b) = greatest(p.v{i}, p.v{i + 1}))" for i in range(d - 1))
        else:
            rest = ""
        parts.append((f"{name}{d}", f"SELECT {k(keys, 'p')}, {old}, x.b AS v{d}, p.root_label, x.a_label AS lab1, x.b_label AS lab2, x.elabel, p.labels || '>' || x.b_label AS labels FROM {name}{d - 1} p JOIN {a} x ON {on(keys, 'p', 'x')} AND x.a = p.v{d - 1}{rest}"))
    parts.append((name, " UNION ALL ".join(f"SELECT {k(keys)}, v0 AS root, root_label, {d} AS depth, lab1, lab2, elabel, labels FROM {name}{d}" for d in range(1, depth + 1))))
    return parts


def sig(p: str, keys: Sequence[str], lab2: str = "lab2") -> str:
    return f"SELECT {k(keys)}, root, root_label, depth, lab1, {lab2} AS lab2, count(*) AS cnt FROM {p} GROUP BY ALL"


def every(size: int, step: int = 50, levels: int | None = None) -> list[Part]:
    """Parts ending in pe: the patterns that ``workload.extract_every`` takes, numbered by their graphs."""
    own = [("ee", f"SELECT * FROM e WHERE graph_id % {step} = 0"), ("ea", f"SELECT * FROM ga WHERE graph_id % {step} = 0")]
    heads = [x for x in extracted("ee", "ea", G, size, 1, levels=levels) if x[0] not in ("xp", "pe", "per")]
    return [*own, *heads, ("pe", f"SELECT graph_id, {ENDS} FROM xr SEMI JOIN (SELECT graph_id FROM xr GROUP BY 1 HAVING count(*) = {size}) USING (graph_id)")]


def extracted(edges: str, a: str, keys: Sequence[str], size: int, n: int, seed: int = 1, levels: int | None = None) -> list[Part]:
    """Parts ending in pe: the patterns that ``workload.extract`` takes. The head of ``size`` edges lies within as many hops of its seed; ``levels``: fewer are enough."""
    ks, levels = k(keys), levels or max(2, size)
    parts = [("x0", f"SELECT {ks}, arg_min(a, struct_pack(h := {keyed_sql(seed, *keys, 'a')}, i := a)) AS v, 0 AS d FROM {a} GROUP BY {ks}")]
    for i in range(1, levels):
        parts.append((f"x{i}", f"SELECT {ks}, v, min(d) AS d FROM (SELECT * FROM x{i - 1} UNION ALL SELECT {k(keys, 'r')}, s.b, {i} FROM x{i - 1} r JOIN {a} s ON {on(keys, 'r', 's')} AND s.a = r.v WHERE r.d = {i - 1}) GROUP BY {ks}, v"))
    parts += [
        ("xn", f"SELECT q.*, least(r1.d, r2.d) AS d FROM {edges} q LEFT JOIN x{levels - 1} r1 ON {on(keys, 'q', 'r1')} AND r1.v = q.src LEFT JOIN x{levels - 1} r2 ON {on(keys, 'q', 'r2')} AND r2.v = q.dst"),
        ("xr", f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY {ks} ORDER BY d, {keyed_sql(seed, 'src', 'dst')}, src, dst) AS r FROM xn WHERE d IS NOT NULL) WHERE r <= {size}"),
        ("xp", f"SELECT {ks}, row_number() OVER (ORDER BY h, {ks}) AS p FROM (SELECT {ks}, {keyed_sql(seed + 1, *keys)} AS h FROM xr GROUP BY {ks} HAVING count(*) = {size} ORDER BY h, {ks} LIMIT {n})"),
        ("pe", f"SELECT p AS graph_id, {ENDS} FROM xr JOIN xp USING ({ks})"),
        ("per", f"SELECT p AS pattern_id, r, {ENDS} FROM xr JOIN xp USING ({ks})"),
    ]
    return parts


def sides(edge_parts: Sequence[Part], patterns: Sequence[Part], keys: Sequence[str], depth: int = 3, rule: str = "simple_vertex") -> list[Part]:
    """Parts e, ga, gp, gs (stream) and pe, qa, qp, qs (patterns): edges, adjacency, paths, signatures."""
    return [*edge_parts, ("ga", adj("e", keys)), *patterns, ("qa", adj("pe", G)), *paths("gp", "ga", keys, depth, rule), ("gs", sig("gp", keys)), *paths("qp", "qa", G, depth, rule), ("qs", sig("qp", G))]


def division(keys: Sequence[str]) -> list[Part]:
    """Parts ending in cand: pairs all of whose pattern vertices have a stream vertex that reaches all their entries."""
    return [
        ("qv", "SELECT graph_id AS pattern_id, root AS vid, count(*) AS nnz FROM qs GROUP BY ALL"),
        ("qn", "SELECT pattern_id, count(*) AS n FROM qv GROUP BY ALL"),
        ("hit", f"SELECT {k(keys, 'g')}, g.root, q.graph_id AS pattern_id, q.root AS vid, count(*) AS hits FROM gs g JOIN qs q ON g.depth = q.depth AND g.lab1 = q.lab1 AND g.lab2 = q.lab2 AND g.root_label = q.root_label AND g.cnt >= q.cnt GROUP BY ALL"),
        ("cov", f"SELECT DISTINCT {k(keys)}, pattern_id, vid FROM hit JOIN qv USING (pattern_id, vid) WHERE hits = nnz"),
        ("cand", f"SELECT {k(keys)}, pattern_id FROM cov JOIN qn USING (pattern_id) GROUP BY {k(keys)}, pattern_id, n HAVING count(*) = n"),
    ]


def branches(keys: Sequence[str], counted: bool) -> list[Part]:
    more = " AND q.n <= g.n" if counted else ""
    return [
        ("gb", f"SELECT {k(keys)}, root, labels, count(*) AS n FROM gp GROUP BY ALL"),
        ("qb", "SELECT graph_id AS pattern_id, root AS vid, labels, count(*) AS n FROM qp GROUP BY ALL"),
        ("bv", "SELECT pattern_id, vid, count(*) AS need FROM qb GROUP BY ALL"),
        ("bn", "SELECT pattern_id, count(*) AS nv FROM bv GROUP BY ALL"),
        ("bh", f"SELECT {k(keys, 'g')}, g.root, q.pattern_id, q.vid, count(*) AS c FROM gb g JOIN qb q ON g.labels = q.labels{more} GROUP BY ALL"),
        ("bc", f"SELECT DISTINCT {k(keys)}, pattern_id, vid FROM bh JOIN bv USING (pattern_id, vid) WHERE c = need"),
        ("cand", f"SELECT {k(keys)}, pattern_id FROM bc JOIN bn USING (pattern_id) GROUP BY {k(keys)}, pattern_id, nv HAVING count(*) = nv"),
    ]


def feature_division(keys: Sequence[str], counted: bool) -> list[Part]:
    """Parts ending in cand from gf (keys, feature, n) and qf (pattern_id, feature, n)."""
    more = " AND q.n <= g.n" if counted else ""
    return [("fq", "SELECT pattern_id, count(*) AS need FROM qf GROUP BY ALL"), ("cand", f"SELECT {k(keys, 'g')}, q.pattern_id FROM gf g JOIN qf q ON g.feature = q.feature{more} JOIN fq ON fq.pattern_id = q.pattern_id GROUP BY {k(keys, 'g')}, q.pattern_id, need HAVING count(*) = need")]


def fragments3(a: str, keys: Sequence[str]) -> str:
    ks, o = k(keys, "x"), lambda l, r: on(keys, l, r)
    return (
        f"SELECT DISTINCT {ks}, 'E:' || least(a_label, b_label) || '>' || greatest(a_label, b_label) AS feature FROM {a} x"
        f" UNION SELECT {ks}, 'P:' || least(x.a_label, y.b_label) || '>' || x.b_label || '>' || greatest(x.a_label, y.b_label) FROM {a} x JOIN {a} y ON {o('x', 'y')} AND x.b = y.a AND x.a < y.b"
        f" UNION SELECT {ks}, 'Q:' || least(x.a_label || '>' || x.b_label || '>' || y.b_label || '>' || z.b_label, z.b_label || '>' || y.b_label || '>' || x.b_label || '>' || x.a_label) FROM {a} x JOIN {a} y ON {o('x', 'y')} AND x.b = y.a AND y.b <> x.a JOIN {a} z ON {o('y', 'z')} AND z.a = y.b AND z.b <> x.a AND z.b <> x.b"
        f" UNION SELECT {ks}, 'T:' || array_to_string(list_sort([x.a_label, x.b_label, y.b_label]), '>') FROM {a} x JOIN {a} y ON {o('x', 'y')} AND x.b = y.a AND x.a < x.b AND y.a < y.b JOIN {a} z ON {o('y', 'z')} AND z.a = y.b AND z.b = x.a"
        f" UNION SELECT {ks}, 'S:' || x.a_label || ':' || array_to_string(list_sort([x.b_label, y.b_label, z.b_label]), '>') FROM {a} x JOIN {a} y ON {o('x', 'y')} AND x.a = y.a AND x.b < y.b JOIN {a} z ON {o('y', 'z')} AND z.a = y.a AND y.b < z.b"
    )


def coin_flip(streams: int, vertices: int, ticks: int, p_on: int, p_off: int, labels: int, seed: int) -> list[Part]:
    kind = lambda c: f"'V' || (({keyed_sql(seed + 1, 'stream_id', c)}) % {labels})"
    return [
        ("cg", f"SELECT s.i AS stream_id, a.i AS src, b.i AS dst, x.i AS t FROM range({streams}) s(i), range({vertices}) a(i), range({vertices}) b(i), range({ticks}) x(i) WHERE a.i < b.i"),
        ("cx", f"SELECT *, {uniform_sql(seed, 'stream_id', 'src', 'dst', 't')} AS u FROM cg"),
        ("cs", f"SELECT *, last_value(CASE WHEN u < {p_on} THEN 1 WHEN u >= {10000 - p_off} THEN 0 END IGNORE NULLS) OVER (PARTITION BY stream_id, src, dst ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM cx"),
        ("e", f"SELECT stream_id, t, src, dst, {kind('src')} AS src_label, {kind('dst')} AS dst_label, '-' AS elabel FROM cs WHERE s = 1"),
    ]


def hex_number(expr: str, digits: int) -> str:
    """The first hexadecimal digits of an md5 as a number."""
    return f"CAST('0x' || substr(md5({expr}), 1, {digits}) AS BIGINT)"


def link() -> list[Part]:
    """Parts lk and e: pages and the targets of their links."""
    return [
        ("lk", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS target FROM pages"),
        ("e", f"SELECT DISTINCT graph_id, least(x, y) AS src, greatest(x, y) AS dst, CASE WHEN x < y THEN xl ELSE yl END AS src_label, CASE WHEN x < y THEN yl ELSE xl END AS dst_label, '-' AS elabel FROM (SELECT {hex_number('host', 15)} AS graph_id, {hex_number("'page ' || page_id", 15)} AS x, {hex_number('target', 15)} AS y, regexp_extract(host, '\\.([a-z]+)$', 1) AS xl, 'to-' || substr(regexp_replace(target, '^[a-z]+://', ''), 1, 1) AS yl FROM lk WHERE host <> '') WHERE x <> y"),
    ]


def similarity(tau: float, bucket_vectors: int) -> list[Part]:
    norm = lambda v: f"sqrt(list_sum(list_transform({v}, lambda x: CAST(x AS DOUBLE) * x)))"
    return [
        ("sb", f"SELECT greatest(16, count(*) // {bucket_vectors}) AS n FROM embeddings"),
        ("sv", f"SELECT vec_id % n AS graph_id, vec_id, embedding, CAST(label AS VARCHAR) AS label, {norm('embedding')} AS nrm FROM embeddings, sb"),
        ("e", f"SELECT a.graph_id, a.vec_id AS src, b.vec_id AS dst, a.label AS src_label, b.label AS dst_label, '-' AS elabel FROM sv a JOIN sv b ON a.graph_id = b.graph_id AND a.vec_id < b.vec_id WHERE list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: CAST(x[1] AS DOUBLE) * CAST(x[2] AS DOUBLE))) >= {tau} * a.nrm * b.nrm"),
    ]


def fragment_mix(graphs: int = 100, fragments: int = 20, fragment_size: int = 10, graph_size: int = 50, labels: int = 4, edge_labels: int = 1, seed: int = 5) -> list[Part]:
    """Parts ending in e: ``generate.fragment_mix``."""
    poisson = lambda s, mean, key: f"len(list_filter({poisson_table(mean)}, lambda c: c <= {uniform_sql(s, key)}))"
    kind = lambda f, i: f"'V' || (({keyed_sql(seed + 5, f, i)}) % {labels})"
    return [
        ("fv", f"SELECT f, unnest(range(1, n + 1)) AS i FROM (SELECT f, greatest(1, {poisson(seed, fragment_size, 'f')}) AS n FROM range({fragments}) r(f))"),
        ("fe", f"SELECT f, ({keyed_sql(seed + 1, 'f', 'i')}) % i AS p, i AS q FROM fv WHERE ({keyed_sql(seed + 1, 'f', 'i')}) % i <> i UNION SELECT f, ({keyed_sql(seed + 2, 'f', 'i')}) % (i - 1), i FROM fv WHERE i % 5 = 4"),
        ("fs", f"SELECT graph_id, slot, ({keyed_sql(seed + 4, 'graph_id', 'slot')}) % {fragments} AS f FROM (SELECT graph_id, unnest(range(m)) AS slot FROM (SELECT graph_id, greatest(1, CAST(ceil({poisson(seed + 3, graph_size, 'graph_id')} / CAST({fragment_size + 2} AS DOUBLE)) AS BIGINT)) AS m FROM range({graphs}) r(graph_id)))"),
        ("fr", f"SELECT graph_id, slot * 1000 + p AS x, slot * 1000 + q AS y, {kind('f', 'p')} AS xl, {kind('f', 'q')} AS yl, 'e' || (({keyed_sql(seed + 6, 'f', 'p', 'q')}) % {edge_labels}) AS elabel FROM fs JOIN fe USING (f) UNION ALL SELECT s.graph_id, 0, s.slot * 1000, {kind('z.f', '0')}, {kind('s.f', '0')}, 'e0' FROM fs s JOIN fs z ON z.graph_id = s.graph_id AND z.slot = 0 WHERE s.slot > 0"),
        ("e", "SELECT DISTINCT graph_id, least(x, y) AS src, greatest(x, y) AS dst, CASE WHEN x <= y THEN xl ELSE yl END AS src_label, CASE WHEN x <= y THEN yl ELSE xl END AS dst_label, elabel FROM fr WHERE x <> y"),
    ]


def fragment_streams(graphs: int, ticks: int, p_on: int, p_off: int, graph_size: int, labels: int = 4, seed: int = 5) -> list[Part]:
    """Parts fb (the base graphs) and e (the snapshots of the streams): ``generate.fragment_streams``."""
    base = [(n if n != "e" else "fb", b) for n, b in fragment_mix(graphs, graph_size=graph_size, labels=labels, seed=seed)]
    return [
        *base,
        ("fo", "SELECT DISTINCT graph_id, src AS vid, src_label AS label FROM fb UNION SELECT graph_id, dst, dst_label FROM fb"),
        ("fw", f"SELECT * FROM fo UNION ALL SELECT graph_id, vid, 'V' || (({keyed_sql(seed + 7, 'graph_id', 'vid')}) % {labels}) FROM (SELECT graph_id, 1000000 + unnest(range(1, n // 2 + 1)) AS vid FROM (SELECT graph_id, count(*) AS n FROM fo GROUP BY 1))"),
        ("fp", "SELECT a.graph_id, a.vid AS src, b.vid AS dst, a.label AS src_label, b.label AS dst_label, CASE WHEN fb.src IS NULL THEN 0 ELSE 1 END AS b0 FROM fw a JOIN fw b ON a.graph_id = b.graph_id AND a.vid < b.vid LEFT JOIN fb ON fb.graph_id = a.graph_id AND fb.src = a.vid AND fb.dst = b.vid"),
        ("fg", f"SELECT *, {uniform_sql(seed + 8, 'graph_id', 'src', 'dst', 't')} AS u FROM fp, range({ticks}) x(t)"),
        ("fc", f"SELECT *, last_value(CASE WHEN t = 0 THEN b0 WHEN u < {p_on} THEN 1 WHEN u >= {10000 - p_off} THEN 0 END IGNORE NULLS) OVER (PARTITION BY graph_id, src, dst ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS s FROM fg"),
        ("e", "SELECT graph_id AS stream_id, t, src, dst, src_label, dst_label, 'e0' AS elabel FROM fc WHERE s = 1"),
    ]


def embedded(keys: Sequence[str], size: int) -> list[Part]:
    """Parts ending in ex: pairs of cand whose graph really has the pattern, edge by edge in the order ``r`` of per (each touches an earlier one)."""
    ks = k(keys, "g")
    parts = [("m1", f"SELECT {ks}, p.pattern_id, [p.src, p.dst] AS pv, [g.a, g.b] AS gv FROM ga g JOIN per p ON p.r = 1 AND p.src_label = g.a_label AND p.dst_label = g.b_label SEMI JOIN cand c ON {on(keys, 'c', 'g')} AND c.pattern_id = p.pattern_id")]
    end = lambda v, x: f"CASE WHEN list_contains(m.pv, p.{v}) THEN m.gv[list_position(m.pv, p.{v})] = g.{x} ELSE NOT list_contains(m.gv, g.{x}) END"
    for i in range(2, size + 1):
        pv = "CASE WHEN NOT list_contains(m.pv, p.src) THEN list_append(m.pv, p.src) WHEN NOT list_contains(m.pv, p.dst) THEN list_append(m.pv, p.dst) ELSE m.pv END"
        gv = "CASE WHEN NOT list_contains(m.pv, p.src) THEN list_append(m.gv, g.a) WHEN NOT list_contains(m.pv, p.dst) THEN list_append(m.gv, g.b) ELSE m.gv END"
        parts.append((f"m{i}", f"SELECT DISTINCT {ks}, m.pattern_id, {pv} AS pv, {gv} AS gv FROM m{i - 1} m JOIN per p ON p.pattern_id = m.pattern_id AND p.r = {i} JOIN ga g ON {on(keys, 'g', 'm')} AND p.src_label = g.a_label AND p.dst_label = g.b_label WHERE {end('src', 'a')} AND {end('dst', 'b')}"))
    return [*parts, ("ex", f"SELECT DISTINCT {k(keys)}, pattern_id FROM m{size}")]


def word_edges(table: str, ident: str, out: str) -> list[Part]:
    return [
        (f"{out}w", f"SELECT {ident} AS graph_id, list_filter(regexp_split_to_array(lower(text), '[^\\p{{L}}]+'), lambda x: len(x) > 0) AS w FROM {table}"),
        (f"{out}p", f"SELECT graph_id, unnest(list_zip(w[1:len(w) - 1], w[2:len(w)])) AS p FROM {out}w WHERE len(w) > 1"),
        (out, f"SELECT DISTINCT graph_id, least(p[1], p[2]) AS x, greatest(p[1], p[2]) AS y FROM {out}p WHERE p[1] <> p[2]"),
    ]
