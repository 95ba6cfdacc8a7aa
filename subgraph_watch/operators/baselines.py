"""The two index baselines: label paths of each graph, and small connected fragments (all, or mined)."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from itertools import permutations

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..session import settle, small
from .graph import KEYS
from .pathtree import expand


def path_index(adj: DataFrame, max_len: int = 4, keys: Sequence[str] = KEYS, buckets: int | None = None) -> DataFrame:
    """(keys, feature, n): label paths of up to ``max_len`` edges with how often they occur.

    ``buckets`` hashes them: a collision only adds counts on the stream's side, so it stays sound.
    """
    p = expand(adj, max_len, keys=keys)
    feature = F.col("labels") if buckets is None else (F.conv(F.substring(F.md5(F.col("labels").cast("binary")), 1, 8), 16, 10).cast("long") % F.lit(buckets)).cast("string")
    return p.groupBy(*keys, feature.alias("feature")).agg(F.count(F.lit(1)).alias("n"))


def feature_filter(index: DataFrame, pattern_index: DataFrame, keys: Sequence[str] = KEYS, use_counts: bool = True, pattern_key: str = "graph_id") -> DataFrame:
    """(keys, pattern_id): graphs that have all features of the pattern (``use_counts``: as often)."""
    q = pattern_index.select(F.col(pattern_key).alias("pattern_id"), "feature", F.col("n").alias("_q"))
    need = q.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("_need"))
    met = index.join(small(q), "feature")
    if use_counts:
        met = met.where("_q <= n")
    return met.groupBy(*keys, "pattern_id").agg(F.count(F.lit(1)).alias("_n")).join(small(need), "pattern_id").where("_n = _need").select(*keys, "pattern_id")


def fragments3(adj: DataFrame, keys: Sequence[str] = KEYS) -> DataFrame:
    """(keys, feature, n): connected fragments of at most 3 edges: edge, 2-path, 3-path, 3-star, triangle; n is 1.

    Codes are label strings that don't depend on where a fragment is read from.
    """
    e = adj.select(*keys, "a", "b", "a_label", "b_label")
    code = lambda tag, *parts: F.concat_ws(":", F.lit(tag), F.concat_ws(">", *parts)).alias("feature")
    edge = e.where("a < b").select(*keys, code("E", F.least("a_label", "b_label"), F.greatest("a_label", "b_label")))
    m = e.select(*keys, F.col("a").alias("b"), F.col("b").alias("c"), F.col("b_label").alias("c_label"))
    two = settle(e.join(m, [*keys, "b"]).where("a <> c").select(*keys, "a", "b", "c", "a_label", "b_label", "c_label"))
    p2 = two.where("a < c").select(*keys, code("P", F.least("a_label", "c_label"), "b_label", F.greatest("a_label", "c_label")))
    d = e.select(*keys, F.col("a").alias("c"), F.col("b").alias("d"), F.col("b_label").alias("d_label"))
    three = two.join(d, [*keys, "c"]).where("d <> b")
    fore, back = F.concat_ws(">", "a_label", "b_label", "c_label", "d_label"), F.concat_ws(">", "d_label", "c_label", "b_label", "a_label")
    p3 = three.where("a <> d").select(*keys, F.concat(F.lit("Q:"), F.least(fore, back)).alias("feature"))
    tri = three.where("a = d and a < b and b < c").select(*keys, F.concat(F.lit("T:"), F.array_join(F.sort_array(F.array("a_label", "b_label", "c_label")), ">")).alias("feature"))
    leaf = e.select(*keys, F.col("a").alias("b"), F.col("b").alias("d"), F.col("b_label").alias("d_label"))
    star = two.where("a < c").join(leaf, [*keys, "b"]).where("c < d").select(*keys, F.concat(F.lit("S:"), F.col("b_label"), F.lit(":"), F.array_join(F.sort_array(F.array("a_label", "c_label", "d_label")), ">")).alias("feature"))
    out = edge
    for more in (p2, p3, tri, star):
        out = out.unionByName(more)
    return out.distinct().withColumn("n", F.lit(1).cast("long"))


def canonical_code(edges: list[tuple[int, int]], label: dict[int, str]) -> str:
    """A code that two labelled graphs share just when they are isomorphic. For fragments of a few edges.

    Vertices are sorted by a refined colour; the least edge list over the orders within equal colours is the code.
    """
    near: dict[int, set[int]] = {v: set() for v in label}
    for a, b in edges:
        near[a].add(b)
        near[b].add(a)
    colour = {v: (label[v],) for v in label}
    for _ in range(len(label)):
        names = {c: i for i, c in enumerate(sorted({(colour[v], tuple(sorted(colour[w] for w in near[v]))) for v in label}))}
        fresh = {v: (label[v], names[(colour[v], tuple(sorted(colour[w] for w in near[v])))]) for v in label}
        if len(set(fresh.values())) == len(set(colour.values())):
            break
        colour = fresh
    classes: dict[tuple, list[int]] = {}
    for v in sorted(label, key=lambda v: (colour[v], v)):
        classes.setdefault(colour[v], []).append(v)

    def orders(groups: list[list[int]]) -> Iterator[list[int]]:
        if not groups:
            yield []
            return
        for head in permutations(groups[0]):
            for tail in orders(groups[1:]):
                yield [*head, *tail]

    best = None
    for order in orders(list(classes.values())):
        at = {v: i for i, v in enumerate(order)}
        form = (tuple(label[v] for v in order), tuple(sorted((min(at[a], at[b]), max(at[a], at[b])) for a, b in edges)))
        best = form if best is None or form < best else best
    return "|".join(best[0]) + ";" + ",".join(f"{a}-{b}" for a, b in best[1])


def _coded(embeddings: DataFrame) -> DataFrame:
    """Adds ``feature``, the canonical code of each embedding's edges; computed in Arrow batches."""

    def code(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        memo: dict[tuple, str] = {}
        for batch in batches:
            out = []
            for row in batch.to_pylist():
                ids: dict[int, int] = {}
                label, es = {}, []
                for e in row:
                    a, b = ids.setdefault(e["src"], len(ids)), ids.setdefault(e["dst"], len(ids))
                    label[a], label[b] = e["src_label"], e["dst_label"]
                    es.append((a, b))
                key = (tuple(sorted(es)), tuple(sorted(label.items())))
                if key not in memo:
                    memo[key] = canonical_code(es, label)
                out.append(memo[key])
            yield pa.array(out, pa.string())

    code.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return embeddings.withColumn("feature", F.arrow_udf(code, "string")(F.col("es")))


def support_fn(n_graphs: int, share: float = 0.1, max_size: int = 10) -> Callable[[int], int]:
    """Graphs that a fragment of a size must occur in: 1 up to 3 edges, then rising to ``share`` of all at ``max_size``."""
    return lambda size: 1 if size <= 3 else max(1, round(share * n_graphs * (size - 3) / max(1, max_size - 3)))


def mine_fragments(edges: DataFrame, max_size: int = 10, share: float = 0.1, keys: Sequence[str] = KEYS, gamma: float | None = None, support: Callable[[int], int] | None = None) -> DataFrame:
    """(keys, feature, n): frequent connected fragments by level-wise growth, one edge a level.

    A fragment below its size's support is not grown: no larger one can be frequent. ``gamma`` keeps
    only fragments that are rarer by that factor than the rarest of their parts one edge smaller.
    """
    names = list(keys)
    form = F.struct("src", "dst", "src_label", "dst_label")
    wire = settle(edges.select(*names, "src", "dst", form.alias("e")))
    graphs = edges.select(*names).distinct().count()
    least = support or support_fn(graphs, share, max_size)
    level = wire.select(*names, F.array("e").alias("es"))
    found, parts = None, None
    for size in range(1, max_size + 1):
        coded = settle(_coded(level))
        posting = coded.select(*names, "feature").distinct()
        counts = posting.groupBy("feature").agg(F.count(F.lit(1)).alias("_s")).where(F.col("_s") >= least(size))
        frequent = settle(counts)
        kept = frequent
        if gamma is not None and parts is not None:
            rarest = coded.select("feature", "from").distinct().join(parts.select(F.col("feature").alias("from"), F.col("_s").alias("_p")), "from").groupBy("feature").agg(F.min("_p").alias("_p"))
            kept = frequent.join(rarest, "feature").where(F.col("_p") >= F.lit(gamma) * F.col("_s")).select("feature", "_s")
        rows = posting.join(kept.select("feature"), "feature", "left_semi").withColumn("n", F.lit(1).cast("long")).select(*names, "feature", "n")
        found = rows if found is None else found.unionByName(rows)
        if size == max_size or frequent.isEmpty():
            break
        parts = frequent
        grown = coded.join(frequent.select("feature"), "feature", "left_semi").join(wire, names)
        touches = F.exists("es", lambda x: (x["src"] == F.col("src")) | (x["dst"] == F.col("src")) | (x["src"] == F.col("dst")) | (x["dst"] == F.col("dst")))
        new = ~F.exists("es", lambda x: (x["src"] == F.col("src")) & (x["dst"] == F.col("dst")))
        level = grown.where(touches & new).select(*names, F.col("feature").alias("from"), F.sort_array(F.array_append("es", F.col("e"))).alias("es"))
        level = level.groupBy(*names, "es").agg(F.min("from").alias("from")) if gamma is None else level.distinct()
        level = level.select(*names, "es", "from")
    return found.distinct()


def pattern_fragments(patterns: DataFrame, index: DataFrame, pattern_key: str = "graph_id") -> DataFrame:
    """(pattern key, feature, n): the connected fragments of the patterns, up to the index's largest, that ``index`` has."""
    known = {r["feature"] for r in small(index.select("feature").distinct()).collect()}

    def parts(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        edges = [tuple(r) for r in rows[["src", "dst", "src_label", "dst_label"]].itertuples(index=False)]
        found, level, seen = set(), {frozenset([k]) for k in range(len(edges))}, set()
        while level:
            grown = set()
            for some in level:
                mine = [edges[k] for k in some]
                code = canonical_code([(a, b) for a, b, *_ in mine], {v: x for a, b, la, lb in mine for v, x in ((a, la), (b, lb))})
                if code in known:
                    found.add(code)
                ends = {v for a, b, *_ in mine for v in (a, b)}
                if len(some) < largest:
                    grown |= {some | {k} for k, e in enumerate(edges) if k not in some and (e[0] in ends or e[1] in ends)}
            seen |= level
            level = grown - seen
        return pd.DataFrame({pattern_key: [key[0]] * len(found), "feature": sorted(found), "n": [1] * len(found)})

    largest = max((f.rpartition(";")[2].count(",") + 1 for f in known), default=1)
    return patterns.select(pattern_key, "src", "dst", "src_label", "dst_label").groupBy(pattern_key).applyInPandas(parts, f"{pattern_key} {patterns.schema[pattern_key].dataType.simpleString()}, feature string, n long")


def fragment_filter(index: DataFrame, pattern_fragments: DataFrame, patterns: DataFrame, keys: Sequence[str] = KEYS, pattern_key: str = "graph_id") -> DataFrame:
    """(keys, pattern_id): graphs that have every indexed fragment that the pattern has.

    Only fragments of the index count; a pattern without any keeps all graphs. ``patterns`` names all patterns.
    """
    known = index.select("feature").distinct()
    q = pattern_fragments.select(F.col(pattern_key).alias("pattern_id"), "feature").distinct().join(known, "feature", "left_semi")
    need = q.groupBy("pattern_id").agg(F.count(F.lit(1)).alias("_need"))
    graphs = index.select(*keys).distinct()
    free = graphs.join(small(patterns.select(F.col(pattern_key).alias("pattern_id")).distinct().join(need, "pattern_id", "left_anti")))
    met = index.select(*keys, "feature").distinct().join(small(q), "feature").groupBy(*keys, "pattern_id").agg(F.count(F.lit(1)).alias("_n")).join(small(need), "pattern_id").where("_n = _need").select(*keys, "pattern_id")
    return met.unionByName(free.select(*keys, "pattern_id"))
