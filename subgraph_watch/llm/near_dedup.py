"""Operator 6, near-duplicate removal with an LSH forest over MinHash signatures.

A document's signature is the minima of 128 hash functions over its word 3-grams. The forest is 16
sorted orders of the documents, each by 8 of the minima. In an order, documents with a longest
common prefix are neighbours; the depth at which a region counts as one is adaptive: it is the
least, from 2 on, at which the region has at most ``REGION`` documents, and all pairs in it are
candidates. Next neighbours are candidates wherever they share at least 2 minima, so a dense region
stays linked where it is split. Candidates are verified on whole signatures, and the verified pairs'
connected components are the groups. Documents with equal signatures are joined beforehand.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .common import narrow, settle, unused
from .components import components
from .textbatch import as_array, mix64, row_words, slabs, span_hash, views

SHINGLE = 3
TREES, DEPTH, LEAST_DEPTH = 16, 8, 2
HASHES = TREES * DEPTH
#: Documents of a region whose pairs are all candidates; a larger region is taken at a greater depth.
REGION = 32
#: Least share of equal minima (an estimate of the Jaccard similarity of the 3-gram sets) of a verified pair.
SIMILARITY = 0.45

_rng = np.random.default_rng(20240229)
_FLIP = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint32)
_TURN = _rng.integers(0, 1 << 31, HASHES, dtype=np.uint32) * np.uint32(2) + np.uint32(1)


def shingles(data: np.ndarray, offsets: np.ndarray, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
    """(32-bit shingle hashes of rows [i, j), number of them in each row); a text of 1 or 2 words has one shingle."""
    buf, s, e, bounds = row_words(data, offsets, i, j)
    words = span_hash(buf, s, e)
    count = np.diff(bounds)
    row = np.repeat(np.arange(j - i), count)
    h = words * np.uint64(0x9E3779B97F4A7C15)
    for k in range(1, SHINGLE):
        nxt = np.zeros(len(words), np.uint64)
        if len(words) > k:
            nxt[:-k] = np.where(row[k:] == row[:-k], words[k:] | np.uint64(1), np.uint64(0))
        h = mix64(h + nxt) * np.uint64(0xC2B2AE3D27D4EB4F + 2 * k)
    left = np.repeat(bounds[1:], count) - np.arange(len(words))
    keep = (left >= SHINGLE) | (np.arange(len(words)) == np.repeat(bounds[:-1], count))
    return (h[keep] >> np.uint64(32)).astype(np.uint32), np.bincount(row[keep], minlength=j - i)


def signatures(column) -> pa.Array:
    """Signature of each row as 128 16-bit numbers in a binary; null for a row without words."""
    data, offsets = views(column)
    n = len(offsets) - 1
    sig, has = np.zeros((n, HASHES), np.uint16), np.zeros(n, bool)
    for i, j in slabs(offsets):
        x, count = shingles(data, offsets, i, j)
        rows = np.flatnonzero(count)
        if not len(rows):
            continue
        has[i + rows] = True
        starts = (np.cumsum(count) - count)[rows]
        for k in range(HASHES):
            low = np.minimum.reduceat((x ^ _FLIP[k]) * _TURN[k], starts)
            sig[i + rows, k] = (low * np.uint32(0x9E3779B1)) >> np.uint32(16)
    width = 2 * HASHES
    values = pa.Array.from_buffers(pa.binary(width), n, [None, pa.py_buffer(np.ascontiguousarray(sig))]).cast(pa.binary())
    return pa.Array.from_buffers(pa.binary(), n, [pa.py_buffer(np.packbits(has, bitorder="little")), *values.buffers()[1:]]) if n else pa.array([], pa.binary())


def _udf(f, result: str, n_args: int = 1):
    f.__annotations__ = {"batches": Iterator[pa.Array] if n_args == 1 else Iterator[tuple[pa.Array, ...]], "return": Iterator[pa.Array]}
    return F.arrow_udf(f, result)


def sign(docs: DataFrame) -> DataFrame:
    """(id, sig) of the rows (_0, _1) that have words. Rows without go here, not by a filter over the signature: that would be computed twice."""

    def batches_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = pa.record_batch([batch.column(0), signatures(batch.column(1))], names=["id", "sig"])
            yield out.filter(out.column(1).is_valid())

    return docs.select(F.col("_0").cast("long"), "_1").mapInArrow(batches_of, "id long, sig binary")


def agreement(a: Column, b: Column) -> Column:
    """Share of equal minima of two signatures."""

    def agree(batches):
        for x, y in batches:
            u, v = (views(c)[0] for c in (x, y))
            lo = [views(c)[1] for c in (x, y)]
            u, v = (np.frombuffer(d[o[0] : o[-1]].tobytes(), np.uint16).reshape(-1, HASHES) for d, o in zip((u, v), lo))
            yield pa.array((u == v).mean(axis=1), pa.float64())

    return _udf(agree, "double", 2)(a, b)


def region_pairs(keys: np.ndarray, tree: np.ndarray, ids: np.ndarray, region: int = REGION) -> tuple[np.ndarray, np.ndarray]:
    """Candidate pairs of one sorted stretch of the forest; ``keys`` has a row of ``DEPTH`` minima a document."""
    n = len(ids)
    if n < 2:
        return ids[:0], ids[:0]
    same = (keys[1:] == keys[:-1]) & (tree[1:] == tree[:-1])[:, None]
    shared = np.concatenate([[0], np.cumprod(same, axis=1).sum(axis=1)])  # minima in common with the row before
    near = np.flatnonzero(shared >= LEAST_DEPTH)
    left, right = [near - 1], [near]
    open_ = np.ones(n, bool)
    for depth in range(LEAST_DEPTH, DEPTH + 1):
        head = shared < depth
        run = np.cumsum(head) - 1
        size = np.bincount(run)[run]
        settled = open_ & (size <= region)
        for off in range(2, int(size[settled].max()) if settled.any() else 0):
            at = np.flatnonzero(settled[:-off] & (run[:-off] == run[off:]))
            left.append(at)
            right.append(at + off)
        open_ &= ~settled
    if open_.any():  # as deep as an order goes: everyone with the first of the region
        first = np.maximum.accumulate(np.where(shared < DEPTH, np.arange(n), 0))
        at = np.flatnonzero(open_ & (first < np.arange(n)))
        left.append(first[at])
        right.append(at)
    a, b = ids[np.concatenate(left)], ids[np.concatenate(right)]
    return np.minimum(a, b), np.maximum(a, b)


def candidate_pairs(signed: DataFrame, region: int = REGION) -> DataFrame:
    """(a, b), a < b: candidates of the forest over (id, sig).

    The sorted orders are cut into tasks. The rows at both sides of a cut meet once more, so all
    pairs of the uncut orders are there, wherever the cuts lie.
    """
    minima = F.expr(f"transform(sequence(0, {TREES - 1}), t -> substring(sig, t * {2 * DEPTH} + 1, {2 * DEPTH}))")
    trees = signed.select("id", F.posexplode(minima).alias("tree", "key"))

    def neighbours(rims: int):
        """Rows (a, b, tree, key): pairs, and with ``rims`` so many rows of each end of the stretch, without ``b``."""

        def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            got = list(batches)
            if not got:
                return
            t = pa.Table.from_batches(got).combine_chunks()
            data, offsets = views(t["key"])
            keys = np.frombuffer(data[offsets[0] : offsets[-1]].tobytes(), np.uint16).reshape(-1, DEPTH)
            a, b = region_pairs(keys, t["tree"].to_numpy(), t["id"].to_numpy(), region)
            pairs = np.unique(np.stack([a, b], axis=1), axis=0) if len(a) else np.zeros((0, 2), np.int64)
            pairs = pairs[pairs[:, 0] != pairs[:, 1]]
            for k in range(0, len(pairs), 1 << 16):
                some = pairs[k : k + (1 << 16)]
                yield pa.record_batch([pa.array(some[:, 0]), pa.array(some[:, 1]), pa.nulls(len(some), pa.int32()), pa.nulls(len(some), pa.binary())], names=["a", "b", "tree", "key"])
            n = t.num_rows
            if rims and n:
                at = pa.array(np.unique(np.concatenate([np.arange(min(rims, n)), np.arange(max(0, n - rims), n)])))
                ends = t.take(at)
                yield pa.record_batch([as_array(ends["id"]), pa.nulls(len(at), pa.int64()), as_array(ends["tree"]).cast(pa.int32()), as_array(ends["key"]).cast(pa.binary())], names=["a", "b", "tree", "key"])

        return find

    form = "a long, b long, tree int, key binary"
    cut = settle(trees.repartitionByRange("tree", "key", "id").sortWithinPartitions("tree", "key", "id").select("tree", "key", "id").mapInArrow(neighbours(region), form))
    rims = cut.where("b is null").select("tree", "key", F.col("a").alias("id"))
    over = rims.repartition("tree").sortWithinPartitions("tree", "key", "id").mapInArrow(neighbours(0), form)
    return cut.where("b is not null").select("a", "b").unionByName(over.select("a", "b")).distinct()


def similar_pairs(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(a, b, similarity), a < b: verified pairs, and each document with the first one of an equal signature."""
    d = narrow(docs, id_col, text_col).where("_0 is not null")
    signed = settle(sign(d))
    keyed = signed.select("id", F.xxhash64("sig").alias("h1"), F.xxhash64("sig", F.lit(1)).alias("h2"))
    first = settle(keyed.groupBy("h1", "h2").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("n")))
    equal = keyed.join(first.where("n > 1"), ["h1", "h2"]).where("id <> rep").select(F.col("rep").alias("a"), F.col("id").alias("b"), F.lit(1.0).alias("similarity")).distinct()
    base = signed.join(first.select(F.col("rep").alias("id")), "id", "left_semi")
    sig = lambda c: base.select(F.col("id").alias(c), F.col("sig").alias(f"sig_{c}"))
    checked = candidate_pairs(base).join(sig("a"), "a").join(sig("b"), "b").select("a", "b", agreement(F.col("sig_a"), F.col("sig_b")).alias("similarity"))
    return checked.where(F.col("similarity") >= similarity).unionByName(equal)


def near_groups(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(node, root) of the documents that have near copies; the root, the least identifier, is the one that stays."""
    return components(similar_pairs(docs, similarity, id_col, text_col).select("a", "b"))


def near_dedup(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that stay: (doc_id, near_copies), the latter the sorted identifiers that go in its favour.

    Identifiers are integers. Texts without words (null, empty, blank) have no near copies and all
    stay, and so do rows without an identifier. Rows that repeat an identifier are one document.
    """
    groups = settle(near_groups(docs, similarity, id_col, text_col))
    copies = groups.where("node <> root").groupBy(F.col("root").alias("_id")).agg(F.sort_array(F.collect_list("node")).alias("_c"))
    gone = groups.where("node <> root").select(F.col("node").alias("_id"))
    ids = narrow(docs, id_col).select(F.col("_0").cast("long").alias("_id"))
    return ids.where("_id is not null").distinct().unionByName(ids.where("_id is null")).join(gone, "_id", "left_anti").join(copies, "_id", "left").select(F.col("_id").alias("doc_id"), F.coalesce("_c", F.array().cast("array<long>")).alias("near_copies"))


def keep_one_of_near(docs: DataFrame, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of ``docs``, all columns, without those that go in favour of a near copy."""
    groups = settle(near_groups(docs, similarity, id_col, text_col))
    (mark,) = unused(docs, "_gone")
    gone = groups.where("node <> root").select(F.col("node").alias(mark))
    return docs.join(gone, F.col(f"`{id_col}`").cast("long") == F.col(mark), "left_anti")
