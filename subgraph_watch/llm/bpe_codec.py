"""Operator 10, byte-level BPE encoding and decoding with overlapping chunks.

A long text is cut into chunks that overlap. Tasks pre-tokenise the chunks in parallel; a chunk's
first boundaries may be wrong, as it may begin inside a pre-token. The pre-token pattern looks only
forward, so from the first boundary that two neighbouring chunks have in common on, the later one
is right: there the two are stitched. Where an overlap has no common boundary, the text is read on
from the last sure boundary until one is met. The pieces are then encoded. A text of one chunk
needs no stitching and no shuffle. Decoding concatenates the bytes of the tokens.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import tiktoken
from pyspark.sql import Column, DataFrame, functions as F

from .bpe import DEFAULT_TOKENIZER, PRETOKEN, Memo, merged_symbols, pattern, read_ranks
from .common import narrow

CHUNK, OVERLAP = 1 << 15, 1 << 10
#: Characters after a boundary that the pattern may look at before it ends a pre-token there.
LOOKAHEAD = 3
BATCH_BYTES = 8 << 20
ENCODED = "doc_id {id_type}, n_tokens long, token_ids array<int>, round_trip boolean"


def sure_boundaries(chunk: str, base: int, last: bool, find) -> list[int]:
    """Boundaries of a chunk at ``base`` that its right end can't have changed; the last chunk keeps all and its end."""
    n = len(chunk)
    marks = [m.start() for m in find(chunk)]
    if last:
        return [base + m for m in marks] + [base + n]
    return [base + m for m in marks if m <= n - LOOKAHEAD]


def stitch(text: str, chunks: list[list[int]], find) -> list[int]:
    """All pre-token starts of ``text`` and its end, from the sure boundaries of its chunks in order."""
    if not chunks:
        return [0]
    true = list(chunks[0])
    for later in chunks[1:]:
        if not later:
            continue
        # The first boundary in common: candidates are those of the earlier chunks from the later one's start on.
        k, j = bisect_left(true, later[0]), 0
        while k < len(true) and j < len(later) and true[k] != later[j]:
            if true[k] < later[j]:
                k += 1
            else:
                j += 1
        if k == len(true) or j == len(later):
            # None in the overlap: read on from the last sure boundary, one pre-token at a time, until one is met.
            k, at = len(true), true[-1] if true else 0
            while at <= later[-1]:
                m = next(find(text, at), None)
                if m is None or m.end() >= len(text):
                    return true + [len(text)] if not true or true[-1] != len(text) else true
                at = m.end()
                j = bisect_left(later, at)
                if j < len(later) and later[j] == at:
                    break
                true.append(at)
                k += 1
            else:
                continue
        del true[k:]
        true.extend(later[j:])
    return true


def cut(text: str, chunk: int, overlap: int) -> Iterator[tuple[int, str, bool]]:
    """(start, chunk with its overlap to the right, is it the last) of ``text``."""
    n = len(text)
    for start in range(0, max(n, 1), chunk):
        last = start + chunk >= n
        yield start, text[start : start + chunk + (0 if last else overlap)], last


#: Pre-tokens whose identifiers a worker keeps; the merge of another takes a few microseconds.
CODEC_MEMO = 150_000
#: Characters from which a pre-token is merged by our own heap, whose time grows with n log n.
LONG_PIECE = 64


class Codec:
    """Encodes pre-tokens to identifiers and back; one for a worker.

    Short pre-tokens are merged by the public ``encode_ordinary`` of a byte-pair library over the
    same ranks and pattern (a pre-token by itself is one pre-token there too), which takes a tenth
    of the time; long ones by ``merged_symbols``. Both give the same identifiers.
    """

    def __init__(self, ranks: dict[bytes, int], pretoken: str = PRETOKEN) -> None:
        self.find = pattern(pretoken)
        self.ranks = ranks
        self.merge = tiktoken.Encoding("pieces", pat_str=pretoken, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.memo = Memo(self.encode_piece, CODEC_MEMO)
        size = max(ranks.values(), default=-1) + 1
        self.bytes_of: list[bytes] = [b""] * size
        for token, rank in ranks.items():
            self.bytes_of[rank] = token

    def encode_piece(self, piece: str) -> tuple[int, ...]:
        if len(piece) < LONG_PIECE:
            return tuple(self.merge(piece))
        raw = piece.encode()
        starts = [*merged_symbols(raw, self.ranks), len(raw)]
        return tuple(self.ranks[raw[a:b]] for a, b in zip(starts, starts[1:]))

    def encode_pieces(self, pieces: list[str]) -> np.ndarray:
        return np.fromiter(chain.from_iterable(map(self.memo.__getitem__, pieces)), np.int32)

    def encode(self, text: str) -> np.ndarray:
        return self.encode_pieces(self.find.findall(text))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


class _Rows:
    """Collects encoded rows and hands them out as batches of bounded size."""

    def __init__(self, schema: pa.Schema) -> None:
        self.schema = schema
        self.clear()

    def clear(self) -> None:
        self.keys, self.ids, self.sizes, self.same, self.held = [], [], [], [], 0

    def add(self, key, ids: np.ndarray | None, same: bool | None) -> None:
        self.keys.append(key)
        self.ids.append(ids if ids is not None else np.zeros(0, np.int32))
        self.sizes.append(None if ids is None else len(ids))
        self.same.append(same)
        self.held += 0 if ids is None else ids.nbytes

    def batch(self) -> pa.RecordBatch:
        offsets = np.concatenate([[0], np.cumsum([s or 0 for s in self.sizes])]).astype(np.int32)
        values = pa.array(np.concatenate([*self.ids, np.zeros(0, np.int32)]), pa.int32())
        lists = pa.ListArray.from_arrays(pa.array(offsets), values, mask=pa.array([s is None for s in self.sizes], pa.bool_()) if self.sizes else None)
        out = pa.record_batch([pa.array(self.keys, self.schema.field(0).type), pa.array(self.sizes, pa.int64()), lists, pa.array(self.same, pa.bool_())], names=["doc_id", "n_tokens", "token_ids", "round_trip"])
        self.clear()
        return out


def encode_documents(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER, chunk: int = CHUNK, overlap: int = OVERLAP, pretoken: str = PRETOKEN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, token_ids, round_trip) of every row of ``docs``.

    ``round_trip`` says that decoding the identifiers gave the text's bytes again. An empty text has
    no tokens; a null text gives nulls. Repeated rows are encoded each: rows are told apart by their
    place, not by ``doc_id``, which may be null.
    """
    d = narrow(docs, id_col, text_col)
    id_type = d.schema["_0"].dataType.simpleString()
    schema = ENCODED.format(id_type=id_type)
    shared = d.sparkSession.sparkContext.broadcast(read_ranks(tokenizer))

    def encode_short(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(shared.value, pretoken)
        for batch in batches:
            rows = _Rows(batch.schema)
            for key, value in zip(batch.column(0).to_pylist(), batch.column(1)):
                text = value.as_py()
                ids = None if text is None else codec.encode(text)
                rows.add(key, ids, None if text is None else codec.decode(ids.tolist()) == text.encode())
                if rows.held > BATCH_BYTES:
                    yield rows.batch()
            yield rows.batch()

    def cut_long(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, key, value in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                parts = list(cut(value.as_py(), chunk, overlap))
                for k in range(0, len(parts), 64):
                    some = parts[k : k + 64]
                    yield pa.record_batch([pa.array([row] * len(some), pa.int64()), pa.array([key] * len(some), batch.schema.field(1).type), pa.array([p[0] for p in some], pa.int64()), pa.array([p[2] for p in some]), pa.array([p[1] for p in some], pa.string())], names=["_row", "_0", "_start", "_last", "_chunk"])

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find = pattern(pretoken).finditer
        for batch in batches:
            for k in range(batch.num_rows):
                b = batch.slice(k, 1)
                base, last, text = b.column(2)[0].as_py(), b.column(3)[0].as_py(), b.column(4)[0].as_py()
                own = text if last else text[:chunk]
                yield pa.record_batch([b.column(0), b.column(1), b.column(2), pa.array([own], pa.string()), pa.array([sure_boundaries(text, base, last, find)], pa.list_(pa.int64()))], names=["_row", "_0", "_start", "_own", "_marks"])

    def encode_long(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(shared.value, pretoken)
        row, key, owns, marks = None, None, [], []
        out: _Rows | None = None

        def close() -> None:
            text = "".join(owns)
            cuts = stitch(text, marks, codec.find.finditer)
            ids = codec.encode_pieces([text[a:b] for a, b in zip(cuts, cuts[1:])])
            out.add(key, ids, codec.decode(ids.tolist()) == text.encode())

        for batch in batches:
            out = out or _Rows(pa.schema([batch.schema.field(1)]))
            for k in range(batch.num_rows):
                r = batch.column(0)[k].as_py()
                if r != row and row is not None:
                    close()
                    owns, marks = [], []
                    if out.held > BATCH_BYTES:
                        yield out.batch()
                row, key = r, batch.column(1)[k].as_py()
                owns.append(batch.column(3)[k].as_py())
                marks.append(batch.column(4)[k].values.slice(0).to_pylist())
        if row is not None:
            close()
            yield out.batch()

    long = F.char_length("_1") > chunk
    short = d.where(~F.coalesce(long, F.lit(False))).mapInArrow(encode_short, schema)
    part = f"_row long, _0 {id_type}, _start long, _last boolean, _chunk string"
    stitched = (
        d.where(long)
        .select(F.monotonically_increasing_id().alias("_row"), "_0", "_1")
        .mapInArrow(cut_long, part)
        .repartition("_row", "_start")  # the chunks of one text go to many tasks
        .mapInArrow(mark, f"_row long, _0 {id_type}, _start long, _own string, _marks array<long>")
        .repartition("_row")
        .sortWithinPartitions("_row", "_start")
        .mapInArrow(encode_long, schema)
    )
    return short.unionByName(stitched)


def decode_ids(docs: DataFrame, ids: Column, tokenizer: str = DEFAULT_TOKENIZER) -> Column:
    """Column of the bytes that the identifiers stand for; null for null."""
    shared = docs.sparkSession.sparkContext.broadcast(read_ranks(tokenizer))

    def decode(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        codec = Codec(shared.value)
        for batch in batches:
            yield pa.array([None if v is None else codec.decode(v) for v in batch.to_pylist()], pa.binary())

    decode.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(decode, "binary")(ids)
