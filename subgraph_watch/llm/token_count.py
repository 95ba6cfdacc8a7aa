"""Operator 4, token counts by heap-and-linked-list byte-pair merging.

The lowest-ranked adjacent pair is merged again and again; a pre-token's count is its bytes minus
the merges made. No token identifiers are produced. Pre-tokens repeat a lot, so each worker keeps
the counts of those it has met.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .bpe import DEFAULT_TOKENIZER, PRETOKEN, Memo, merged_symbols, pattern, read_ranks
from .common import narrow


def piece_count(piece: str, ranks: dict[bytes, int]) -> int:
    raw = piece.encode()
    return 1 if raw in ranks else len(merged_symbols(raw, ranks))


def token_count(docs: DataFrame, text: Column, tokenizer: str = DEFAULT_TOKENIZER, pretoken: str = PRETOKEN) -> Column:
    """Column of token counts: 0 for an empty text, null for a null one."""
    shared = docs.sparkSession.sparkContext.broadcast(read_ranks(tokenizer))

    def count(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        ranks, find = shared.value, pattern(pretoken).findall
        memo = Memo(lambda piece: piece_count(piece, ranks))
        look = memo.__getitem__
        for batch in batches:
            yield pa.array([None if t is None else sum(map(look, find(t))) for t in (v.as_py() for v in batch)], pa.int64())

    count.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(count, "long")(text)


def count_tokens(docs: DataFrame, tokenizer: str = DEFAULT_TOKENIZER, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, n_bytes) of every row; null text gives nulls. Repeated rows are counted each."""
    d = narrow(docs, id_col, text_col)
    return d.select(F.col("_0").alias("doc_id"), token_count(d, F.col("_1"), tokenizer).alias("n_tokens"), F.octet_length("_1").cast("long").alias("n_bytes"))
