"""Operator 8, line dedup by winnowing over word hashes.

A repeat is a run of ``RUN_WORDS`` words, wherever in a line it begins or ends, that occurs at an
earlier place (by identifier, then word). All words of all repeats are deleted; the first place of
a run never is.

A gram begins at each word and has ``GRAM_WORDS`` words. Each run selects the least gram inside it,
so equal runs select equal grams, and neighbouring runs mostly the same one. The neighbouring runs
that select a gram at one place make a cell: the match around the gram, as far as it goes both ways.
Of equal cells all but the first are deleted whole, by one hash a cell. Only the first of each of
several different cells around one gram (where matches end, or copies differ) is taken apart into
its runs, in a second reading of the texts that a bit table guides: each run but the first of
its hash is deleted. So no pair of places is compared, and a match that is too short can't hide
another one.

A repeat stays where none of its words begins a line or a sentence, so a period inside one sentence
isn't a repeat, nor what two versions of one sentence share. Where a repeat takes a single word off the line at its border and is long enough without it, that
word stays: the neighbours of repeated lines are often equal in one word by chance.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F
from pyspark.sql.types import LongType

from .common import narrow, settle, unused
from .textbatch import mix64, row_words, slabs, span_hash, views, word_spans

GRAM_WORDS, RUN_WORDS = 20, 40
_STOPS, _CLOSING = np.frombuffer(b".!?:;", np.uint8), np.frombuffer(b"\"')]", np.uint8)
#: Bits of the table of places to take apart: eight a place, within these powers of two. A full table costs shuffle, not results.
TABLE_BITS = (16, 28)
_BASE = np.uint64(0xD6E8FEB86659FD93)
_INVERSE = np.uint64(pow(0xD6E8FEB86659FD93, -1, 1 << 64))


def least_in_windows(values: np.ndarray, width: int) -> np.ndarray:
    """Place of the least value of each ``width`` neighbours; the rightmost of equal ones."""
    best, step = np.arange(len(values)), 1
    while step < width:
        hop = min(step, width - step)
        l, r = best[: len(best) - hop], best[hop:]
        best = np.where(values[l] < values[r], l, r)
        step += hop
    return best


@dataclass
class Cells:
    """The cells of some rows: neighbouring runs that select one gram. ``head`` is the place of a cell's first run in ``start`` and ``run``."""

    gram: np.ndarray  # hash of the selected gram
    cell: np.ndarray  # hash of all words from the first run to the end of the last
    head: np.ndarray
    size: np.ndarray  # number of runs
    start: np.ndarray  # first word of each run
    run: np.ndarray  # hash of each run


def select_cells(words: np.ndarray, bounds: np.ndarray, gram_words: int, run_words: int) -> Cells:
    """The cells of rows whose words have the hashes ``words``; ``bounds`` are the first word of each row and the end."""
    n = len(words)
    if n < run_words:
        none = np.zeros(0, np.int64)
        return Cells(none.view(np.uint64), none.view(np.uint64), none, none, none, none.view(np.uint64))
    power, back = (np.concatenate([np.ones(1, np.uint64), np.multiply.accumulate(np.full(n, base))]) for base in (_BASE, _INVERSE))
    prefix = np.concatenate([np.zeros(1, np.uint64), np.cumsum(words * power[:-1])])

    def spans(first: np.ndarray, length) -> np.ndarray:
        """Hash of the ``length`` words from each of ``first``: polynomial in their order, the place taken out."""
        return mix64((prefix[first + length] - prefix[first]) * back[first] + np.asarray(length).astype(np.uint64))

    gram, run = spans(np.arange(n + 1 - gram_words), gram_words), spans(np.arange(n + 1 - run_words), run_words)
    chosen = least_in_windows(gram, run_words - gram_words + 1)
    left = np.repeat(bounds[1:], np.diff(bounds))[: len(run)]  # end of the row
    start = np.flatnonzero(np.arange(len(run)) + run_words <= left)
    pick = chosen[start]
    head = np.flatnonzero(np.diff(pick, prepend=-1))
    size = np.diff(head, append=len(start))
    return Cells(gram[pick[head]], spans(start[head], size - 1 + run_words), head, size, start, run[start])


def place_code(at, size):
    """A cell's first word and number of runs (at most ``RUN_WORDS``) in one number."""
    return (at << 8) | size


def _scan(gram_words: int, run_words: int, emit):
    """Calls ``emit`` with each slab's columns (doc, version), cells, the row of each cell and its first word there."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = views(batch.column(1))
            for i, j in slabs(offsets):
                buf, s, e, bounds = row_words(data, offsets, i, j)
                cells = select_cells(span_hash(buf, s, e), bounds, gram_words, run_words)
                if not len(cells.head):
                    continue
                row = np.searchsorted(bounds, cells.start[cells.head], side="right") - 1
                out = emit([batch.column(k).slice(i, j - i) for k in (0, 2)], cells, row, cells.start[cells.head] - bounds[row])
                if out is not None:
                    yield out

    return scan


def _cells(gram_words: int, run_words: int):
    """Rows (doc, version, gram, cell, place): a row for each cell."""

    def emit(own, c: Cells, row, at):
        doc, version = (x.take(pa.array(row)) for x in own)
        return pa.record_batch([doc, version, pa.array(c.gram.view(np.int64)), pa.array(c.cell.view(np.int64)), pa.array(place_code(at, c.size))], names=["doc", "version", "gram", "cell", "place"])

    return _scan(gram_words, run_words, emit)


def _runs(gram_words: int, run_words: int, table):
    """Rows (doc, gram, version, at, runs): the hashes of the runs of each cell whose key is in the broadcast ``table``."""

    def emit(own, c: Cells, row, at):
        key = place_key(c.cell, at, own[1].to_numpy(zero_copy_only=False)[row])
        mine = np.flatnonzero(is_in(table.value, key))
        if not len(mine):
            return None
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([c.head, [len(c.run)]]).astype(np.int32)), pa.array(c.run.view(np.int64))).take(pa.array(mine))
        doc, version = (x.take(pa.array(row[mine])) for x in own)
        return pa.record_batch([doc, version, pa.array(c.gram[mine].view(np.int64)), pa.array(at[mine].astype(np.int32)), lists], names=["doc", "version", "gram", "at", "runs"])

    return _scan(gram_words, run_words, emit)


def place_key(cell: np.ndarray, at: np.ndarray, version: np.ndarray) -> np.ndarray:
    """A number that tells the places of equal cells apart, but for the identifier: rows of equal texts share theirs, which costs rows and not results."""
    return mix64(cell ^ mix64(at.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + version.astype(np.int64).view(np.uint64)))


def bit_table(keys: DataFrame) -> np.ndarray:
    """Bits by the head of a key, set where ``keys`` (key) has one: of all that is distinct, only the table comes to the driver."""
    power = min(max((8 * keys.count()).bit_length(), TABLE_BITS[0]), TABLE_BITS[1])
    slot = F.shiftrightunsigned("key", 64 - power)
    got = keys.select(slot.alias("s")).selectExpr("shiftright(s, 6) AS w", "shiftleft(1L, int(s & 63)) AS b").groupBy("w").agg(F.bit_or("b").alias("b")).toArrow()
    table = np.zeros(1 << (power - 6), np.uint64)
    table[got["w"].to_numpy()] = got["b"].to_numpy().view(np.uint64)
    return table


def is_in(table: np.ndarray, key: np.ndarray) -> np.ndarray:
    slot = key >> np.uint64(64 - (len(table) * 64).bit_length() + 1)
    return (table[slot >> np.uint64(6)] >> (slot & np.uint64(63))) & np.uint64(1) == 1


@F.arrow_udf(LongType())
def _key_of(cell: pa.Array, place: pa.Array, version: pa.Array) -> pa.Array:
    c, p, v = (x.to_numpy(zero_copy_only=False) for x in (cell, place, version))
    return pa.array(place_key(c.view(np.uint64), p >> 8, v).view(np.int64))


def repeated_runs(docs: DataFrame, gram_words: int = GRAM_WORDS, run_words: int = RUN_WORDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc, version, cuts): for each document with repeats, the ``place_code`` of neighbouring ones; ``version`` tells texts of one identifier apart."""
    d = narrow(docs, id_col, text_col).where("_0 is not null and _1 is not null")
    d = d.select("_0", "_1", F.hash("_1").alias("_2"))
    id_type = d.schema["_0"].dataType.simpleString()
    cells = d.mapInArrow(_cells(gram_words, run_words), f"doc {id_type}, version int, gram long, cell long, place long")
    # One exchange by gram and one sort serve all windows. Rows that repeat a document tie for the first place.
    place = ["doc", "version", "place"]
    ranked = (
        cells.withColumn("r", F.rank().over(Window.partitionBy("gram", "cell").orderBy(*place)))
        .withColumn("k", F.dense_rank().over(Window.partitionBy("gram").orderBy("cell")))
        .withColumn("kinds", F.max("k").over(Window.partitionBy("gram")))
    )
    found = settle(
        ranked.where("r > 1 or kinds > 1")
        .groupBy("doc", "version")
        .agg(F.collect_set(F.when(F.col("r") > 1, F.col("place"))).alias("cuts"), F.collect_set(F.when(F.col("r") == 1, F.struct("cell", "place"))).alias("open"))
    )
    keys = found.select("version", F.explode("open").alias("o")).select(_key_of(F.col("o.cell"), F.col("o.place"), F.col("version")).alias("key"))
    table = docs.sparkSession.sparkContext.broadcast(bit_table(keys))
    opened = d.mapInArrow(_runs(gram_words, run_words, table), f"doc {id_type}, version int, gram long, at int, runs array<long>")
    each = opened.repartition("gram").select("doc", "version", "gram", "at", F.posexplode("runs").alias("k", "run")).select("doc", "version", "gram", "run", F.expr("shiftleft(cast(at + k as bigint), 8) | 1L").alias("place"))
    later = each.withColumn("r", F.rank().over(Window.partitionBy("gram", "run").orderBy(*place))).where("r > 1")
    cuts = found.select("doc", "version", "cuts").where("size(cuts) > 0").unionByName(later.groupBy("doc", "version").agg(F.collect_set("place").alias("cuts")))
    return cuts.groupBy("doc", "version").agg(F.flatten(F.collect_list("cuts")).alias("cuts"))


def unit_begins(buf: np.ndarray, s: np.ndarray, e: np.ndarray, line: np.ndarray) -> np.ndarray:
    """Does each word begin a line or a sentence? A sentence ends with a stop, and a closing sign after it or none."""
    last, before = buf[e - 1], buf[np.maximum(e - 2, 0)]
    stop = np.isin(last, _STOPS) | (np.isin(last, _CLOSING) & np.isin(before, _STOPS) & (e - s > 1))
    return np.concatenate([[True], stop[:-1] | (np.diff(line) > 0)])[: len(s)]


def without_runs(text: str, cuts: np.ndarray, run_words: int) -> str:
    """``text`` without the words of the runs that ``cuts`` (``place_code``) name; lines that lose all their words go, other line feeds stay."""
    raw = text.encode()
    buf = np.frombuffer(raw, np.uint8)
    s, e = word_spans(buf)
    feeds = np.flatnonzero(buf == 10)
    line = np.searchsorted(feeds, s)
    at, size = cuts >> 8, cuts & 255
    gone = np.cumsum(np.bincount(at, minlength=len(s) + 1) - np.bincount(at + size - 1 + run_words, minlength=len(s) + 1))[:-1] > 0
    begins = unit_begins(buf, s, e, line)
    rim = np.flatnonzero(np.diff(np.concatenate([[False], gone, [False]]).view(np.int8)))
    for a, b in zip(rim[::2], rim[1::2]):
        if not begins[a:b].any():
            gone[a:b] = False
            continue
        if b - a > run_words and 0 < a and line[a - 1] == line[a] != line[a + 1]:
            gone[a], a = False, a + 1
        if b - a > run_words and b < len(s) and line[b] == line[b - 1] != line[b - 2]:
            gone[b - 1] = False
    if not gone.any():
        return text
    out, first = [], np.searchsorted(line, np.arange(len(feeds) + 2))
    for k, (lo, hi) in enumerate(zip([0, *(feeds + 1)], [*feeds, len(raw)])):
        a, b = first[k], first[k + 1]
        mine = gone[a:b]
        if a == b:
            if not (0 < a < len(s) and gone[a - 1] and gone[a]):
                out.append(raw[lo:hi])
        elif not mine.all():
            edge = np.flatnonzero(np.diff(np.concatenate([[True], mine, [True]]).view(np.int8)))
            out.append(b" ".join(raw[lo if i == 0 else s[a + i] : hi if a + j == b else e[a + j - 1]] for i, j in zip(edge[::2], edge[1::2])))
    return b"\n".join(out).decode()


def line_dedup(docs: DataFrame, gram_words: int = GRAM_WORDS, run_words: int = RUN_WORDS, id_col: str = "doc_id", text_col: str = "text", drop_emptied: bool = False) -> DataFrame:
    """``docs``, all columns, with the later places of repeated runs of words taken out of the text.

    Every row stays (a text may become empty), unless ``drop_emptied`` asks that documents whose
    words have all gone go too. Null identifiers, null and empty texts pass unchanged. Rows that
    repeat an identifier and a text are one document.
    """
    return _without(docs, settle(repeated_runs(docs, gram_words, run_words, id_col, text_col)), run_words, id_col, text_col, drop_emptied)


def _without(docs: DataFrame, runs: DataFrame, run_words: int, id_col: str, text_col: str, drop_emptied: bool) -> DataFrame:
    text = F.col(f"`{text_col}`")
    doc, version, cut, new = unused(docs, "_doc", "_version", "_cut", "_new")

    @F.pandas_udf("string")
    def cleaned(texts: pd.Series, cuts: pd.Series) -> pd.Series:
        return pd.Series([None if c is None else without_runs(t, np.asarray(c), run_words) for t, c in zip(texts, cuts)], dtype=object)

    mine = runs.select(F.col("doc").alias(doc), F.col("version").alias(version), F.col("cuts").alias(cut)).hint("shuffle_hash")
    # Only texts with repeats travel to Python.
    joined = docs.join(mine, (F.col(f"`{id_col}`") == F.col(doc)) & (F.hash(text) == F.col(version)), "left").withColumn(new, F.coalesce(cleaned(F.when(F.col(cut).isNotNull(), text), F.col(cut)), text))
    if drop_emptied:
        joined = joined.where(F.col(cut).isNull() | F.col(new).rlike("[^ \\t\\n\\r\\f]"))
    return joined.select(*[F.col(new).alias(text_col) if c == text_col else F.col(f"`{c}`") for c in docs.columns])
