"""Operator 9, language identification by prediction by partial matching.

Each language has byte contexts of order 0 to 3 with counts, frozen after training. A byte costs
-log2 of its share where its context has seen it, and else the context's escape plus what the next
shorter context asks; below order 0 every byte costs 8 bits (escape method C, without exclusion).
The text's language is the one with the shortest code.

With frozen counts, a byte's cost depends only on the three bytes before it. The context trees of
``BLOCK`` languages are laid out as one automaton: three look-ups give the longest known context,
one more the longest known string of context and byte, and the cost in each language is that
string's own plus the escapes down to it. Costs are kept for contexts and for strings that occur,
not for all contexts with all bytes. Whole batches go through at once.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window, functions as F

from .common import few, narrow, settle
from .textbatch import segment_sum, slabs, views

ORDER = 3
#: Documents of each language that the counts are taken from, at most.
PER_LANGUAGE = 150
#: Languages of one automaton.
BLOCK = 8


@dataclass
class Automaton:
    """The context trees of a few languages."""

    classes: np.ndarray  # byte -> symbol class; 0 is a byte never seen in training
    steps: np.ndarray  # (contexts of order < 3) * classes -> context
    known: np.ndarray  # contexts * classes -> longest known string
    escapes: np.ndarray  # (contexts, languages): bits of all escapes from the context to below order 0
    costs: np.ndarray  # (strings, languages): bits of the string's last byte, less the escapes of its context
    width: int

    def bits(self, raw: np.ndarray, lo: np.ndarray) -> np.ndarray:
        """Bits of each of the rows that begin and end at ``lo`` in ``raw``."""
        rows = len(lo) - 1
        # Three symbols of class 0 before each row: no known context contains one, so each row begins at the root.
        place = np.arange(len(raw)) + np.repeat(ORDER * np.arange(1, rows + 1), np.diff(lo))
        sym = np.zeros(len(raw) + ORDER * rows, np.int32)
        sym[place] = self.classes[raw]
        state = self.steps[sym[:-3]]
        state = self.steps[state * self.width + sym[1:-2]]
        state = self.steps[state * self.width + sym[2:-1]]
        state, sym = state[place - ORDER], sym[place]
        return segment_sum(self.escapes[state] + self.costs[self.known[state * self.width + sym]], lo[:-1], lo[1:])


@dataclass
class LanguageModel:
    names: list[str]
    blocks: list[Automaton]

    def code_lengths(self, column) -> np.ndarray:
        """Bits of each row in each language; an empty row has 0."""
        data, offsets = views(column)
        out = np.zeros((len(offsets) - 1, len(self.names)))
        for i, j in slabs(offsets, 1 << 18):
            raw = data[offsets[i] : offsets[j]]
            if len(raw):
                lo = offsets[i : j + 1] - offsets[i]
                out[i:j] = np.concatenate([b.bits(raw, lo) for b in self.blocks], axis=1)
        return out


def _grams(texts: list[bytes], n: int) -> tuple[np.ndarray, np.ndarray]:
    codes = []
    for t in texts:
        b = np.frombuffer(t, np.uint8).astype(np.int64)
        if len(b) >= n:
            c = np.zeros(len(b) - n + 1, np.int64)
            for k in range(n):
                c = (c << 8) | b[k : len(b) - n + 1 + k]
            codes.append(c)
    return np.unique(np.concatenate(codes), return_counts=True) if codes else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def fit(samples: dict[str, list[str]]) -> LanguageModel:
    """Counts of the samples' bytes, laid out as automata. Without samples every byte costs 8 bits."""
    names = sorted(samples)
    return LanguageModel(names, [_automaton([[t.encode() for t in samples[k]] for k in names[i : i + BLOCK]]) for i in range(0, len(names), BLOCK)])


def _automaton(texts: list[list[bytes]]) -> Automaton:
    none = np.zeros(0, np.int64)
    grams = [[_grams(t, n + 1) for t in texts] for n in range(ORDER + 1)]
    seen = np.unique(np.concatenate([none, *[g[0] for g in grams[0]]]))
    classes = np.zeros(256, np.int32)
    classes[seen] = np.arange(1, len(seen) + 1)
    width = len(seen) + 1
    contexts = [np.unique(np.concatenate([none, *[g[0] >> 8 for g in grams[n]]])) if n else np.zeros(1, np.int64) for n in range(ORDER + 1)]
    strings = [np.unique(np.concatenate([none, *[g[0] for g in grams[n]]])) for n in range(ORDER + 1)]
    base = np.cumsum([0] + [len(c) for c in contexts])
    first = np.cumsum([1] + [len(c) for c in strings])  # string 0: a byte that nothing knows

    def find(n: int, codes: np.ndarray) -> np.ndarray:
        return base[n] + np.searchsorted(contexts[n], codes)

    escapes = np.zeros((base[-1], len(texts)))
    costs = np.full((first[-1], len(texts)), 8.0)
    steps, known = np.zeros((base[ORDER], width), np.int32), np.zeros((base[-1], width), np.int32)
    for n in range(ORDER + 1):
        rows, own = slice(base[n], base[n + 1]), slice(first[n], first[n + 1])
        ctx = find(n, strings[n] >> 8)
        if n:
            shorter = find(n - 1, contexts[n] & ((1 << 8 * (n - 1)) - 1))
            escapes[rows], known[rows] = escapes[shorter], known[shorter]
            below = first[n - 1] + np.searchsorted(strings[n - 1], strings[n] & ((1 << 8 * n) - 1))
            costs[own] = costs[below]
        for k, (codes, counts) in enumerate(grams[n]):
            mine = find(n, codes >> 8)
            total, kinds = np.bincount(mine, counts, base[-1]), np.bincount(mine, minlength=base[-1])
            used = np.flatnonzero(total)
            escape = np.zeros(base[-1])
            escape[used] = np.log2((total + kinds)[used] / kinds[used])
            escapes[used, k] += escape[used]
            costs[own, k] += escape[ctx]
            costs[first[n] + np.searchsorted(strings[n], codes), k] = np.log2((total + kinds)[mine] / counts)
        known[ctx, classes[strings[n] & 255]] = np.arange(first[n], first[n + 1])
        if n < ORDER:
            if n:
                steps[rows] = steps[shorter]
            longer = contexts[n + 1]
            steps[find(n, longer >> 8), classes[longer & 255]] = find(n + 1, longer)
    for n in range(ORDER + 1):
        costs[first[n] : first[n + 1]] -= escapes[find(n, strings[n] >> 8)]
    return Automaton(classes, steps.reshape(-1), known.reshape(-1), escapes.astype(np.float32), costs.astype(np.float32), width)


def train(docs: DataFrame, per_language: int = PER_LANGUAGE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel:
    """Counts from at most ``per_language`` whole documents of each declared language, those of the lowest identifier hashes."""
    slim = narrow(docs, id_col, lang_col).where("_0 is not null and _1 is not null").select("_0", F.col("_1").cast("string").alias("_l"), F.xxhash64("_0", F.lit(9)).alias("_h"))
    # Hashes below the bound are about twice the rows asked for, so only those are ranked.
    reach = F.least(F.lit(2.0**64), F.lit(2.0**64) * F.lit(2 * per_language + 50) / F.col("n"))
    bound = few(settle(slim.groupBy("_l").agg(F.count(F.lit(1)).alias("n")).select("_l", reach.alias("_top"))))
    near = slim.join(bound, "_l").where(F.col("_h").cast("double") + F.lit(2.0**63) <= F.col("_top"))
    ranked = near.withColumn("_k", F.row_number().over(Window.partitionBy("_l").orderBy("_h", "_0")))
    picked = few(settle(ranked.where(F.col("_k") <= per_language).select("_0", F.col("_l").alias("_1"))))
    texts = narrow(docs, id_col, text_col).where("_1 is not null").select(F.col("_0").alias("_id"), F.col("_1").alias("_t"))
    got = texts.join(picked, F.col("_id") == F.col("_0")).select("_id", F.col("_1").alias("l"), "_t").toArrow()  # a bounded sample
    samples: dict[str, list[str]] = {r["_l"]: [] for r in bound.select("_l").collect()}  # a row a language
    for _, lang, text in sorted(zip(*(got[c].to_pylist() for c in ("_id", "l", "_t"))), key=lambda r: (r[0], r[1], r[2])):
        samples[lang].append(text)
    return fit(samples)


RESULT = "predicted string, bits_per_byte double, margin double"


def identify(docs: DataFrame, model: LanguageModel, id_col: str = "doc_id", text_col: str = "text", lang_col: str | None = "lang") -> DataFrame:
    """(doc_id, declared, predicted, bits_per_byte, margin) of every row.

    ``margin`` is how many bits a byte the next best language costs more. Null and empty texts,
    and a model without languages, give null results; equal codes give the language that sorts
    first. Rows are judged one by one, so repeats agree.
    """
    d = narrow(docs, id_col, text_col, *([lang_col] if lang_col else []))
    shared = d.sparkSession.sparkContext.broadcast(model)

    def judge(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        m = shared.value
        for batch in batches:
            _, offsets = views(batch)
            size = np.diff(offsets)
            bits = m.code_lengths(batch) / np.maximum(size, 1)[:, None] if m.names else np.zeros((len(size), 1))
            best = bits.argmin(axis=1)
            low = bits.min(axis=1)
            rest = np.partition(bits, 1, axis=1)[:, 1] if bits.shape[1] > 1 else low
            none = (size == 0) | (not m.names)
            name = pa.array(m.names, pa.string()).take(pa.array(best)) if m.names else pa.nulls(len(size), pa.string())
            mask = pa.array(none)
            cols = [pc.if_else(mask, pa.scalar(None, c.type), c) for c in (name, pa.array(low), pa.array(rest - low))]
            yield pa.StructArray.from_arrays(cols, ["predicted", "bits_per_byte", "margin"])

    judge.__annotations__ = {"batches": Iterator[pa.Array], "return": Iterator[pa.Array]}
    declared = F.col("_2").cast("string") if lang_col else F.lit(None).cast("string")
    out = d.select(F.col("_0").alias("doc_id"), declared.alias("declared"), F.arrow_udf(judge, RESULT)(F.col("_1")).alias("_r"))
    return out.select("doc_id", "declared", "_r.predicted", "_r.bits_per_byte", "_r.margin")
