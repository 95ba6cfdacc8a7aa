"""The streaming monitor: a feed of changes in, candidate pairs that begin or end out, tick by tick.

State lives per stream in the state store, one entry a vertex: neighbours, places on the lists of
pattern values, hits; and the counters that follow from them. A tick reads and writes only the
vertices within ``depth`` - 1 edges of a change, and asks only patterns whose counters moved.
"""

from __future__ import annotations

import json
from collections.abc import Iterator, MutableMapping

import pandas as pd
from pyspark.sql import DataFrame, functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import IntegerType, LongType, StringType, StructField, StructType

from ..operators.joins import Patterns
from .counters import METHODS, Rules, Store, Stream

#: ``part`` counts the micro-batches that brought changes of the tick: later parts correct earlier ones.
OUTPUT = StructType([StructField("stream_id", LongType()), StructField("t", LongType()), StructField("part", IntegerType()), StructField("pattern_id", LongType()), StructField("op", StringType())])


class StateMap(MutableMapping):
    """A state store's map, read on demand and written back by ``save``: only what is touched travels."""

    def __init__(self, state, encode, decode) -> None:
        self.state, self.encode, self.decode = state, encode, decode
        self.held: dict = {}
        self.moved: set = set()

    def _load(self, key):
        if key not in self.held:
            self.held[key] = self.decode(self.state.getValue((key,))[0]) if self.state.containsKey((key,)) else None
        return self.held[key]

    def __getitem__(self, key):
        value = self._load(key)
        if value is None:
            raise KeyError(key)
        return value

    def __setitem__(self, key, value) -> None:
        self.held[key] = value
        self.moved.add(key)

    def __delitem__(self, key) -> None:
        self.held[key] = None
        self.moved.add(key)

    def __iter__(self):
        raise TypeError("not to be read as a whole")

    def __len__(self) -> int:
        raise TypeError("not to be read as a whole")

    def save(self) -> None:
        for key in self.moved:
            value = self.held[key]
            if value is not None:
                self.state.updateValue((key,), (self.encode(value),))
            elif self.state.containsKey((key,)):
                self.state.removeKey((key,))


def _numbers(d: dict) -> dict:
    return {int(k): v for k, v in d.items()}


def _vertex(text: str) -> list:
    label, near, places, hits = json.loads(text)
    return [label, _numbers(near), _numbers(places), _numbers(hits)]


def _list(text: str) -> tuple:
    at, who = json.loads(text)
    return _numbers(at), tuple(who)


class Monitor(StatefulProcessor):
    def __init__(self, rules: Rules, depth: int, method: str) -> None:
        self.rules, self.depth, self.method = rules, depth, method

    def init(self, handle: StatefulProcessorHandle) -> None:
        maps = {name: handle.getMapState(name, f"k {key}", "v string") for name, key in (("vertices", "long"), ("coverers", "long"), ("covered", "long"), ("lists", "long"), ("labels", "string"))}
        self.maps = maps
        self.last = handle.getValueState("last", "t long, part int, found string, kept string")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        number = (str, int)
        forms = {"vertices": (json.dumps, _vertex), "coverers": number, "covered": number, "lists": (json.dumps, _list), "labels": number}
        maps = {name: StateMap(state, *forms[name]) for name, state in self.maps.items()}
        last_t, part, found, kept = None, 0, [], []
        if self.last.exists():
            last_t, part, found, kept = self.last.get()
            found, kept = json.loads(found), json.loads(kept)
        stream = Stream(self.rules, self.depth, Store(**maps), self.method, found)
        born = {tuple(e) for e in kept}
        out = []
        for t, ops in pd.concat(list(rows)).drop_duplicates().groupby("t", sort=True):
            if last_t is not None and t < last_t:
                continue  # the tick is closed
            if t != last_t:
                part, born = 0, set()
            else:
                part += 1
            born |= stream.apply([(r.op, int(r.u), int(r.v), r.u_label, r.v_label) for r in ops.itertuples(index=False)], born)
            begins, ends = stream.close()
            out += [(int(key[0]), int(t), part, p, "enter") for p in sorted(begins)] + [(int(key[0]), int(t), part, p, "leave") for p in sorted(ends)]
            last_t = int(t)
        for m in maps.values():
            m.save()
        if last_t is not None:
            self.last.update((last_t, part, json.dumps(sorted(stream.found)), json.dumps(sorted(born))))
        yield pd.DataFrame(out, columns=OUTPUT.names)

    def close(self) -> None:
        pass


def watch(changes: DataFrame, p: Patterns, depth: int = 3, method: str = "cover") -> DataFrame:
    """A streaming frame (stream_id, t, part, pattern_id, op 'enter' | 'leave') of a streaming frame of changes.

    A tick is open until a later one of its stream comes: its changes may be spread over
    micro-batches, in any order, and each ``part`` says what they alter. Changes of closed ticks are
    dropped. ``method``: ``cover`` keeps hit and cover counters, ``witness`` axis maxima and the
    vertices on each axis. Needs the RocksDB state store provider.
    """
    if method not in METHODS:
        raise ValueError(method)
    cols = changes.select("stream_id", "t", "op", "u", "v", "u_label", "v_label")
    return cols.groupBy("stream_id").transformWithStateInPandas(Monitor(Rules(p), depth, method), OUTPUT, "Update", "None")


def replay(changes: DataFrame, p: Patterns, depth: int = 3, method: str = "cover") -> DataFrame:
    """(stream_id, pattern_id, valid_from, valid_to): the monitor over a finished change log, each stream from its first tick to its last.

    Nothing is computed for a tick but what its changes touch.
    """
    from ..model import FOREVER

    rules = Rules(p)

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        stream, since, out = Stream(rules, depth, method=method), {}, []
        for t, ops in rows.sort_values("t", kind="stable").groupby("t", sort=True):
            stream.apply([(r.op, int(r.u), int(r.v), r.u_label, r.v_label) for r in ops.itertuples(index=False)])
            begins, ends = stream.close()
            out += [(key[0], pid, since.pop(pid), int(t)) for pid in sorted(ends)]
            since |= dict.fromkeys(begins, int(t))
        out += [(key[0], pid, t, FOREVER) for pid, t in sorted(since.items())]
        return pd.DataFrame(out, columns=["stream_id", "pattern_id", "valid_from", "valid_to"])

    cols = changes.select("stream_id", "t", "op", "u", "v", "u_label", "v_label")
    return cols.groupBy("stream_id").applyInPandas(run, "stream_id long, pattern_id long, valid_from long, valid_to long")


def write_events(events: DataFrame, path: str, checkpoint: str, available_now: bool = False):
    """Start writing the monitor's events, one parquet folder a micro-batch; a batch that runs again replaces its folder."""
    writer = events.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(f"{path}/batch={n}"))
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def distinct_changes(changes: DataFrame, late: str = "1 hour") -> DataFrame:
    """Changes (with event time ``ts``) without those that a feed delivers again within ``late``; later ones are dropped."""
    return changes.withWatermark("ts", late).dropDuplicatesWithinWatermark(["stream_id", "t", "u", "v", "op"])


def lifetimes(born: DataFrame, dead: DataFrame, longest: str = "1 day", late: str = "1 hour") -> DataFrame:
    """(stream_id, u, v, begins, ends): insertions joined with the deletions that follow within ``longest``, stream with stream.

    Both sides have ``ts``; the watermarks and the time range bound what the join must keep.
    """
    b = born.select(F.col("stream_id"), "u", "v", F.col("ts").alias("begins")).withWatermark("begins", late)
    d = dead.select(F.col("stream_id").alias("d_stream"), F.col("u").alias("d_u"), F.col("v").alias("d_v"), F.col("ts").alias("ends")).withWatermark("ends", late)
    same = (F.col("stream_id") == F.col("d_stream")) & (F.col("u") == F.col("d_u")) & (F.col("v") == F.col("d_v"))
    return b.join(d, same & F.expr(f"ends > begins AND ends <= begins + INTERVAL {longest}")).select("stream_id", "u", "v", "begins", "ends")


def from_contacts(contacts: DataFrame, width: str, kind: str = "tumbling", slide: str | None = None, late: str = "0 seconds") -> DataFrame:
    """Distinct contacts (stream_id, ts, u, v, labels) in each window, with its start and end: a tick's edges.

    ``tumbling``: edges live for one tick; ``sliding``: for ``width`` in steps of ``slide``;
    ``session``: a burst of contacts with gaps below ``width`` is one presence. Later than ``late``: dropped.
    """
    c = contacts.withWatermark("ts", late)
    win = F.session_window("ts", width) if kind == "session" else F.window("ts", width, slide if kind == "sliding" else None) if kind == "sliding" else F.window("ts", width)
    return c.groupBy(win.alias("w"), "stream_id", "u", "v", "u_label", "v_label").agg(F.count(F.lit(1)).alias("n")).select("stream_id", F.col("w.start").alias("begins"), F.col("w.end").alias("ends"), "u", "v", "u_label", "v_label", "n")
