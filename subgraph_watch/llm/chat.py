"""Operator 7, chat formatting by tool-call linking.

Calls and results are hash-joined by identifier; a conversation's calls are put in topological order
of what they depend on; their arguments are validated against the tools' schemas; and the whole is
serialised as canonical JSON: keys sorted by code point (of equal ones the last stands), no blanks,
UTF-8, numbers in their shortest form (whole ones without point or exponent below 10^21, zero
without sign), and U+FFFD for half of a surrogate pair.

A message may hold calls itself, as a JSON object with ``tool_calls`` (id, name, arguments,
depends_on), and a message of role ``tool`` the result, as one with ``tool_call_id`` and
``content``. In plain conversations each turn that isn't an answer is a call of the tool named like
its role, with the text as argument, that depends on the call before it; an assistant's turn is the
result of the latest call before it. Made identifiers are the turn, then ``.1``, ``.2`` for further
messages of the turn, and ``#k`` for calls of a message that have none; they never meet given ones.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from .common import narrow

_TEXT = {"type": "object", "required": ["text"], "properties": {"text": {"type": "string", "minLength": 1}}, "additionalProperties": False}
SCHEMAS = {"user": _TEXT, "system": _TEXT}
_CALLS = "tool_calls array<struct<id string, name string, arguments string, depends_on array<string>>>"
_TYPES = {"object": dict, "array": list, "string": str, "boolean": bool, "null": type(None)}
LINKED = "n_calls int, n_unanswered int, n_invalid int, n_orphans int, n_cyclic int, json string"
#: Levels of nesting beyond which arguments stay text.
NESTING = 100
_quoted = json.encoder.JSONEncoder(ensure_ascii=False).encode


def whole_text(text: str) -> str:
    """``text`` with surrogate pairs joined and halves of them replaced, so that it can be written as UTF-8."""
    return text if text.isascii() else text.encode("utf-16-le", "surrogatepass").decode("utf-16-le", "replace")


def _number(value: int | float) -> str:
    if isinstance(value, int):
        return str(value)
    if value != value or value in (float("inf"), float("-inf")):
        raise ValueError("not a finite number")
    if value.is_integer() and abs(value) < 1e21:
        return str(int(value))
    digits, _, power = repr(value).partition("e")
    return f"{digits}e{power[0]}{power[1:].lstrip('0')}" if power else digits


def canonical(value, room: int = NESTING + 20) -> str:
    """The canonical JSON of ``value``; ValueError where it has none or nests deeper than ``room``."""
    if room < 0:
        raise ValueError("too deep")
    if isinstance(value, str):
        return _quoted(whole_text(value))
    if value is None or isinstance(value, bool):
        return {None: "null", True: "true", False: "false"}[value]
    if isinstance(value, (int, float)):
        return _number(value)
    if isinstance(value, dict):
        whole = {whole_text(k): v for k, v in value.items()}
        return "{" + ",".join(f"{_quoted(k)}:{canonical(whole[k], room - 1)}" for k in sorted(whole)) + "}"
    if isinstance(value, (list, tuple)):
        return "[" + ",".join(canonical(v, room - 1) for v in value) + "]"
    return _quoted(str(value))  # identifiers of other types, such as dates


def arguments_of(text: str | None):
    """(arguments, error): the parsed text, or the text itself and why it can't be parsed."""
    if text is None:
        return None, None
    try:
        value = json.loads(text)
        canonical(value, NESTING)
        return value, None
    except (ValueError, RecursionError) as e:
        return text, "$: too deep" if isinstance(e, RecursionError) or str(e) == "too deep" else "$: not JSON"


def violations(value, schema: dict, path: str = "$") -> list[str]:
    """What in ``value`` breaks ``schema``: type, enum, required, properties, additionalProperties, items and bounds."""
    want = schema.get("type")
    number = isinstance(value, (int, float)) and not isinstance(value, bool)
    whole = number and (isinstance(value, int) or value.is_integer())
    if want and not (number if want == "number" else whole if want == "integer" else isinstance(value, _TYPES[want])):
        return [f"{path}: not {want}"]
    bad = []
    if "enum" in schema and value not in schema["enum"]:
        bad.append(f"{path}: not in enum")
    if isinstance(value, str):
        if len(value) < schema.get("minLength", 0):
            bad.append(f"{path}: too short")
        if "maxLength" in schema and len(value) > schema["maxLength"]:
            bad.append(f"{path}: too long")
    if number:
        if "minimum" in schema and value < schema["minimum"]:
            bad.append(f"{path}: too small")
        if "maximum" in schema and value > schema["maximum"]:
            bad.append(f"{path}: too large")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        bad += [f"{path}.{k}: missing" for k in schema.get("required", []) if k not in value]
        for k in sorted(value):
            if k in known:
                bad += violations(value[k], known[k], f"{path}.{k}")
            elif schema.get("additionalProperties") is False:
                bad.append(f"{path}.{k}: unknown")
    if isinstance(value, list) and "items" in schema:
        for k, item in enumerate(value):
            bad += violations(item, schema["items"], f"{path}[{k}]")
    return bad


def topological(calls: list[dict]) -> tuple[list[dict], list[dict]]:
    """(calls after all that they depend on, the earliest place first among the free; calls on or behind a cycle).

    Dependences on calls that aren't there, and null ones, are no obstacle.
    """
    at = {c["key"]: k for k, c in enumerate(calls)}
    waits, frees = [0] * len(calls), [[] for _ in calls]
    for k, c in enumerate(calls):
        for d in set(c["depends_on"] or []):
            if d in at:
                waits[k] += 1
                frees[at[d]].append(k)
    heap = [k for k, n in enumerate(waits) if not n]
    order = []
    while heap:
        k = heapq.heappop(heap)
        order.append(calls[k])
        for m in frees[k]:
            waits[m] -= 1
            if not waits[m]:
                heapq.heappush(heap, m)
    return order, [calls[k] for k in range(len(calls)) if waits[k]]


def _name_of(key: str) -> str:
    return key[2:]


def format_conversation(conv, rows: list[dict], schemas: dict[str, dict]) -> tuple[int, int, int, int, int, str]:
    """Counts and the canonical JSON of one conversation from its linked rows, in order of place."""
    calls = [r for r in rows if r["kind"] == "call"]
    order, cyclic = topological(calls)
    stuck = {c["key"] for c in cyclic}
    invalid = unanswered = 0
    out = []
    for c in order + cyclic:
        args, wrong = arguments_of(c["arguments"])
        errors = [wrong] if wrong else violations(args, schemas[c["name"]]) if c["name"] in schemas else ["$: no schema"]
        invalid += bool(errors)
        results = c["contents"] or []
        unanswered += not results
        entry = {"arguments": args, "depends_on": sorted({_name_of(d) for d in c["depends_on"] or [] if d is not None}), "id": _name_of(c["key"]), "name": c["name"], "result": results[0]["content"] if results else None}
        if len(results) > 1:
            entry["further_results"] = [r["content"] for r in results[1:]]
        if errors:
            entry["errors"] = errors
        if c["key"] in stuck:
            entry["cyclic"] = True
        out.append(entry)
    body = {"calls": out, "conversation": conv}
    orphans = [{"content": x["content"], "id": _name_of(r["key"])} for r in rows if r["kind"] == "orphan" for x in r["contents"]]
    again = [{"arguments": arguments_of(r["arguments"])[0], "id": _name_of(r["key"]), "name": r["name"]} for r in rows if r["kind"] == "again"]
    notes = [{"content": r["arguments"], "id": _name_of(r["key"]), "role": r["name"]} for r in rows if r["kind"] == "note"]
    body |= {k: v for k, v in (("orphans", orphans), ("repeated_calls", again), ("messages", notes)) if v}
    return len(calls), unanswered, invalid + len(again), len(orphans), len(cyclic), canonical(body)


def calls_and_results(messages: DataFrame, conv_col: str, turn_col: str, role_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Calls (conv, pos, k, key, name, arguments, depends_on), results (conv, pos, key, content) and further texts (as calls).

    A key is ``x:`` and a given identifier, ``g:`` and a made one, or ``o:`` and that of an answer to nothing.
    """
    # One exchange by conversation and one sort serve the deduplication, the windows and both aggregations.
    m = narrow(messages, conv_col, turn_col, role_col, text_col).repartition("_0").select(F.col("_0").alias("conv"), F.col("_1").cast("long").alias("turn"), F.coalesce(F.col("_2").cast("string"), F.lit("unknown")).alias("role"), F.col("_3").cast("string").alias("text")).distinct()
    held = m.withColumn("held", F.when(F.ltrim("text").startswith("{") & F.col("text").contains('"tool_calls"'), F.from_json("text", _CALLS)["tool_calls"]))
    held = held.withColumn("link", F.when(F.col("role") == "tool", F.get_json_object("text", "$.tool_call_id")))
    replies = F.col("role").isin("assistant", "tool")
    answer = replies & F.col("held").isNull()
    in_turns = Window.partitionBy("conv").orderBy(F.col("turn").asc_nulls_last())
    in_order = Window.partitionBy("conv").orderBy(F.col("turn").asc_nulls_last(), F.when(replies, 1).otherwise(0), "role", "text")
    placed = held.withColumn("pos", F.row_number().over(in_order).cast("long")).withColumn("_j", F.col("pos") - F.rank().over(in_turns))
    placed = placed.withColumn("label", F.concat(F.coalesce(F.col("turn").cast("string"), F.lit("?")), F.when(F.col("_j") > 0, F.concat(F.lit("."), F.col("_j").cast("string"))).otherwise(F.lit(""))))
    placed = placed.withColumn("own", F.when(~answer & F.col("held").isNull(), F.concat(F.lit("g:"), "label")))
    placed = placed.withColumn("prev", F.last("own", ignorenulls=True).over(in_order.rowsBetween(Window.unboundedPreceding, -1)))
    plain = placed.where("own is not null").select("conv", "pos", F.lit(0).alias("k"), F.col("own").alias("key"), F.col("role").alias("name"), F.to_json(F.struct("text")).alias("arguments"), F.when(F.col("prev").isNotNull(), F.array("prev")).alias("depends_on"))
    given = lambda c: F.concat(F.lit("x:"), c)
    inner = placed.where("held is not null").select("conv", "pos", "label", F.posexplode("held").alias("k", "c")).select("conv", "pos", "k", F.coalesce(given(F.col("c.id")), F.concat(F.lit("g:"), "label", F.lit("#"), F.col("k").cast("string"))).alias("key"), "c.name", "c.arguments", F.transform("c.depends_on", given).alias("depends_on"))
    beside = placed.where("held is not null").select("conv", "pos", F.lit(-1).alias("k"), F.concat(F.lit("g:"), "label").alias("key"), F.col("role").alias("name"), F.get_json_object("text", "$.content").alias("arguments"), F.lit(None).cast("array<string>").alias("depends_on"), "held").where("arguments is not null or size(held) = 0").drop("held")
    results = placed.where(answer).select("conv", "pos", F.coalesce(given(F.col("link")), F.col("prev"), F.concat(F.lit("o:"), "label")).alias("key"), F.when(F.col("link").isNotNull(), F.get_json_object("text", "$.content")).otherwise(F.col("text")).alias("content"))
    return plain.unionByName(inner), results, beside


def link_calls(calls: DataFrame, results: DataFrame, beside: DataFrame) -> DataFrame:
    """(conv, pos, k, kind, key, name, arguments, depends_on, contents): calls with all results of their key, hash-joined.

    ``kind``: ``call``; ``again`` for a call whose key an earlier one has (that one gets the results);
    ``orphan`` for results without a call; ``note`` for a text beside calls.
    """
    again = F.row_number().over(Window.partitionBy("conv", "key").orderBy("pos", "k")) > 1
    one = calls.withColumn("again", again).select("conv", "pos", "k", "key", "name", "arguments", "depends_on", "again", F.when(~F.col("again"), F.col("key")).alias("c_key"))
    res = results.groupBy(F.col("conv").alias("r_conv"), F.col("key").alias("r_key")).agg(F.sort_array(F.collect_list(F.struct("pos", "content"))).alias("contents"))
    joined = one.join(res.hint("shuffle_hash"), F.col("conv").eqNullSafe(F.col("r_conv")) & (F.col("c_key") == F.col("r_key")), "full_outer")
    linked = joined.select(
        F.when(F.col("key").isNull(), F.col("r_conv")).otherwise(F.col("conv")).alias("conv"),
        F.coalesce("pos", F.col("contents")[0]["pos"]).alias("pos"),
        F.coalesce("k", F.lit(0)).alias("k"),
        F.when(F.col("key").isNull(), "orphan").when(F.col("again"), "again").otherwise("call").alias("kind"),
        F.coalesce("key", "r_key").alias("key"),
        "name",
        "arguments",
        "depends_on",
        "contents",
    )
    return linked.unionByName(beside.withColumn("kind", F.lit("note")), allowMissingColumns=True)


def format_chats(messages: DataFrame, schemas: dict[str, dict] | None = None, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, n_calls, n_unanswered, n_invalid, n_orphans, n_cyclic, json) of each conversation.

    Null conversation identifiers form one conversation; null turns come last; a null role is
    ``unknown``; a null text is a missing argument (invalid) or a null result; an empty text breaks
    the default schemas. Repeated rows count once. Calls on a cycle come last, flagged. A tool
    without a schema is invalid, and so are arguments that aren't JSON or nest deeper than
    ``NESTING``, which stay text. No message is lost: a call keeps all its results in order, answers
    to nothing are ``orphans``, a call that repeats an identifier is among ``repeated_calls``
    (invalid), and a text beside ``tool_calls``, or a message with an empty list of them, is among
    ``messages``. Null dependences are left out. Empty input gives no rows.
    """
    rules = SCHEMAS if schemas is None else schemas
    linked = link_calls(*calls_and_results(messages, conv_col, turn_col, role_col, text_col))
    id_type = linked.schema["conv"].dataType.simpleString()

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        conv, rows, done, started, schema = None, [], [], False, None

        def flush() -> pa.RecordBatch:
            cols = list(zip(*done))
            types = [schema.field(0).type, *[pa.int32()] * 5, pa.string()]
            out = pa.record_batch([pa.array(c, t) for c, t in zip(cols, types)], names=["conv_id", "n_calls", "n_unanswered", "n_invalid", "n_orphans", "n_cyclic", "json"])
            done.clear()
            return out

        for batch in batches:
            schema = batch.schema
            for r in batch.to_pylist():
                if started and r["conv"] != conv:
                    done.append((conv, *format_conversation(conv, rows, rules)))
                    rows = []
                    if len(done) >= 1000:
                        yield flush()
                conv, started = r["conv"], True
                rows.append(r)
        if started:
            done.append((conv, *format_conversation(conv, rows, rules)))
            yield flush()

    ordered = linked.repartition("conv").sortWithinPartitions("conv", "pos", "k", "key")
    return ordered.mapInArrow(write, f"conv_id {id_type}, {LINKED}")
