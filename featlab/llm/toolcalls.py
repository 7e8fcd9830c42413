"""Tool-call linking: calls and results joined by identifier, ordered topologically, validated, as canonical JSON.

``link`` takes two tables.  Calls: ``conv_id, turn, call_id, name, arguments`` (JSON text) and ``after`` (ids of calls of
the same conversation whose results a call needs; may be null).  Results: ``conv_id, turn, call_id, content``.  It returns
one row per call and one per result without a call.

Order: within a conversation, rows sorted by ``level, turn, call_id`` are in topological order; the level is the length of
the longest chain of needs below a call (0 where it needs no known call), and -1 for calls on a cycle or behind one.
A conversation of at most ``group_calls`` calls is levelled in one task from its ids and needs.  Longer ones are never
gathered: runs of calls with one need are jumped over by pointer doubling, in a logarithmic number of rounds, and the
calls with several needs that are left are peeled, round by round.  Both ways give the same levels.

The two joins by identifier are hash joins; calls and results are first made unique per identifier, so no key is hot.

Defined results: a repeated id keeps the first call (smallest turn, then name, then arguments) and first result, and
counts all; a missing result gives null content and status ``no_result``; a result without a call has status ``no_call``;
arguments that are not JSON (nested deeper than ``MAX_DEPTH``, or with numbers out of range, included), not an object or
against the schema are reported in ``errors`` and kept as text; half surrogates are written as escapes; calls and
results with a null id or conversation can't be linked, and each is a row of its own; other columns are ignored; empty input gives
empty output.
"""

from __future__ import annotations

import json
import math
import re
from collections import defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, staged

#: Brackets inside brackets that arguments may hold.
MAX_DEPTH = 200
STRINGS = re.compile(r'"(?:[^"\\]|\\.)*+"', re.S)
SURROGATE = re.compile("[\ud800-\udfff]")
TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "object": dict, "array": list, "null": type(None)}


def canonical(value) -> str:
    """JSON with sorted keys, no blanks, shortest numbers; whole floats are written as integers."""

    def plain(x):
        if isinstance(x, float) and x.is_integer() and abs(x) < 2**53:
            return int(x)
        if isinstance(x, dict):
            return {k: plain(v) for k, v in x.items()}
        return [plain(v) for v in x] if isinstance(x, list) else x

    text = json.dumps(plain(value), sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)
    return SURROGATE.sub(lambda m: f"\\u{ord(m[0]):04x}", text)


def _number(text: str) -> float:
    value = float(text)
    if math.isinf(value):
        raise ValueError("out of range")
    return value


def depth_of(text: str) -> int:
    """How deep the brackets of a JSON text nest (outside its strings)."""
    deepest = now = 0
    for c in re.findall(r"[\[\]{}]", STRINGS.sub("", text)):
        now += 1 if c in "[{" else -1
        deepest = max(deepest, now)
    return deepest


def parsed(text: str):
    if depth_of(text) > MAX_DEPTH:
        raise ValueError("nested too deeply")
    return json.loads(text, parse_constant=_reject, parse_float=_number)


def check(value, schema: dict, at: str = "$") -> list[str]:
    """Errors of a value against a JSON schema (type, enum, required, properties, additionalProperties, items, bounds, lengths)."""
    kinds = schema.get("type")
    kinds = [kinds] if isinstance(kinds, str) else kinds
    whole = isinstance(value, float) and value.is_integer()
    if kinds and not any((isinstance(value, TYPES[k]) or k == "integer" and whole) and not (isinstance(value, bool) and k in ("integer", "number")) for k in kinds):
        return [f"{at}: not {' or '.join(kinds)}"]
    out = []
    if "enum" in schema and value not in schema["enum"]:
        out.append(f"{at}: not one of the allowed values")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in schema.get("required", []) if k not in value]
        for k, v in sorted(value.items()):
            if k in known:
                out += check(v, known[k], f"{at}.{k}")
            elif schema.get("additionalProperties") is False:
                out.append(f"{at}.{k}: not allowed")
    if isinstance(value, list) and "items" in schema:
        out += [e for i, v in enumerate(value) for e in check(v, schema["items"], f"{at}[{i}]")]
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        out += [f"{at}: below {schema['minimum']}"] if "minimum" in schema and value < schema["minimum"] else []
        out += [f"{at}: above {schema['maximum']}"] if "maximum" in schema and value > schema["maximum"] else []
    if isinstance(value, str):
        out += [f"{at}: shorter than {schema['minLength']}"] if len(value) < schema.get("minLength", 0) else []
        out += [f"{at}: longer than {schema['maxLength']}"] if "maxLength" in schema and len(value) > schema["maxLength"] else []
    return out


def _reject(name: str):
    raise ValueError(name)


def _records(schemas: dict[str, dict]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            errors, texts = [], []
            for r in rows:
                found: list[str] = []
                arguments = r["arguments"]
                if r["status"] != "no_call":
                    try:
                        arguments = parsed(arguments if arguments is not None else "null")
                    except ValueError:
                        found.append("$: not JSON")
                    else:
                        if r["name"] not in schemas:
                            found.append("unknown tool")
                        found += check(arguments, {"type": "object"} | schemas.get(r["name"], {}))
                errors.append("; ".join(found))
                texts.append(canonical({"arguments": arguments, "conv_id": r["conv_id"], "id": r["call_id"], "level": r["level"], "name": r["name"], "result": r["content"], "status": r["status"], "turn": r["turn"]}))
            keep = batch.drop_columns(["arguments", "content"])
            yield keep.append_column("errors", pa.array(errors, pa.string())).append_column("json", pa.array(texts, pa.string()))

    return run


def order(needs: dict) -> dict:
    """Levels of the calls of one conversation (call -> calls it needs): peeling, longest chain first known."""
    waits = {c: len(n) for c, n in needs.items()}
    users = defaultdict(list)
    for c, ns in needs.items():
        for n in ns:
            users[n].append(c)
    level = dict.fromkeys(needs, 0)
    ready, done = [c for c, n in waits.items() if not n], set()
    while ready:
        c = ready.pop()
        done.add(c)
        for u in users[c]:
            level[u] = max(level[u], level[c] + 1)
            waits[u] -= 1
            if not waits[u]:
                ready.append(u)
    return {c: v if c in done else -1 for c, v in level.items()}


def _ordered(t: pa.Table) -> pa.Table:
    needs: dict[str, set] = {}
    for call, need in zip(t["call_id"].to_pylist(), t["need"].to_pylist(), strict=True):
        needs.setdefault(call, set()).update([need] if need is not None else [])
    found = order(needs)
    calls = list(found)
    return pa.table({"conv_id": pa.array([t["conv_id"][0].as_py()] * len(calls), t["conv_id"].type), "call_id": pa.array(calls, pa.string()), "level": pa.array(list(found.values()), pa.int32())})


def _long_levels(calls: DataFrame, edges: DataFrame) -> DataFrame:
    """Levels where conversations are too long for one task: pointer doubling over single needs, then peeling."""
    key = ["conv_id", "call_id"]
    heads = edges.groupBy(*key).agg(F.count("*").alias("needs"), F.min("need").alias("need"))
    at = calls.join(heads, key, "left").select(*key, F.coalesce("needs", F.lit(0)).alias("needs"), "need")
    single = F.col("needs") == 1
    at = staged(at.select(*key, (~single).alias("head"), F.when(single, F.col("need")).otherwise(F.col("call_id")).alias("to"), F.when(single, 1).otherwise(0).alias("far")), "jumps")
    rounds = max(1, at.count()).bit_length() + 1
    for _ in range(rounds):  # a chain is at most as long as the table; what is not at a head by then runs in a circle
        there = at.select("conv_id", F.col("call_id").alias("to"), F.col("to").alias("next"), F.col("far").alias("more"), F.col("head").alias("_stop"))
        moved = at.join(there.hint("shuffle_hash"), ["conv_id", "to"])
        after = staged(moved.select(*key, "head", F.col("next").alias("to"), (F.col("far") + F.col("more")).alias("far"), (F.col("to") != F.col("next")).alias("_on")), "jumps")
        still = after.where("_on").limit(1).count()
        discard(at)
        at = after.drop("_on")
        at.staged_path = after.staged_path
        if not still:
            break
    tops = at.where("head").select("conv_id", F.col("call_id").alias("to"))
    reached = at.join(tops.hint("shuffle_hash"), ["conv_id", "to"], "left_semi")
    # Between heads: a head needs the head that each of its needs leads to, one step further.
    many = edges.join(at.where("head").select(*key), key, "left_semi").select(*key, F.col("need").alias("via"))
    via = at.select("conv_id", F.col("call_id").alias("via"), "to", (F.col("far") + 1).alias("far"))
    links = staged(many.join(via.hint("shuffle_hash"), ["conv_id", "via"]).select(*key, "to", "far"), "heads")
    known = staged(tops.withColumnRenamed("to", "call_id").join(links.select(*key).distinct(), key, "left_anti").withColumn("level", F.lit(0)), "known")
    fresh = known
    while fresh.limit(1).count():
        left = links.join(known.select("conv_id", F.col("call_id").alias("to"), "level"), ["conv_id", "to"], "left").join(known.select(*key), key, "left_anti")
        ready = left.groupBy(*key).agg(F.count_if(F.col("level").isNull()).alias("waits"), F.max(F.col("level") + F.col("far")).alias("level")).where("waits = 0")
        fresh = staged(ready.select(*key, F.col("level").cast("int").alias("level")), "ready")
        known = staged(known.unionByName(fresh), "known")
    base = known.select("conv_id", F.col("call_id").alias("to"), F.col("level").alias("base"))
    found = reached.join(base.hint("shuffle_hash"), ["conv_id", "to"]).select(*key, (F.col("base") + F.col("far")).cast("int").alias("level"))
    return calls.join(found, key, "left").select(*key, F.coalesce("level", F.lit(-1)).alias("level"))


def levels(calls: DataFrame, group_calls: int = 10_000) -> DataFrame:
    """``conv_id, call_id, level`` of every call that some call of its conversation needs or that needs one itself.

    Calls without any such tie have level 0 and no row here.  Needs that no call of the conversation meets count for nothing.
    """
    named = calls.where("conv_id is not null and call_id is not null")
    wants = named.select("conv_id", "call_id", F.explode(F.array_distinct("after")).alias("need")).where("need is not null")
    edges = staged(wants.join(named.select("conv_id", F.col("call_id").alias("need")).hint("shuffle_hash"), ["conv_id", "need"]).select("conv_id", "call_id", "need"), "needs")
    rows = edges.unionByName(edges.select("conv_id", F.col("need").alias("call_id"), F.lit(None).cast("string").alias("need")))
    long = staged(rows.groupBy("conv_id").count().where(F.col("count") > group_calls).select("conv_id"), "long")
    kind = dict(edges.dtypes)["conv_id"]
    short = rows.join(long, "conv_id", "left_anti").groupBy("conv_id").applyInArrow(_ordered, f"conv_id {kind}, call_id string, level int")
    if not long.limit(1).count():
        return short
    held = rows.join(long, "conv_id", "left_semi")
    return short.unionByName(_long_levels(staged(held.select("conv_id", "call_id").distinct(), "calls"), staged(held.where("need is not null"), "ties")))


def link(calls: DataFrame, results: DataFrame, schemas: dict[str, dict], group_calls: int = 10_000) -> DataFrame:
    """``conv_id, call_id, turn, level, name, status, n_calls, n_results, errors, json``."""
    call = F.struct("turn", "name", "arguments", "after")
    unnamed = calls.where("conv_id is null or call_id is null").select("conv_id", "call_id", "turn", "name", "arguments", "after", F.lit(1).cast("long").alias("n_calls"))
    first = calls.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id").agg(F.min(call).alias("c"), F.count("*").alias("n_calls"))
    first = first.select("conv_id", "call_id", "c.*", "n_calls").unionByName(unnamed)
    unlinked = "conv_id is null or call_id is null"
    alone = results.where(unlinked).select("conv_id", "call_id", "turn", "content")
    answer = results.where(f"not ({unlinked})").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "content")).alias("r"), F.count("*").alias("n_results"))
    answer = answer.select(F.col("conv_id").alias("_c"), F.col("call_id").alias("_i"), F.col("r.turn").alias("_turn"), F.col("r.content").alias("content"), "n_results")
    both = first.join(answer.hint("shuffle_hash"), (F.col("conv_id") == F.col("_c")) & (F.col("call_id") == F.col("_i")), "full")
    status = F.when(F.col("n_calls").isNull(), "no_call").when(F.col("n_results").isNull(), "no_result").otherwise("linked")
    both = both.select(
        F.coalesce("conv_id", "_c").alias("conv_id"), F.coalesce("call_id", "_i").alias("call_id"), F.coalesce("turn", "_turn").alias("turn"), "name", "arguments", "content",
        status.alias("status"), F.coalesce("n_calls", F.lit(0).cast("long")).alias("n_calls"), F.coalesce("n_results", F.lit(0).cast("long")).alias("n_results"),
    )
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    both = both.unionByName(alone.select("conv_id", "call_id", "turn", F.lit(None).cast("string").alias("name"), F.lit(None).cast("string").alias("arguments"), "content", F.lit("no_call").alias("status"), none.alias("n_calls"), one.alias("n_results")))
    level = levels(first, group_calls).select(F.col("conv_id").alias("_lc"), F.col("call_id").alias("_li"), "level")
    both = both.join(level.hint("shuffle_hash"), (F.col("conv_id") == F.col("_lc")) & (F.col("call_id") == F.col("_li")), "left")
    both = both.select("conv_id", "call_id", "turn", F.coalesce("level", F.lit(0)).alias("level"), "name", "status", "n_calls", "n_results", "arguments", "content")
    kinds = dict(both.dtypes)
    schema = ", ".join(f"{c} {kinds[c]}" for c in both.columns if c not in ("arguments", "content")) + ", errors string, json string"
    return both.mapInArrow(_records(schemas), schema)


#: The tool that the given conversations are read as calls of.
ANSWER = {"answer": {"type": "object", "required": ["prompt", "turn"], "additionalProperties": False, "properties": {"prompt": {"type": "string", "minLength": 1}, "turn": {"type": "integer", "minimum": 0}}}}


def from_conversations(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of plain conversations: a user turn calls ``answer``, the assistant turn right after it is the result.

    The id is the conversation and the calling turn, null where either is null; a call needs the call two turns before it,
    if there is one.  Turns of any other role (system) neither call nor answer: they are left out here.
    """
    name = lambda turn: F.concat(F.col("conv_id").cast("string"), F.lit(":"), turn.cast("string"))
    calls = turns.where(F.col("role") == "user").select(
        "conv_id", "turn", name(F.col("turn")).alias("call_id"), F.lit("answer").alias("name"),
        F.to_json(F.struct(F.coalesce("text", F.lit("")).alias("prompt"), F.col("turn").alias("turn"))).alias("arguments"),
        F.array(name(F.col("turn") - 2)).alias("after"),
    )
    results = turns.where(F.col("role") == "assistant").select("conv_id", "turn", name(F.col("turn") - 1).alias("call_id"), F.col("text").alias("content"))
    return calls, results
