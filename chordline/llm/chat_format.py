"""Chat formatting with linked tool calls.

Messages are rows (conv_id, turn, role, text). An assistant text may be a JSON
object with "tool_calls": [{"id", "name", "arguments"}], a tool text one with
"tool_call_id" and "content". Calls and results meet in a hash join by
conversation and identifier; an argument {"$result": id} makes a call depend on
another, and calls are ordered by depth, found by repeated joins over the
dependency links alone. Arguments are checked against the tools' schemas, and
every message is written as canonical JSON (sorted keys, no spaces, ASCII kept
as is), with an order key that places results right after their calls.

One row per message leaves, so no conversation has to fit in one task.

Defined results: null role or text are written as null and the empty text; a
text that is not a JSON object of those forms, or holds a number beyond double
precision's range or half a surrogate pair, is plain content; a "role" inside
the text yields to the row's; a name that is no text is an unknown tool; of calls that
repeat an identifier in one conversation the first by turn is linked and the
others are 'repeated'; a result without call is an 'orphan', one before its
call is 'early'; dependency circles get depth -1; null conv_id links nothing.
"""

from __future__ import annotations

import json
import math

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ._common import staged, unstage

# Schemas of the tools known by default.
TOOLS = {
    "search": {"required": ["query"], "properties": {"query": "string", "limit": "integer"}},
    "fetch": {"required": ["url"], "properties": {"url": "string"}},
    "calculate": {"required": ["expression"], "properties": {"expression": "string", "digits": "integer"}},
}
_KINDS = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "object": dict, "array": list}


def canonical(value) -> str:
    return json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)


def is_reference(value) -> bool:
    return isinstance(value, dict) and set(value) == {"$result"} and isinstance(value["$result"], str)


def argument_error(name, arguments, tools: dict) -> str | None:
    """What is wrong with a call's arguments; None if they fit the schema."""
    schema = tools.get(name) if isinstance(name, str) else None
    if schema is None:
        return "unknown tool"
    if not isinstance(arguments, dict):
        return "arguments are no object"
    if missing := [k for k in schema.get("required", []) if k not in arguments]:
        return "missing " + missing[0]
    for k in sorted(arguments):
        want = schema.get("properties", {}).get(k)
        if want is None:
            return "unknown argument " + k
        v = arguments[k]
        if not is_reference(v) and (not isinstance(v, _KINDS.get(want, object)) or (isinstance(v, bool) and want != "boolean")):
            return f"{k} is no {want}"
    return None


def _finite(number: str) -> float:
    value = float(number)
    if not math.isfinite(value):
        raise ValueError(number)
    return value


def _constant(name: str):
    raise ValueError(name)


def _object(text):
    """The JSON object that text is; None if it is none, or one that JSON in UTF-8 cannot give back."""
    if not text or text.lstrip()[:1] != "{":
        return None
    try:
        value = json.loads(text, parse_constant=_constant, parse_float=_finite)
        canonical(value).encode("utf-8")
    except (ValueError, RecursionError):  # an escaped half of a surrogate pair is a ValueError too
        return None
    return value if isinstance(value, dict) else None


def parse_message(role, text, tools: dict) -> tuple[str, list[dict], str | None]:
    """(canonical JSON, calls, id of the call that this answers)."""
    value = _object(text)
    if role == "assistant" and value and isinstance(value.get("tool_calls"), list) and all(isinstance(c, dict) and isinstance(c.get("id"), str) for c in value["tool_calls"]):
        calls = [
            {
                "call_id": c["id"],
                "error": argument_error(c.get("name"), c.get("arguments"), tools),
                "needs": sorted({v["$result"] for v in c["arguments"].values() if is_reference(v)}) if isinstance(c.get("arguments"), dict) else [],
            }
            for c in value["tool_calls"]
        ]
        return canonical({**value, "role": role}), calls, None
    if role == "tool" and value and isinstance(value.get("tool_call_id"), str):
        return canonical({**value, "role": role}), [], value["tool_call_id"]
    return canonical({"role": role, "content": text or ""}), [], None


def _parse(tools: dict):
    def run(batches):
        for batch in batches:
            done = [parse_message(r, t, tools) for r, t in zip(batch.column("role").to_pylist(), batch.column("text").to_pylist(), strict=True)]
            kind = pa.list_(pa.struct([("call_id", pa.string()), ("error", pa.string()), ("needs", pa.list_(pa.string()))]))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("conv_id", "turn", "role")), pa.array([d[0] for d in done], pa.string()), pa.array([d[1] for d in done], kind), pa.array([d[2] for d in done], pa.string())],
                names=["conv_id", "turn", "role", "json", "calls", "answers"],
            )

    return run


_SCHEMA = "conv_id long, turn long, role string, json string, calls array<struct<call_id:string,error:string,needs:array<string>>>, answers string"


def _depths(calls: DataFrame) -> DataFrame:
    """(conv_id, call_id, depth) of first calls: 0 without dependencies, else one more than the deepest it needs.

    The rounds end when no call becomes ready, so only calls on or behind a circle keep -1.
    """
    needs = staged(
        calls.select("conv_id", "call_id", F.explode("needs").alias("need"))
        .join(calls.select("conv_id", F.col("call_id").alias("need")), ["conv_id", "need"], "left_semi"), "needs",
    )
    depth = calls.select("conv_id", "call_id").join(needs.select("conv_id", "call_id").distinct(), ["conv_id", "call_id"], "left_anti").withColumn("depth", F.lit(0))
    open_calls = needs.select("conv_id", "call_id").distinct()
    while not open_calls.isEmpty():
        known = depth.select("conv_id", F.col("call_id").alias("need"), "depth")
        ready = (
            needs.join(open_calls, ["conv_id", "call_id"], "left_semi").join(known, ["conv_id", "need"], "left")
            .groupBy("conv_id", "call_id").agg(F.max("depth").alias("top"), F.count(F.when(F.col("depth").isNull(), 1)).alias("waiting"))
            .where("waiting = 0").select("conv_id", "call_id", (F.col("top") + 1).alias("depth"))
        )
        ready = staged(ready, "ready")
        if ready.isEmpty():
            break
        old = depth, open_calls, ready
        depth = staged(depth.union(ready), "depth")
        open_calls = staged(open_calls.join(ready, ["conv_id", "call_id"], "left_anti"), "open")
        unstage(*old)
    return depth.union(open_calls.withColumn("depth", F.lit(-1)))


def format_chat(messages: DataFrame, tools: dict | None = None) -> DataFrame:
    """messages -> conv_id, turn, role, json, n_calls, n_bad_calls, link, order_turn, order_depth.

    link: for a result 'linked', 'early' or 'orphan'; for a message of calls
    'answered' or 'open'; else null. Sorting a conversation by (order_turn,
    order_depth, turn) gives the linked order.
    """
    parsed = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text").mapInArrow(_parse(tools or TOOLS), _SCHEMA)
    parsed = staged(parsed, "parsed")
    calls = parsed.where(F.size("calls") > 0).select("conv_id", "turn", F.inline("calls"))
    first = W.partitionBy("conv_id", "call_id").orderBy("turn", F.col("error").asc_nulls_first(), F.col("needs").cast("string"))
    calls = staged(calls.withColumn("at", F.row_number().over(first)), "calls")
    linked = calls.where("at = 1 and conv_id is not null").select("conv_id", F.col("turn").alias("call_turn"), "call_id", "needs")
    if calls.isEmpty():
        depth = linked.select("conv_id", "call_id", F.lit(0).alias("depth"))
    else:
        depth = _depths(linked)
    known = linked.drop("needs").join(depth, ["conv_id", "call_id"])
    results = parsed.where("answers is not null").select("conv_id", F.col("answers").alias("call_id")).distinct()
    answered = (
        calls.join(results.withColumn("hit", F.lit(1)), ["conv_id", "call_id"], "left")
        .groupBy("conv_id", "turn").agg(F.min(F.coalesce("hit", F.lit(0))).alias("all_hit"), F.max("at").alias("most"))
    )
    met = parsed.join(known.withColumnRenamed("call_id", "answers"), ["conv_id", "answers"], "left").join(
        answered.select(F.col("conv_id").alias("c"), F.col("turn").alias("t"), "all_hit", "most"), F.col("conv_id").eqNullSafe(F.col("c")) & F.col("turn").eqNullSafe(F.col("t")) & (F.size("calls") > 0), "left"
    )
    link = (
        F.when(F.col("answers").isNotNull(), F.when(F.col("call_turn").isNull(), "orphan").when(F.col("turn") < F.col("call_turn"), "early").otherwise("linked"))
        .when(F.col("most") > 1, "repeated")
        .when(F.size("calls") > 0, F.when(F.col("all_hit") == 1, "answered").otherwise("open"))
    )
    out = met.select(
        "conv_id", "turn", "role", "json",
        F.size("calls").cast("long").alias("n_calls"),
        F.size(F.filter("calls", lambda c: c["error"].isNotNull())).cast("long").alias("n_bad_calls"),
        link.alias("link"),
        F.coalesce("call_turn", "turn").alias("order_turn"),
        F.when(F.col("call_turn").isNotNull(), F.col("depth") + 1).otherwise(0).cast("long").alias("order_depth"),
    )
    return out
