"""Chat formatting with linked, ordered, validated tool calls and canonical JSON."""

from __future__ import annotations

import json

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

OPEN, CLOSE = "<tool_call>", "</tool_call>"
#: The JSON-schema types that arguments are checked against.
TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "object": dict, "array": list, "null": type(None)}


def canonical(value) -> str:
    """JSON with sorted keys, no spaces, characters unescaped where JSON allows."""
    return json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)


def valid(arguments, schema: dict | None) -> bool:
    """Whether arguments fit a schema: type, required, properties, enum, items, additionalProperties."""
    if schema is None:
        return False
    kind = schema.get("type")
    if kind and (not isinstance(arguments, TYPES[kind]) or isinstance(arguments, bool) and kind in ("integer", "number")):
        return False
    if "enum" in schema and arguments not in schema["enum"]:
        return False
    if isinstance(arguments, dict):
        known = schema.get("properties", {})
        if any(k not in arguments for k in schema.get("required", [])):
            return False
        if schema.get("additionalProperties") is False and any(k not in known for k in arguments):
            return False
        return all(valid(arguments[k], s) for k, s in known.items() if k in arguments)
    if isinstance(arguments, list) and "items" in schema:
        return all(valid(x, schema["items"]) for x in arguments)
    return True


def read_calls(text: str, schemas: dict[str, dict]) -> list[tuple]:
    """(place, id, name, canonical arguments, ok) of every call in a text; what is no such object has no id and is not ok."""
    out = []
    for place, part in enumerate(text.split(OPEN)[1:]):
        try:
            call = json.loads(part.split(CLOSE)[0])
            name, arguments = call.get("name"), call.get("arguments")
            written = canonical(arguments)
            written.encode()
            name = name if isinstance(name, str) else None
            out.append((place, str(call["id"]) if call.get("id") is not None else None, name, written, bool(valid(arguments, schemas.get(name)))))
        except (ValueError, AttributeError, TypeError):
            out.append((place, None, None, None, False))
    return out


def rendered_calls(text: str) -> str:
    """Text with every call that parses written as canonical JSON, its id as a string; all else as it came."""
    head, *parts = text.split(OPEN)
    out = [head]
    for part in parts:
        body, mark, rest = part.partition(CLOSE)
        try:
            call = json.loads(body)
            if isinstance(call, dict):
                whole = canonical(call | ({"id": str(call["id"])} if call.get("id") is not None else {}))
                whole.encode()  # a lone surrogate has no bytes: such a call stays as it came
                body = whole
        except ValueError:
            pass
        out.append(body + mark + rest)
    return OPEN.join(out)


def tool_calls(turns: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    """One row per tool call found in assistant turns: conv_id, turn, place, call_id, name, arguments (canonical JSON or null), ok.

    A call is a JSON object with id, name and arguments between the call marks.  Text between
    marks that is no such object is a call without id, not ok.
    """

    def run(batches):
        for batch in batches:
            at, found = [], []
            for i, text in enumerate(batch.column(2).to_pylist()):
                calls = read_calls(text, schemas)
                at += [i] * len(calls)
                found += calls
            place, call_id, name, arguments, ok = zip(*found, strict=True) if found else [()] * 5
            yield pa.RecordBatch.from_arrays(
                [batch.column(k).take(pa.array(at, pa.int64())) for k in (0, 1)]
                + [pa.array(place, pa.int32()), *(pa.array(c, pa.string()) for c in (call_id, name, arguments)), pa.array(ok, pa.bool_())],
                names=["conv_id", "turn", "place", "call_id", "name", "arguments", "ok"],
            )

    kind = {c: turns.schema[c].dataType.simpleString() for c in ("conv_id", "turn")}
    marked = turns.where((F.col("role") == "assistant") & F.contains("text", F.lit(OPEN))).select("conv_id", "turn", "text")
    return marked.mapInArrow(run, f"conv_id {kind['conv_id']}, turn {kind['turn']}, place int, call_id string, name string, arguments string, ok boolean")


def tool_results(turns: DataFrame) -> DataFrame:
    """One row per tool turn: conv_id, turn, call_id, content.  Text that is no JSON object is content without id."""
    body = F.from_json("text", "struct<tool_call_id:string,content:string>", {"mode": "PERMISSIVE"})
    read = turns.where("role = 'tool'").select("conv_id", "turn", body.alias("b"), "text")
    return read.select("conv_id", "turn", F.col("b.tool_call_id").alias("call_id"), F.coalesce("b.content", "text").alias("content"))


def _same(columns: list[str]) -> Column:
    """Equality of columns with those that _right has renamed; nulls are equal, and such joins hash like plain ones."""
    out = F.col(columns[0]).eqNullSafe(F.col(f"r_{columns[0]}"))
    for c in columns[1:]:
        out = out & F.col(c).eqNullSafe(F.col(f"r_{c}"))
    return out


def _right(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.withColumnsRenamed({c: f"r_{c}" for c in columns})


def linked_calls(turns: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    """Calls with their result: the first of the same conversation and identifier at a later turn, else the first at all (hash join).

    Columns of tool_calls plus result_turn, content and linked.  Of several calls with one
    identifier in a conversation only the first can be linked, and to one result only.  The
    rows of a null conv_id are one conversation; a call row that is repeated is linked in each
    copy.
    """
    calls = tool_calls(turns, schemas)
    results = tool_results(turns).where("call_id is not null").withColumnRenamed("turn", "result_turn")
    first = calls.where("call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "place")).alias("f"))
    opening = first.select("conv_id", "call_id", F.col("f.turn").alias("turn"), F.col("f.place").alias("place"))
    by = ["conv_id", "call_id"]
    met = opening.hint("shuffle_hash").join(_right(results, by), _same(by))
    early = F.coalesce(F.col("result_turn") <= F.col("turn"), F.lit(True)).alias("early")
    best = met.groupBy("conv_id", "call_id", "turn", "place").agg(F.min(F.struct(early, "result_turn", "content")).alias("r"))
    name = ["conv_id", "call_id", "turn", "place"]
    out = calls.join(_right(best, name), _same(name), "left")
    return out.select(*calls.columns, F.col("r.result_turn").alias("result_turn"), F.col("r.content").alias("content"), F.col("r").isNotNull().alias("linked"))


def format_chat(turns: DataFrame, schemas: dict[str, dict] | None = None) -> DataFrame:
    """One row per conversation: conv_id, n_turns, n_calls, n_linked, n_invalid, rendered.

    rendered is a JSON array of the turns in topological order of the links: every message has
    a place (turn, step), a linked result takes the turn of its call's message and the step
    behind that call, all others step 0.  A call thus precedes its result even where the rows
    came the other way round, and no message moves that no link moves; ties by turn, role,
    text.  Results hold no calls, so links never chain and this is a full topological sort,
    without holding the graph of a conversation in memory.

    Messages have sorted keys; calls are canonical JSON with all their fields, the text around
    them and calls that do not parse stay as they came.  Unlinked calls and results stay in
    place and are counted; nothing is dropped.  Null roles and texts count as empty, a null
    turn comes first; rows of a null conv_id form one conversation; repeated rows are repeated
    messages, but a link counts once in n_linked.
    """
    schemas = schemas or {}
    turns = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    calls = linked_calls(turns, schemas)
    by = ["conv_id", "turn", "call_id"]
    moved = calls.where("linked").select("conv_id", F.col("result_turn").alias("turn"), "call_id", F.col("turn").alias("after_turn"), F.col("place").alias("after_place"))
    moved = _right(moved.groupBy(*by).agg(F.min(F.struct("after_turn", "after_place")).alias("m")), by)
    read_id = F.when(F.col("role") == "tool", F.from_json("text", "struct<tool_call_id:string>")["tool_call_id"])
    named = turns.withColumn("call_id", read_id)
    placed = named.join(moved, _same(by), "left").drop(*[f"r_{c}" for c in by])
    step = F.when(F.col("m").isNull(), F.struct(F.col("turn").alias("turn"), F.lit(0).alias("step"))).otherwise(F.struct(F.col("m.after_turn").alias("turn"), (F.col("m.after_place") + 1).alias("step")))
    order = F.struct(step.alias("o1"), F.col("turn").alias("o2"), F.col("role").alias("o3"), F.col("text").alias("o4"))

    @F.pandas_udf("string")
    def shown(text: pd.Series) -> pd.Series:
        return text.map(rendered_calls, na_action="ignore")

    called = (F.col("role") == "assistant") & F.contains("text", F.lit(OPEN))
    placed = placed.withColumn("shown", F.when(called, shown(F.when(called, F.col("text")))).otherwise(F.col("text")))
    message = F.concat(
        F.lit('{"content":'), _quoted("shown"), F.lit(',"role":'), _quoted("role"),
        F.when(F.col("call_id").isNotNull(), F.concat(F.lit(',"tool_call_id":'), _quoted("call_id"))).otherwise(F.lit("")), F.lit("}"),
    )
    chats = placed.groupBy("conv_id").agg(
        F.count("*").alias("n_turns"), F.sort_array(F.collect_list(F.struct(order.alias("o"), message.alias("j")))).alias("messages")
    )
    link = F.when(F.col("linked"), F.struct(F.coalesce(F.col("turn").cast("string"), F.lit("")), "place", "call_id"))
    tally = calls.groupBy(F.col("conv_id").alias("c")).agg(
        F.count("*").alias("n_calls"), F.count_distinct(link).alias("n_linked"), F.count_if(~F.col("ok")).alias("n_invalid")
    )
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return chats.join(tally, F.col("conv_id").eqNullSafe(F.col("c")), "left").select(
        "conv_id", "n_turns", zero("n_calls"), zero("n_linked"), zero("n_invalid"),
        F.concat(F.lit("["), F.array_join(F.transform("messages", lambda m: m["j"]), ","), F.lit("]")).alias("rendered"),
    )


def _quoted(column: str):
    """A JSON string: to_json of a one-field object without the object around it."""
    whole = F.to_json(F.struct(F.col(column).alias("s")))
    return F.substring(whole, 6, F.length(whole) - 6)
