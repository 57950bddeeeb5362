"""Chat turns as canonical JSON, with tool calls linked to their results.

An assistant turn may hold a JSON object with ``tool_calls`` (id, name, arguments), a
tool turn one with ``tool_call_id``; a turn of a nested agent may hold both. Results are
joined to calls on (conversation, id, number): the nth result with an id answers the nth
call with it. Links make a forest of turns, a result below the turn that called. A turn's
depth there is ``minor``, the turn at the root of its tree ``major``, so (``major``,
``minor``, ``turn``) is a topological order of a conversation: a result stands behind its
call even if it was logged before it, and before the turns that came after the call.
Arguments are validated against the schema of their tool. One row for each turn: a
conversation is never gathered in a task, nor are all uses of one id.
"""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .shared import discard, saved

#: Schemas of the tools that the query knows; others are counted as unknown.
SCHEMAS = {
    "search": {"type": "object", "properties": {"query": {"type": "string"}, "limit": {"type": "integer"}}, "required": ["query"], "additionalProperties": False},
    "calculate": {"type": "object", "properties": {"expression": {"type": "string"}}, "required": ["expression"], "additionalProperties": False},
}
TYPES = {"object": dict, "array": list, "string": str, "boolean": bool, "null": type(None)}
PARSED = "conv_id long, turn long, role string, message string, calls array<struct<id: string, state: string>>, result_of string"


def canonical(value) -> str:
    """JSON with sorted keys, no blanks and no escapes but the needed ones; raises on NaN."""
    text = json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)
    try:
        text.encode()
    except UnicodeEncodeError:  # lone surrogates
        text = json.dumps(value, sort_keys=True, separators=(",", ":"), allow_nan=False)
    return text


def valid(value, schema: dict) -> bool:
    """Whether a value meets a schema: type, enum, properties, required, additionalProperties, items."""
    kind = schema.get("type")
    if kind in ("number", "integer"):
        if isinstance(value, bool) or not isinstance(value, (int, float)) or kind == "integer" and value != int(value):
            return False
    elif kind in TYPES and not isinstance(value, TYPES[kind]):
        return False
    if "enum" in schema and value not in schema["enum"]:
        return False
    if isinstance(value, dict):
        known = schema.get("properties", {})
        if any(k not in value for k in schema.get("required", ())) or schema.get("additionalProperties") is False and any(k not in known for k in value):
            return False
        return all(valid(v, known[k]) for k, v in value.items() if k in known)
    if isinstance(value, list) and "items" in schema:
        return all(valid(v, schema["items"]) for v in value)
    return True


def parse(role: str | None, text: str | None, schemas: dict) -> tuple[str, list[dict], str | None]:
    """(canonical message, calls with their state, id that a tool result answers)."""
    body = None
    if text and role in ("assistant", "tool") and text.lstrip()[:1] == "{":
        try:
            body = json.loads(text)
            canonical(body)
        except (ValueError, RecursionError):
            body = None
    if not isinstance(body, dict):
        return canonical({"role": role, "content": text}), [], None
    calls, result, message = [], None, {"role": role, "content": body.get("content")}
    if isinstance(body.get("tool_call_id"), str):
        result = message["tool_call_id"] = body["tool_call_id"]
    if isinstance(body.get("tool_calls"), list) and (role == "assistant" or result is not None):
        message["tool_calls"] = shown = []
        for c in body["tool_calls"]:
            if not isinstance(c, dict) or not isinstance(c.get("id"), str) or not isinstance(c.get("name"), str):
                calls.append({"id": None, "state": "malformed"})
                shown.append(c)
                continue
            given = c.get("arguments")
            if isinstance(given, str):
                try:
                    given = json.loads(given)
                    canonical(given)
                except (ValueError, RecursionError):
                    given = c["arguments"]
            schema = schemas.get(c["name"])
            calls.append({"id": c["id"], "state": "unknown" if schema is None else "valid" if valid(given, schema) else "invalid"})
            shown.append({"id": c["id"], "name": c["name"], "arguments": given})
    if result is None and "tool_calls" not in message:
        return canonical({"role": role, "content": text}), [], None
    return canonical(message), calls, result


def numbered(rows: DataFrame, order: list[str], block: int = 256) -> DataFrame:
    """``rows`` (conv_id, id, at and others) with ``nth``: their number, from 1, by ``order`` among those of a conversation and id.

    Rows are numbered inside blocks of ``at`` and blocks by a running sum, so an id that a long
    conversation uses in every turn is spread over many tasks.
    """
    key = ["conv_id", "id"]
    rows = saved(rows.withColumn("block", F.floor(F.col("at") / block)), "uses")
    sums = rows.groupBy(*key, "block").agg(F.count(F.lit(1)).alias("n"))
    starts = sums.select(*key, "block", (F.sum("n").over(Window.partitionBy(*key).orderBy("block")) - F.col("n")).alias("start"))
    inside = rows.withColumn("nth", F.row_number().over(Window.partitionBy(*key, "block").orderBy(*order)))
    return inside.join(starts, [*key, "block"]).withColumn("nth", F.col("nth") + F.col("start")).drop("block", "start")


def roots(links: DataFrame) -> DataFrame:
    """``links`` (conv_id, at, up), a turn and the one that called it -> (conv_id, at, root, depth).

    Pointer jumping: each round doubles the depth that is reached. A round that settles no turn
    leaves only those on a cycle or below one, which get no row.
    """
    state = saved(links.groupBy("conv_id", "at").agg(F.min("up").alias("up")).withColumn("depth", F.lit(1)).withColumn("done", F.lit(False)), "above")
    settled = 0
    while True:
        above = state.select("conv_id", F.col("at").alias("up"), F.col("up").alias("higher"), F.col("depth").alias("more"), F.col("done").alias("ends"))
        met = state.where("not done").join(above, ["conv_id", "up"], "left")
        step = met.select("conv_id", "at", F.coalesce("higher", "up").alias("up"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth"), F.coalesce("ends", F.lit(True)).alias("done"))
        after = saved(state.where("done").unionByName(step), "above")
        discard(state)
        state = after
        now = state.agg(F.count(F.when(F.col("done"), 1)).alias("done"), F.count(F.lit(1)).alias("n")).first()
        if now.done in (now.n, settled):
            return state.where("done").select("conv_id", "at", F.col("up").alias("root"), "depth")
        settled = now.done


def format_turns(conversations: DataFrame, schemas: dict | None = None) -> DataFrame:
    """One row for each row of ``conversations`` (conv_id, turn, role, text).

    Returns conv_id, turn, major, minor, role, message, n_calls, n_invalid, n_open (calls without a
    result), result_of and call_turn (the turn of the call that a result answers; null for an orphan).
    Text that isn't such JSON stays plain content; empty and very long texts stay as they are.
    Nulls stay null in the message. A null conversation links nothing; in another, a null turn comes
    first. Rows that repeat a turn and its message are kept but count once in links; different
    rows of one turn are numbered by a hash of their message and share an order. A turn on a cycle of
    calls keeps its own turn as ``major``. Further columns are ignored; an empty table gives no rows.
    """
    known = SCHEMAS if schemas is None else schemas

    def run(batches):
        import pyarrow as pa

        from .words import chunks

        call = pa.list_(pa.struct([("id", pa.string()), ("state", pa.string())]))
        for batch in chunks(batches, "text"):
            rows = [parse(r, t, known) for r, t in zip(batch.column("role").to_pylist(), batch.column("text").to_pylist())]
            message, calls, result = zip(*rows)
            yield pa.RecordBatch.from_arrays([batch.column("conv_id"), batch.column("turn"), batch.column("role"), pa.array(message, pa.string()), pa.array(calls, call), pa.array(result, pa.string())], ["conv_id", "turn", "role", "message", "calls", "result_of"])

    given = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    turns = given.mapInArrow(run, PARSED).withColumn("at", F.coalesce("turn", F.lit(-(1 << 62)))).withColumn("mark", F.xxhash64("role", "message"))
    turns = saved(turns, "turns")
    here = ["conv_id", "at", "mark"]
    asks = turns.where("conv_id is not null and size(calls) > 0").select(*here, F.posexplode("calls.id").alias("pos", "id")).where("id is not null").distinct()
    tells = turns.where("conv_id is not null and result_of is not null").select(*here, F.col("result_of").alias("id")).distinct()
    asks = saved(numbered(asks, ["at", "mark", "pos"]), "calls")
    tells = saved(numbered(tells, ["at", "mark"]), "results")
    use = ["conv_id", "id", "nth"]
    answered = asks.join(tells.select(*use).withColumn("answered", F.lit(1)), use, "left")
    open_calls = saved(answered.groupBy(*here).agg(F.sum(1 - F.coalesce("answered", F.lit(0))).alias("waiting")), "open")
    links = saved(tells.join(asks.select(*use, F.col("at").alias("up")), use).select(*here, "up"), "links")
    tree = roots(links.where("at <> up")).withColumnRenamed("depth", "minor")
    plain = turns.where("conv_id is null or result_of is null and size(calls) = 0")
    linked = turns.where("conv_id is not null and (result_of is not null or size(calls) > 0)")
    linked = linked.join(open_calls, here, "left").join(links, here, "left").join(tree, ["conv_id", "at"], "left")
    nothing = {"waiting": "long", "up": "long", "root": "long", "minor": "int"}
    every = plain.select("*", *[F.lit(None).cast(t).alias(c) for c, t in nothing.items()]).unionByName(linked)
    bad = F.size(F.filter("calls", lambda c: c["state"].isin("invalid", "malformed"))).cast("long")
    lost = F.size(F.filter("calls", lambda c: c["id"].isNull())).cast("long")
    n_open = F.when(F.col("conv_id").isNull(), F.size("calls").cast("long")).otherwise(lost + F.coalesce("waiting", F.lit(0)))
    shown = lambda c: F.nullif(F.col(c), F.lit(-(1 << 62)))
    return every.select(
        "conv_id", "turn", F.coalesce(shown("root"), "turn").alias("major"), F.coalesce("minor", F.lit(0)).alias("minor"), "role", "message",
        F.size("calls").cast("long").alias("n_calls"), bad.alias("n_invalid"), n_open.alias("n_open"), "result_of", shown("up").alias("call_turn"),
    )
