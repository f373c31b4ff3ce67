"""Tool-call linking for chat data.

Calls and results are linked by a hash join on (conv_id, call_id). Each call is placed in
topological order, its arguments are validated against the schema of its tool, and call and
result are serialised as canonical JSON.

Order: a conversation in which every call comes after the calls it needs is in order as it
stands; this is seen from one join over the dependencies, whatever the conversation's length, and its calls
keep wave 0 and their turn. The calls of the other conversations are peeled in waves, a call's wave being one
above the highest of those it needs, until no more can be placed; what is left stands on a cycle
and has no wave. Sorting by (wave, turn) is a topological order; no conversation is gathered in one task.

Canonical JSON: keys sorted by code point, no white space, UTF-8 with only the escapes that JSON
requires, whole numbers without fraction. Schemas are JSON schema objects (the keywords in
`violations`); the table of schemas has a row per tool and is joined, not collected.

Messages: an assistant text that is a JSON object with `tool_calls` (id, name, arguments, after) yields calls,
a text of role `tool` that is a JSON object with `tool_call_id` yields a result. In plain chat a user turn
is taken as a call of the tool `reply` with the text as argument, needing the user turn two before it,
and the assistant turn right after it as its result.

Defined results: a call without result is `open`, a result without call `orphan` (a row of its
own); of several results the one of the smallest turn counts, the rest are counted as `repeats`;
of calls with equal ids the one of smallest turn counts, the others are dropped as repeats. A null
text is an absent argument, which the schema reports; arguments that are no JSON object have one
violation. Needed calls that do not exist count as `missing` and do not block. Rows of null
conv_id, turn or role are no messages. Other columns are not read.
"""

from __future__ import annotations

import json
import math

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewindex.llm.common import save

REPLY_SCHEMA = '{"type":"object","required":["message"],"additionalProperties":false,"properties":{"message":{"type":"string","minLength":1}}}'
CALLS = "conv_id long, turn long, call_id string, name string, arguments string, after array<string>"
RESULTS = "conv_id long, turn long, call_id string, content string"
_KINDS = {"object": dict, "array": list, "string": str, "boolean": bool, "null": type(None)}


def canonical(value) -> str:
    """Canonical JSON text of a parsed value."""
    return json.dumps(_plain(value), sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)


def _plain(value):
    if isinstance(value, dict):
        return {k: _plain(v) for k, v in value.items()}
    if isinstance(value, list):
        return [_plain(v) for v in value]
    if isinstance(value, float):
        if not math.isfinite(value):
            return None
        return int(value) if value == int(value) and abs(value) < 2**53 else value
    return value


def _is(value, kind: str) -> bool:
    if kind in ("number", "integer"):
        real = isinstance(value, (int, float)) and not isinstance(value, bool)
        return real and (kind == "number" or float(value).is_integer())
    return isinstance(value, _KINDS.get(kind, object))


def violations(value, schema: dict, at: str = "") -> list[str]:
    """Where and how a value breaks a schema, in a fixed order."""
    out = []
    kinds = schema.get("type")
    kinds = [kinds] if isinstance(kinds, str) else kinds
    if kinds and not any(_is(value, k) for k in kinds):
        return [f"{at or '/'}: type"]
    if "enum" in schema and value not in schema["enum"]:
        out.append(f"{at or '/'}: enum")
    if "const" in schema and value != schema["const"]:
        out.append(f"{at or '/'}: const")
    limits = []
    if isinstance(value, str):
        limits = [("minLength", len(value), 1), ("maxLength", len(value), -1)]
    elif isinstance(value, list):
        limits = [("minItems", len(value), 1), ("maxItems", len(value), -1)]
    elif isinstance(value, (int, float)) and not isinstance(value, bool):
        limits = [("minimum", value, 1), ("maximum", value, -1)]
    out += [f"{at or '/'}: {k}" for k, n, sign in limits if k in schema and (n - schema[k]) * sign < 0]
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}/{k}: required" for k in schema.get("required", []) if k not in value]
        for k in sorted(value):
            if k in known:
                out += violations(value[k], known[k], f"{at}/{k}")
            elif schema.get("additionalProperties") is False:
                out.append(f"{at}/{k}: unknown")
    if isinstance(value, list) and isinstance(schema.get("items"), dict):
        for i, v in enumerate(value):
            out += violations(v, schema["items"], f"{at}/{i}")
    return out


def _parsed(text):
    try:
        return json.loads(text)
    except (TypeError, ValueError, RecursionError):
        return None


def _read_messages(batches):
    """One row per call or result found in the messages."""
    for pdf in batches:
        rows = []
        for conv, turn, role, text in zip(pdf.conv_id, pdf.turn, pdf.role, pdf.text, strict=True):
            head = text.lstrip()[:1] if isinstance(text, str) else ""
            value = _parsed(text) if head == "{" and role in ("assistant", "tool") else None
            if role == "assistant" and isinstance(value, dict) and isinstance(value.get("tool_calls"), list):
                for c in value["tool_calls"]:
                    if isinstance(c, dict) and c.get("id") is not None:
                        a = c.get("arguments")
                        needs = c.get("after")
                        rows.append((conv, turn, "call", str(c["id"]), str(c.get("name")), a if isinstance(a, str) else json.dumps(a), [str(x) for x in needs] if isinstance(needs, list) else []))
            elif role == "tool" and isinstance(value, dict) and value.get("tool_call_id") is not None:
                content = value.get("content")
                rows.append((conv, turn, "result", str(value["tool_call_id"]), None, content if isinstance(content, str) else json.dumps(content), []))
            elif role == "user":
                arguments = json.dumps({} if text is None else {"message": text})
                rows.append((conv, turn, "call", f"turn-{turn}", "reply", arguments, [f"turn-{turn - 2}"] if turn >= 2 else []))
            elif role == "assistant":
                rows.append((conv, turn, "result", f"turn-{turn - 1}", None, text, []))
        yield pd.DataFrame(rows, columns=["conv_id", "turn", "kind", "call_id", "name", "body", "after"])


def read_messages(conversations: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of a conversations table (conv_id, turn, role, text)."""
    found = save(
        conversations.where("conv_id is not null and turn is not null and role is not null")
        .select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
        .mapInPandas(_read_messages, "conv_id long, turn long, kind string, call_id string, name string, body string, after array<string>")
    )
    calls = found.where("kind = 'call'").select("conv_id", "turn", "call_id", "name", F.col("body").alias("arguments"), "after")
    return calls, found.where("kind = 'result'").select("conv_id", "turn", "call_id", F.col("body").alias("content"))


def waves(calls: DataFrame) -> DataFrame:
    """conv_id, call_id, wave (null on a cycle) and missing of calls that are unique by id."""
    key = ["conv_id", "call_id"]
    needs = calls.select(*key, "turn", F.explode(F.array_distinct("after")).alias("need"))
    target = calls.select("conv_id", F.col("call_id").alias("need"), F.col("turn").alias("need_turn"))
    edges = save(needs.join(target.hint("shuffle_hash"), ["conv_id", "need"], "left"))
    missing = edges.where("need_turn is null").groupBy(*key).agg(F.count("*").alias("missing"))
    wrong = edges.where("need_turn >= turn").select("conv_id").distinct()
    inner = edges.where("need_turn is not null").join(wrong, "conv_id", "left_semi").select(*key, "need")
    placed = calls.select(*key).join(wrong, "conv_id", "left_semi").withColumn("wave", F.lit(0).cast("long"))
    if not wrong.isEmpty():
        # Longest paths by peeling: a call is placed once nothing that it needs is unplaced.
        left, inner = save(placed.drop("wave")), save(inner)
        placed, wave = None, 0
        while not left.isEmpty():
            ready = save(left.join(inner.join(left.withColumnRenamed("call_id", "need"), ["conv_id", "need"], "left_semi"), key, "left_anti"))
            if ready.isEmpty():
                break
            step = ready.withColumn("wave", F.lit(wave).cast("long"))
            placed, wave = step if placed is None else placed.union(step), wave + 1
            left = save(left.join(ready, key, "left_anti"))
        stuck = left.withColumn("wave", F.lit(None).cast("long"))
        placed = stuck if placed is None else placed.union(stuck)
    peeled = placed.withColumn("peeled", F.lit(True))
    return (
        calls.select(*key)
        .join(peeled, key, "left")
        .join(missing, key, "left")
        .select(*key, F.when(F.col("peeled"), F.col("wave")).otherwise(0).alias("wave"), F.coalesce("missing", F.lit(0)).cast("long").alias("missing"))
    )


def _judge(batches):
    for pdf in batches:
        rows = []
        for r in pdf.itertuples(index=False):
            if r.status == "orphan":
                rows.append((None, None, canonical({"result": {"call_id": r.call_id, "content": r.content}})))
                continue
            value, schema = _parsed(r.arguments), _parsed(r.schema)
            if not isinstance(value, dict):
                found, value = ["/: no object"], r.arguments
            else:
                found = violations(value, schema) if isinstance(schema, dict) else ["/: no schema"]
            line = {"call": {"arguments": value, "id": r.call_id, "name": r.name}}
            if r.status == "linked":
                line["result"] = {"call_id": r.call_id, "content": r.content}
            rows.append((not found, found, canonical(line)))
        yield pdf.drop(columns=["arguments", "schema", "content"]).assign(
            valid=[r[0] for r in rows], errors=[r[1] for r in rows], canonical=[r[2] for r in rows]
        )


def link(calls: DataFrame, results: DataFrame, schemas: DataFrame) -> DataFrame:
    """conv_id, turn, call_id, name, result_turn, status, repeats, wave, missing, valid, errors,
    canonical. schemas: (name, schema), names unique."""
    key = ["conv_id", "call_id"]
    once = calls.groupBy(*key).agg(F.min(F.struct("turn", "name", "arguments", "after")).alias("c"), F.count("*").alias("n_calls")).select(*key, "c.*", "n_calls")
    once = save(once)
    first = results.groupBy(*key).agg(F.min(F.struct("turn", "content")).alias("r"), F.count("*").alias("n_results"))
    first = first.select(*key, F.col("r.turn").alias("result_turn"), "r.content", "n_results")
    linked = (
        once.hint("shuffle_hash")
        .join(first, key, "full_outer")
        .join(waves(once), key, "left")
        .join(schemas.select("name", "schema"), "name", "left")
        .select(
            *key, "turn", "name", "result_turn", "arguments", "schema", "content", "wave", "missing",
            F.expr("case when turn is null then 'orphan' when result_turn is null then 'open' else 'linked' end").alias("status"),
            (F.coalesce("n_calls", F.lit(1)) + F.coalesce("n_results", F.lit(1)) - 2).alias("repeats"),
        )
    )
    return linked.mapInPandas(
        _judge,
        "conv_id long, call_id string, turn long, name string, result_turn long, wave long, missing long, status string, "
        "repeats long, valid boolean, errors array<string>, canonical string",
    )


def reply_schemas(spark: SparkSession) -> DataFrame:
    """The schema of the tool that plain chat is read as."""
    return spark.range(1).select(F.lit("reply").alias("name"), F.lit(REPLY_SCHEMA).alias("schema"))


ORACLE = r"""
WITH c AS (SELECT conv_id, turn, text FROM conversations WHERE role = 'user'),
r AS (SELECT conv_id, turn, text FROM conversations WHERE role = 'assistant'),
j AS (
  SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, c.turn, r.turn AS result_turn,
         'turn-' || coalesce(c.turn, r.turn - 1) AS call_id, c.text AS asked, r.text AS said
  FROM c FULL JOIN r ON r.conv_id = c.conv_id AND r.turn = c.turn + 1)
SELECT j.conv_id, j.turn, call_id, result_turn,
  CASE WHEN j.turn IS NULL THEN 'orphan' WHEN result_turn IS NULL THEN 'open' ELSE 'linked' END AS status,
  CASE WHEN j.turn IS NOT NULL THEN 0::BIGINT END AS wave,
  CASE WHEN j.turn IS NOT NULL THEN (j.turn >= 2 AND p.turn IS NULL)::BIGINT END AS missing,
  CASE WHEN j.turn IS NOT NULL THEN asked <> '' END AS valid,
  CASE WHEN j.turn IS NULL THEN '{"result":{"call_id":"' || call_id || '","content":' || to_json(said) || '}}'
       ELSE '{"call":{"arguments":{"message":' || to_json(asked) || '},"id":"' || call_id || '","name":"reply"}'
            || CASE WHEN result_turn IS NULL THEN '}' ELSE ',"result":{"call_id":"' || call_id || '","content":' || to_json(said) || '}}' END
  END AS canonical
FROM j LEFT JOIN c p ON p.conv_id = j.conv_id AND p.turn = j.turn - 2
"""
