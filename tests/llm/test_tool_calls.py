import json

from skewindex.llm import tool_calls as tc
from skewindex.llm.queries import ORACLES, QUERIES
from tests.llm.helpers import oracle, rows_of

SCHEMAS = [
    ("add", json.dumps({"type": "object", "required": ["a", "b"], "properties": {"a": {"type": "integer"}, "b": {"type": "number", "maximum": 9}}})),
    ("find", json.dumps({"type": "object", "properties": {"q": {"type": "string", "minLength": 2}, "kind": {"enum": ["x", "y"]}, "tags": {"type": "array", "maxItems": 1, "items": {"type": "string"}}}, "additionalProperties": False})),
]


def test_equals_the_oracle(spark, data_dir):
    assert rows_of(QUERIES["op1_tool_calls"](spark, data_dir)) == oracle(ORACLES["op1_tool_calls"], data_dir)


def call(i, name, arguments, after=()):
    return {"id": i, "name": name, "arguments": arguments, "after": list(after)}


def said(*calls):
    return json.dumps({"tool_calls": list(calls)})


def test_tool_messages(spark):
    rows = [
        (1, 0, "assistant", said(call("a", "add", {"b": 2.0, "a": 1}), call("b", "find", '{"q":"é\\n","kind":"x"}', ["a"]))),
        (1, 1, "tool", json.dumps({"tool_call_id": "a", "content": {"z": 1, "a": [1, 2]}})),
        (1, 2, "tool", json.dumps({"tool_call_id": "a", "content": "again"})),
        (1, 3, "tool", json.dumps({"tool_call_id": "nobody", "content": "?"})),
        (2, 0, "assistant", said(call("a", "add", {"a": 1.5, "b": 10}, ["c"]), call("b", "find", {"q": "x", "kind": "z", "tags": [1, "t"], "more": 1}, ["a"]))),
        (2, 5, "assistant", said(call("c", "nothing", {}), call("d", "add", "[1", ["e"]), call("e", "add", None, ["d"]), call("f", "add", {"a": 1, "b": 1}, ["gone", "e"]))),
        (3, 0, "user", None), (3, 0, "user", None), (3, 1, "assistant", "{not json"), (None, 1, "user", "x"), (4, None, "user", "x"), (5, 0, None, "x"), (6, 0, "system", "x"),
        (7, 0, "user", ""), (7, 1, "user", "y" * 100_000),
    ]
    table = spark.createDataFrame([(*r, "clash") for r in rows], "conv_id long, turn long, role string, text string, wave string")
    got = {(r.conv_id, r.call_id): r for r in tc.link(*tc.read_messages(table), spark.createDataFrame(SCHEMAS, "name string, schema string")).collect()}
    a, b = got[1, "a"], got[1, "b"]
    assert (a.status, a.result_turn, a.repeats, a.valid, a.wave) == ("linked", 1, 1, True, 0)
    assert a.canonical == '{"call":{"arguments":{"a":1,"b":2},"id":"a","name":"add"},"result":{"call_id":"a","content":"{\\"z\\": 1, \\"a\\": [1, 2]}"}}'
    assert b.status == "open" and b.valid and b.canonical == '{"call":{"arguments":{"kind":"x","q":"é\\n"},"id":"b","name":"find"}}'
    assert got[1, "nobody"].status == "orphan" and got[1, "nobody"].valid is None
    assert got[1, "b"].wave == 1  # same turn as the call that it needs, so peeled
    assert [got[2, x].wave for x in "abcdef"] == [1, 2, 0, None, None, None]
    assert got[2, "f"].missing == 1 and got[2, "c"].errors == ["/: no schema"] and got[2, "d"].errors == ["/: no object"]
    assert got[2, "a"].errors == ["/a: type", "/b: maximum"]
    assert got[2, "b"].errors == ["/kind: enum", "/more: unknown", "/q: minLength", "/tags: maxItems", "/tags/0: type"]
    assert got[3, "turn-0"].repeats == 1 and got[3, "turn-0"].result_turn == 1
    assert len(got) == 2 + 1 + 6 + 1 + 2
    assert tc.link(*tc.read_messages(table.limit(0)), tc.reply_schemas(spark)).collect() == []


def test_canonical_json():
    assert tc.canonical({"b": 1.0, "a": [1.5, None, True, " \u001f/"], "ä": float("nan")}) == '{"a":[1.5,null,true," \\u001f/"],"b":1,"ä":null}'
