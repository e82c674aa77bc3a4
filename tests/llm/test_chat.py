import json

from twigstats.llm import chat

CALLS = "conv_id bigint, turn bigint, call_id string, name string, arguments string, after array<string>, hop string"
RESULTS = "conv_id bigint, turn bigint, call_id string, content string, r string"
SCHEMAS = {"add": {"type": "object", "required": ["a"], "properties": {"a": {"type": "integer"}}, "additionalProperties": False}}


def test_link(spark):
    calls = [
        (1, 5, "x", "add", '{"a": 1}', ["y"], ""),  # depends on a later call
        (1, 7, "y", "add", '{"a" : 2 }', ["z", "nowhere"], ""),
        (1, 7, "z", "add", '{"a": 3}', None, ""),
        (1, 1, "bad", "add", '{"a": "3", "b": 1}', [], ""),
        (1, 1, "bad2", "add", "{", [], ""),
        (1, 1, "bad3", "sub", "{}", [None], ""),
        (2, 1, "p", "add", '{"a": 1}', ["q"], ""),
        (2, 2, "q", "add", '{"a": 1}', ["p"], ""),  # a cycle
        (2, 3, "twice", "add", '{"a": 9}', [], ""),
        (2, 1, "twice", "add", '{"a": 8}', [], ""),
        (None, 1, "x", "add", '{"a": 1}', [], ""),
        (3, 1, None, "add", '{"a": 1}', [], ""),
        (4, 1, "x", None, None, None, None),
    ]
    results = [(1, 6, "x", "one", ""), (1, 9, "lone", None, ""), (None, 2, "x", "here", ""), (2, 9, "twice", "b", ""), (2, 8, "twice", "a", ""), (5, 1, None, "n", "")]
    got = {(r.conv_id, r.call_id): r for r in chat.link(spark.createDataFrame(calls, CALLS), spark.createDataFrame(results, RESULTS), SCHEMAS, rounds=6).collect()}
    status = {k: r.status for k, r in got.items()}
    assert status == {
        (1, "x"): "linked", (1, "y"): "pending", (1, "z"): "pending", (1, "bad"): "invalid", (1, "bad2"): "invalid", (1, "bad3"): "invalid", (1, "lone"): "orphan",
        (2, "p"): "cycle", (2, "q"): "cycle", (2, "twice"): "linked", (None, "x"): "linked", (4, "x"): "invalid",
    }
    assert [(got[1, k].turn, got[1, k].hop) for k in "zyx"] == [(7, 0), (7, 1), (7, 2)]
    assert got[1, "bad"].errors == ["$.b: unknown", "$.a: not of type integer"] and got[1, "bad2"].errors == ["not JSON"]
    assert got[2, "twice"].json == '{"arguments":{"a":8},"call_id":"twice","conv_id":2,"n_calls":2,"n_results":2,"name":"add","result":"a","result_turn":8,"status":"linked"}'
    empty = chat.link(spark.createDataFrame([], CALLS), spark.createDataFrame([], RESULTS), SCHEMAS)
    assert empty.count() == 0


def test_turns(spark):
    rows = [(1, 0, "system", "s"), (1, 1, "user", 'é"\n'), (1, 2, "assistant", "ok"), (1, 3, "user", ""), (1, 5, "user", None), (1, 6, None, "x"), (1, None, "user", "x"), (2, 4, "assistant", "alone"), (1, 1, "user", 'é"\n')]
    d = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {(r.conv_id, r.call_id): r for r in chat.link(*chat.turns_as_calls(d), chat.REPLY).collect()}
    assert {k: r.status for k, r in got.items()} == {(1, "turn-1"): "linked", (1, "turn-3"): "invalid", (1, "turn-5"): "invalid", (2, "turn-3"): "orphan"}
    assert json.loads(got[1, "turn-1"].json)["arguments"] == {"chars": 3, "text": 'é"\n'} and json.loads(got[1, "turn-1"].json)["n_calls"] == 2


def test_schema_words():
    ok = lambda v, **s: chat.violations(v, s) == []
    assert ok(3, type="integer", minimum=3, maximum=3) and not ok(2, minimum=3) and not ok(True, type="integer") and ok(True, type="boolean")
    assert ok("ab", maxLength=2, pattern="^a") and not ok("b", pattern="^a") and not ok("abc", maxLength=2) and ok(None, type=["null", "string"])
    assert ok([1, 2], items={"type": "integer"}, minItems=2) and not ok([1, "2"], items={"type": "integer"}) and not ok("x", enum=["y"])
    assert chat.canonical({"b": 1, "a": [1.5, None, "é"]}) == '{"a":[1.5,null,"é"],"b":1}'
