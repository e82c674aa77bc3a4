"""Operator 3: chat formatting by linking tool calls to their results.

Calls and results meet in a hash join on conversation and identifier. A call that depends on others is moved behind them: every call
has a place (turn, hop). A conversation whose calls all stand behind their dependencies stays as it is; of any other, the identifiers
and turns (no texts) are ordered exactly in one task. Arguments are validated
against the tool's schema, and each linked call is serialised as canonical JSON (sorted keys, no spaces, UTF-8).
No texts are gathered: a row holds one call, and (conv_id, turn, hop, call_id) sorts a conversation's rows.
"""

from __future__ import annotations

import json
import re
from typing import Any

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import saved, table

_TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "object": dict, "array": list, "null": type(None)}

#: The tool that turns_as_calls() speaks of.
REPLY = {
    "reply": {
        "type": "object",
        "required": ["chars", "text"],
        "additionalProperties": False,
        "properties": {"text": {"type": "string", "minLength": 1}, "chars": {"type": "integer", "minimum": 1}},
    }
}


def canonical(value: Any) -> str:
    return json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False)


def violations(value: Any, schema: dict, at: str = "$") -> list[str]:
    """What breaks the schema. Known words: type, enum, required, properties, additionalProperties, items, minimum,
    maximum, minLength, maxLength, minItems, maxItems, pattern."""
    out = []
    kind = schema.get("type")
    if kind is not None and not any(isinstance(value, _TYPES[k]) and (isinstance(value, bool) <= (k == "boolean")) for k in ([kind] if isinstance(kind, str) else kind)):
        return [f"{at}: not of type {kind}"]
    if "enum" in schema and value not in schema["enum"]:
        out.append(f"{at}: not one of the values")
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        out += [f"{at}: below minimum"] * (value < schema.get("minimum", value)) + [f"{at}: above maximum"] * (value > schema.get("maximum", value))
    if isinstance(value, (str, list)):
        word = "Length" if isinstance(value, str) else "Items"
        out += [f"{at}: too short"] * (len(value) < schema.get(f"min{word}", 0)) + [f"{at}: too long"] * (len(value) > schema.get(f"max{word}", len(value)))
    if isinstance(value, str) and "pattern" in schema and not re.search(schema["pattern"], value):
        out.append(f"{at}: does not match the pattern")
    if isinstance(value, list) and "items" in schema:
        out += [x for i, v in enumerate(value) for x in violations(v, schema["items"], f"{at}[{i}]")]
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in schema.get("required", []) if k not in value]
        if schema.get("additionalProperties", True) is False:
            out += [f"{at}.{k}: unknown" for k in sorted(value) if k not in known]
        out += [x for k in sorted(value) if k in known for x in violations(value[k], known[k], f"{at}.{k}")]
    return out


def _order(turns: dict, after: dict) -> dict:
    """{id: (turn, hop, stuck)}: calls are placed once all their dependencies are; what is never placed is stuck at its own turn."""
    waits = {i: {d for d in after[i] or () if d in turns} for i in turns}
    behind: dict = {i: [] for i in turns}
    for i, ds in waits.items():
        for d in ds:
            behind[d].append(i)
    rank = lambda t: (t is not None, t or 0)
    place = {i: (rank(t), 0, t) for i, t in turns.items()}
    left, ready = {i: len(ds) for i, ds in waits.items()}, [i for i, ds in waits.items() if not ds]
    for i in ready:
        at, hop, turn = place[i]
        for k in behind[i]:
            place[k] = max(place[k], (at, hop + 1, turn), key=lambda x: x[:2])
            left[k] -= 1
            if not left[k]:
                ready.append(k)
    return {i: (turns[i], 0, True) if left[i] else (place[i][2], place[i][1], False) for i in turns}


def _places(calls: DataFrame) -> DataFrame:
    """The calls with pturn, hop, stuck: the call's own turn, or behind the last of its dependencies if that is later; stuck on or behind a cycle."""
    deps = calls.select("c", "turn", F.explode("after").alias("dep")).where("dep IS NOT NULL")
    d = calls.select(F.col("c").alias("dc"), F.col("id").alias("dep_id"), F.col("turn").alias("dturn"))
    d = deps.join(d, deps["c"].eqNullSafe(d["dc"]) & (deps["dep"] == d["dep_id"]))
    mixed = saved(d.where(F.struct(F.col("dturn").alias("t")) >= F.struct(F.col("turn").alias("t"))).select(F.col("c").alias("mc")).distinct())
    if not mixed.limit(1).count():  # a cycle, too, has a call that does not stand behind its dependency
        return calls.withColumns({"pturn": F.col("turn"), "hop": F.lit(0), "stuck": F.lit(False)})

    def part(t: pa.Table) -> pa.Table:
        ids = t["id"].to_pylist()
        got = _order(dict(zip(ids, t["turn"].to_pylist(), strict=True)), dict(zip(ids, t["after"].to_pylist(), strict=True)))
        cols = [pa.array([got[i][k] for i in ids], kind) for k, kind in enumerate((pa.int64(), pa.int32(), pa.bool_()))]
        return pa.Table.from_arrays([t["c"], t["id"], *cols], names=["oc", "oid", "pturn", "hop", "stuck"])

    key = calls.schema["c"].dataType.simpleString()
    o = calls.join(mixed, calls["c"].eqNullSafe(mixed["mc"]), "left_semi").select("c", "id", "turn", "after")
    o = o.groupBy("c").applyInArrow(part, f"oc {key}, oid string, pturn bigint, hop int, stuck boolean")
    out = calls.join(o, calls["c"].eqNullSafe(o["oc"]) & (calls["id"] == o["oid"]), "left")
    moved = F.col("oid").isNotNull()
    return out.select(*calls.columns, F.when(moved, F.col("pturn")).otherwise(F.col("turn")).alias("pturn"), F.coalesce("hop", F.lit(0)).alias("hop"), F.coalesce("stuck", F.lit(False)).alias("stuck"))


_OUT = "conv_id {key}, call_id string, turn bigint, hop int, status string, errors array<string>, json string"


def link(calls: DataFrame, results: DataFrame, schemas: dict[str, dict], *, rounds: int | None = None) -> DataFrame:
    """One row per (conv_id, call_id) of either side: conv_id, call_id, turn, hop, status, errors, json.

    calls: conv_id, turn, call_id, name, arguments (JSON text), after (array of call_ids, may be null). results: conv_id,
    turn, call_id, content. Of several calls, or results, with one identifier the first counts (least turn, then text); the
    json tells how many there were. status is the first that holds of: orphan (a result without a call), cycle (on or behind a
    cycle of dependencies, at its own turn; `rounds` is without effect), invalid (unknown tool, arguments that are no JSON or break the schema), pending (no result), linked.
    Rows with a null call_id are left out of either side; a null conv_id is a conversation of its own; unknown dependencies
    are ignored; empty tables give no rows; extra columns are ignored.
    """
    key = calls.schema["conv_id"].dataType.simpleString()
    c = calls.select(F.col("conv_id").alias("c"), F.col("call_id").cast("string").alias("id"), F.col("turn").cast("bigint").alias("turn"), "name", "arguments", F.col("after").cast("array<string>").alias("after")).where("id IS NOT NULL")
    c = c.groupBy("c", "id").agg(F.min(F.struct("turn", "name", "arguments", "after")).alias("x"), F.count(F.lit(1)).alias("n_calls"))
    c = saved(c.select("c", "id", "x.*", "n_calls"))
    r = results.select(F.col("conv_id").alias("rc"), F.col("call_id").cast("string").alias("rid"), F.col("turn").cast("bigint").alias("rturn"), "content").where("rid IS NOT NULL")
    r = r.groupBy("rc", "rid").agg(F.min(F.struct("rturn", "content")).alias("r"), F.count(F.lit(1)).alias("n_results"))
    c = _places(c)
    x = c.join(r, c["c"].eqNullSafe(r["rc"]) & (c["id"] == r["rid"]), "full")
    call = F.col("id").isNotNull()
    x = x.select(
        F.when(call, F.col("c")).otherwise(F.col("rc")).alias("conv_id"), F.coalesce("id", "rid").alias("call_id"), F.when(call, F.col("pturn")).otherwise(F.col("r.rturn")).alias("turn"), F.coalesce("hop", F.lit(0)).alias("hop"),
        call.alias("called"), F.coalesce("stuck", F.lit(False)).alias("stuck"), "name", "arguments", "n_calls", "n_results", F.col("r.content").alias("content"), F.col("r.rturn").alias("result_turn"),
    )

    def part(batches):
        for b in batches:
            status, errors, texts = [], [], []
            for row in b.to_pylist():
                bad, args = [], None
                try:
                    args = json.loads(row["arguments"] or "")
                    bad = violations(args, schemas[row["name"]]) if row["name"] in schemas else ["unknown tool"]
                except ValueError:
                    bad = ["not JSON"]
                bad = bad if row["called"] else []
                status.append("orphan" if not row["called"] else "cycle" if row["stuck"] else "invalid" if bad else "linked" if row["n_results"] else "pending")
                errors.append(bad)
                out = {"call_id": row["call_id"], "conv_id": row["conv_id"], "status": status[-1]}
                if row["called"]:
                    out |= {"arguments": row["arguments"] if args is None else args, "name": row["name"], "n_calls": row["n_calls"]}
                if row["n_results"]:
                    out |= {"n_results": row["n_results"], "result": row["content"], "result_turn": row["result_turn"]}
                texts.append(canonical(out))
            yield pa.RecordBatch.from_arrays([*[b.column(k) for k in ("conv_id", "call_id", "turn", "hop")], pa.array(status, pa.string()), pa.array(errors, pa.list_(pa.string())), pa.array(texts, pa.string())], names=["conv_id", "call_id", "turn", "hop", "status", "errors", "json"])

    return x.mapInArrow(part, _OUT.format(key=key))


def turns_as_calls(conversations: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The conversation table seen as calls of the tool `reply`: a user's turn calls it with its text, the assistant's next turn is
    the result. A call waits for the one two turns before. Rows with a null turn or another role take no part."""
    t = conversations.select("conv_id", F.col("turn").cast("bigint").alias("turn"), "role", "text").where("turn IS NOT NULL")
    name = lambda x: F.concat(F.lit("turn-"), x.cast("string"))
    args = F.to_json(F.struct(F.length("text").alias("chars"), F.col("text").alias("text")))
    calls = t.where("role = 'user'").select("conv_id", "turn", name(F.col("turn")).alias("call_id"), F.lit("reply").alias("name"), args.alias("arguments"), F.array(name(F.col("turn") - 2)).alias("after"))
    results = t.where("role = 'assistant'").select("conv_id", "turn", name(F.col("turn") - 1).alias("call_id"), F.col("text").alias("content"))
    return calls, results


def chains_query(spark, sf_dir: str) -> DataFrame:
    """Where every call stands after its dependencies in the text order turned round: a user's call waits for the user's next one, two turns
    on. Each run of such calls then stands at the turn of its last, in order of hops."""
    calls, results = turns_as_calls(table(spark, sf_dir, "conversations"))
    calls = calls.withColumn("after", F.array(F.concat(F.lit("turn-"), (F.col("turn") + 2).cast("string"))))
    return link(calls, results, REPLY).select("conv_id", "call_id", "turn", "hop", "status")


CHAINS_SQL = """
WITH c AS (SELECT conv_id, turn, min({'text': text}) AS x FROM conversations WHERE role = 'user' AND turn IS NOT NULL GROUP BY 1, 2),
r AS (SELECT conv_id, turn - 1 AS turn, min(turn) AS rturn FROM conversations WHERE role = 'assistant' AND turn IS NOT NULL GROUP BY 1, 2),
k AS (SELECT *, sum(new) OVER (PARTITION BY conv_id, turn % 2 ORDER BY turn) AS run FROM
      (SELECT *, CASE WHEN turn - 2 = lag(turn) OVER (PARTITION BY conv_id, turn % 2 ORDER BY turn) THEN 0 ELSE 1 END AS new FROM c)),
p AS (SELECT *, max(turn) OVER (PARTITION BY conv_id, turn % 2, run) AS last FROM k)
SELECT coalesce(p.conv_id, r.conv_id) AS conv_id, 'turn-' || coalesce(p.turn, r.turn) AS call_id, coalesce(p.last, r.rturn) AS turn, coalesce((p.last - p.turn) // 2, 0)::INTEGER AS hop,
  CASE WHEN p.turn IS NULL THEN 'orphan' WHEN p.x.text IS NULL OR p.x.text = '' THEN 'invalid' WHEN r.turn IS NULL THEN 'pending' ELSE 'linked' END AS status
FROM p FULL JOIN r ON p.conv_id = r.conv_id AND p.turn = r.turn
"""


def query(spark, sf_dir: str) -> DataFrame:
    """Links of the conversation table's calls of `reply`, each a user's turn, with their results."""
    return link(*turns_as_calls(table(spark, sf_dir, "conversations")), REPLY).drop("errors")


SQL = """
WITH c AS (SELECT conv_id, 'turn-' || turn AS id, min({'turn': turn, 'text': text}) AS x, count(*) AS n FROM conversations WHERE role = 'user' GROUP BY 1, 2),
r AS (SELECT conv_id, 'turn-' || (turn - 1) AS id, min({'turn': turn, 'text': text}) AS x, count(*) AS n FROM conversations WHERE role = 'assistant' GROUP BY 1, 2),
j AS (SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, coalesce(c.id, r.id) AS call_id, c.x AS call, r.x AS res, c.n AS n_calls, r.n AS n_results,
        CASE WHEN c.id IS NULL THEN 'orphan' WHEN c.x.text IS NULL OR c.x.text = '' THEN 'invalid' WHEN r.id IS NULL THEN 'pending' ELSE 'linked' END AS status
      FROM c FULL JOIN r ON c.conv_id = r.conv_id AND c.id = r.id)
SELECT conv_id, call_id, coalesce(call.turn, res.turn) AS turn, 0::INTEGER AS hop, status,
  '{' || CASE WHEN call IS NOT NULL THEN '"arguments":{"chars":' || length(call.text) || ',"text":' || to_json(call.text)::VARCHAR || '},' ELSE '' END
  || '"call_id":' || to_json(call_id)::VARCHAR || ',"conv_id":' || conv_id
  || CASE WHEN call IS NOT NULL THEN ',"n_calls":' || n_calls ELSE '' END
  || CASE WHEN res IS NOT NULL THEN ',"n_results":' || n_results ELSE '' END
  || CASE WHEN call IS NOT NULL THEN ',"name":"reply"' ELSE '' END
  || CASE WHEN res IS NOT NULL THEN ',"result":' || to_json(res.text)::VARCHAR || ',"result_turn":' || res.turn ELSE '' END
  || ',"status":"' || status || '"}' AS json
FROM j
"""
