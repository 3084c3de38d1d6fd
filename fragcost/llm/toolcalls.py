"""Linking tool calls to their results in conversations, in order of dependence, as canonical JSON.

A message whose text is a JSON object with ``tool_calls`` makes calls: a list of objects with ``id``, ``name`` and ``arguments``
(an object, or its JSON text), the last two also inside ``function``. A message of role ``tool``, or a JSON object with
``tool_call_id``, is a result. In plain conversations a user turn is an implied call of ``reply`` whose identifier is its turn, and the assistant's message one turn later
its result. Calls meet results by a hash join on conversation and identifier. An argument ``{"$ref": id}`` makes a
call depend on another call of its conversation; levels (the longest chain of such calls) give the topological order.
"""

from __future__ import annotations

import json

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..lineage import cut

REPLY = {"type": "object", "properties": {"prompt": {"type": "string", "minLength": 1}}, "required": ["prompt"], "additionalProperties": False}
_TYPES = {"object": dict, "array": list, "string": str, "boolean": bool, "null": type(None)}


def canonical(value: object) -> str:
    """JSON with sorted keys, no spaces, and characters as they are."""
    return json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)


def problems(value: object, schema: dict, at: str = "$") -> list[str]:
    """What is wrong with a value under a JSON schema: type, enum, const, required, properties, additionalProperties, items, lengths and bounds."""
    kinds = schema.get("type")
    if isinstance(value, dict) and set(value) == {"$ref"}:
        return []  # the result of another call
    if kinds is not None:
        ok = False
        for k in [kinds] if isinstance(kinds, str) else kinds:
            if k in ("number", "integer"):
                ok |= isinstance(value, int | float) and not isinstance(value, bool) and (k == "number" or float(value).is_integer())
            else:
                ok |= isinstance(value, _TYPES[k])
        if not ok:
            return [f"{at}: not of type {kinds}"]
    out = []
    if "enum" in schema and value not in schema["enum"] or "const" in schema and value != schema["const"]:
        out.append(f"{at}: value not allowed")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in schema.get("required", []) if k not in value]
        for k in sorted(value):
            if k in known:
                out += problems(value[k], known[k], f"{at}.{k}")
            elif schema.get("additionalProperties", True) is False:
                out.append(f"{at}.{k}: not expected")
            elif isinstance(schema.get("additionalProperties"), dict):
                out += problems(value[k], schema["additionalProperties"], f"{at}.{k}")
    if isinstance(value, list) and "items" in schema:
        for i, x in enumerate(value):
            out += problems(x, schema["items"], f"{at}[{i}]")
    size = len(value) if isinstance(value, str | list) else None
    if size is not None and (size < schema.get("minLength" if isinstance(value, str) else "minItems", 0) or size > schema.get("maxLength" if isinstance(value, str) else "maxItems", size)):
        out.append(f"{at}: length out of bounds")
    if isinstance(value, int | float) and not isinstance(value, bool) and not schema.get("minimum", value) <= value <= schema.get("maximum", value):
        out.append(f"{at}: out of bounds")
    return out


def _refs(value: object) -> list[str]:
    if isinstance(value, dict):
        if set(value) == {"$ref"}:
            return [str(value["$ref"])]
        return [r for v in value.values() for r in _refs(v)]
    return [r for v in value for r in _refs(v)] if isinstance(value, list) else []


def _parsed(text: str) -> dict | None:
    if text.lstrip()[:1] != "{":
        return None
    try:
        got = json.loads(text)
    except (ValueError, RecursionError):
        return None
    return got if isinstance(got, dict) else None


def _events(role: str | None, turn: int | None, text: str, schemas: dict) -> list[tuple]:
    """(kind, id, payload, errors, refs) of one message, in its order."""
    got = _parsed(text)
    if got and isinstance(got.get("tool_calls"), list):
        out = []
        for c in got["tool_calls"]:
            c = c if isinstance(c, dict) else {}
            inner = c.get("function") if isinstance(c.get("function"), dict) else c
            name, args = inner.get("name"), inner.get("arguments", {})
            wrong = []
            if isinstance(args, str):
                try:
                    args = json.loads(args)
                except (ValueError, RecursionError):
                    wrong.append("$: arguments are not JSON")
            if name not in schemas:
                wrong.append(f"unknown tool {name}")
            elif not wrong:
                wrong += problems(args, schemas[name])
            try:
                payload = canonical({"arguments": args, "name": name})
            except ValueError:
                payload, wrong = canonical({"arguments": None, "name": str(name)}), [*wrong, "$: not a finite number"]
            out.append(("call", None if c.get("id") is None else str(c["id"]), payload, wrong, sorted(set(_refs(args)))))
        return out
    if got and "tool_call_id" in got or role == "tool":
        key = got.get("tool_call_id") if got else None
        body = got.get("content") if got else text
        try:
            payload = canonical(body)
        except ValueError:
            payload = canonical(text)
        return [("result", None if key is None else str(key), payload, [], [])]
    if role == "user" and turn is not None:
        args = {"prompt": text}
        return [("call", f"turn-{turn}", canonical({"arguments": args, "name": "reply"}), problems(args, schemas.get("reply", REPLY)), [])]
    if role == "assistant" and turn is not None:
        return [("result", f"turn-{turn - 1}", canonical(text), [], [])]
    return []


def link_calls(messages: DataFrame, schemas: dict[str, dict] | None = None) -> DataFrame:
    """Every call with its result, and what has no partner: conv_id, level, turn, item, call_id, status, n_errors, errors, json.

    status: ``linked``, ``unanswered`` (a call without result), ``orphan`` (a result without call), ``repeated`` (a later
    call or result of an identifier already used in its conversation; the first by turn and item stands) or ``unnamed`` (no identifier). Order rows
    of a conversation by level, turn and item to run or replay them: a call comes after all calls that it refers to; one that
    refers to itself in a circle, or to such a call, has a null level. References to unknown calls
    are errors of the call that stands. Repeated rows carry the level of their identifier. Levels take a round for each call of the longest chain. ``json`` is canonical: {"call":...,"id":...,"result":...}.

    Plain user turns must be of at least one character. A null text counts as empty, messages with a null conv_id form one conversation,
    those with a null turn come first; system messages and assistant messages that nothing asked for make orphans or no rows; repeated rows
    are repeated calls. Nothing is gathered by conversation, so its length does not matter.
    """
    table = {"reply": REPLY} | (schemas or {})

    def parse(batches):
        names = ["conv_id", "turn", "item", "kind", "call_id", "payload", "errors", "refs"]
        kinds = [pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string(), pa.string(), pa.list_(pa.string()), pa.list_(pa.string())]
        for batch in batches:
            cols: list[list] = [[] for _ in names]
            for conv, turn, role, text in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                for item, event in enumerate(_events(role, turn, text or "", table)):
                    for col, v in zip(cols, (conv, turn, item, *event), strict=True):
                        col.append(v)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names)

    slim = messages.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    events = slim.mapInArrow(parse, "conv_id long, turn long, item int, kind string, call_id string, payload string, errors array<string>, refs array<string>")
    turn_order = [F.col("turn").asc_nulls_first(), "item", "payload"]
    nth = F.row_number().over(Window.partitionBy("kind", "conv_id", "call_id").orderBy(*turn_order))
    events = cut(events.withColumn("nth", F.when(F.col("call_id").isNull(), 0).otherwise(nth)))
    calls = events.where("kind = 'call' and nth = 1").alias("c")
    results = events.where("kind = 'result' and nth = 1").alias("r")
    same = F.col("c.conv_id").eqNullSafe(F.col("r.conv_id")) & (F.col("c.call_id") == F.col("r.call_id"))
    pick = lambda name: F.coalesce(F.col(f"c.{name}"), F.col(f"r.{name}")).alias(name)
    has_call = F.col("c.kind").isNotNull()
    met = calls.join(results, same, "full_outer").select(
        F.when(has_call, F.col("c.conv_id")).otherwise(F.col("r.conv_id")).alias("conv_id"),
        F.when(has_call, F.col("c.turn")).otherwise(F.col("r.turn")).alias("turn"),
        pick("item"), pick("call_id"), pick("errors"), pick("refs"),
        F.when(~has_call, "orphan").when(F.col("r.kind").isNull(), "unanswered").otherwise("linked").alias("status"),
        F.col("c.payload").alias("call"), F.col("r.payload").alias("result"),
    )
    is_call = F.col("kind") == "call"
    rest = events.where("nth <> 1").select(
        "conv_id", "turn", "item", "call_id", "errors", "refs", F.when(F.col("call_id").isNull(), "unnamed").otherwise("repeated").alias("status"), F.when(is_call, F.col("payload")).alias("call"), F.when(~is_call, F.col("payload")).alias("result")
    )
    wants = calls.select("conv_id", "call_id", F.explode("refs").alias("ref"))
    ids = calls.select(F.col("conv_id").alias("k"), F.col("call_id").alias("ref"), F.lit(True).alias("there"))
    wants = cut(wants.join(ids, F.col("conv_id").eqNullSafe(F.col("k")) & (wants["ref"] == ids["ref"]), "left").select("conv_id", "call_id", wants["ref"], "there"))
    missing = wants.where("there is null").groupBy("conv_id", "call_id").agg(F.array_sort(F.collect_set(F.concat(F.lit("unknown reference "), "ref"))).alias("lost"))
    # levels: in each round, the calls all of whose references have a level get the next one, until none is left but circles
    edges = wants.where("there").withColumn("talk", F.coalesce("conv_id", F.lit(0))).withColumn("named", F.col("conv_id").isNotNull())
    levels = None
    if not edges.isEmpty():
        call = ["named", "talk", "call_id"]
        edges = cut(edges.select(*call, "ref"))
        waiting = edges.select(*call).distinct()
        leaves = edges.select("named", "talk", F.col("ref").alias("call_id")).distinct().join(waiting, call, "left_anti")
        done = cut(leaves.withColumn("level", F.lit(0)))
        depth = 0
        while True:
            depth += 1
            known = done.select("named", "talk", F.col("call_id").alias("ref"), "level")
            ready = edges.join(known, ["named", "talk", "ref"], "left").groupBy(*call).agg(F.count("*").alias("n"), F.count("level").alias("k")).where("n = k").select(*call)
            fresh = cut(ready.join(done, call, "left_anti").withColumn("level", F.lit(depth)))
            if fresh.isEmpty():
                break
            done = cut(done.unionByName(fresh))
        levels = waiting.join(done, call, "left").select(F.when(F.col("named"), F.col("talk")).alias("conv_id"), "call_id", F.coalesce("level", F.lit(-1)).alias("level"))

    def beside(rows: DataFrame, side: DataFrame) -> DataFrame:
        extra = side.toDF("_c", "_i", side.columns[-1])
        return rows.join(extra, F.col("conv_id").eqNullSafe(F.col("_c")) & (F.col("call_id") == F.col("_i")), "left").drop("_c", "_i")

    out = beside(met, missing).unionByName(rest.withColumn("lost", F.lit(None).cast("array<string>")))
    out = out if levels is None else beside(out, levels)
    level = F.coalesce("level", F.lit(0)) if levels is not None else F.lit(0)
    errors = F.concat("errors", F.coalesce("lost", F.array().cast("array<string>")))
    quoted = lambda c: F.coalesce(F.col(c), F.lit("null"))
    ident = F.coalesce(F.get(F.split(F.to_json(F.array("call_id")), "^\\[|\\]$"), F.lit(1)), F.lit("null"))
    return out.select(
        "conv_id", F.when(level >= 0, level).cast("int").alias("level"), "turn", "item", "call_id", "status", F.size(errors).alias("n_errors"), errors.alias("errors"),
        F.concat(F.lit('{"call":'), quoted("call"), F.lit(',"id":'), ident, F.lit(',"result":'), quoted("result"), F.lit("}")).alias("json"),
    )
