"""Chat formatting: tool calls linked to their results, put in order, validated and written as canonical JSON.

Calls and results meet in a hash join by conversation and call identifier. A call may need others; an order
by turn is topological wherever every need points back, and only conversations with a need that points
forward go through rounds that release calls whose needs are done. Nothing is collected by conversation,
so a conversation that holds a third of all turns is dealt like any other rows.
"""

from __future__ import annotations

import json
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialize, table

# fixed values: types of JSON Schema and the Python types that fit them
_TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "array": list, "object": dict, "null": type(None)}
# end of fixed values


#: Brackets inside brackets that arguments may have.
DEPTH = 100
_HALF = re.compile("[\ud800-\udfff]")
_STRING = re.compile(r'"(?:[^"\\]|\\.)*+"', re.S)


def _whole(text: str) -> str:
    """Halves of surrogate pairs, which UTF-8 lacks, as escapes."""
    return _HALF.sub(lambda m: f"\\u{ord(m[0]):04x}", text)


def canonical(value) -> str:
    """JSON with sorted keys, no white space, characters as they are; the same value always gives the same string.

    Half a surrogate pair is written as an escape. A number that JSON cannot hold raises ValueError.
    """
    return _whole(json.dumps(value, sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False))


def _number(text: str) -> float:
    x = float(text)
    if x in (float("inf"), float("-inf")):
        raise ValueError("too large a number")
    return x


def _constant(text: str):
    raise ValueError(f"{text} is not JSON")


def parsed(text: str):
    """The value of a JSON text. ValueError for what is no JSON: NaN and infinities, numbers beyond a double, more than DEPTH brackets inside brackets."""
    depth = most = 0
    for c in _STRING.sub("", text):
        if c in "[{":
            depth += 1
            most = max(most, depth)
        elif c in "]}":
            depth -= 1
    if most > DEPTH:
        raise ValueError("too deep")
    return json.loads(text, parse_float=_number, parse_int=_integer, parse_constant=_constant)


def _integer(text: str) -> int:
    if len(text) > 4000:
        raise ValueError("too large a number")
    return int(text)


def violations(value, schema: dict, at: str = "$") -> list[str]:
    """Where ``value`` breaks ``schema``: type, enum, bounds, lengths, required, properties, items, additionalProperties."""
    out = []
    kinds = schema.get("type")
    if kinds is not None:
        kinds = [kinds] if isinstance(kinds, str) else kinds
        fits = any(isinstance(value, _TYPES[k]) and not (isinstance(value, bool) and k in ("integer", "number")) for k in kinds)
        if not fits:
            return [f"{at}: not {'/'.join(kinds)}"]
    if "enum" in schema and value not in schema["enum"]:
        out.append(f"{at}: not in enum")
    if isinstance(value, str):
        if len(value) < schema.get("minLength", 0):
            out.append(f"{at}: too short")
        if "maxLength" in schema and len(value) > schema["maxLength"]:
            out.append(f"{at}: too long")
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        if "minimum" in schema and value < schema["minimum"]:
            out.append(f"{at}: too small")
        if "maximum" in schema and value > schema["maximum"]:
            out.append(f"{at}: too large")
    if isinstance(value, list) and "items" in schema:
        for i, x in enumerate(value):
            out += violations(x, schema["items"], f"{at}[{i}]")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in schema.get("required", ()) if k not in value]
        for k in sorted(value):
            if k in known:
                out += violations(value[k], known[k], f"{at}.{k}")
            elif schema.get("additionalProperties") is False:
                out.append(f"{at}.{k}: not allowed")
    return out


def ordered(calls: DataFrame) -> DataFrame:
    """Adds level: (level, turn, call_id) is a topological order inside a conversation; null marks a cycle.

    calls: conv_id, call_id (distinct together), turn, needs. Needs that name no call of the conversation do not
    hold a call back.
    """
    slim = calls.select("conv_id", "call_id", "turn", "needs")
    wants = slim.select("conv_id", "call_id", "turn", F.explode("needs").alias("need"))
    there = slim.select("conv_id", F.col("call_id").alias("need"), F.col("turn").alias("need_turn"))
    edges = materialize(wants.join(there, ["conv_id", "need"]), "needs")
    forward = edges.where("need_turn >= turn").select("conv_id").distinct()
    if forward.isEmpty():
        return calls.withColumn("level", F.lit(0))
    left = materialize(slim.join(forward, "conv_id", "left_semi").select("conv_id", "call_id"), "order")
    open_ = materialize(edges.join(forward, "conv_id", "left_semi").select("conv_id", "call_id", "need"), "order")
    done, level = None, 0
    while not left.isEmpty():
        ready = materialize(left.join(open_.select("conv_id", "call_id").distinct(), ["conv_id", "call_id"], "left_anti"), "order")
        if ready.isEmpty():
            break
        step = ready.withColumn("level", F.lit(level))
        done = step if done is None else done.unionByName(step)
        left = materialize(left.join(ready, ["conv_id", "call_id"], "left_anti"), "order")
        open_ = materialize(open_.join(ready.withColumnRenamed("call_id", "need"), ["conv_id", "need"], "left_anti"), "order")
        level += 1
    cyclic = left.withColumn("level", F.lit(-1))
    levels = cyclic if done is None else done.unionByName(cyclic)
    return calls.join(levels, ["conv_id", "call_id"], "left").withColumn("level", F.when(F.col("level") == -1, F.lit(None)).otherwise(F.coalesce("level", F.lit(0))))


def link_tool_calls(calls: DataFrame, results: DataFrame, schemas: dict) -> DataFrame:
    """conv_id, call_id, level, turn, name, status, valid, errors, n_calls, n_results, json: one row for each identifier.

    calls: conv_id, call_id, turn, name, arguments (JSON text), needs (array of call ids); results: conv_id,
    call_id, turn, content. Of rows that repeat an identifier the first by turn and content counts, the others
    only in n_calls or n_results. status: answered, unanswered, or orphan (a result without a call). Null
    identifiers link to nothing and are left out; null arguments are an error, null content is JSON null; an
    unknown tool is an error; empty tables give an empty result.
    """
    one = calls.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "name", "arguments", "needs")).alias("c"), F.count(F.lit(1)).alias("n_calls"))
    one = ordered(one.select("conv_id", "call_id", "n_calls", "c.turn", "c.name", "c.arguments", F.coalesce("c.needs", F.array().cast("array<string>")).alias("needs")))
    got = results.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "content")).alias("r"), F.count(F.lit(1)).alias("n_results"))
    both = one.join(got.select("conv_id", "call_id", "n_results", F.col("r.turn").alias("result_turn"), F.col("r.content").alias("content")), ["conv_id", "call_id"], "full")
    flat = both.select("conv_id", "call_id", "level", F.coalesce("turn", "result_turn").alias("turn"), "name", "arguments", "needs", "content", F.coalesce("n_calls", F.lit(0)).alias("n_calls"), F.coalesce("n_results", F.lit(0)).alias("n_results"))
    kinds = {f.name: f.dataType.simpleString() for f in flat.schema.fields}

    def run(batches):
        for batch in batches:
            col = {n: batch.column(i) for i, n in enumerate(batch.schema.names)}
            status, valid, errors, lines = [], [], [], []
            for call, level, turn, name, args, needs, content, n, m in zip(*(col[k].to_pylist() for k in ("call_id", "level", "turn", "name", "arguments", "needs", "content", "n_calls", "n_results"))):
                bad, value, broken = [], None, False
                if n:
                    try:
                        value = parsed(args) if args is not None else None
                    except ValueError:
                        bad, broken = ["$: not JSON"], True
                    if args is None:
                        bad.append("$: null")
                    elif not bad:
                        bad = violations(value, schemas[name]) if name in schemas else [f"unknown tool {name}"]
                    if level is None:
                        bad.append("needs form a cycle")
                status.append("orphan" if not n else "answered" if m else "unanswered")
                valid.append(bool(n) and not bad)
                errors.append([_whole(b) for b in bad])
                doc = {"id": call, "turn": turn}
                if n:
                    doc["call"] = {"name": name, "arguments": args if broken else value, "needs": sorted(x for x in needs if x is not None)}
                if m:
                    doc["result"] = content
                lines.append(canonical(doc))
            yield pa.RecordBatch.from_arrays(
                [col["conv_id"], col["call_id"], col["level"], col["turn"], col["name"], pa.array(status, pa.string()), pa.array(valid, pa.bool_()), pa.array(errors, pa.list_(pa.string())), col["n_calls"], col["n_results"], pa.array(lines, pa.string())],
                names=["conv_id", "call_id", "level", "turn", "name", "status", "valid", "errors", "n_calls", "n_results", "json"],
            )

    return flat.mapInArrow(run, f"conv_id {kinds['conv_id']}, call_id string, level int, turn {kinds['turn']}, name string, status string, valid boolean, errors array<string>, n_calls long, n_results long, json string")


#: Tools that stand for the turns of a conversation: what a user or a system says calls one.
TURN_SCHEMAS = {
    "reply": {"type": "object", "required": ["text"], "properties": {"text": {"type": "string", "minLength": 1}}, "additionalProperties": False},
    "configure": {"type": "object", "required": ["text"], "properties": {"text": {"type": "string", "minLength": 1}}, "additionalProperties": False},
}


def turns_as_calls(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Turns as calls and results: a user turn calls reply, a system turn configure; an assistant turn answers the turn before it.

    A call needs the one two turns earlier, whose answer it follows. Null texts are null arguments or content.
    """
    name = lambda t: F.concat(F.lit("turn-"), t.cast("string"))
    asks = turns.where(F.coalesce(F.col("role") != "assistant", F.lit(True)))
    args = F.when(F.col("text").isNotNull(), F.to_json(F.struct("text")))
    calls = asks.select("conv_id", name(F.col("turn")).alias("call_id"), "turn", F.when(F.col("role") == "system", "configure").otherwise("reply").alias("name"), args.alias("arguments"), F.when(F.col("turn") >= 2, F.array(name(F.col("turn") - 2))).otherwise(F.array().cast("array<string>")).alias("needs"))
    results = turns.where("role = 'assistant'").select("conv_id", name(F.col("turn") - 1).alias("call_id"), "turn", F.col("text").alias("content"))
    return calls, results


def op1_chat_formatting(spark, sf_dir: str) -> DataFrame:
    """Every turn of conversations, as linked, ordered, validated calls and results in canonical JSON."""
    calls, results = turns_as_calls(table(spark, sf_dir, "conversations"))
    return link_tool_calls(calls, results, TURN_SCHEMAS)


#: Tools of the drawn calls.
DRAWN_SCHEMAS = {
    "search": {"type": "object", "required": ["query", "limit"], "properties": {"query": {"type": "string", "minLength": 1, "maxLength": 40}, "limit": {"type": "integer", "minimum": 1, "maximum": 50}}, "additionalProperties": False},
    "convert": {"type": "object", "required": ["values"], "properties": {"values": {"type": "array", "items": {"type": "number", "minimum": 0}}, "unit": {"type": "string", "enum": ["m", "km"]}}},
}


def drawn_calls(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Tool calls and results drawn from turns by a checksum of conversation and turn, the same in every run.

    Every turn calls a tool, some twice with one identifier; needs point back, and now and then forward or in a
    circle; arguments are sound, break the schema or are no JSON; results come two turns later, twice, never, or
    without a call.
    """
    pick = lambda *salt: F.crc32(F.concat_ws(":", "conv_id", "turn", *[F.lit(x) for x in salt]).cast("binary"))
    name = lambda t: F.concat(F.lit("c"), t.cast("string"))
    rows = turns.select("conv_id", F.col("turn").cast("long").alias("turn"), "text").where("turn is not null").withColumn("k", pick("kind")).withColumn("t", F.coalesce("text", F.lit("")))
    short = F.substring("t", 1, 30)
    fair = F.when(F.col("k") % 2 == 0, F.to_json(F.struct(short.alias("query"), (F.col("k") % 50 + 1).alias("limit")))).otherwise(F.to_json(F.struct(F.array(F.col("turn") * 0.5, F.col("k") % 7).alias("values"), F.lit("km").alias("unit"))))
    args = (
        F.when(F.col("k") % 11 == 3, F.concat(F.lit("{"), short))
        .when(F.col("k") % 11 == 4, F.lit('{"limit":0,"query":""}'))
        .when(F.col("k") % 11 == 5, F.lit('{"values":[1,-2,NaN]}'))
        .when(F.col("k") % 11 == 6, F.lit(None).cast("string"))
        .otherwise(fair)
    )
    needs = (
        F.when(F.col("k") % 13 == 1, F.array(name(F.col("turn") + 1)))
        .when(F.col("k") % 13 == 2, F.array(name(F.col("turn") + 1), name(F.col("turn") - 1), F.lit("nowhere")))
        .otherwise(F.array(name(F.col("turn") - 1)))
    )
    tool = F.when(F.col("k") % 17 == 0, "forget").when(F.col("k") % 2 == 0, "search").otherwise("convert")
    twice = rows.withColumn("later", F.explode(F.when(F.col("k") % 5 == 0, F.array(F.lit(0), F.lit(3))).otherwise(F.array(F.lit(0)))))
    calls = twice.select("conv_id", name(F.col("turn")).alias("call_id"), (F.col("turn") + F.col("later")).alias("turn"), tool.alias("name"), args.alias("arguments"), needs.alias("needs"))
    answers = F.when(F.col("k") % 7 == 0, F.array().cast("array<int>")).when(F.col("k") % 7 == 1, F.array(F.lit(2), F.lit(4))).otherwise(F.array(F.lit(2)))
    results = rows.withColumn("later", F.explode(answers)).select("conv_id", F.when(F.col("k") % 19 == 0, F.concat(F.lit("lost"), F.col("turn").cast("string"))).otherwise(name(F.col("turn"))).alias("call_id"), (F.col("turn") + F.col("later")).alias("turn"), F.substring("t", 5, 20).alias("content"))
    return calls, results


def op1_tool_calls(spark, sf_dir: str) -> DataFrame:
    """Links, orders, validates and writes the tool calls drawn from every turn of conversations."""
    return link_tool_calls(*drawn_calls(table(spark, sf_dir, "conversations")), DRAWN_SCHEMAS)
