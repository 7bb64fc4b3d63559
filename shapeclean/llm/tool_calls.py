"""Chat formatting of tool calls: calls and results hash-joined by identifier, ordered topologically, arguments checked against schemas, canonical JSON."""

from __future__ import annotations

import json
from collections.abc import Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

#: Calls of a conversation up to which one task orders it.
MAX_GROUP = 20_000
_NO_CONV = -(2**63)

_TYPES = {"string": str, "integer": int, "number": (int, float), "boolean": bool, "array": list, "object": dict, "null": type(None)}


def canonical(value: object) -> str:
    """JSON with sorted keys, no spaces and no escapes but the necessary ones; a whole number is written without a fraction."""
    return json.dumps(_whole(value), sort_keys=True, separators=(",", ":"), ensure_ascii=False, allow_nan=False)


def _whole(value: object) -> object:
    if isinstance(value, float) and value.is_integer() and abs(value) <= 1 << 53:
        return int(value)
    if isinstance(value, list):
        return [_whole(x) for x in value]
    return {k: _whole(x) for k, x in value.items()} if isinstance(value, dict) else value


def _is_a(value: object, kind: str) -> bool:
    """By JSON's types: true is no number, and 1.0 is an integer."""
    if isinstance(value, bool):
        return kind == "boolean"
    return isinstance(value, _TYPES[kind]) or kind == "integer" and isinstance(value, float) and value.is_integer()


def _equal(a: object, b: object) -> bool:
    if isinstance(a, bool) or isinstance(b, bool):
        return a is b
    if isinstance(a, list) and isinstance(b, list):
        return len(a) == len(b) and all(map(_equal, a, b))
    if isinstance(a, dict) and isinstance(b, dict):
        return a.keys() == b.keys() and all(_equal(a[k], b[k]) for k in a)
    return a == b


def violations(value: object, schema: dict, at: str = "$") -> list[str]:
    """Of type, enum, minimum, maximum, minLength, required, additionalProperties, properties and items, in order of place."""
    kind, out = schema.get("type"), []
    if kind:
        kinds = kind if isinstance(kind, list) else [kind]
        if not any(_is_a(value, k) for k in kinds):
            return [f"{at}: not of type {'/'.join(kinds)}"]
    if "enum" in schema and not any(_equal(value, x) for x in schema["enum"]):
        out.append(f"{at}: not one of the values")
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        if "minimum" in schema and value < schema["minimum"]:
            out.append(f"{at}: under {schema['minimum']}")
        if "maximum" in schema and value > schema["maximum"]:
            out.append(f"{at}: over {schema['maximum']}")
    if isinstance(value, str) and len(value) < schema.get("minLength", 0):
        out.append(f"{at}: shorter than {schema['minLength']}")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in sorted(schema.get("required", [])) if k not in value]
        if schema.get("additionalProperties") is False:
            out += [f"{at}.{k}: unknown" for k in sorted(value) if k not in known]
        for k in sorted(known):
            if k in value:
                out += violations(value[k], known[k], f"{at}.{k}")
    if isinstance(value, list) and "items" in schema:
        for k, x in enumerate(value):
            out += violations(x, schema["items"], f"{at}[{k}]")
    return out


def checked(tool: str | None, arguments: str | None, schemas: dict[str, dict]) -> tuple[str | None, list[str]]:
    """The arguments in canonical form (null if they are no JSON, or hold what no UTF-8 text can), and what is wrong with them."""
    try:
        value = json.loads(arguments or "", parse_constant=_refused)
        text = canonical(value)
        text.encode()
    except (ValueError, RecursionError):
        return None, ["$: no JSON"]
    if tool not in schemas:
        return text, ["unknown tool"]
    return text, violations(value, schemas[tool])


def _refused(name: str) -> None:
    raise ValueError(name)


def levels(calls: DataFrame, max_group: int = MAX_GROUP) -> DataFrame:
    """(conv_id, call_id, level, missing): the longest chain of dependencies below each call of calls (conv_id, call_id, depends_on).

    A dependency that isn't a call of the conversation counts as missing. Calls on a cycle, and those that need them, get a null level.
    Conversations of up to max_group calls are dealt out whole and ordered one at a time; larger ones layer by layer over all executors.
    """
    none = F.expr("cast(array() as array<string>)")
    nodes = calls.select(F.col("conv_id").cast("long"), F.col("call_id").cast("string"), F.coalesce("depends_on", none).alias("depends_on"))
    sizes = written(nodes.groupBy("conv_id").agg(F.count("*").alias("size")).where(f"size > {max_group}").withColumnRenamed("conv_id", "large"))
    small = nodes.join(sizes, F.expr("conv_id <=> large"), "left_anti").repartition("conv_id").sortWithinPartitions("conv_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (r for batch in batches for r in batch.to_pylist())
        found: list[tuple] = []
        for conv, group in groupby(rows, key=lambda r: r["conv_id"]):
            needs: dict[str, set[str]] = {}
            for r in group:
                needs.setdefault(r["call_id"], set()).update(x for x in r["depends_on"] if x is not None)
            found += [(conv, call, *x) for call, x in order(needs).items()]
            if len(found) >= 10_000:
                yield _batch(found)
                found = []
        if found:
            yield _batch(found)

    ordered = small.mapInArrow(run, "conv_id long, call_id string, level int, missing int")
    if not sizes.limit(1).count():
        return ordered
    large = nodes.join(sizes, F.expr("conv_id <=> large"), "left_semi").withColumn("conv_id", F.coalesce("conv_id", F.lit(_NO_CONV)))
    return ordered.unionByName(_layers(large).withColumn("conv_id", F.nullif("conv_id", F.lit(_NO_CONV))))


def order(needs: dict[str, set[str]]) -> dict[str, tuple[int | None, int]]:
    """Level and missing dependencies of each call of one conversation."""
    inside = {k: {x for x in v if x in needs} for k, v in needs.items()}
    waiting = {k: len(v) for k, v in inside.items()}
    users: dict[str, list[str]] = {}
    for k, v in inside.items():
        for x in v:
            users.setdefault(x, []).append(k)
    level: dict[str, int] = {k: 0 for k, n in waiting.items() if not n}
    ready = list(level)
    while ready:
        k = ready.pop()
        for user in users.get(k, ()):
            waiting[user] -= 1
            if not waiting[user]:
                level[user] = 1 + max(level[x] for x in inside[user])
                ready.append(user)
    return {k: (level.get(k), len(v) - len(inside[k])) for k, v in needs.items()}


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int64(), pa.string(), pa.int32(), pa.int32())
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), kinds)], ["conv_id", "call_id", "level", "missing"])


def _layers(calls: DataFrame) -> DataFrame:
    """A round settles the calls all of whose dependencies are settled, so there are as many rounds as the longest chain has calls."""
    nodes = written(calls.groupBy("conv_id", "call_id").agg(F.array_distinct(F.flatten(F.collect_list("depends_on"))).alias("deps")))
    links = nodes.select("conv_id", "call_id", F.explode("deps").alias("needs")).where("needs is not null")
    known = nodes.select(F.col("conv_id").alias("c"), F.col("call_id").alias("k"))
    links = written(links.join(known, F.expr("conv_id <=> c AND needs = k"), "left").select("conv_id", "call_id", "needs", F.col("k").isNull().alias("missing")))
    counts = links.groupBy("conv_id", "call_id").agg(F.sum(F.expr("cast(missing as int)")).alias("missing"), F.sum(F.expr("cast(not missing as int)")).alias("n"))
    state = nodes.select("conv_id", "call_id").join(counts, ["conv_id", "call_id"], "left")
    state = written(state.select("conv_id", "call_id", F.coalesce("missing", F.lit(0)).alias("missing"), F.coalesce("n", F.lit(0)).alias("n")))
    settled = written(state.where("n = 0").select("conv_id", "call_id", F.lit(0).alias("level")))
    found, left, links = [settled], written(state.where("n > 0")), links.where("not missing").select("conv_id", "call_id", "needs")
    while settled.limit(1).count() and left.limit(1).count():
        done = settled.select("conv_id", F.col("call_id").alias("needs"), "level")
        news = links.join(done, ["conv_id", "needs"]).groupBy("conv_id", "call_id").agg(F.count("*").alias("got"), F.max("level").alias("below"))
        left = written(left.join(news, ["conv_id", "call_id"], "left").withColumn("n", F.expr("n - coalesce(got, 0)")).withColumn("below", F.expr("below + 1")).drop("got"))
        settled = written(left.where("n = 0").select("conv_id", "call_id", F.col("below").alias("level")))
        found.append(settled)
        left = left.where("n > 0").drop("below")
    union = found[0]
    for part in found[1:]:
        union = union.unionByName(part)
    return state.select("conv_id", "call_id", F.col("missing").cast("int")).join(union, ["conv_id", "call_id"], "left").select("conv_id", "call_id", "level", "missing")


_CALL, _RESULT = ("conv_id", "turn", "call_id", "tool", "arguments", "depends_on"), ("conv_id", "turn", "call_id", "content")


def link(calls: DataFrame, results: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    """A row per call: conv_id, turn, call_id, level, status, n_results, valid, errors, arguments, record; and a row per result without a call.

    calls: conv_id, turn, call_id, tool, arguments (JSON text), depends_on. results: conv_id, turn, call_id, content. The row order
    (level, turn, call_id) within a conversation is a topological one. status is 'linked', 'no result', 'early result' (before its
    call), 'unresolved' (a dependency is missing or on a cycle). Of several results of a call the first turn counts, of equal
    turns the smallest content. A result without a call has the status 'no call', no level and no arguments. Repeated call ids each
    get a row; null ids link to nothing. record is the canonical JSON of the call with its result. Empty tables give no rows of
    theirs. Columns other than those named are not read, whatever their names.
    """
    calls, results = calls.select(*_CALL), results.select(*_RESULT)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            found = [checked(r["tool"], r["arguments"], schemas) if r["status"] != "no call" else (None, []) for r in rows]
            texts, errors = [t for t, _ in found], [e for _, e in found]
            records = [canonical({"arguments": json.loads(t) if t is not None else None, "id": r["call_id"], "result": r["content"], "tool": r["tool"]}) for t, r in zip(texts, rows)]
            valid = [not e if r["status"] != "no call" else None for r, e in zip(rows, errors)]
            keep = [batch.column(c) for c in ("conv_id", "turn", "call_id", "level", "status", "n_results")]
            more = [pa.array(valid, pa.bool_()), pa.array(errors, pa.list_(pa.string())), pa.array(texts, pa.string()), pa.array(records, pa.string())]
            yield pa.RecordBatch.from_arrays([*keep, *more], ["conv_id", "turn", "call_id", "level", "status", "n_results", "valid", "errors", "arguments", "record"])

    first = results.where("call_id is not null").groupBy(F.col("conv_id").alias("rc"), F.col("call_id").alias("rk")).agg(F.min(F.struct(F.col("turn").alias("turn"), F.col("content").alias("content"))).alias("first"), F.count("*").alias("n_results"))
    order = levels(calls.where("call_id is not null")).select(F.col("conv_id").alias("oc"), F.col("call_id").alias("ok"), "level", "missing")
    joined = calls.join(first, F.expr("conv_id = rc AND call_id = rk"), "left").join(written(order), F.expr("conv_id <=> oc AND call_id = ok"), "left")
    status = F.expr("case when level is null or missing > 0 then 'unresolved' when first is null then 'no result' when first.turn <= turn then 'early result' else 'linked' end")
    rows = joined.select("conv_id", "turn", "call_id", "tool", "arguments", "level", status.alias("status"), F.coalesce("n_results", F.lit(0)).alias("n_results"), F.col("first.content").alias("content"))
    alone = orphans(calls, results).select("conv_id", "turn", "call_id", F.lit(None).alias("tool"), F.lit(None).alias("arguments"), F.lit(None).alias("level"), F.lit("no call").alias("status"), F.lit(1).alias("n_results"), "content")
    kinds = {"conv_id": "long", "turn": "long", "call_id": "string", "tool": "string", "arguments": "string", "level": "int", "status": "string", "n_results": "long", "content": "string"}
    typed = [x.select(*(F.col(c).cast(t) for c, t in kinds.items())) for x in (rows, alone)]
    return typed[0].unionByName(typed[1]).mapInArrow(run, "conv_id long, turn long, call_id string, level int, status string, n_results long, valid boolean, errors array<string>, arguments string, record string")


def orphans(calls: DataFrame, results: DataFrame) -> DataFrame:
    """The results whose id is null or no call of their conversation."""
    known = calls.where("call_id is not null").select(F.col("conv_id").alias("__kc"), F.col("call_id").alias("__kk")).distinct()
    return results.join(known, (F.col("conv_id") == F.col("__kc")) & (F.col("call_id") == F.col("__kk")), "left_anti")


#: Schemas of the fixture's tools.
SCHEMAS = {
    "search": {"type": "object", "required": ["query", "limit"], "additionalProperties": False, "properties": {"query": {"type": "string", "minLength": 1}, "limit": {"type": "integer", "minimum": 1, "maximum": 5}}},
    "translate": {"type": "object", "required": ["text", "to"], "properties": {"text": {"type": "string"}, "to": {"enum": ["de", "en", "fr"]}}},
}


def fixture(conversations: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results made of the conversations by rule: the tables have no tool calls.

    Every assistant turn is a call, named by its conversation and turn, on the call two turns before and, each fifth conversation, on
    a call that isn't there. Every other turn is a result of the call of the turn before. Arguments hold the whole text and
    lengths, some outside their schema.
    """
    name = "concat('c', conv_id, '-', {})"
    mine = conversations.where("role = 'assistant'")
    calls = mine.select(
        "conv_id", "turn", F.expr(name.format("turn")).alias("call_id"),
        F.expr("case when turn % 4 = 1 then 'search' when length(text) % 11 = 0 then 'lookup' else 'translate' end").alias("tool"),
        F.expr("""case when turn % 4 = 1 then to_json(named_struct('query', text, 'limit', length(text) % 7))
            when length(text) % 13 = 0 then concat('{', text)
            else to_json(named_struct('to', element_at(array('de', 'en', 'fr', 'xx'), cast(length(text) % 4 as int) + 1), 'text', text)) end""").alias("arguments"),
        F.expr(f"concat(if(turn >= 3, array({name.format('turn - 2')}), cast(array() as array<string>)), if(conv_id % 5 = 0 and turn % 4 = 3, array('c-none'), cast(array() as array<string>)))").alias("depends_on"),
    )
    results = conversations.where("role <> 'assistant' or role is null").select("conv_id", "turn", F.expr(name.format("turn - 1")).alias("call_id"), F.col("text").alias("content"))
    return calls, results
