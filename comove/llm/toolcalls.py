"""Tool calls of conversations: link results, order, validate, serialise.

Calls and results meet in a hash join on (conversation, call id).  A call may
name calls that it follows.  A call's time is its turn, or one more than the
latest time of the calls that it follows if that is later; where all edges lead
forward in turns, turns are the times.  Conversations with an edge that does not
are ordered by taking the calls whose predecessors all have times, again and
again: in one task each while they are of a bounded size, by rounds of joins
beyond it.  What is never taken is on or behind a cycle.  ``order_no`` is a call's
place in its conversation by (time, turn, id), from 0, which is a topological
order.  Arguments are validated against the tool's schema, and each linked call
is written as canonical JSON: keys in UTF-16 order, no spaces, shortest numbers.

Places are counted over ranges of the sorted keys, so a conversation may hold any
share of the rows.

Cases: a call with no result is ``unanswered``; a result with no call is an
``orphan`` and has no place; of several results, or calls with one id, the
earliest turn counts and the others are counted; broken or null arguments,
numbers beyond doubles and lone surrogates are ``invalid``, as are arguments that
break the schema; of a key that repeats in an object the last value counts; tools
without a schema take any object; an unknown predecessor is ``missing``; rows
with a null conversation id are one conversation, null call ids one call of it,
and a null turn is 0; empty tables give no row; other columns play no part.
"""

from __future__ import annotations

import heapq
import json
import math
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.llm.common import bounded_batches, cut, parts

CALL = "conv_id long, call_id string, turn long, name string, arguments string, after array<string>"
RESULT = "conv_id long, call_id string, turn long, content string"
#: Most calls of a conversation that is ordered in one task.
ONE_TASK = 50_000


def number_text(x: float | int) -> str:
    """A number as ECMAScript writes it."""
    if isinstance(x, int):
        return str(x)
    if not math.isfinite(x):
        raise ValueError("no JSON form")
    if x == 0:
        return "0"
    digits, _, power = repr(x).partition("e")
    sign = "-" * digits.startswith("-")
    whole, _, part = digits.lstrip("-").partition(".")
    part = "" if part == "0" else part
    point = len(whole) + int(power or 0)
    figures = (whole + part).lstrip("0")
    point -= len(whole + part) - len((whole + part).lstrip("0"))
    figures = figures.rstrip("0")
    if len(figures) <= point <= 21:
        return sign + figures + "0" * (point - len(figures))
    if 0 < point <= 21:
        return f"{sign}{figures[:point]}.{figures[point:]}"
    if -6 < point <= 0:
        return f"{sign}0.{'0' * -point}{figures}"
    exponent = f"e{'+' if point > 0 else '-'}{abs(point - 1)}"
    return sign + figures[0] + ("." + figures[1:]) * (len(figures) > 1) + exponent


def canonical(value) -> str:
    if isinstance(value, dict):
        keys = sorted(value, key=lambda k: k.encode("utf-16-be", "surrogatepass"))
        return "{" + ",".join(f"{json.dumps(k, ensure_ascii=False)}:{canonical(value[k])}" for k in keys) + "}"
    if isinstance(value, list):
        return "[" + ",".join(map(canonical, value)) + "]"
    if isinstance(value, bool) or value is None or isinstance(value, str):
        return json.dumps(value, ensure_ascii=False)
    return number_text(value)


TYPES = {"object": dict, "array": list, "string": str, "boolean": bool, "null": type(None)}


def _is(value, kind: str) -> bool:
    number = isinstance(value, (int, float)) and not isinstance(value, bool)
    if kind == "number":
        return number
    if kind == "integer":
        return number and (isinstance(value, int) or value.is_integer())
    return isinstance(value, TYPES[kind])


def violations(value, schema: dict, at: str = "$") -> list[str]:
    """What breaks the schema (type, enum, bounds, lengths, items, properties, required)."""
    kinds = schema.get("type")
    if kinds is not None:
        kinds = kinds if isinstance(kinds, list) else [kinds]
        if not any(_is(value, k) for k in kinds):
            return [f"{at}: not {' or '.join(kinds)}"]
    out = []
    if "enum" in schema and value not in schema["enum"]:
        out.append(f"{at}: not among the values")
    if isinstance(value, (int, float)) and not isinstance(value, bool):
        if value < schema.get("minimum", value):
            out.append(f"{at}: below the minimum")
        if value > schema.get("maximum", value):
            out.append(f"{at}: above the maximum")
    if isinstance(value, str):
        if len(value) < schema.get("minLength", 0):
            out.append(f"{at}: too short")
        if len(value) > schema.get("maxLength", len(value)):
            out.append(f"{at}: too long")
    if isinstance(value, list):
        for i, v in enumerate(value):
            out += violations(v, schema.get("items", {}), f"{at}[{i}]")
    if isinstance(value, dict):
        known = schema.get("properties", {})
        out += [f"{at}.{k}: missing" for k in schema.get("required", []) if k not in value]
        for k in sorted(value):
            if k in known:
                out += violations(value[k], known[k], f"{at}.{k}")
            elif schema.get("additionalProperties", True) is False:
                out.append(f"{at}.{k}: unknown")
    return out


def key_text(c: str):
    """An id as a text that is never null; null reads as the empty one."""
    return F.coalesce(F.concat(F.lit("="), F.col(c).cast("string")), F.lit(""))


def linked(calls: DataFrame, results: DataFrame) -> DataFrame:
    """One row for each call id with its call, result and how often each occurs."""
    keyed = lambda rows: rows.withColumns({"conv_key": key_text("conv_id"), "call_key": key_text("call_id"), "turn": F.coalesce("turn", F.lit(0)).cast("long")})
    c = keyed(calls).groupBy("conv_key", "call_key").agg(F.min(F.struct("turn", "name", "arguments", "after", "conv_id", "call_id")).alias("call"), F.count(F.lit(1)).alias("n_calls"))
    r = keyed(results).groupBy("conv_key", "call_key").agg(F.min(F.struct("turn", "content", "conv_id", "call_id")).alias("result"), F.count(F.lit(1)).alias("n_results"))
    joined = c.join(r.hint("shuffle_hash"), ["conv_key", "call_key"], "full")
    return joined.select(
        "conv_key", "call_key", F.coalesce("call.conv_id", "result.conv_id").alias("conv_id"), F.coalesce("call.call_id", "result.call_id").alias("call_id"),
        "call", "result", F.coalesce("n_calls", F.lit(0)).alias("n_calls"), F.coalesce("n_results", F.lit(0)).alias("n_results"),
    )


def scheduled(turns: dict[str, int], after: dict[str, list[str]]) -> dict[str, int]:
    """The time of every call that is not on or behind a cycle."""
    waits = {c: {p for p in before if p in turns} for c, before in after.items()}
    then: dict[str, list[str]] = {}
    for c, before in waits.items():
        for p in before:
            then.setdefault(p, []).append(c)
    at = dict(turns)
    ready = [(at[c], c) for c in turns if not waits.get(c)]
    heapq.heapify(ready)
    left = {c: len(before) for c, before in waits.items()}
    done: dict[str, int] = {}
    while ready:
        t, c = heapq.heappop(ready)
        done[c] = t
        for n in then.get(c, ()):
            at[n] = max(at[n], t + 1)
            left[n] -= 1
            if not left[n]:
                heapq.heappush(ready, (at[n], n))
    return done


def times(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """conv_key, call_key, turn, time (null on or behind a cycle) of every call; and
    conv_key, call_key, missing (unknown predecessors) of those that have some."""
    key = ["conv_key", "call_key"]
    calls = rows.where("call is not null").select(*key, F.col("call.turn").alias("turn"), F.col("call.after").alias("after"))
    named = F.coalesce(F.concat(F.lit("="), F.col("before")), F.lit(""))
    edges = calls.select(*key, "turn", F.explode(F.array_distinct("after")).alias("before")).withColumn("before", named)
    edges = cut(edges.join(calls.select("conv_key", F.col("call_key").alias("before"), F.col("turn").alias("before_turn")), ["conv_key", "before"], "left"), "edges")
    missing = edges.where("before_turn is null").groupBy(*key).agg(F.count(F.lit(1)).alias("missing"))
    edges = edges.where("before_turn is not null").select(*key, "before", "before_turn", "turn")
    tangled = edges.where("before_turn >= turn").select("conv_key").distinct()
    sizes = cut(calls.join(tangled, "conv_key", "left_semi").groupBy("conv_key").agg(F.count(F.lit(1)).alias("n")), "tangled")
    own = calls.join(sizes.where(F.col("n") <= ONE_TASK).select("conv_key"), "conv_key", "left_semi")

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        names = lambda a: ["" if x is None else "=" + x for x in a] if a is not None else []
        found = scheduled(dict(zip(pdf["call_key"], pdf["turn"].astype(int))), {c: names(a) for c, a in zip(pdf["call_key"], pdf["after"])})
        return pd.DataFrame({"conv_key": [pdf["conv_key"].iloc[0]] * len(found), "call_key": list(found), "time": list(found.values())}, dtype=object)

    found = own.groupBy("conv_key").applyInPandas(one, "conv_key string, call_key string, time long")
    large = sizes.where(F.col("n") > ONE_TASK).select("conv_key")
    if not large.isEmpty():
        found = found.unionByName(by_rounds(calls.join(large, "conv_key", "left_semi").select(*key, "turn"), edges.join(large, "conv_key", "left_semi")))
    knotted = calls.select(*key, "turn").join(sizes.select("conv_key", F.lit(True).alias("knotted")), "conv_key", "left").join(found, key, "left")
    return knotted.select(*key, "turn", F.when(F.col("knotted"), F.col("time")).otherwise(F.col("turn")).alias("time")), missing


def by_rounds(calls: DataFrame, edges: DataFrame) -> DataFrame:
    """conv_key, call_key, time: the same for conversations of any size; the rounds are
    as many as the longest chain of calls."""
    key = ["conv_key", "call_key"]
    todo, edges = cut(calls, "todo"), cut(edges.select(*key, "before"), "waiting")
    done = None
    while True:
        free = cut(todo.join(edges.select(*key).distinct(), key, "left_anti").select(*key, F.col("turn").alias("time")), "free")
        if free.isEmpty():
            return done if done is not None else free
        done = free if done is None else cut(done.unionByName(free), "done")
        went = edges.join(free.select("conv_key", F.col("call_key").alias("before"), "time"), ["conv_key", "before"])
        later = went.groupBy(*key).agg((F.max("time") + 1).alias("least"))
        edges = cut(edges.join(free.select("conv_key", F.col("call_key").alias("before")), ["conv_key", "before"], "left_anti"), "waiting")
        left = todo.join(free.select(*key), key, "left_anti").join(later, key, "left")
        todo = cut(left.select(*key, F.greatest("turn", F.coalesce("least", "turn")).alias("turn")), "todo")


def places(timed: DataFrame) -> DataFrame:
    """conv_key, call_key, order_no: the place of every call that has a time.

    Keys are sorted in ranges, each counts its own places in every conversation, and
    what the ranges before hold of a conversation is added: a row a range.
    """
    key = ["conv_key", "time", "turn", "call_key"]
    dealt = timed.where("time is not null").select(*key).repartitionByRange(parts(timed.sparkSession), *key).sortWithinPartitions(*key)

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        span, last, n = TaskContext.get().partitionId(), None, 0
        for pdf in batches:
            if not len(pdf):
                continue
            own = pdf["conv_key"]
            place = pdf.groupby(own, sort=False).cumcount().to_numpy()
            place[(own == last).to_numpy()] += n
            last, n = own.iloc[-1], int(place[-1]) + 1
            yield pd.DataFrame({"span": span, "conv_key": own, "call_key": pdf["call_key"], "place": place})

    counted = cut(dealt.mapInPandas(count, "span int, conv_key string, call_key string, place long"), "places")
    ranges = counted.groupBy("conv_key", "span").agg((F.max("place") + 1).alias("n"))
    before = Window.partitionBy("conv_key").orderBy("span").rowsBetween(Window.unboundedPreceding, -1)
    ranges = ranges.select("conv_key", "span", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before")).where("before > 0")
    return counted.join(ranges, ["conv_key", "span"], "left").select("conv_key", "call_key", (F.col("place") + F.coalesce("before", F.lit(0))).alias("order_no"))


def ordered(rows: DataFrame) -> DataFrame:
    """Adds order_no (null on or behind a cycle, and without a call) and missing."""
    timed, missing = times(rows)
    key = ["conv_key", "call_key"]
    return rows.join(places(cut(timed, "times")), key, "left").join(missing, key, "left").withColumn("missing", F.coalesce("missing", F.lit(0)))


def parsed(arguments: str | None) -> tuple[object, str]:
    """The value and its canonical form; ValueError, TypeError or RecursionError if
    there is none."""

    def number(text: str) -> float:
        if not math.isfinite(x := float(text)):
            raise ValueError("beyond doubles")
        return x

    def constant(text: str) -> None:
        raise ValueError(text)

    value = json.loads(arguments, parse_float=number, parse_constant=constant)
    form = canonical(value)
    form.encode()  # a lone surrogate has no UTF-8 form
    return value, form


def serialised(rows: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    """conv_id, call_id, turn, name, order_no, status, n_errors, errors, n_calls, n_results, json."""
    held = rows.sparkSession.sparkContext.broadcast(schemas)
    flat = rows.select(
        "conv_id", "call_id", F.col("call.turn").alias("turn"), F.col("call.name").alias("name"), "order_no", F.col("n_calls").cast("long").alias("n_calls"), F.col("n_results").cast("long").alias("n_results"),
        F.col("call.arguments").alias("arguments"), F.col("call").isNotNull().alias("called"), F.col("result").isNotNull().alias("answered"), F.col("result.content").alias("content"), "missing",
    )

    def one(schemas: dict, name, arguments, called, answered, content, missing, order, call_id) -> tuple[str, list[str], str]:
        errors, form = [], "null"
        if called:
            try:
                value, form = parsed(arguments)
                errors = violations(value, schemas.get(name, {"type": "object"}))
            except (TypeError, ValueError, RecursionError):
                errors = ["$: no JSON"]
        state = "orphan" if not called else "cycle" if order is None else "missing" if missing else "invalid" if errors else "ok" if answered else "unanswered"
        said = {"arguments": "null" if errors else form, "id": canonical(call_id), "name": canonical(name if called else None), "result": canonical(content if answered else None), "status": canonical(state)}
        return state, errors, "{" + ",".join(f'"{k}":{v}' for k, v in said.items()) + "}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = ["conv_id", "call_id", "turn", "name", "order_no"]
        for batch in batches:
            for at in range(0, batch.num_rows, 1000):
                part = batch.slice(at, 1000)
                rows = zip(*(part.column(c).to_pylist() for c in ("name", "arguments", "called", "answered", "content", "missing", "order_no", "call_id")))
                status, errors, text = zip(*(one(held.value, *r) for r in rows))
                yield pa.RecordBatch.from_arrays(
                    [part.column(c) for c in kept] + [pa.array(status, pa.string()), pa.array([len(e) for e in errors], pa.int64()), pa.array(errors, pa.list_(pa.string())), part.column("n_calls"), part.column("n_results"), pa.array(text, pa.string())],
                    [*kept, "status", "n_errors", "errors", "n_calls", "n_results", "json"],
                )

    return flat.mapInArrow(run, "conv_id long, call_id string, turn long, name string, order_no long, status string, n_errors long, errors array<string>, n_calls long, n_results long, json string")


def format_calls(calls: DataFrame, results: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    bounded_batches(calls.sparkSession)
    return serialised(ordered(cut(linked(calls, results), "linked")), schemas)


def from_conversations(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of plain conversations (conv_id, turn, role, text).

    A system or user turn calls a tool of that name with its text; the assistant's
    turn is the result of the turn before it.  A user's call follows the one two
    turns before, whose answer it has seen.  A system turn sets up what the first
    question asks for, so its call follows the call of the turn behind it, against
    the order of the turns.
    """
    name = lambda t: F.concat(F.coalesce(F.col("conv_id").cast("string"), F.lit("")), F.lit(":"), t.cast("string"))
    turn = F.col("turn")
    asked = messages.where("role in ('user', 'system')")
    follows = F.when(F.col("role") == "system", F.array(name(turn + 1))).when(turn >= 2, F.array(name(turn - 2))).otherwise(F.array().cast("array<string>"))
    calls = asked.select(
        "conv_id", name(turn).alias("call_id"), "turn", F.col("role").alias("name"),
        F.to_json(F.struct("turn", F.col("text").alias("prompt")), {"ignoreNullFields": "false"}).alias("arguments"), follows.alias("after"),
    )
    results = messages.where("role = 'assistant'").select("conv_id", name(turn - 1).alias("call_id"), "turn", F.col("text").alias("content"))
    return calls, results
