"""Tool calls of conversations: linked to results by identifier, put in topological order, checked against schemas, written as canonical JSON.

DataFrame operations only. Calls: conv_id, turn, call_id, name, arguments (JSON text), after
(ids of calls it needs). Results: conv_id, turn, call_id, content.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rankscope.llm.common import staged

#: Tool name -> field -> (type, required); types: string, integer, number, boolean, array, object.
Schemas = dict[str, dict[str, tuple[str, bool]]]
KINDS = {"string": "STRING", "integer": "BIGINT", "number": "BIGINT|DOUBLE|FLOAT|DECIMAL.*", "boolean": "BOOLEAN", "array": "ARRAY.*", "object": "OBJECT.*"}
REPLY: Schemas = {"reply": {"role": ("string", True), "text": ("string", True), "turn": ("integer", True)}}


def conforms(name: Column, arguments: Column, schemas: Schemas) -> Column:
    """Whether the parsed arguments have every required field and only typed fields of the tool's schema; false for unknown tools."""
    if len(schemas) > 200:
        raise ValueError("more than 200 schemas do not fit one expression")
    out = F.lit(False)
    whole = F.schema_of_variant(arguments)
    for tool, fields in sorted(schemas.items()):
        # OBJECT<a: STRING, b: BIGINT>; keys are sorted, so the parts stand in the order of field names
        parts = [f"({re.escape(f)}: ({KINDS[k]})(, |>$)){'' if need else '?'}" for f, (k, need) in sorted(fields.items())]
        out = F.when(name == tool, whole.rlike(f"^OBJECT<{''.join(parts)}{'' if parts else '>'}$")).otherwise(out)
    return F.coalesce(out, F.lit(False))


def levels(calls: DataFrame) -> DataFrame:
    """(conv_id, call_id, level): the longest way down the calls that a call needs, 0 for those that need none.

    Needs outside the conversation's calls count as met. Calls on a cycle, or behind one, get no row.
    A need that another need has too is left out, as the way over that one is longer. Calls with
    one need form chains, which double the length they look down each round; only calls with
    several take a round for each of their own kind below them.
    """
    key = ["conv_id", "call_id"]
    ids = calls.select(*key)
    known = calls.select("conv_id", F.col("call_id").alias("need"), F.coalesce(F.col("turn").cast("long"), F.lit(-1)).alias("at"))
    all_needs = staged(calls.select(*key, F.explode("after").alias("need")).distinct().join(known, ["conv_id", "need"]).select(*key, "need", "at"), "needs")
    # only a later call stands for an earlier one, so that of needs on a cycle the last one stays
    far = all_needs.select("conv_id", F.col("call_id").alias("need"), F.col("need").alias("far"), F.col("at").alias("far_at"))
    over = all_needs.join(far, ["conv_id", "need"]).where("at > far_at or (at = far_at and need > far)").select(*key, F.col("far").alias("need")).where("call_id <> need")
    # calls that need each other keep their needs: they are on a cycle either way
    mutual = all_needs.join(all_needs.select("conv_id", F.col("call_id").alias("need"), F.col("need").alias("call_id")), [*key, "need"], "left_semi")
    needs = staged(all_needs.join(over.join(mutual.select(*key).distinct(), key, "left_anti").distinct(), [*key, "need"], "left_anti").select(*key, "need"), "needs")
    kinds = staged(needs.groupBy(*key).agg(F.count("*").alias("n"), F.min("need").alias("to")), "kinds")
    ends = staged(ids.join(kinds, key, "left_anti").select(*key, F.lit(0).alias("level")), "levels")
    moving = staged(kinds.where("n = 1").select(*key, "to", F.lit(1).alias("far")), "chains")
    rounds, still = 2 + max(1, moving.count()).bit_length(), True
    settled = None
    while rounds and still:
        step = moving.select("conv_id", F.col("call_id").alias("to"), F.col("to").alias("next"), F.col("far").alias("more"))
        both = staged(moving.join(step, ["conv_id", "to"], "left"), "chains")
        stopped = both.where("next is null").select(*key, "to", "far")
        if settled is not None:  # what stops at a settled call goes on to its end
            jump = settled.select("conv_id", F.col("call_id").alias("to"), F.col("to").alias("end"), F.col("far").alias("rest"))
            stopped = stopped.join(jump, ["conv_id", "to"], "left").select(*key, F.coalesce("end", "to").alias("to"), (F.col("far") + F.coalesce("rest", F.lit(0))).alias("far")).unionByName(settled)
        settled = staged(stopped, "settled")
        moving = both.where("next is not null").select(*key, F.col("next").alias("to"), (F.col("far") + F.col("more")).alias("far"))
        still, rounds = not moving.isEmpty(), rounds - 1
    every = ends
    many = kinds.where("n > 1").select(*key)
    if not many.isEmpty():
        own = needs.join(many, key, "left_semi").join(settled.select("conv_id", F.col("call_id").alias("need"), F.col("to").alias("end"), F.col("far").alias("rest")), ["conv_id", "need"], "left")
        own = staged(own.select(*key, F.coalesce("end", "need").alias("end"), F.coalesce("rest", F.lit(0)).alias("rest")), "several")
        while True:
            seen = own.join(every.withColumnRenamed("call_id", "end"), ["conv_id", "end"], "left").groupBy(*key).agg(F.count("*").alias("n"), F.count("level").alias("met"), F.max(F.col("level") + F.col("rest")).alias("top"))
            ready = staged(seen.where("n = met").select(*key, (F.col("top") + 1).alias("level")), "levels")
            if ready.isEmpty():
                break
            every = staged(every.unionByName(ready), "levels")
            own = staged(own.join(ready.select(*key), key, "left_anti"), "several")
    chained = settled.join(every.withColumnRenamed("call_id", "to"), ["conv_id", "to"]).select(*key, (F.col("level") + F.col("far")).alias("level"))
    return staged(every.unionByName(chained), "levels")


def link(calls: DataFrame, results: DataFrame, schemas: Schemas) -> DataFrame:
    """conv_id, turn, call_id, level, status, json: a row for each call, and for each result without one.

    status: `linked`, `unanswered`, `invalid` (arguments are no JSON or break the schema), `cycle`
    or `orphan`. Of calls with the same id the first by turn, then by text, holds; so for results.
    Calls and results without conversation or id are left out, as nothing can refer to them. The
    JSON has sorted keys and no blanks; a missing result is null; arguments that are no JSON stay
    as a string. An empty table gives no row; other columns are not read.
    """
    first = lambda df, *c: df.where("conv_id is not null and call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", *c)).alias("x")).select("conv_id", "call_id", "x.*")
    own = staged(first(calls, "name", "arguments", "after"), "calls")
    answers = staged(first(results, "content").withColumnRenamed("turn", "answered"), "results")
    parsed = own.join(levels(own), ["conv_id", "call_id"], "left").withColumn("parsed", F.try_parse_json("arguments"))
    both = parsed.join(answers, ["conv_id", "call_id"], "full")
    called = F.col("name").isNotNull() | F.col("after").isNotNull()
    status = (
        F.when(~called, "orphan")
        .when(F.col("level").isNull(), "cycle")
        .when(~conforms(F.col("name"), F.col("parsed"), schemas), "invalid")
        .when(F.col("answered").isNull(), "unanswered")
        .otherwise("linked")
    )
    quoted = lambda c: F.coalesce(F.regexp_replace(F.to_json(F.struct(c.alias("x"))), r"^\{\"x\":(?s)(.*)\}$", "$1"), F.lit("null"))
    text = lambda c: F.when(c.isNull(), "null").otherwise(quoted(c))
    arguments = F.coalesce(F.to_json("parsed"), text(F.col("arguments")))
    line = F.concat(F.lit('{"arguments":'), arguments, F.lit(',"id":'), text(F.col("call_id")), F.lit(',"level":'), F.coalesce(F.col("level").cast("string"), F.lit("null")), F.lit(',"name":'), text(F.col("name")), F.lit(',"result":'), text(F.col("content")), F.lit("}"))
    return both.select("conv_id", F.coalesce("turn", "answered").alias("turn"), "call_id", F.col("level").cast("int").alias("level"), status.alias("status"), line.alias("json"))


def from_turns(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of plain conversations: each turn that is not the assistant's calls `reply`, and the assistant's turn right behind it is the result.

    A call needs the calls of the two turns before its own. Rows without conversation, turn or role are left out.
    """
    rows = turns.select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text").where("conv_id is not null and turn is not null and role is not null")
    ident = lambda back: F.concat_ws(":", F.col("conv_id").cast("string"), (F.col("turn") - back).cast("string"))
    calls = rows.where("role <> 'assistant'").select(
        "conv_id",
        "turn",
        ident(0).alias("call_id"),
        F.lit("reply").alias("name"),
        F.to_json(F.struct("role", "text", "turn")).alias("arguments"),
        F.array(ident(1), ident(2)).alias("after"),
    )
    return calls, rows.where("role = 'assistant'").select("conv_id", "turn", ident(1).alias("call_id"), F.col("text").alias("content"))


def from_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of messages in the usual chat form.

    An assistant's text is JSON with `tool_calls`, a list of objects with id, name, arguments and,
    where calls build on others, `after`; a `tool` message is JSON with `tool_call_id` and `content`.
    Other texts hold neither.
    """
    form = "struct<tool_calls: array<struct<id: string, name: string, arguments: string, after: array<string>>>>"
    rows = messages.select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text")
    one = F.explode(F.from_json("text", form)["tool_calls"])
    calls = rows.where("role = 'assistant' and text like '{%'").select("conv_id", "turn", one.alias("c")).select("conv_id", "turn", F.col("c.id").alias("call_id"), "c.name", "c.arguments", F.coalesce("c.after", F.array().cast("array<string>")).alias("after"))
    back = F.from_json("text", "struct<tool_call_id: string, content: string>")
    results = rows.where("role = 'tool' and text like '{%'").select("conv_id", "turn", back.alias("r")).select("conv_id", "turn", F.col("r.tool_call_id").alias("call_id"), "r.content")
    return calls, results
