"""Tool calls in conversations: link calls to results, order them, validate arguments, write canonical JSON.

All of it is built-in functions; there is no Python on the executors.

Calls and results are joined by (conv_id, call_id) in a hash join. A call may name calls that it needs; its level is the
length of the longest such chain. Calls that need one call hang on each other like beads: pointers that jump twice as
far each round take every such run to its anchor, a call that needs none or several, in about log2 of its length joins
of a row a call. Anchors with several needs are then peeled level by level, each round a join over the anchors that wait.
Rows of a conversation are never gathered into one group, so a conversation of any length is spread over all tasks; the
order is given by (conv_id, level, turn, call_id).

JSON is parsed, not matched: a value's members come in the order of their names (UTF-16 code units) at every depth,
without spaces between, strings with the least escapes, numbers in their shortest decimal form (1.50 is 1.5, 1e2 is
100.0, past the doubles "Infinity"). Text that is no JSON, has a name twice in one object, something after its value,
1000 levels or more, or what the variant type cannot hold (128 MB) is invalid and written as null.

`conversations` holds no tool calls of its own. `turns_as_calls` reads it as calls of one tool: each user turn calls
`respond` with the arguments of its text, identified by conversation and turn; the assistant turn after it, if that is
the next turn, is the result; the call depends on the user turn two before it, if there is one. `other_turns` gives the
rows of all other roles, each a message of its own.

Defined cases: null keys link to nothing; a call without result stays, unlinked; a result without call is an orphan row;
of repeated rows with one key the one of least turn, then least text, counts, and `copies` tells how many there were;
calls on a dependency cycle, or that depend on one, have level null; text that is no JSON object is invalid; empty tables give no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .storage import forget, keep

#: Schemas by tool: argument name -> (JSON type, required).
SCHEMAS = {"respond": {"prompt": ("string", True), "system": ("string", False)}}
KEY = ["conv_id", "call_id"]


def quoted(c: Column) -> Column:
    """A JSON string literal of c; null for null."""
    j = F.to_json(F.struct(c.alias("a")))
    return F.when(c.isNotNull(), j.substr(F.lit(6), F.length(j) - 6))


def _parsed(c: Column) -> Column:
    """The one JSON value that c is, as a variant; null where c is none."""
    inside = F.try_parse_json(F.concat(F.lit("["), c, F.lit("]")))
    return F.when(F.try_variant_get(inside, "$[1]", "variant").isNull(), F.try_variant_get(inside, "$[0]", "variant"))


def _kind(v: Column) -> Column:
    """JSON type of a variant: string, number, boolean, object, array or null."""
    name = F.regexp_extract(F.schema_of_variant(v), "^[A-Z]+", 0)
    return F.when(name.isin("BIGINT", "DECIMAL", "DOUBLE", "FLOAT"), "number").when(name == "VOID", "null").otherwise(F.lower(name))


def canonical(c: Column) -> Column:
    """A JSON object with its members in order at every depth and no spaces between; null for what is no object."""
    v = _parsed(c)
    return F.when(_kind(v) == "object", F.to_json(v))


def valid(tool: Column, args: Column, schemas: dict = SCHEMAS) -> Column:
    """Whether the arguments fit the tool's schema: all required present, no unknown, types as declared."""
    v = _parsed(args)
    names = F.json_object_keys(F.to_json(v))
    out = F.lit(False)
    for name, fields in schemas.items():
        ok = F.forall(names, lambda k: k.isin(*fields))  # noqa: B023
        for f, (kind, required) in fields.items():
            mark = '"' if "'" in f else "'"
            if mark in f:
                raise ValueError(f"an argument's name has both kinds of quotes: {f}")
            member = F.try_variant_get(v, f"$[{mark}{f}{mark}]", "variant")
            ok = ok & F.when(F.array_contains(names, f), _kind(member) == kind).otherwise(not required)
        out = F.when(tool == name, (_kind(v) == "object") & F.coalesce(ok, F.lit(False))).otherwise(out)
    return F.coalesce(out, F.lit(False))


def levels(edges: DataFrame, calls: DataFrame) -> DataFrame:
    """conv_id, call_id, level. edges: conv_id, call_id, needs (a call of the same conversation).

    A call has a level when no walk from it comes back to a call that it has passed.
    """
    edges = keep(edges.select("conv_id", "call_id", "needs").distinct())
    many = edges.groupBy(*KEY).agg(F.count("*").alias("n"), F.min("needs").alias("needs"))
    walk = keep(calls.select(*KEY).distinct().join(many, KEY, "left").select(*KEY, F.coalesce("n", F.lit(0)).alias("n"), F.when(F.col("n") == 1, F.col("needs")).otherwise(F.col("call_id")).alias("at"), F.when(F.col("n") == 1, 1).otherwise(0).cast("long").alias("steps")))
    # a run of 2^r beads reaches its anchor in r rounds; what still moves after as many rounds as rows have bits is on a cycle
    anchor = F.col("n") != 1
    rounds = max(1, walk.count()).bit_length() + 1
    run = keep(walk.select(*KEY, "at", "steps", anchor.alias("done")))
    for _ in range(rounds):
        if run.filter("not done").isEmpty():
            break
        far = run.select("conv_id", F.col("call_id").alias("at"), F.col("at").alias("further"), F.col("steps").alias("more"), F.col("done").alias("end"))
        open_ = run.filter("not done").join(far, ["conv_id", "at"]).select(*KEY, F.col("further").alias("at"), (F.col("steps") + F.col("more")).alias("steps"), F.col("end").alias("done"))
        later = keep(run.filter("done").unionByName(open_))
        forget(run)
        run = later
    ended = run.filter("done").select(*KEY, F.col("at").alias("anchor"), "steps")
    # anchors by level: those that need nothing, then those all of whose needs hang on anchors with a level
    level = keep(walk.filter("n = 0").select("conv_id", F.col("call_id").alias("anchor"), F.lit(0).cast("long").alias("base")))
    several = edges.join(walk.filter("n > 1").select(*KEY), KEY, "left_semi").join(ended.select("conv_id", F.col("call_id").alias("needs"), "anchor", "steps"), ["conv_id", "needs"], "left")
    wait = keep(several.select(*KEY, "anchor", "steps"))
    while not wait.isEmpty():
        known = wait.join(level, ["conv_id", "anchor"], "left").groupBy(*KEY).agg(F.count_if(F.col("base").isNull()).alias("open"), F.max(F.col("base") + F.col("steps")).alias("deep"))
        new = keep(known.filter("open = 0").select("conv_id", F.col("call_id").alias("anchor"), (F.col("deep") + 1).alias("base")))
        if new.isEmpty():
            break
        more, rest = keep(level.unionByName(new)), keep(wait.join(new.select("conv_id", F.col("anchor").alias("call_id")), KEY, "left_anti"))
        forget(level, wait, new)
        level, wait = more, rest
    got = ended.join(level, ["conv_id", "anchor"], "left").select(*KEY, (F.col("base") + F.col("steps")).alias("level"))
    return calls.select(*KEY).join(got, KEY, "left")


def link(calls: DataFrame, results: DataFrame, schemas: dict = SCHEMAS) -> DataFrame:
    """Calls with their results and level, then orphan results.

    calls: conv_id, call_id, turn, tool, arguments, needs (array of call_id); results: conv_id, call_id, turn, content.
    """
    once = lambda df, cols: df.groupBy(*KEY).agg(F.min(F.struct("turn", *cols)).alias("m"), F.count("*").alias("copies"))
    c = once(calls.filter(F.col("conv_id").isNotNull() & F.col("call_id").isNotNull()), ["tool", "arguments", "needs"]).select(*KEY, F.col("m.turn").alias("turn"), "m.tool", "m.arguments", "m.needs", "copies")
    r = once(results.filter(F.col("conv_id").isNotNull() & F.col("call_id").isNotNull()), ["content"]).select(*KEY, F.col("m.turn").alias("result_turn"), F.col("m.content").alias("content"))
    c = keep(c)
    needs = c.select("conv_id", "call_id", F.explode("needs").alias("needs"))
    known = c.select("conv_id", F.col("call_id").alias("needs"))
    depth = levels(needs.join(known, ["conv_id", "needs"], "left_semi"), c)
    full = c.join(r, KEY, "full").join(depth, KEY, "left")
    line = F.concat(
        F.lit('{"arguments":'), F.coalesce(canonical(F.col("arguments")), F.lit("null")), F.lit(',"call_id":'), quoted(F.col("call_id")), F.lit(',"name":'), F.coalesce(quoted(F.col("tool")), F.lit("null")),
        F.lit(',"result":'), F.when(F.col("content").isNull(), "null").otherwise(quoted(F.col("content"))), F.lit("}"),
    )
    return full.select(
        *KEY, F.when(F.col("tool").isNotNull(), "call").otherwise("orphan").alias("kind"), "turn", "level", F.col("tool").isNotNull().alias("is_call"), (F.col("tool").isNotNull() & F.col("result_turn").isNotNull()).alias("linked"),
        valid(F.col("tool"), F.col("arguments"), schemas).alias("valid"), F.coalesce("copies", F.lit(0)).cast("long").alias("copies"), "result_turn", line.alias("json"),
    )


def other_turns(conversations: DataFrame) -> DataFrame:
    """Turns that are neither calls nor results (system and any other role), or lack a conversation or turn, as rows of kind "message"."""
    role, turn, text = F.col("role").cast("string"), F.col("turn").cast("long"), F.col("text").cast("string")
    rows = conversations.filter(~F.coalesce(role.isin("user", "assistant"), F.lit(False)) | F.col("conv_id").isNull() | F.col("turn").isNull())
    json = F.concat(F.lit('{"content":'), F.coalesce(quoted(text), F.lit("null")), F.lit(',"role":'), F.coalesce(quoted(role), F.lit("null")), F.lit("}"))
    none = lambda t: F.lit(None).cast(t)
    return rows.select(
        F.col("conv_id").cast("string").alias("conv_id"), none("string").alias("call_id"), F.lit("message").alias("kind"), turn.alias("turn"), none("long").alias("level"), F.lit(False).alias("is_call"),
        F.lit(False).alias("linked"), F.lit(False).alias("valid"), F.lit(1).cast("long").alias("copies"), none("long").alias("result_turn"), json.alias("json"),
    )


def turns_as_calls(conversations: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of plain conversations (see above)."""
    name = lambda t: F.concat(F.lit("call-"), t.cast("string"))
    base = conversations.select(F.col("conv_id").cast("string").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    calls = base.filter("role = 'user'").select("conv_id", name(F.col("turn")).alias("call_id"), "turn", F.lit("respond").alias("tool"), F.to_json(F.struct(F.col("text").alias("prompt"))).alias("arguments"), F.array(name(F.col("turn") - 2)).alias("needs"))
    results = base.filter("role = 'assistant'").select("conv_id", name(F.col("turn") - 1).alias("call_id"), "turn", F.col("text").alias("content"))
    return calls, results
