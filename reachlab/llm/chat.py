"""Chat formatting with linked tool calls.

Calls and results meet in a shuffled hash join on conversation and identifier. A result follows its call, a call follows
the results its arguments refer to; levels are the longest chains of such references, and places are sort keys of a
topological order. Arguments are validated against the schema of their tool, and every message becomes one line of
canonical JSON (sorted keys, no white space). One row per message, so that no conversation has to fit in a task.
DataFrame expressions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachlab.llm.common import cut

#: JSON types that a property may be asked to have, and the start of their names in Spark.
TYPES = {"string": ("STRING",), "integer": ("BIGINT",), "number": ("BIGINT", "DECIMAL", "DOUBLE"), "boolean": ("BOOLEAN",), "array": ("ARRAY",), "object": ("OBJECT",)}
#: Tools whose schemas travel inside the plan; more are a table that calls are joined with.
PLAN_TOOLS = 100
KEYED = ["conv_id", "call_id"]
#: What a result reference looks like inside a string argument, or an element of an array of strings.
REFERENCE = r'"\$result:([^"]*)"'


def fits_schema(arguments: Column, properties: Column) -> Column:
    """Whether arguments (a variant; null where they are no JSON) are an object that fits properties, a map from key to
    struct(kind, required): no other keys, all required ones, values of the asked kind. False for null properties."""
    given = F.try_variant_get(arguments, "$", "map<string,variant>")

    def kind_fits(kind: Column, value: Column) -> Column:
        name, out = F.schema_of_variant(value), F.lit(False)
        for asked, starts in TYPES.items():
            ok = F.lit(False)
            for start in starts:
                ok = ok | name.startswith(start)
            out = F.when(kind == asked, ok).otherwise(out)
        return out

    known = F.forall(F.map_keys(given), lambda k: F.map_contains_key(properties, k))
    whole = F.forall(F.map_entries(properties), lambda e: F.when(F.map_contains_key(given, e["key"]), kind_fits(e["value"]["kind"], F.try_element_at(given, e["key"]))).otherwise(~e["value"]["required"]))
    return F.coalesce(known & whole, F.lit(False))


def _properties(schema: dict) -> Column:
    required = schema.get("required", ())
    pairs = [x for key, kind in sorted(schema.get("properties", {}).items()) for x in (F.lit(key), F.struct(F.lit(kind).alias("kind"), F.lit(key in required).alias("required")))]
    return (F.create_map(*pairs) if pairs else F.create_map()).cast("map<string,struct<kind:string,required:boolean>>")


def with_properties(rows: DataFrame, schemas: dict[str, dict], plan_tools: int = PLAN_TOOLS) -> DataFrame:
    """Adds `properties`, the schema of the row's call_name, null for an unknown tool. schemas: {tool: {"properties": {key:
    type}, "required": [key]}}, of any number."""
    if len(schemas) <= plan_tools:
        found = F.lit(None).cast("map<string,struct<kind:string,required:boolean>>")
        for tool, schema in sorted(schemas.items()):
            found = F.when(F.col("call_name") == tool, _properties(schema)).otherwise(found)
        return rows.withColumn("properties", found)
    flat = [(tool, [(k, v, k in s.get("required", ())) for k, v in sorted(s.get("properties", {}).items())]) for tool, s in sorted(schemas.items())]
    table = rows.sparkSession.createDataFrame(flat, "call_name string, p array<struct<key:string,kind:string,required:boolean>>")
    table = table.select("call_name", F.map_from_entries(F.transform("p", lambda x: F.struct(x["key"], F.struct(x["kind"].alias("kind"), x["required"].alias("required"))))).alias("properties"))
    # a hot tool's calls stay where they are: few schemas are broadcast, many meet calls in a join that splits hot ones
    return rows.join(table, "call_name", "left")


def call_levels(calls: DataFrame) -> DataFrame:
    """(conv_id, call_id, level, place) of calls (conv_id, call_id, arguments, call_turn, result_turn).

    level: 0 for a call that refers to no other call, else one more than the highest it refers to; null on and behind a
    cycle. place: the latest of the call's own turn and the turns of all that it builds on, calls and results; its own
    turn where the level is null. A reference is a string "$result:<call id>" in the arguments; unknown ones don't count.
    """
    refs = F.regexp_extract_all(F.to_json("arguments"), F.lit(REFERENCE), F.lit(1))
    some = calls.where(F.size(refs) > 0).select(*KEYED, "call_turn", F.explode(F.array_distinct(refs)).alias("needs"))
    known = calls.select("conv_id", F.col("call_id").alias("needs"), F.greatest("call_turn", "result_turn").alias("ready"))
    links = cut(some.join(known.hint("shuffle_hash"), ["conv_id", "needs"]))
    alone = calls.select(*KEYED, F.lit(0).alias("level"), F.col("call_turn").alias("place"))
    if links.isEmpty():
        return alone
    waiting, done, at = links, None, 0
    while True:
        # a call is ready when none of the calls it refers to still waits
        blocked = waiting.select("conv_id", F.col("call_id").alias("needs")).distinct()
        held = waiting.join(blocked.hint("shuffle_hash"), ["conv_id", "needs"], "left_semi").select(*KEYED).distinct()
        at += 1
        free = waiting.join(held.hint("shuffle_hash"), KEYED, "left_anti")
        ready = cut(free.groupBy(*KEYED).agg(F.greatest(F.max("call_turn"), F.max("ready")).alias("place")).withColumn("level", F.lit(at)))
        if ready.isEmpty():
            break
        done = ready if done is None else done.unionByName(ready)
        later = ready.select("conv_id", F.col("call_id").alias("needs"), F.col("place").alias("later"))
        waiting = cut(waiting.join(held.hint("shuffle_hash"), KEYED, "left_semi").join(later.hint("shuffle_hash"), ["conv_id", "needs"], "left").select(*KEYED, "call_turn", "needs", F.greatest("ready", "later").alias("ready")))
        if waiting.isEmpty():
            break
    chained = links.groupBy(*KEYED).agg(F.max("call_turn").alias("call_turn"))
    if done is not None:
        chained = chained.join(done.hint("shuffle_hash"), KEYED, "left").select(*KEYED, "level", F.coalesce("place", "call_turn").alias("place"))
    else:
        chained = chained.select(*KEYED, F.lit(None).cast("int").alias("level"), F.col("call_turn").alias("place"))
    return alone.join(chained.hint("shuffle_hash"), KEYED, "left_anti").unionByName(chained)


def link_calls(messages: DataFrame, schemas: dict[str, dict]) -> DataFrame:
    """One row per message with its place, its status and its canonical JSON.

    messages: conv_id, turn, role, text, and for calls call_id, call_name, call_arguments (JSON text), for results
    result_of; these are null elsewhere, and extra columns are not read. Result: conv_id, turn, kind (message, call or
    result), call_id, status, valid (calls only), level, place, line. Status of a call: answered, unanswered, or repeated
    (its identifier belongs to an earlier call); of a result: linked, repeated (an earlier one answers the call) or
    orphan. (place, level, result after call, turn) is a topological order of a conversation: no result comes before its
    call, no call before the results its arguments refer to. A null identifier never links. Ties, rows repeated to the
    letter included, count as the same call; of several calls of one turn the smallest arguments count. Texts of any
    length are one value. Empty tables give no rows.
    """
    kind = F.when(F.col("call_name").isNotNull(), "call").when(F.col("result_of").isNotNull() | (F.col("role") == "tool"), "result").otherwise("message")
    rows = messages.select("conv_id", "turn", "role", "text", "call_name", F.try_parse_json("call_arguments").alias("arguments"), F.coalesce("call_id", "result_of").alias("call_id"), kind.alias("kind"))
    able = (F.col("kind") != "message") & F.col("call_id").isNotNull() & F.col("conv_id").isNotNull()
    keyed, others = rows.where(able), rows.where(~F.coalesce(able, F.lit(False)))
    owner = keyed.where("kind = 'call'").groupBy(*KEYED).agg(F.min(F.struct("turn", F.to_json("arguments").alias("a"))).alias("first"))
    owner = owner.select(*KEYED, F.col("first.turn").alias("call_turn"), F.try_parse_json("first.a").alias("arguments"))
    answer = keyed.where("kind = 'result'").groupBy(*KEYED).agg(F.min("turn").alias("result_turn"))
    linked = owner.join(answer.hint("shuffle_hash"), KEYED, "left")
    # the variant can't be written down, so its text is
    linked = cut(linked.select(*KEYED, "call_turn", "result_turn", F.to_json("arguments").alias("a"))).select(*KEYED, "call_turn", "result_turn", F.try_parse_json("a").alias("arguments"))
    linked = linked.drop("arguments").join(call_levels(linked).hint("shuffle_hash"), KEYED)
    nothing = [F.lit(None).cast("bigint").alias("call_turn"), F.lit(None).cast("bigint").alias("result_turn"), F.lit(None).cast("int").alias("level"), F.lit(None).cast("bigint").alias("call_place")]
    out = keyed.join(linked.withColumnRenamed("place", "call_place").hint("shuffle_hash"), KEYED, "left")
    out = out.select(*rows.columns, *[F.col(c).cast(t).alias(c) for c, t in (("call_turn", "bigint"), ("result_turn", "bigint"), ("level", "int"), ("call_place", "bigint"))]).unionByName(others.select("*", *nothing))
    out = with_properties(out, schemas)
    status = (
        F.when((F.col("kind") == "call") & F.col("call_turn").isNull(), "unanswered")
        .when((F.col("kind") == "call") & (F.col("turn") > F.col("call_turn")), "repeated")
        .when(F.col("kind") == "call", F.when(F.col("result_turn").isNotNull(), "answered").otherwise("unanswered"))
        .when((F.col("kind") == "result") & F.col("call_turn").isNull(), "orphan")
        .when(F.col("kind") == "result", F.when(F.col("turn") > F.col("result_turn"), "repeated").otherwise("linked"))
    )
    valid = F.when(F.col("kind") == "call", fits_schema(F.col("arguments"), F.col("properties")))
    place = F.when(F.col("kind") == "message", F.col("turn")).otherwise(F.greatest("turn", "call_place"))
    line = F.to_json(
        F.struct(
            F.when(F.col("kind") == "call", F.col("arguments")).alias("arguments"),
            F.when(F.col("kind") != "call", F.col("text")).alias("content"),
            F.when(F.col("kind") != "message", F.col("call_id")).alias("id"),
            F.col("call_name").alias("name"),
            F.col("role").alias("role"),
            status.alias("status"),
            F.col("turn").alias("turn"),
        )
    )
    return out.select("conv_id", "turn", "kind", "call_id", status.alias("status"), valid.alias("valid"), "level", place.alias("place"), line.alias("line"))


#: What conversations_as_calls() asks of its calls.
REPLY_SCHEMA = {"reply": {"properties": {"after": "string", "chars": "integer", "prompt": "string"}, "required": ["chars", "prompt"]}}


def conversations_as_calls(conversations: DataFrame) -> DataFrame:
    """Plain dialogue as calls, with what real logs have: a user's turn calls a tool, the assistant's next turn is a result.

    A turn's variant is the first hex digit of its text's md5 modulo 8 (null text: that of the empty one). Calls: 1 takes the identifier of the call two turns
    before; 2 and 3 refer to that one's result, 4 to that of the call two turns later, 5 to the results of two calls, in an
    array where the schema asks for a string; 6 has a number as a string, 7 no prompt. A text of a multiple of 11
    characters calls a tool without a schema. Results: 1 answers no call, 2 the call before the last one, the others
    the last one. Rows are independent; null ids and turns give null identifiers; repeated rows repeat.
    """
    user, assistant = F.col("role") == "user", F.col("role") == "assistant"
    text = F.coalesce("text", F.lit(""))
    variant = (F.instr(F.lit("0123456789abcdef"), F.substring(F.md5(text), 1, 1)) - 1) % 8
    name = lambda turn: F.concat(F.lit("call-"), turn.cast("string"))
    result = lambda turn: F.concat(F.lit("$result:"), name(turn))
    turn = F.col("turn")
    after = F.when(variant.isin(2, 3), F.to_json(F.struct(result(turn - 2).alias("v")))).when(variant == 4, F.to_json(F.struct(result(turn + 2).alias("v")))).when(variant == 5, F.to_json(F.struct(F.array(result(turn - 2), result(turn - 4)).alias("v"))))
    after = F.when(after.isNotNull(), F.concat(F.lit('"after":'), F.substring(after, 6, 1 << 30).substr(F.lit(1), F.length(after) - 6)))
    chars = F.length(text).cast("string")
    parts = F.array_compact(F.array(after, F.concat(F.lit('"chars":'), F.when(variant == 6, F.concat(F.lit('"'), chars, F.lit('"'))).otherwise(chars)), F.when(variant != 7, F.concat(F.lit('"prompt":'), F.substring(F.to_json(F.struct(text.alias("v"))), 6, 1 << 30)))))
    whole = F.array_join(parts, ",")
    # to_json of a one-field struct ends with its brace, which closes the object here
    arguments = F.concat(F.lit("{"), whole, F.when(variant == 7, F.lit("}")).otherwise(F.lit("")))
    return conversations.select(
        "conv_id", "turn", "role", "text",
        F.when(user, name(F.when((variant == 1) & (turn >= 2), turn - 2).otherwise(turn))).alias("call_id"),
        F.when(user, F.when(F.length(text) % 11 == 0, "other").otherwise("reply")).alias("call_name"),
        F.when(user, arguments).alias("call_arguments"),
        F.when(assistant, name(F.when(variant == 1, turn).when(variant == 2, turn - 3).otherwise(turn - 1))).alias("result_of"),
    )
