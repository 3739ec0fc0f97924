"""Chat formatting: tool calls linked with their results, ordered, validated and written as canonical JSON.

Messages are rows (conv_id, turn, role, text, call_id, tool, arguments): a row with a call_id is a
call when its role is `assistant`, else a result; rows without a call_id are plain messages. One
aggregation by (conv_id, call_id) over both kinds gives a link row for every identifier, and a hash join brings it
to the messages. The order is a topological one: by (major, minor, turn), where a result's major
is its call's turn if that is later, and its minor is 1. Arguments are parsed as variant, checked
against the tool's schema, and written with sorted keys and no spaces.

Scale: aggregation and join key on conversation and identifier, and plain messages carry their own turn in place
of an identifier, so a conversation with a third of all rows is spread over all tasks. Only ids and turns are
aggregated; each text moves once. The order is given by keys, so nothing needs a conversation in one task;
`conversation_lines` gathers whole conversations in chunks of turns for those who want them.

Defined results (column status): ok; unanswered (call without result); orphan (result without call);
duplicate_call and duplicate_result (an identifier's later ones; the first by turn is linked, equal turns alike);
unknown_tool; invalid_json (not parsable, repeated keys, null); not_object; missing:f, type:f and extra:f
for the fields of a schema, sorted and joined by commas. A null text is written as null; a null conv_id links with
nothing. Repeated rows are kept. Empty tables give empty results. Very long texts and arguments are taken whole. Only the seven
columns named above are read, so others may have any name. Rows of equal turn keep equal keys.

Native: DataFrame and SQL functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: tool -> field -> (type, required). Types: string, integer, number, boolean, array, object.
Schemas = dict[str, dict[str, tuple[str, bool]]]

_KINDS = {"string": "^STRING$", "integer": "^BIGINT$", "number": "^(BIGINT|DOUBLE|FLOAT|DECIMAL.*)$", "boolean": "^BOOLEAN$", "array": "^ARRAY", "object": "^OBJECT"}

CHUNK_TURNS = 256


def json_of(name: str) -> Column:
    """The JSON string of the column `name`, or null."""
    return F.expr(f"CASE WHEN `{name}` IS NULL THEN 'null' ELSE substring(to_json(named_struct('v', `{name}`)), 6, length(to_json(named_struct('v', `{name}`))) - 6) END")


def violations(parsed: Column, fields: dict[str, tuple[str, bool]]) -> Column:
    """What a parsed variant object does against a schema, as a comma-joined string; empty where nothing."""
    said: list[Column] = []
    for name, (kind, required) in sorted(fields.items()):
        found = F.schema_of_variant(F.variant_get(parsed, f"$['{name}']", "variant"))
        if required:
            said.append(F.when(found.isNull(), F.lit(f"missing:{name}")))
        said.append(F.when(found.isNotNull() & ~found.rlike(_KINDS[kind]), F.lit(f"type:{name}")))
    keys = F.json_object_keys(F.to_json(parsed))
    extra = F.transform(F.array_except(keys, F.array(*[F.lit(f) for f in sorted(fields)]).cast("array<string>")), lambda k: F.concat(F.lit("extra:"), k))
    return F.concat_ws(",", F.array_sort(F.concat(F.array_compact(F.array(*said)) if said else F.array().cast("array<string>"), F.coalesce(extra, F.array().cast("array<string>")))))


def check_arguments(parsed: Column, tool: Column, schemas: Schemas) -> Column:
    """ok, or what is wrong with a call's arguments."""
    found = F.when(parsed.isNull() | (F.schema_of_variant(parsed) == "VOID"), F.lit("invalid_json"))
    found = found.when(~F.coalesce(tool.isin(list(schemas)), F.lit(False)), F.lit("unknown_tool"))
    found = found.when(~F.schema_of_variant(parsed).startswith("OBJECT"), F.lit("not_object"))
    for name, fields in sorted(schemas.items()):
        wrong = violations(parsed, fields)
        found = found.when((tool == name) & (wrong != ""), wrong)
    return found.otherwise(F.lit("ok"))


def link_tool_calls(messages: DataFrame, schemas: Schemas) -> DataFrame:
    """One row a message: conv_id, turn, kind, call_id, tool, status, major, minor, line."""
    rows = messages.select("conv_id", "turn", "role", "text", "call_id", "tool", "arguments")
    call = F.col("call_id").isNotNull() & (F.coalesce(F.col("role"), F.lit("")) == "assistant")
    kind = F.when(F.col("call_id").isNull(), "message").when(call, "call").otherwise("result")
    rows = rows.withColumn("kind", kind).withColumn("parsed", F.when(F.col("kind") == "call", F.try_parse_json("arguments")))
    rows = rows.withColumn("said", F.when(F.col("kind") == "call", check_arguments(F.col("parsed"), F.col("tool"), schemas)))
    canonical = F.coalesce(F.to_json("parsed"), F.lit("null"))
    line = (
        F.when(F.col("kind") == "call", F.concat(F.lit('{"arguments":'), canonical, F.lit(',"id":'), json_of("call_id"), F.lit(',"name":'), json_of("tool"), F.lit(',"role":"assistant"}')))
        .when(F.col("kind") == "result", F.concat(F.lit('{"content":'), json_of("text"), F.lit(',"id":'), json_of("call_id"), F.lit(',"role":'), json_of("role"), F.lit("}")))
        .otherwise(F.concat(F.lit('{"content":'), json_of("text"), F.lit(',"role":'), json_of("role"), F.lit("}"))))
    # Plain messages get a key of their own, so that they spread like any others.
    key = F.coalesce(F.concat(F.lit("i"), "call_id"), F.concat(F.lit("t"), F.coalesce(F.col("turn").cast("string"), F.lit(""))))
    rows = rows.select("conv_id", "turn", "kind", "call_id", "tool", "said", line.alias("line"), key.alias("_key"))

    of = messages.where("call_id IS NOT NULL AND conv_id IS NOT NULL").select("conv_id", "turn", F.concat(F.lit("i"), "call_id").alias("_key"), call.alias("_call"))
    links = of.groupBy(F.col("conv_id").alias("_conv"), F.col("_key").alias("_id")).agg(
        F.count(F.when(F.col("_call"), 1)).alias("_calls"), F.count(F.when(~F.col("_call"), 1)).alias("_results"),
        F.min(F.when(F.col("_call"), F.col("turn"))).alias("_call_turn"), F.min(F.when(~F.col("_call"), F.col("turn"))).alias("_result_turn"))
    # One row an identifier on the right: a hash table of a partition's links, through which its messages stream unsorted.
    found = rows.join(links.hint("shuffle_hash"), (rows["conv_id"] == links["_conv"]) & (rows["_key"] == links["_id"]), "left")
    status = (
        F.when(F.col("kind") == "message", "ok")
        .when((F.col("kind") == "call") & (F.col("turn") > F.col("_call_turn")), "duplicate_call")
        .when((F.col("kind") == "call") & (F.col("said") != "ok"), F.col("said"))
        .when((F.col("kind") == "call") & (F.coalesce("_results", F.lit(0)) == 0), "unanswered")
        .when((F.col("kind") == "result") & (F.coalesce("_calls", F.lit(0)) == 0), "orphan")
        .when((F.col("kind") == "result") & (F.col("turn") > F.col("_result_turn")), "duplicate_result")
        .otherwise("ok"))
    result = F.col("kind") == "result"
    return found.select(
        "conv_id", "turn", "kind", "call_id", "tool", status.alias("status"),
        F.when(result, F.greatest("turn", "_call_turn")).otherwise(F.col("turn")).alias("major"),
        F.when(result, 1).otherwise(0).alias("minor"), "line")


def conversation_lines(linked: DataFrame, chunk_turns: int = CHUNK_TURNS) -> DataFrame:
    """Conversations as JSON arrays, in order, cut into chunks of turns so that no row is unbounded by a long conversation."""
    chunk = F.floor(F.col("major") / chunk_turns).cast("long")
    item = F.struct("major", "minor", "turn", "line")
    made = linked.groupBy("conv_id", chunk.alias("chunk")).agg(F.sort_array(F.collect_list(item)).alias("_items"))
    return made.select("conv_id", "chunk", F.concat(F.lit("["), F.array_join(F.transform("_items", lambda x: x["line"]), ","), F.lit("]")).alias("messages"))


REPLY: Schemas = {"reply": {"text": ("string", True), "chars": ("integer", True)}}


def as_tool_use(conversations: DataFrame) -> DataFrame:
    """Plain conversations as tool use: each user turn calls `reply`, the assistant's next turn is its result."""
    number = F.when(F.col("role") == "user", F.col("turn")).when(F.col("role") == "assistant", F.col("turn") - 1)
    user = F.col("role") == "user"
    return conversations.select(
        "conv_id", "turn", F.when(user, "assistant").when(F.col("role") == "assistant", "tool").otherwise(F.col("role")).alias("role"),
        F.when(~F.coalesce(user, F.lit(False)), F.col("text")).alias("text"),
        F.when(number.isNotNull(), F.concat(F.lit("reply-"), number.cast("string"))).alias("call_id"),
        F.when(F.col("role").isin("user", "assistant"), F.lit("reply")).alias("tool"),
        F.when(user, F.to_json(F.struct("text", F.length("text").alias("chars")))).alias("arguments"))


def op1_tool_call_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    talks = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    return link_tool_calls(as_tool_use(talks), REPLY)


OP1_SQL = """
WITH m AS (
  SELECT conv_id, turn, text,
    CASE role WHEN 'user' THEN 'call' WHEN 'assistant' THEN 'result' ELSE 'message' END AS kind, role,
    CASE role WHEN 'user' THEN 'reply-' || turn WHEN 'assistant' THEN 'reply-' || (turn - 1) END AS call_id,
    CASE WHEN role IN ('user', 'assistant') THEN 'reply' END AS tool
  FROM conversations
), links AS (
  SELECT conv_id, call_id, count(*) FILTER (kind = 'call') AS calls, count(*) FILTER (kind = 'result') AS results,
    min(turn) FILTER (kind = 'call') AS call_turn, min(turn) FILTER (kind = 'result') AS result_turn
  FROM m WHERE call_id IS NOT NULL GROUP BY ALL
)
SELECT m.conv_id, m.turn, m.kind, m.call_id, m.tool,
  CASE WHEN m.kind = 'message' THEN 'ok'
    WHEN m.kind = 'call' AND m.turn > l.call_turn THEN 'duplicate_call'
    WHEN m.kind = 'call' AND m.text IS NULL THEN 'missing:chars,missing:text'
    WHEN m.kind = 'call' AND l.results = 0 THEN 'unanswered'
    WHEN m.kind = 'result' AND l.calls = 0 THEN 'orphan'
    WHEN m.kind = 'result' AND m.turn > l.result_turn THEN 'duplicate_result' ELSE 'ok' END AS status,
  CASE WHEN m.kind = 'result' THEN greatest(m.turn, l.call_turn) ELSE m.turn END AS major,
  CASE WHEN m.kind = 'result' THEN 1 ELSE 0 END AS minor,
  CASE m.kind
    WHEN 'call' THEN '{"arguments":' || CASE WHEN m.text IS NULL THEN '{}' ELSE '{"chars":' || length(m.text) || ',"text":' || to_json(m.text) || '}' END
      || ',"id":' || to_json(m.call_id) || ',"name":"reply","role":"assistant"}'
    WHEN 'result' THEN '{"content":' || coalesce(to_json(m.text), 'null') || ',"id":' || to_json(m.call_id) || ',"role":"tool"}'
    ELSE '{"content":' || coalesce(to_json(m.text), 'null') || ',"role":' || coalesce(to_json(m.role), 'null') || '}' END AS line
FROM m LEFT JOIN links l ON m.conv_id = l.conv_id AND m.call_id = l.call_id
"""
