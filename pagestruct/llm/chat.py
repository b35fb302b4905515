"""Chat formatting by linking tool calls to their results, in DataFrame operations only.

Calls and results meet in a hash join on their identifier. A result depends on its
call and a call on the calls it names; levels of the dependency order are found one
join per level. Arguments are validated against each tool's schema, and every message
is serialised as canonical JSON (keys sorted, no spaces). Output is one row per
message, ordered by (conversation, level, turn), so a conversation of any length is
never gathered into one row.

Defined cases: a call whose identifier appeared earlier in its conversation is kept
but not linked (duplicate), a result without a call is an orphan, a call without a
result stays open; members of a dependency cycle get level -1; null texts serialise
as null and fail a schema that needs a string; repeated rows are repeated in the
output; an empty table gives an empty result; columns that are not named are ignored.
"""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ._common import materialise

#: Schema of a tool: argument name -> (type, required, least). Types: string, integer.
Schema = Mapping[str, tuple[str, bool, int]]
REPLY: dict[str, Schema] = {"reply": {"chars": ("integer", True, 1), "prompt": ("string", True, 1)}}


def json_string(c: Column) -> Column:
    """The value as JSON: a string literal or null."""
    literal = F.to_json(F.struct(c.alias("v")))  # {"v":...}; {} for null
    return F.when(c.isNull(), F.lit("null")).otherwise(literal.substr(F.lit(6), F.length(literal) - 6))


def json_object(members: Mapping[str, Column]) -> Column:
    """Canonical object: keys in order, values already JSON."""
    parts: list[Column] = []
    for i, k in enumerate(sorted(members)):
        parts += [F.lit(("," if i else "{") + f'"{k}":'), members[k]]
    return F.concat(*parts, F.lit("}"))


def _valid(arguments: Column, schema: Schema) -> Column:
    """Whether a map of argument name -> string meets a schema; unknown names fail."""
    ok = F.size(F.array_except(F.map_keys(arguments), F.array(*[F.lit(k) for k in schema]))) == 0
    for name, (kind, required, least) in schema.items():
        v = F.element_at(arguments, name)
        good = F.length(v) >= least if kind == "string" else v.rlike(r"^-?[0-9]{1,18}$") & (v.try_cast("bigint") >= least)
        ok = ok & (F.coalesce(good, F.lit(False)) if required else F.coalesce(good, F.lit(True)))
    return F.coalesce(ok, F.lit(False))


def link(calls: DataFrame, results: DataFrame, schemas: Mapping[str, Schema]) -> tuple[DataFrame, DataFrame]:
    """Calls with ``linked``, ``duplicate``, ``valid``; results with ``linked``.

    ``calls``: conv_id, turn, call_id, name, arguments map<string,string>;
    ``results``: conv_id, turn, call_id, content.
    """
    # the earliest call with an identifier owns it; partial minima before the shuffle keep a hot identifier small
    owner = calls.groupBy("conv_id", "call_id").agg(F.min("turn").alias("own"))
    answered = results.groupBy("conv_id", "call_id").agg(F.min("turn").alias("answer"))
    book = owner.hint("shuffle_hash").join(answered, ["conv_id", "call_id"], "left")
    valid = F.lit(False)
    for name, schema in schemas.items():
        valid = F.when(F.col("name") == name, _valid(F.col("arguments"), schema)).otherwise(valid)
    key = lambda side: [F.col(f"{side}.conv_id").eqNullSafe(F.col("b.conv_id")), F.col(f"{side}.call_id").eqNullSafe(F.col("b.call_id"))]
    c = calls.alias("c").join(book.alias("b"), key("c"), "left")
    duplicate = F.coalesce(F.col("c.turn") > F.col("b.own"), F.lit(False))
    c = c.select("c.*", (F.col("b.answer").isNotNull() & ~duplicate).alias("linked"), duplicate.alias("duplicate"), valid.alias("valid"))
    r = results.alias("r").join(book.alias("b"), key("r"), "left")
    return c, r.select("r.*", F.coalesce(F.col("b.own") <= F.col("r.turn"), F.lit(False)).alias("linked"))


def levels(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """node, level: 0 without prerequisites, else one more than the latest; -1 only on or behind a cycle.

    ``edges`` (node, needs) whose prerequisite is not a node are left out. Runs of nodes with
    one prerequisite each are followed by doubling; the others take one join per level.
    """
    ids = nodes.select("node").distinct()
    edges = edges.select("node", "needs").distinct().join(ids.withColumnRenamed("node", "needs"), "needs", "left_semi").join(ids, "node", "left_semi")
    edges = materialise(edges, "chat-edges")
    many = edges.groupBy("node").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    runs = materialise(edges.join(many, "node", "left_anti").select("node", F.col("needs").alias("base"), F.lit(1).cast("long").alias("steps")), "chat-runs")
    # after k rounds a pointer spans 2^k nodes; what then still points into a run goes round a cycle
    span, most = 1, runs.count()
    on = lambda: runs.select(F.col("node").alias("base"), F.col("base").alias("next"), F.col("steps").alias("more"))
    while span <= most and not runs.join(on(), "base", "left_semi").isEmpty():
        runs = materialise(runs.join(on(), "base", "left").select("node", F.coalesce("next", "base").alias("base"), (F.col("steps") + F.coalesce("more", F.lit(0))).alias("steps")), "chat-runs")
        span *= 2
    along = runs.select(F.col("node").alias("needs"), "base", "steps")
    waiting = materialise(edges.join(many, "node", "left_semi").join(along, "needs", "left").select("node", F.coalesce("base", "needs").alias("base"), F.coalesce("steps", F.lit(0)).alias("steps")), "chat-waiting")
    done = ids.join(edges, "node", "left_anti").select("node", F.lit(0).cast("long").alias("level"))
    while not waiting.isEmpty():
        known = done.select(F.col("node").alias("base"), "level")
        ready = waiting.join(known, "base", "left").groupBy("node").agg(F.max(F.col("level") + F.col("steps")).alias("level"), F.count_if(F.col("level").isNull()).alias("missing"))
        ready = materialise(ready.where("missing = 0").select("node", (F.col("level") + 1).alias("level")), "chat-level")
        if ready.isEmpty():
            break
        done = materialise(done.unionByName(ready), "chat-done")
        waiting = materialise(waiting.join(ready, "node", "left_anti"), "chat-waiting")
    ends = done.select(F.col("node").alias("base"), "level")
    done = done.unionByName(runs.join(ends, "base").select("node", (F.col("level") + F.col("steps")).alias("level")))
    return ids.join(done, "node", "left").select("node", F.coalesce("level", F.lit(-1)).cast("int").alias("level"))


def turns_as_calls(conversations: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Plain turns seen as calls: a user turn calls ``reply``; the assistant turn right after it is the result."""
    turns = conversations.select("conv_id", "turn", "role", "text")
    user = turns.where("role = 'user'")
    calls = user.select("conv_id", "turn", F.concat(F.lit("t"), F.col("turn").cast("string")).alias("call_id"), F.lit("reply").alias("name"), F.map_filter(F.create_map(F.lit("chars"), F.length("text").cast("string"), F.lit("prompt"), F.col("text")), lambda k, v: v.isNotNull()).alias("arguments"))
    results = turns.where("role = 'assistant'").select("conv_id", "turn", F.concat(F.lit("t"), (F.col("turn") - 1).cast("string")).alias("call_id"), F.col("text").alias("content"))
    rest = turns.where("role is null or role not in ('user', 'assistant')")
    return calls, results, rest


def _node(kind: str, call_id: Column, turn: Column | None = None) -> Column:
    """Name of a message in the dependency order: its identifier, for duplicate calls also the turn; nulls are left out of it."""
    return F.to_json(F.struct(F.col("conv_id"), F.lit(kind).alias("kind"), call_id.alias("call_id"), (F.lit(None).cast("long") if turn is None else turn).alias("turn")))


def _arguments(schemas: Mapping[str, Schema]) -> Column:
    """The map of arguments as a canonical object: members of the tool's schema that are integers and valid stay numbers, others are strings; missing members of the schema are null."""

    def member(k: Column, v: Column, whole: Column) -> Column:
        return F.concat(json_string(k), F.lit(":"), F.when(whole & v.rlike(r"^-?(0|[1-9][0-9]{0,17})$"), v).otherwise(json_string(v)))

    def members(schema: Schema) -> Column:
        asked = F.array(*[F.lit(k) for k in schema]).cast("array<string>")
        integers = F.array(*[F.lit(k) for k, (kind, _, _) in schema.items() if kind == "integer"]).cast("array<string>")
        given = F.coalesce(F.map_keys("arguments"), F.array().cast("array<string>"))
        names = F.array_sort(F.array_union(asked, given))
        return F.concat(F.lit("{"), F.array_join(F.transform(names, lambda k: member(k, F.element_at("arguments", k), F.array_contains(integers, k))), ","), F.lit("}"))

    out = members({})
    for name, schema in schemas.items():
        out = F.when(F.col("name") == name, members(schema)).otherwise(out)
    return out


def format_calls(calls: DataFrame, results: DataFrame, messages: DataFrame | None = None, schemas: Mapping[str, Schema] = REPLY) -> DataFrame:
    """conv_id, turn, kind, call_id, linked, valid, level, json: one row per call, result and message.

    ``calls`` and ``results`` as in ``link``; calls may have ``needs`` array<string>, the
    identifiers of calls of their conversation that come first. ``messages``: conv_id, turn, role, text.
    """
    linked_calls, linked_results = link(calls, results, schemas)
    text = lambda c: json_string(F.col(c))
    own_turn = F.when(F.col("duplicate"), F.col("turn").cast("long"))
    c = linked_calls.withColumn("node", _node("call", F.col("call_id"), own_turn))
    # a linked result needs its call, an orphan has no prerequisite
    r = linked_results.withColumn("node", F.when(F.col("linked"), _node("result", F.col("call_id"))))
    answers = r.where("linked").select("node", _node("call", F.col("call_id")).alias("needs"))
    edges = answers
    if "needs" in calls.columns:
        named = c.select("conv_id", "node", F.explode("needs").alias("named")).where("named is not null")
        edges = edges.unionByName(named.select("node", _node("call", F.col("named")).alias("needs")))
    order = levels(c.select("node").unionByName(answers.select("node")), edges)
    placed = lambda df: df.join(order, "node", "left").withColumn("level", F.coalesce("level", F.lit(0)))
    c = placed(c).select("conv_id", "turn", F.lit("call").alias("kind"), "call_id", "linked", "valid", "level", json_object({"arguments": _arguments(schemas), "id": text("call_id"), "name": text("name"), "type": F.lit('"call"')}).alias("json"))
    r = placed(r).select("conv_id", "turn", F.lit("result").alias("kind"), "call_id", "linked", F.lit(None).cast("boolean").alias("valid"), "level", json_object({"content": text("content"), "id": text("call_id"), "type": F.lit('"result"')}).alias("json"))
    out = c.unionByName(r)
    if messages is None:
        return out
    m = messages.select("conv_id", "turn", F.lit("message").alias("kind"), F.lit(None).cast("string").alias("call_id"), F.lit(False).alias("linked"), F.lit(None).cast("boolean").alias("valid"), F.lit(0).alias("level"), json_object({"content": text("text"), "role": text("role"), "type": F.lit('"message"')}).alias("json"))
    return out.unionByName(m)


def format_conversations(conversations: DataFrame, schemas: Mapping[str, Schema] = REPLY) -> DataFrame:
    """The rows of ``format_calls`` for plain turns."""
    return format_calls(*turns_as_calls(conversations), schemas)


#: The same rows in DuckDB.
FORMAT_SQL = """
WITH calls AS (SELECT conv_id, turn, 't' || turn AS call_id, text FROM conversations WHERE role = 'user'),
results AS (SELECT conv_id, turn, 't' || (turn - 1) AS call_id, text FROM conversations WHERE role = 'assistant'),
owner AS (SELECT conv_id, call_id, min(turn) AS own FROM calls GROUP BY ALL),
answered AS (SELECT conv_id, call_id, min(turn) AS answer FROM results GROUP BY ALL)
SELECT c.conv_id, c.turn, 'call' AS kind, c.call_id, a.answer IS NOT NULL AS linked,
  c.text IS NOT NULL AND length(c.text) >= 1 AS valid, 0 AS level,
  '{"arguments":{"chars":' || coalesce(CAST(length(c.text) AS VARCHAR), 'null') || ',"prompt":' || coalesce(CAST(to_json(c.text) AS VARCHAR), 'null')
  || '},"id":' || CAST(to_json(c.call_id) AS VARCHAR) || ',"name":"reply","type":"call"}' AS json
FROM calls c LEFT JOIN answered a USING (conv_id, call_id)
UNION ALL
SELECT r.conv_id, r.turn, 'result', r.call_id, o.own IS NOT NULL, NULL, CASE WHEN o.own IS NOT NULL THEN 1 ELSE 0 END,
  '{"content":' || coalesce(CAST(to_json(r.text) AS VARCHAR), 'null') || ',"id":' || CAST(to_json(r.call_id) AS VARCHAR) || ',"type":"result"}'
FROM results r LEFT JOIN owner o USING (conv_id, call_id)
UNION ALL
SELECT conv_id, turn, 'message', NULL, FALSE, NULL, 0,
  '{"content":' || coalesce(CAST(to_json(text) AS VARCHAR), 'null') || ',"role":' || coalesce(CAST(to_json(role) AS VARCHAR), 'null') || ',"type":"message"}'
FROM conversations WHERE role IS NULL OR role NOT IN ('user', 'assistant')
"""
