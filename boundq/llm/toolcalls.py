"""Chat formatting (operator 5): tool-call linking, in DataFrame functions only.

Calls and results are read from turns (``<tool_call>{json}</tool_call>`` and ``<tool_result>{json}</tool_result>``
inside texts), hash-joined by conversation and identifier, put in a topological order of what they depend on, checked
against the schemas of their tools, and written as canonical JSON (keys sorted at every depth, no white space).

One row per call, so that no conversation, however long, comes together in one task. Results combine per identifier
before the join. ``level`` is 0 for a call without dependencies and else one more than the largest level among them
(-1 on a cycle and for whatever depends on one); sorting by (conversation, level, turn, place) is a topological order.
Dependencies on calls that don't exist count for nothing. Levels take two steps, neither with a limit: chains of calls
with one dependency each are contracted by doubling (rounds grow with the logarithm of a chain's length), then calls with
several dependencies get their levels round by round until nothing moves.

A null or empty text, or one with broken JSON, gives no call (``broken_calls`` lists the latter). A call without an
identifier is never linked and has no level. Of several results the first by turn counts, and n_results says how many
there are; of several calls with one identifier every one is linked and marked duplicate, and what any of them depends on
counts for all. Null arguments are an empty object. Other columns of the turns are not carried.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import durable

#: tool, parameter, type (string, number, boolean, array, object), required
SCHEMA_DDL = "tool string, parameter string, type string, required boolean"


def _tagged(turns: DataFrame, tag: str, conv: str, turn: str, text: str) -> DataFrame:
    found = F.regexp_extract_all(F.coalesce(F.col(text).cast("string"), F.lit("")), F.lit(f"(?s)<{tag}>(.*?)</{tag}>"), F.lit(1))
    return turns.select(F.col(conv).alias("conv_id"), F.col(turn).alias("turn"), F.posexplode(found).alias("place", "raw")).withColumn("v", F.try_parse_json("raw"))


def _field(name: str, kind: str = "string") -> Column:
    return F.try_variant_get("v", f"$.{name}", kind)


def read_calls(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", text_col: str = "text") -> DataFrame:
    """(conv_id, turn, place, call_id, tool, arguments (variant), depends (array of call ids))."""
    raw = _tagged(turns, "tool_call", conv_col, turn_col, text_col).where("v is not null")
    return raw.select("conv_id", "turn", "place", _field("id").alias("call_id"), _field("name").alias("tool"), F.coalesce(_field("arguments", "variant"), F.parse_json(F.lit("{}"))).alias("arguments"), F.coalesce(_field("depends", "array<string>"), F.array().cast("array<string>")).alias("depends"))


def read_results(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", text_col: str = "text") -> DataFrame:
    """(conv_id, turn, place, call_id, content (JSON text))."""
    raw = _tagged(turns, "tool_result", conv_col, turn_col, text_col).where("v is not null")
    return raw.select("conv_id", "turn", "place", _field("id").alias("call_id"), F.to_json(_field("content", "variant")).alias("content"))


def broken_calls(turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", text_col: str = "text") -> DataFrame:
    """Marked calls whose JSON can't be read."""
    return _tagged(turns, "tool_call", conv_col, turn_col, text_col).where("v is null").drop("v")


def _kind(of: Column) -> Column:
    name = F.upper(F.schema_of_variant(of))
    number = name.rlike("^(TINYINT|SMALLINT|INT|BIGINT|FLOAT|DOUBLE|DECIMAL)")
    return F.when(number, "number").when(name.startswith("ARRAY"), "array").when(name.startswith("OBJECT"), "object").otherwise(F.lower(name))


def validate(calls: DataFrame, schemas: DataFrame) -> DataFrame:
    """Adds errors: sorted texts, empty for a call whose arguments fit. The table of schemas is joined by tool."""
    tools = schemas.groupBy("tool").agg(F.map_from_entries(F.collect_list(F.struct("parameter", F.struct("type", "required")))).alias("__params"))
    joined = calls.join(tools, "tool", "left")
    given = F.coalesce(F.map_keys(F.variant_get(F.col("arguments"), "$", "map<string,variant>")), F.array().cast("array<string>"))
    known = F.map_keys("__params")
    args = F.variant_get(F.col("arguments"), "$", "map<string,variant>")
    missing = F.transform(F.filter(F.map_entries("__params"), lambda p: p["value"]["required"] & ~F.array_contains(given, p["key"])), lambda p: F.concat(F.lit("missing "), p["key"]))
    extra = F.transform(F.array_except(given, known), lambda k: F.concat(F.lit("unknown "), k))
    wrong = F.transform(F.filter(F.array_intersect(given, known), lambda k: _kind(F.element_at(args, k)) != F.element_at(F.col("__params"), k)["type"]), lambda k: F.concat(F.lit("type "), k))
    checked = F.array_sort(F.concat(missing, extra, wrong))
    no_object = ~F.schema_of_variant(F.col("arguments")).startswith("OBJECT")
    errors = F.when(F.col("__params").isNull(), F.array(F.lit("unknown tool"))).when(no_object, F.array(F.lit("arguments are no object"))).otherwise(checked)
    return joined.withColumn("errors", errors).drop("__params")


def _contracted(links: DataFrame, single: DataFrame) -> DataFrame:
    """(conv_id, call_id, base, far): where the chain of single dependencies above a call ends, and how many steps away.

    Pointers double each round. A round in which no further one arrives leaves only chains that end in a cycle.
    """
    way = links.join(single, ["conv_id", "call_id"], "left_semi").select("conv_id", "call_id", F.col("needs").alias("base"), F.lit(1).cast("long").alias("far"))
    on = way.select("conv_id", F.col("call_id").alias("base"))
    done, left, before = durable(way.join(on, ["conv_id", "base"], "left_anti"), "chains"), durable(way.join(on, ["conv_id", "base"], "left_semi"), "chains"), -1
    while (now := left.count()) not in (0, before):
        before = now
        every = done.unionByName(left)
        hop = every.select("conv_id", F.col("call_id").alias("base"), F.col("base").alias("__base"), F.col("far").alias("__far"))
        moved = durable(left.join(hop, ["conv_id", "base"]).select("conv_id", "call_id", F.col("__base").alias("base"), (F.col("far") + F.col("__far")).alias("far")), "chains")
        done, left = durable(done.unionByName(moved.join(on, ["conv_id", "base"], "left_anti")), "chains"), moved.join(on, ["conv_id", "base"], "left_semi")
    return done


def topological_levels(calls: DataFrame) -> DataFrame:
    """Adds level; null for calls without an identifier."""
    named = calls.where("call_id is not null")
    nodes = durable(named.select("conv_id", "call_id").distinct(), "calls")
    edges = named.select("conv_id", "call_id", F.explode("depends").alias("needs")).distinct()
    links = durable(edges.join(nodes.withColumnRenamed("call_id", "needs"), ["conv_id", "needs"], "left_semi"), "needs")
    degree = durable(links.groupBy("conv_id", "call_id").agg(F.count(F.lit(1)).alias("n")), "degrees")
    done = nodes.join(degree, ["conv_id", "call_id"], "left_anti").withColumn("level", F.lit(0).cast("long"))
    chains = durable(_contracted(links, degree.where("n = 1")), "chains")
    end = chains.select("conv_id", F.col("call_id").alias("needs"), "base", "far")
    multi = links.join(degree.where("n > 1"), ["conv_id", "call_id"], "left_semi").join(end, ["conv_id", "needs"], "left")
    waiting = durable(multi.select("conv_id", "call_id", F.coalesce("base", "needs").alias("base"), F.coalesce("far", F.lit(0)).alias("far")), "waiting")
    done, rounds = durable(done, "levels"), 0
    while not waiting.isEmpty():
        state = waiting.join(done.withColumnRenamed("call_id", "base"), ["conv_id", "base"], "left")
        step = state.groupBy("conv_id", "call_id").agg(F.max(F.col("level") + F.col("far") + 1).alias("level"), F.bool_and(F.col("level").isNotNull()).alias("__all"))
        step = durable(step.where("__all").drop("__all"), "step")
        if step.isEmpty():
            break
        done, rounds = done.unionByName(step), rounds + 1
        waiting = waiting.join(step, ["conv_id", "call_id"], "left_anti")
        if rounds % 4 == 0:
            done, waiting = durable(done, "levels"), durable(waiting, "waiting")
    along = chains.join(done.withColumnRenamed("call_id", "base"), ["conv_id", "base"]).select("conv_id", "call_id", (F.col("level") + F.col("far")).alias("level"))
    known = durable(done.unionByName(along), "levels")
    levels = nodes.join(known, ["conv_id", "call_id"], "left").select("conv_id", "call_id", F.coalesce("level", F.lit(-1)).cast("int").alias("level"))
    return calls.join(levels.hint("shuffle_hash"), ["conv_id", "call_id"], "left")


def link_tool_calls(calls: DataFrame, results: DataFrame, schemas: DataFrame) -> DataFrame:
    """One row per call with its first result, errors, level and canonical JSON."""
    first = results.where("call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "place", "content")).alias("__first"), F.count(F.lit(1)).alias("n_results"))
    same = calls.where("call_id is not null").groupBy("conv_id", "call_id").agg((F.count(F.lit(1)) > 1).alias("duplicate"))
    out = topological_levels(validate(calls, schemas)).join(first.hint("shuffle_hash"), ["conv_id", "call_id"], "left").join(same.hint("shuffle_hash"), ["conv_id", "call_id"], "left")
    body = F.struct(F.col("arguments"), F.col("call_id").alias("id"), F.col("tool").alias("name"), F.parse_json(F.col("__first.content")).alias("result"))
    late = F.struct("turn", "place") >= F.struct(F.col("__first.turn").alias("turn"), F.col("__first.place").alias("place"))
    status = F.when(F.col("__first").isNull(), "no result").when(late, "result before call").when(F.size("errors") > 0, "invalid").otherwise("linked")
    return out.select("conv_id", "turn", "place", "call_id", "tool", "level", F.col("__first.turn").alias("result_turn"), F.coalesce("n_results", F.lit(0)).cast("long").alias("n_results"), F.coalesce("duplicate", F.lit(False)).alias("duplicate"), status.alias("status"), "errors", F.to_json(body).alias("json"))


def sample_schemas(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([("answer", "chars", "number", True), ("answer", "question", "string", True), ("explain", "chars", "number", True), ("explain", "question", "string", True), ("explain", "depth", "number", True)], SCHEMA_DDL)


def marked_turns(conversations: DataFrame) -> DataFrame:
    """The given table with calls and results in its texts.

    Each assistant turn calls a tool by the length of its text (explain lacks its parameter ``depth``), with the whole
    text as its question; the user turn after it is the result of that call. By conversation, calls depend on the call
    before (a chain), on the one after (a chain against the order of turns), on those at a half and a third of their place
    (branches), or on the call before with the first call on the second (a cycle).
    """
    key = lambda t: F.concat(F.lit("call-"), t.cast("string"))
    long = F.char_length("text") >= 400
    turn, shape = F.col("turn"), F.pmod("conv_id", F.lit(4))
    place, odd = F.floor(turn / 2), F.pmod("turn", F.lit(2))
    at = lambda k: key(F.floor(k).cast("long") * 2 + odd)
    none = F.array().cast("array<string>")
    before = F.when(turn >= 2, F.array(key(turn - 2))).otherwise(none)
    depends = F.when(shape == 0, before).when(shape == 1, F.array(key(turn + 2))).when(shape == 2, F.when(place > 0, F.array(at(place / 2), at(place / 3))).otherwise(none)).otherwise(F.when(place == 0, F.array(key(turn + 2))).otherwise(before))
    call = F.to_json(F.struct(key(turn).alias("id"), F.when(long, "explain").otherwise("answer").alias("name"), F.struct(F.col("text").alias("question"), F.char_length("text").alias("chars")).alias("arguments"), depends.alias("depends")))
    result = F.to_json(F.struct(key(F.col("turn") - 1).alias("id"), F.struct(F.char_length("text").alias("chars"), F.col("text").alias("body")).alias("content")))
    mark = F.when(F.col("role") == "assistant", F.concat(F.lit("<tool_call>"), call, F.lit("</tool_call>"))).when((F.col("role") == "user") & (F.col("turn") > 0), F.concat(F.lit("<tool_result>"), result, F.lit("</tool_result>"))).otherwise("")
    return conversations.select("conv_id", "turn", F.concat("text", mark).alias("text"))


def op5_tool_call_linking(spark, sf_dir: str) -> DataFrame:
    """Calls of all conversations with results, verdicts and canonical JSON."""
    turns = marked_turns(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    out = link_tool_calls(read_calls(turns), read_results(turns), sample_schemas(spark))
    return out.select("conv_id", "turn", "call_id", "tool", "level", "result_turn", "n_results", "duplicate", "status", F.array_join("errors", ",").alias("errors"), "json")


OP5_SQL = """
WITH RECURSIVE t AS (SELECT conv_id, turn, role, text, turn // 2 AS k, turn % 2 AS odd FROM conversations),
calls AS (
  SELECT conv_id, turn, k, odd, 'call-' || turn AS call_id, CASE WHEN length(text) >= 400 THEN 'explain' ELSE 'answer' END AS tool, text FROM t WHERE role = 'assistant'
), results AS (
  SELECT conv_id, turn, 'call-' || (turn - 1) AS call_id, text FROM t WHERE role = 'user' AND turn > 0
), first AS (
  SELECT conv_id, call_id, min(turn) AS result_turn, count(*) AS n_results, arg_min(text, turn) AS text FROM results GROUP BY 1, 2
), same AS (SELECT conv_id, call_id, count(*) > 1 AS duplicate FROM calls GROUP BY 1, 2),
wanted AS (
  SELECT conv_id, turn, unnest(CASE
    WHEN conv_id % 4 = 0 OR conv_id % 4 = 3 AND k > 0 THEN [turn - 2]
    WHEN conv_id % 4 IN (1, 3) THEN [turn + 2]
    WHEN k > 0 THEN [k // 2 * 2 + odd, k // 3 * 2 + odd] ELSE [] END) AS needs FROM calls
), edges AS (SELECT DISTINCT w.conv_id, w.turn, w.needs FROM wanted w JOIN calls c ON c.conv_id = w.conv_id AND c.turn = w.needs),
size AS (SELECT conv_id, count(DISTINCT turn) AS n FROM calls GROUP BY 1),
walk(conv_id, turn, place, far) AS (
  SELECT DISTINCT conv_id, turn, turn, 0 FROM calls
  UNION
  SELECT w.conv_id, w.turn, e.needs, w.far + 1 FROM walk w JOIN edges e ON e.conv_id = w.conv_id AND e.turn = w.place JOIN size s ON s.conv_id = w.conv_id WHERE w.far < s.n
), levels AS (
  SELECT w.conv_id, w.turn, CASE WHEN max(w.far) >= any_value(s.n) THEN -1 ELSE max(w.far) END AS level FROM walk w JOIN size s USING (conv_id) GROUP BY 1, 2
)
SELECT c.conv_id, c.turn, c.call_id, c.tool, l.level::INT AS level, f.result_turn, coalesce(f.n_results, 0) AS n_results, s.duplicate,
  CASE WHEN f.call_id IS NULL THEN 'no result' WHEN c.tool = 'explain' THEN 'invalid' ELSE 'linked' END AS status,
  CASE WHEN c.tool = 'explain' THEN 'missing depth' ELSE '' END AS errors,
  '{"arguments":{"chars":' || length(c.text) || ',"question":' || CAST(to_json(c.text) AS VARCHAR) || '},"id":"' || c.call_id || '","name":"' || c.tool || '"' ||
    CASE WHEN f.call_id IS NULL THEN '' ELSE ',"result":{"body":' || CAST(to_json(f.text) AS VARCHAR) || ',"chars":' || length(f.text) || '}' END || '}' AS json
FROM calls c LEFT JOIN first f USING (conv_id, call_id) LEFT JOIN same s USING (conv_id, call_id) JOIN levels l ON l.conv_id = c.conv_id AND l.turn = c.turn
"""
