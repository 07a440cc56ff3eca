"""Tool-call linking: join calls and results by identifier, order, validate and serialise them.

* Calls and results meet in a full join on (conversation, identifier); neither side is collected by
  conversation, so one conversation may hold any share of the rows.
* A call that needs others stands after them: levels are peeled round by round (level 0 needs nothing,
  else one more than the highest level needed). (level, turn) orders a conversation topologically.
  Calls on or behind a cycle have no level. Needs that a way through an earlier call implies are left
  out, and each round needs of a call with one need left go to what that one needs, so rounds grow
  with the logarithm of a chain, and else at most with its length. No number of rounds is too many.
* Arguments are parsed as typed JSON values (variants) and checked against the tool's schema: unknown tool,
  missing, unknown and ill-typed parameters, values outside an enumeration. The schema table is joined,
  not collected.
* The linked call is serialised as canonical JSON: keys sorted at every depth, no spaces, UTF-8, numbers
  without trailing zeros; numbers, booleans, nulls and nested values stay what they are.

Defined cases: rows that repeat an identifier are one call with the smallest arguments (and
``n_calls`` counts them), or one result with the smallest content; a null conversation or identifier
joins with nothing and is left out; null arguments are an empty object; arguments that are no JSON
object, or repeat a key in one, have the error ``not_an_object`` and are serialised as an empty object; a result without a call gives a row with null tool; empty
tables give no rows; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Pile, stored, table

#: Weights of needs on a cycle double each round; no level comes near this.
CEILING = 1 << 60
#: Schemas of the tools in the registered query: tool, parameter, type, required, allowed values. Fixed values.
SCHEMAS = [
    ("search", "query", "string", True, None), ("search", "limit", "integer", False, None), ("search", "options", "object", False, None),
    ("fetch", "source", "string", True, None), ("fetch", "limit", "integer", True, None), ("fetch", "mode", "string", False, ['"fast"', '"full"']),
    ("summarise", "query", "string", True, None), ("summarise", "ratio", "number", False, None), ("summarise", "options", "array", False, None),
    ("calculate", "limit", "integer", True, None), ("calculate", "ratio", "number", False, None),
]
SCHEMA_TYPE = "tool string, param string, type string, required boolean, allowed array<string>"
#: How the type of a parsed value of each kind looks; a number without a fraction is an integer.
TYPES = {
    "integer": r"^(BIGINT|DECIMAL\([0-9]+,0\))$", "number": "^(BIGINT|DECIMAL|DOUBLE|FLOAT)", "boolean": "^BOOLEAN$", "string": "^STRING$",
    "array": "^ARRAY<", "object": "^OBJECT<", "null": "^VOID$",
}


def _shortest(edges: DataFrame, calls: DataFrame) -> DataFrame:
    """``edges`` without those that two others make up for, all of them to earlier turns (so never on a cycle)."""
    turn = calls.select("conv_id", "call_id", "turn")
    at = edges.join(turn, ["conv_id", "call_id"]).join(turn.select("conv_id", F.col("call_id").alias("parent"), F.col("turn").alias("before")), ["conv_id", "parent"])
    back = stored(at.where("before < turn").select("conv_id", "call_id", "parent"))
    over = back.join(back.select("conv_id", F.col("call_id").alias("parent"), F.col("parent").alias("far")), ["conv_id", "parent"])
    implied = over.select("conv_id", "call_id", F.col("far").alias("parent"))
    return stored(edges.join(implied, ["conv_id", "call_id", "parent"], "left_anti"))


def _jumped(edges: DataFrame) -> DataFrame:
    """``edges`` (conv_id, call_id, parent, w, still, best) with parents of one need replaced by what that needs."""
    single = edges.where("still = 1").select("conv_id", F.col("call_id").alias("parent"), F.col("parent").alias("up"), F.col("w").alias("up_w"), F.col("best").alias("up_top"))
    met = edges.join(single, ["conv_id", "parent"], "left")
    least = F.greatest("best", F.least(F.col("w") + F.coalesce("up_top", F.lit(0)), F.lit(CEILING)))
    far = F.least(F.col("w") + F.coalesce("up_w", F.lit(0)), F.lit(CEILING))
    top = F.when(F.col("up").isNull(), F.col("best")).otherwise(least)
    rows = met.select("conv_id", "call_id", F.coalesce("up", "parent").alias("parent"), far.alias("w"), top.alias("top"))
    return rows.groupBy("conv_id", "call_id", "parent").agg(F.max("w").alias("w"), F.max("top").alias("top"))


def levels(calls: DataFrame) -> DataFrame:
    """(conv_id, call_id, level, n_needs, n_missing) of calls with ``needs``; level null on cycles."""
    ids = calls.select("conv_id", "call_id")
    needs = calls.select("conv_id", "call_id", F.explode(F.array_distinct("needs")).alias("parent")).where("parent IS NOT NULL")
    known = needs.join(ids.withColumnRenamed("call_id", "parent").withColumn("here", F.lit(True)), ["conv_id", "parent"], "left")
    edges = _shortest(stored(known.where("here").select("conv_id", "call_id", "parent")), calls)
    count = known.groupBy("conv_id", "call_id").agg(F.count(F.lit(1)).alias("n_needs"), F.count_if(F.col("here").isNull()).alias("n_missing"))
    one, none = F.lit(1).cast("long"), F.lit(0).cast("long")
    left = stored(edges.withColumn("w", one).withColumn("top", none))
    done = stored(ids.join(edges.select("conv_id", "call_id").distinct(), ["conv_id", "call_id"], "left_anti").withColumn("level", none))
    found, newest = Pile(done), done
    # A row of ``left``: the call's level is at least ``top``, and at least ``w`` above its parent's.
    while left.take(1):
        # Edges whose parent has just got its level fall away; the call remembers the highest.
        met = stored(left.join(newest.select("conv_id", F.col("call_id").alias("parent"), F.col("level").alias("hit")), ["conv_id", "parent"], "left"))
        state = met.groupBy("conv_id", "call_id").agg(F.count_if(F.col("hit").isNull()).alias("still"), F.greatest(F.max("top"), F.max(F.coalesce(F.col("hit") + F.col("w"), none))).alias("best"))
        state = stored(state)
        newest = state.where("still = 0").select("conv_id", "call_id", F.col("best").alias("level"))
        if not newest.take(1):
            break  # only cycles are left
        found.add(newest)
        open_ = met.where("hit IS NULL").select("conv_id", "call_id", "parent", "w").join(state.where("still > 0"), ["conv_id", "call_id"])
        left = stored(_jumped(open_))
    zero = F.lit(0).cast("long")
    out = ids.join(found.read(), ["conv_id", "call_id"], "left").join(count, ["conv_id", "call_id"], "left")
    return out.select("conv_id", "call_id", F.col("level").cast("int").alias("level"), F.coalesce("n_needs", zero).alias("n_needs"), F.coalesce("n_missing", zero).alias("n_missing"))


def checked(calls: DataFrame, schemas: DataFrame) -> DataFrame:
    """``calls`` with args (a variant), errors (sorted array) and valid."""
    allowed = F.col("allowed") if "allowed" in schemas.columns else F.lit(None).cast("array<string>")
    entry = F.struct("param", F.struct("type", "required", allowed.alias("allowed")))
    by_tool = schemas.groupBy("tool").agg(F.map_from_entries(F.collect_set(entry)).alias("schema"))
    json = F.when(F.col("arguments").isNull(), F.lit("{}")).otherwise(F.col("arguments"))
    out = calls.withColumn("args", F.try_parse_json(json)).withColumn("held", F.expr("try_cast(args AS map<string, variant>)"))
    out = out.withColumn("args", F.when(F.col("held").isNotNull(), F.col("args"))).join(by_tool, "tool", "left")
    has, known = F.map_keys("held"), F.map_keys("schema")
    pattern = F.create_map(*(F.lit(x) for kv in TYPES.items() for x in kv))

    def marked(word: str, names, test):
        return F.transform(F.filter(names, test), lambda p: F.concat(F.lit(f"{word}:"), p))

    def like(p):
        return F.regexp_like(F.schema_of_variant(F.element_at("held", p)), F.element_at(pattern, F.element_at("schema", p)["type"]))

    def listed(p):
        return F.array_contains(F.element_at("schema", p)["allowed"], F.to_json(F.element_at("held", p)))

    def in_schema(p):
        return F.array_contains(known, p)

    found = [
        marked("missing", known, lambda p: F.element_at("schema", p)["required"] & ~F.array_contains(has, p)),
        marked("unknown", has, lambda p: ~in_schema(p)),
        marked("type", has, lambda p: in_schema(p) & ~F.coalesce(like(p), F.lit(False))),
        marked("enum", has, lambda p: in_schema(p) & F.coalesce(like(p), F.lit(False)) & ~F.coalesce(listed(p), F.lit(True))),
    ]
    errors = F.when(F.col("held").isNull(), F.array(F.lit("not_an_object"))).when(F.col("schema").isNull(), F.array(F.lit("unknown_tool"))).otherwise(F.array_sort(F.concat(*found)))
    return out.withColumn("errors", errors).withColumn("valid", F.size("errors") == 0).drop("schema", "held")


def link_calls(calls: DataFrame, results: DataFrame, schemas: DataFrame) -> DataFrame:
    """One row per call, and per result without one.

    calls: conv_id, call_id, turn, tool, arguments (JSON text), needs (ids).
    results: conv_id, call_id, turn, content. schemas: tool, param, type, required, and perhaps allowed (JSON texts).
    """
    named = "conv_id IS NOT NULL AND call_id IS NOT NULL"
    first = F.min(F.struct("turn", "tool", "arguments", "needs"))
    calls = calls.where(named).groupBy("conv_id", "call_id").agg(first.alias("c"), F.count(F.lit(1)).alias("n_calls")).select("conv_id", "call_id", "c.*", "n_calls")
    calls = stored(calls)
    results = results.where(named).groupBy("conv_id", "call_id").agg(F.min("turn").alias("result_turn"), F.min("content").alias("content"), F.count(F.lit(1)).alias("n_results"))
    good = checked(calls, schemas).join(levels(calls), ["conv_id", "call_id"])
    out = good.join(results, ["conv_id", "call_id"], "full")
    body = F.struct(F.coalesce("args", F.parse_json(F.lit("{}"))).alias("arguments"), F.col("call_id").alias("id"), F.col("tool").alias("name"), F.col("content").alias("result"))
    return out.select(
        "conv_id", "call_id", "turn", "tool", "level", "n_needs", "n_missing", "n_calls", "result_turn", F.coalesce("n_results", F.lit(0).cast("long")).alias("n_results"),
        "valid", F.array_join("errors", ",").alias("errors"), F.when(F.col("tool").isNotNull(), F.to_json(body)).alias("call_json"),
    )


#: What a call of the registered query says before its limit, by its length. Fixed values.
MORE = (
    "{ ", '{"ratio": 1.50, ', '{ "options": {"z": null, "a": [true, 2.0, {"y":1,"x": "q"}]}, ', '{"mode": "slow", ', '{"ratio":"1.5", "options": [ ], ', "{ ",
)


def from_conversations(talk: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Calls and results of plain conversations, by fixed rules that SQL can repeat.

    An assistant's message is a call of a tool chosen by its length, with an identifier of its
    conversation and turn; the user's message one turn later is its result. A call needs the call
    two turns before, and with an even length also the one four turns before.
    """
    n = F.length("text")
    word = F.lower(F.regexp_extract("text", "[A-Za-z]+", 0))
    tool = F.element_at(F.array(*(F.lit(t) for t in ("search", "fetch", "summarise", "calculate"))), (F.pmod(n, F.lit(4)) + 1).cast("int"))
    param = F.when(F.pmod(n, F.lit(4)) == 1, "source").otherwise("query")
    limit = F.when(F.pmod(n, F.lit(7)) == 0, F.lit('"many"')).otherwise(n.cast("string"))
    more = F.element_at(F.array(*(F.lit(x) for x in MORE)), (F.pmod(n, F.lit(len(MORE))) + 1).cast("int"))
    arguments = F.concat(more, F.lit('"limit": '), limit, F.lit(', "'), param, F.lit('": "'), word, F.lit('" }'))
    there = F.col("role") == "assistant"

    def ident(turn):
        return F.concat(F.lit("call_"), F.col("conv_id").cast("string"), F.lit("_"), turn.cast("string"))

    needs = F.array_compact(F.array(F.when(F.col("turn") >= 2, ident(F.col("turn") - 2)), F.when((F.col("turn") >= 4) & (F.pmod(n, F.lit(2)) == 0), ident(F.col("turn") - 4))))
    text = talk.where("text IS NOT NULL AND turn IS NOT NULL AND conv_id IS NOT NULL")
    # Of several messages of one turn the smallest text speaks.
    said = text.where(there).groupBy("conv_id", "turn").agg(F.min("text").alias("text"), F.count(F.lit(1)).alias("_n"))
    calls = said.select("conv_id", ident(F.col("turn")).alias("call_id"), "turn", tool.alias("tool"), arguments.alias("arguments"), needs.alias("needs"))
    results = text.where(F.col("role") == "user").where("turn >= 1").select("conv_id", ident(F.col("turn") - 1).alias("call_id"), "turn", F.lower(F.regexp_extract("text", "[A-Za-z]+", 0)).alias("content"))
    return calls, results


def op1_tool_calls(spark, sf_dir: str) -> DataFrame:
    calls, results = from_conversations(table(spark, sf_dir, "conversations"))
    schemas = spark.createDataFrame(SCHEMAS, SCHEMA_TYPE)
    return link_calls(calls, results, schemas)


OP1_SQL = """
WITH RECURSIVE said AS (
  SELECT conv_id, turn, min(text) AS text FROM conversations
  WHERE role = 'assistant' AND text IS NOT NULL AND turn IS NOT NULL AND conv_id IS NOT NULL GROUP BY 1, 2
), calls AS (
  SELECT conv_id, turn, 'call_' || conv_id || '_' || turn AS call_id, length(text) AS n,
    ['search', 'fetch', 'summarise', 'calculate'][1 + length(text) % 4] AS tool, lower(regexp_extract(text, '[A-Za-z]+')) AS word,
    CASE WHEN length(text) % 7 = 0 THEN '"many"' ELSE length(text)::VARCHAR END AS lim, length(text) % 6 AS extra,
    CASE WHEN length(text) % 4 = 1 THEN 'source' ELSE 'query' END AS param
  FROM said
), needs AS (
  SELECT conv_id, call_id, 'call_' || conv_id || '_' || (turn - 2) AS parent FROM calls WHERE turn >= 2
  UNION SELECT conv_id, call_id, 'call_' || conv_id || '_' || (turn - 4) FROM calls WHERE turn >= 4 AND n % 2 = 0
), known AS (
  SELECT needs.*, calls.call_id IS NOT NULL AS here FROM needs LEFT JOIN calls ON needs.parent = calls.call_id
), counts AS (
  SELECT call_id, count(*) AS n_needs, count(*) FILTER (NOT here) AS n_missing FROM known GROUP BY 1
), walk(call_id, level) AS (
  SELECT call_id, 0 FROM calls WHERE call_id NOT IN (SELECT call_id FROM known WHERE here)
  UNION SELECT k.call_id, w.level + 1 FROM walk w JOIN known k ON k.parent = w.call_id AND k.here
), level AS (SELECT call_id, max(level) AS level FROM walk GROUP BY 1
), results AS (
  SELECT conv_id, 'call_' || conv_id || '_' || (turn - 1) AS call_id, min(turn) AS result_turn,
    min(lower(regexp_extract(text, '[A-Za-z]+'))) AS content, count(*) AS n_results
  FROM conversations WHERE role = 'user' AND text IS NOT NULL AND turn >= 1 AND conv_id IS NOT NULL GROUP BY 1, 2
), judged AS (
  SELECT *, list_sort(list_filter([
    CASE WHEN tool IN ('search', 'summarise') AND param <> 'query' THEN 'missing:query' END,
    CASE WHEN tool = 'fetch' AND param <> 'source' THEN 'missing:source' END,
    CASE WHEN tool = 'summarise' THEN 'unknown:limit' END,
    CASE WHEN tool = 'calculate' OR (tool <> 'fetch' AND param = 'source') OR (tool = 'fetch' AND param = 'query') THEN 'unknown:' || param END,
    CASE WHEN extra IN (1, 4) AND tool IN ('search', 'fetch') THEN 'unknown:ratio' END,
    CASE WHEN extra IN (2, 4) AND tool IN ('fetch', 'calculate') THEN 'unknown:options' END,
    CASE WHEN extra = 3 AND tool <> 'fetch' THEN 'unknown:mode' END,
    CASE WHEN extra = 3 AND tool = 'fetch' THEN 'enum:mode' END,
    CASE WHEN extra = 4 AND tool IN ('summarise', 'calculate') THEN 'type:ratio' END,
    CASE WHEN (extra = 2 AND tool = 'summarise') OR (extra = 4 AND tool = 'search') THEN 'type:options' END,
    CASE WHEN tool <> 'summarise' AND lim = '"many"' THEN 'type:limit' END], lambda x: x IS NOT NULL)) AS errs,
    list_sort(list_filter(['"limit":' || lim, '"' || param || '":"' || word || '"',
      CASE extra WHEN 1 THEN '"ratio":1.5' WHEN 4 THEN '"ratio":"1.5"' END,
      CASE extra WHEN 2 THEN '"options":{"a":[true,2,{"x":"q","y":1}],"z":null}' WHEN 4 THEN '"options":[]' END,
      CASE extra WHEN 3 THEN '"mode":"slow"' END], lambda x: x IS NOT NULL)) AS fields
  FROM calls
)
SELECT coalesce(j.conv_id, r.conv_id) AS conv_id, coalesce(j.call_id, r.call_id) AS call_id, j.turn AS turn, j.tool AS tool,
  l.level::INT AS level, CASE WHEN j.call_id IS NOT NULL THEN coalesce(c.n_needs, 0) END AS n_needs,
  CASE WHEN j.call_id IS NOT NULL THEN coalesce(c.n_missing, 0)::BIGINT END AS n_missing,
  CASE WHEN j.call_id IS NOT NULL THEN 1::BIGINT END AS n_calls, r.result_turn AS result_turn, coalesce(r.n_results, 0) AS n_results,
  len(errs) = 0 AS valid, array_to_string(errs, ',') AS errors,
  CASE WHEN j.tool IS NOT NULL THEN '{"arguments":{' || array_to_string(fields, ',') || '},"id":"' || j.call_id || '","name":"' || tool || '"'
    || CASE WHEN r.content IS NULL THEN '' ELSE ',"result":"' || r.content || '"' END || '}' END AS call_json
FROM judged j LEFT JOIN level l USING (call_id) LEFT JOIN counts c USING (call_id) FULL JOIN results r ON j.call_id = r.call_id
"""
