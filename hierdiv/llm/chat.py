"""Tool-call linking for chat formatting, in DataFrame functions only.

Calls and results meet in a hash join by conversation and call identifier. Calls are put in topological order of
what they depend on, chains by pointer jumping and the rest a layer a round; arguments are parsed,
validated against the tool's schema and written as canonical JSON (sorted keys, no white space).

Edge cases: a call without a result is ``unanswered``, a result without a call is an ``orphan`` row, null
identifiers link with nothing (such calls are unanswered, each such result is an orphan of its own); of results with one identifier the
first by position and content counts, and their number is kept; of calls with one identifier each is linked and ``duplicate`` is true;
dependencies on unknown calls are ignored for the order and counted, distinct ones, in ``unknown_needs``; calls in or behind a cycle and calls with
a null identifier have a null layer; arguments that are null or no JSON (or hold a key twice) are invalid with error ``json``; tools
without schema get error ``tool``. Other columns are not read. Empty tables give no row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored, table

#: tool -> property -> (type as Spark names it in a variant, required). Properties not named are errors.
Schema = dict[str, dict[str, tuple[str, bool]]]
_KEY = ["conv_id", "call_id"]


def canonical(arguments: Column) -> Column:
    """Canonical JSON of a JSON text, null if it is none. A variant keeps an object's keys sorted."""
    return F.to_json(F.try_parse_json(arguments))


def argument_errors(tool: Column, arguments: Column, schemas: Schema) -> Column:
    """Sorted error codes: json, object, tool, missing:<p>, type:<p>, unknown:<p>."""
    parsed = F.try_parse_json(arguments)
    is_object = F.coalesce(F.startswith(F.schema_of_variant(parsed), F.lit("OBJECT")), F.lit(False))
    keys = F.json_object_keys(F.when(is_object, arguments))
    known = F.array().cast("array<string>")
    for name, properties in schemas.items():
        checks = []
        for p, (kind, required) in properties.items():
            value = F.try_variant_get(parsed, f"$.{p}", "variant")
            has = F.array_contains(keys, p)
            if required:
                checks.append(F.when(~has, F.lit(f"missing:{p}")))
            checks.append(F.when(has & ~F.coalesce(F.startswith(F.schema_of_variant(value), F.lit(kind)), F.lit(False)), F.lit(f"type:{p}")))
        unknown = F.transform(F.array_except(keys, F.array(*map(F.lit, properties)).cast("array<string>")), lambda k: F.concat(F.lit("unknown:"), k))
        known = F.when(tool == name, F.concat(F.array_compact(F.array(*checks).cast("array<string>")), unknown)).otherwise(known)
    of_tool = F.when(~F.coalesce(tool.isin(*schemas), F.lit(False)), F.array(F.lit("tool"))).otherwise(known)
    return F.array_sort(F.when(parsed.isNull(), F.array(F.lit("json"))).when(~is_object, F.array(F.lit("object"))).otherwise(of_tool))


def topological_layers(calls: DataFrame, edges: DataFrame) -> DataFrame:
    """(conv_id, call_id, layer) of all distinct calls; edges are (conv_id, call_id, needs). Layer 0 needs nothing;
    a call comes one layer after the last it needs. Calls in or behind cycles get null.

    Chains (calls with one need) are first shortened by pointer jumping, so a chain of n calls takes log n rounds;
    then layers are freed one a round among the calls with several needs, each edge being looked at once."""
    nodes = stored(calls.select(*_KEY).distinct(), "nodes")
    needed = nodes.select("conv_id", F.col("call_id").alias("needs"))
    known = edges.select(*_KEY, "needs").distinct().join(needed, ["conv_id", "needs"], "left_semi").join(nodes, _KEY, "left_semi")
    known = stored(known.join(known.groupBy(*_KEY).agg(F.count("*").alias("many")), _KEY), "edges")
    roots = nodes.join(known, _KEY, "left_anti").withColumn("layer", F.lit(0))
    jumps = known.where("many = 1").select(*_KEY, F.col("needs").alias("stop"), F.lit(1).alias("dist"))
    for _ in range(max(1, known.count()).bit_length() + 1):
        on = jumps.select("conv_id", F.col("call_id").alias("stop"), F.col("stop").alias("_stop"), F.col("dist").alias("_dist"))
        farther = jumps.join(on, ["conv_id", "stop"], "left")
        moved = farther.where("_stop IS NOT NULL")
        jumps = stored(farther.select(*_KEY, F.coalesce("_stop", "stop").alias("stop"), (F.col("dist") + F.coalesce("_dist", F.lit(0))).alias("dist")), "jumps")
        if moved.isEmpty():
            break
    to = jumps.select("conv_id", F.col("call_id").alias("needs"), "stop", "dist")
    far = known.where("many > 1").join(to, ["conv_id", "needs"], "left")
    waiting = stored(far.select(*_KEY, F.coalesce("stop", "needs").alias("stop"), (F.coalesce("dist", F.lit(0)) + 1).alias("dist")), "edges")
    done, freed = roots, roots
    layers = waiting.select(*_KEY, F.lit(0).alias("layer")).limit(0)
    while not waiting.isEmpty():
        # What each waiting call has so far, and whether it still waits for another.
        front = freed.select("conv_id", F.col("call_id").alias("stop"), F.col("layer").alias("_layer"))
        met = waiting.join(front, ["conv_id", "stop"])
        layers = stored(layers.union(met.select(*_KEY, (F.col("_layer") + F.col("dist")).alias("layer"))), "layers")
        rest = stored(waiting.join(front, ["conv_id", "stop"], "left_anti"), "edges")
        ready = waiting.select(*_KEY).distinct().join(rest.select(*_KEY).distinct(), _KEY, "left_anti")
        freed = stored(layers.join(ready, _KEY, "left_semi").groupBy(*_KEY).agg(F.max("layer").alias("layer")), "freed")
        if freed.isEmpty():
            break
        done, waiting = stored(done.union(freed), "done"), rest
    ends = done.select("conv_id", F.col("call_id").alias("stop"), F.col("layer").alias("_layer"))
    chained = jumps.join(ends, ["conv_id", "stop"]).select(*_KEY, (F.col("_layer") + F.col("dist")).alias("layer"))
    return nodes.join(done.union(chained), _KEY, "left")


def link(calls: DataFrame, results: DataFrame, schemas: Schema) -> DataFrame:
    """calls (conv_id, call_id, position, tool, arguments, needs array<string>) with results (conv_id, call_id,
    position, content): one row per call, and one per identifier or unidentified result that answers none."""
    calls = calls.select(*_KEY, "position", "tool", "arguments", "needs")
    results = results.select(*_KEY, "position", "content")
    whole = "conv_id IS NOT NULL AND call_id IS NOT NULL"
    answers = (
        results.where(whole)
        .groupBy(*_KEY)
        .agg(F.min(F.struct("position", "content")).alias("_first"), F.count("*").alias("results"))
        .select(*_KEY, F.col("_first.position").alias("result_position"), F.col("_first.content").alias("content"), "results")
    )
    edges = calls.where(whole).select(*_KEY, F.explode(F.array_distinct("needs")).alias("needs")).where("needs IS NOT NULL")
    known = calls.where(whole).select("conv_id", F.col("call_id").alias("needs")).distinct()
    missing = edges.distinct().join(known, ["conv_id", "needs"], "left_anti").groupBy(*_KEY).agg(F.count("*").alias("unknown_needs"))
    repeats = calls.groupBy(*_KEY).agg(F.count("*").alias("_times")).where("_times > 1")
    layers = topological_layers(calls.where(whole), edges)
    errors = argument_errors(F.col("tool"), F.col("arguments"), schemas)
    own = calls.withColumn("is_call", F.lit(True)).join(repeats, _KEY, "left").join(layers, _KEY, "left").join(missing, _KEY, "left").withColumn("_errors", errors)
    linked = own.join(answers, _KEY, "full")
    lost = results.where(f"NOT ({whole})").select(*_KEY, F.col("position").alias("result_position"), "content", F.lit(1).cast("long").alias("results"))
    linked = linked.unionByName(lost, allowMissingColumns=True)
    status = F.when(F.col("is_call").isNull(), "orphan").when(F.col("results").isNull(), "unanswered").otherwise("linked")
    record = F.to_json(F.struct(
        F.col("arguments_json").alias("arguments"), F.col("call_id").alias("id"), F.col("tool").alias("name"), F.col("content").alias("result")
    ))
    return linked.withColumn("arguments_json", canonical(F.col("arguments"))).select(
        *_KEY, "position", "result_position", "tool", "layer", F.when(F.col("is_call"), F.coalesce("unknown_needs", F.lit(0))).alias("unknown_needs"), status.alias("status"),
        (F.coalesce("_times", F.lit(1)) > 1).alias("duplicate"), F.coalesce("results", F.lit(0)).alias("results"), F.array_join("_errors", ",").alias("errors"),
        (F.size("_errors") == 0).alias("valid"), "arguments_json", record.alias("record"),
    )


#: Schema of the calls that the query derives from conversations.
SCHEMAS: Schema = {"reply": {"query": ("STRING", True), "turn": ("BIGINT", True), "length": ("BIGINT", False)}}


def calls_of(conversations: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Each user turn as a call, each assistant turn as the result of the turn before it.

    What a call is like follows from its place and its text's length. Of arguments some are whole, others lack a property, have
    one of a wrong type or one too many, are cut off, no object or null. Every eleventh length calls a tool without schema, every thirteenth makes a result
    without identifier. In even conversations a turn needs the one before; in odd ones, in groups of eight turns, all before it in the group, and
    in every seventh conversation the group's first needs its third, which closes a cycle. Some needs name no call."""
    own = conversations.select("conv_id", F.col("turn").cast("long").alias("turn"), "role", "text", F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("length"))
    name = lambda t: F.concat(F.lit("t"), t.cast("string"))
    query, turn, size = F.col("text").alias("query"), F.col("turn"), F.col("length")
    whole = F.to_json(F.struct("turn", query, "length"))
    form = F.pmod(size, F.lit(7))
    arguments = (
        F.when(form == 1, F.to_json(F.struct("turn")))
        .when(form == 2, F.to_json(F.struct(turn.cast("string").alias("turn"), query)))
        .when(form == 3, F.to_json(F.struct("turn", query, F.col("role").alias("extra"))))
        .when(form == 4, F.left(whole, F.length(whole) - 1))
        .when(form == 5, F.to_json(F.array("turn")))
        .when(form == 6, F.lit(None).cast("string"))
        .otherwise(whole)
    )
    place = F.floor(F.pmod(turn, F.lit(8)) / 2)
    back = F.when(place > 0, F.transform(F.sequence(F.lit(1), F.greatest(place, F.lit(1))), lambda k: name(turn - 2 * k))).otherwise(F.array().cast("array<string>"))
    cycle = F.when((place == 0) & (F.pmod("conv_id", F.lit(7)) == 3), F.array(name(turn + 4))).otherwise(F.array().cast("array<string>"))
    lost = F.when((place == 0) & (F.pmod("conv_id", F.lit(11)) == 1), F.array(F.lit("none"))).otherwise(F.array().cast("array<string>"))
    needs = F.when(F.pmod("conv_id", F.lit(2)) == 0, F.array(name(turn - 2))).otherwise(F.concat(back, cycle, lost))
    calls = own.where("role = 'user'").select(
        "conv_id", name(turn).alias("call_id"), turn.alias("position"), F.when(F.pmod(size, F.lit(11)) == 0, "search").otherwise("reply").alias("tool"),
        arguments.alias("arguments"), needs.alias("needs"),
    )
    answered = F.when(F.pmod(size, F.lit(13)) != 0, name(turn - 1))
    results = own.where("role = 'assistant'").select("conv_id", answered.alias("call_id"), turn.alias("position"), F.col("text").alias("content"))
    return calls, results


def op1_tool_call_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link(*calls_of(table(spark, sf_dir, "conversations")), SCHEMAS)


ORACLE = """
WITH RECURSIVE o AS (SELECT conv_id, CAST(turn AS BIGINT) AS turn, role, text, CAST(coalesce(length(text), 0) AS BIGINT) AS size FROM conversations),
b AS (SELECT *, to_json({'turn': turn, 'query': text, 'length': size}) AS whole, CAST(turn % 8 // 2 AS BIGINT) AS place FROM o WHERE role = 'user'),
c AS (SELECT conv_id, turn, 't' || turn AS call_id, CASE WHEN size % 11 = 0 THEN 'search' ELSE 'reply' END AS tool,
             CASE size % 7 WHEN 1 THEN CAST(to_json({'turn': turn}) AS VARCHAR) WHEN 2 THEN CAST(to_json({'turn': CAST(turn AS VARCHAR), 'query': text}) AS VARCHAR)
                           WHEN 3 THEN CAST(to_json({'turn': turn, 'query': text, 'extra': role}) AS VARCHAR) WHEN 4 THEN left(CAST(whole AS VARCHAR), -1)
                           WHEN 5 THEN '[' || turn || ']' WHEN 6 THEN NULL ELSE CAST(whole AS VARCHAR) END AS arguments,
             CASE WHEN conv_id % 2 = 0 THEN ['t' || (turn - 2)]
                  ELSE list_transform(range(1, place + 1), lambda k: 't' || (turn - 2 * k)) || CASE WHEN place = 0 AND conv_id % 7 = 3 THEN ['t' || (turn + 4)] ELSE [] END
                       || CASE WHEN place = 0 AND conv_id % 11 = 1 THEN ['none'] ELSE [] END END AS needs FROM b),
k AS (SELECT conv_id, call_id, count(*) AS times FROM c GROUP BY ALL),
n AS (SELECT DISTINCT conv_id, call_id, unnest(needs) AS need FROM c),
e AS (SELECT n.* FROM n JOIN k ON k.conv_id = n.conv_id AND k.call_id = n.need),
u AS (SELECT n.conv_id, n.call_id, count(*) AS unknown_needs FROM n ANTI JOIN k ON k.conv_id = n.conv_id AND k.call_id = n.need GROUP BY ALL),
r AS (SELECT conv_id, call_id AS x, need AS y FROM e UNION SELECT r.conv_id, r.x, e.need FROM r JOIN e ON e.conv_id = r.conv_id AND e.call_id = r.y),
bad AS (SELECT DISTINCT r.conv_id, r.x AS call_id FROM r JOIN (SELECT conv_id, x AS y FROM r WHERE x = y) z USING (conv_id, y)),
p AS (SELECT k.conv_id, k.call_id, 0 AS layer FROM k ANTI JOIN e ON e.conv_id = k.conv_id AND e.call_id = k.call_id
      UNION SELECT e.conv_id, e.call_id, p.layer + 1 FROM p JOIN e ON e.conv_id = p.conv_id AND e.need = p.call_id ANTI JOIN bad ON bad.conv_id = e.conv_id AND bad.call_id = e.call_id),
d AS (SELECT conv_id, call_id, max(layer) AS layer FROM p GROUP BY ALL),
s AS (SELECT conv_id, CASE WHEN size % 13 <> 0 THEN 't' || (turn - 1) END AS call_id, turn, text FROM o WHERE role = 'assistant'),
a AS (SELECT conv_id, call_id, min(turn) AS result_position, arg_min(text, turn) AS content, count(*) AS results FROM s WHERE call_id IS NOT NULL GROUP BY ALL
      UNION ALL SELECT conv_id, call_id, turn, text, 1 FROM s WHERE call_id IS NULL),
v AS (SELECT c.*, CASE WHEN json_valid(arguments) THEN CAST(arguments AS JSON) END AS j FROM c),
w AS (SELECT v.*, CASE WHEN json_type(j) = 'OBJECT' THEN list_sort(json_keys(j)) ELSE [] END AS keys FROM v),
f AS (SELECT w.*, CASE WHEN j IS NULL THEN ['json'] WHEN json_type(j) <> 'OBJECT' THEN ['object'] WHEN tool <> 'reply' THEN ['tool']
                  ELSE list_sort(list_filter([CASE WHEN NOT list_contains(keys, 'query') THEN 'missing:query' WHEN json_type(j, '$.query') <> 'VARCHAR' THEN 'type:query' END,
                                              CASE WHEN NOT list_contains(keys, 'turn') THEN 'missing:turn' WHEN json_type(j, '$.turn') NOT IN ('UBIGINT', 'BIGINT') THEN 'type:turn' END,
                                              CASE WHEN list_contains(keys, 'length') AND json_type(j, '$.length') NOT IN ('UBIGINT', 'BIGINT') THEN 'type:length' END], lambda x: x IS NOT NULL)
                                 || list_transform(list_filter(keys, lambda x: x NOT IN ('query', 'turn', 'length')), lambda x: 'unknown:' || x)) END AS errors,
             CASE WHEN json_type(j) = 'OBJECT' THEN '{' || array_to_string(list_transform(keys, lambda x: to_json(x) || ':' || json_extract(j, '$.' || x)), ',') || '}' ELSE CAST(j AS VARCHAR) END AS arguments_json FROM w)
SELECT coalesce(f.conv_id, a.conv_id) AS conv_id, coalesce(f.call_id, a.call_id) AS call_id, f.turn AS position, a.result_position, f.tool, d.layer,
       CASE WHEN f.call_id IS NOT NULL THEN coalesce(u.unknown_needs, 0) END AS unknown_needs,
       CASE WHEN f.call_id IS NULL THEN 'orphan' WHEN a.results IS NULL THEN 'unanswered' ELSE 'linked' END AS status, coalesce(k.times, 1) > 1 AS duplicate, coalesce(a.results, 0) AS results,
       CASE WHEN f.call_id IS NOT NULL THEN array_to_string(f.errors, ',') END AS errors, CASE WHEN f.call_id IS NOT NULL THEN len(f.errors) = 0 END AS valid, f.arguments_json,
       '{' || concat_ws(',', '"arguments":' || to_json(f.arguments_json), '"id":' || to_json(coalesce(f.call_id, a.call_id)), '"name":' || to_json(f.tool), '"result":' || to_json(a.content)) || '}' AS record
FROM f LEFT JOIN k ON k.conv_id = f.conv_id AND k.call_id = f.call_id LEFT JOIN d ON d.conv_id = f.conv_id AND d.call_id = f.call_id
     LEFT JOIN u ON u.conv_id = f.conv_id AND u.call_id = f.call_id FULL JOIN a ON f.conv_id = a.conv_id AND f.call_id = a.call_id
"""
