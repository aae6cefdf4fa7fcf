"""Tool-call linking for conversations, in DataFrame functions only.

Calls and results are read from the messages, joined by conversation and
identifier (a hash join: identifiers are unique within a conversation, so one long conversation spreads over all
tasks), levelled so that each call comes after those it depends on,
validated against the tools' schemas, and written as canonical JSON (keys
sorted at every depth, no spaces).

A message whose text is a JSON object with ``tool_calls`` holds calls, one
with ``tool_call_id`` a result. ``turns_as_calls`` reads plain conversations in
the same form: a user's turn is a call of ``reply`` that the next turn answers
if it is the assistant's, and a system turn is a call of ``setup`` on which the
replies of its conversation depend.

Defined results: text that is no such JSON holds no call; arguments that are
no JSON are ``malformed``; of identifiers repeated in a conversation the first (by turn, then
text) counts and the others are counted in ``copies``; arguments of any length that a variant holds (128 MB, Spark's
own limit) are read alike, and longer ones fail the job; a result without a call
has status ``orphan``, a call without a result ``open``; calls in a cycle of
dependencies have no level; dependencies on unknown calls are ignored; rows
without conv_id or turn hold no call; other columns are not read.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from xform_search.llm.textkit import cut

#: tool -> parameter -> (type, required); types as JSON has them.
Schemas = dict[str, dict[str, tuple[str, bool]]]
SCHEMAS: Schemas = {
    "reply": {"prompt": ("string", True), "turn": ("integer", True)},
    "setup": {"prompt": ("string", True), "turn": ("integer", True)},
    "search": {"query": ("string", True), "limit": ("integer", False)},
    "calculate": {"expression": ("string", True)},
}
# The variant types that each JSON type comes as.
TYPES = {"string": "STRING", "integer": "BIGINT|TINYINT|SMALLINT|INT", "number": "BIGINT|DOUBLE|FLOAT|DECIMAL\\(.*", "boolean": "BOOLEAN", "array": "ARRAY<.*", "object": "OBJECT<.*"}
#: JSON as ``try_parse_json`` reads it, but strings of more than 20 million characters as well.
READ = "map('maxStringLen', '2147483647', 'allowSingleQuotes', 'false', 'allowNonNumericNumbers', 'false')"
#: Bytes of arguments up to which a variant surely holds them; longer ones that it can't hold are no malformed JSON.
VARIANT_BYTES = 100_000_000
_CALLS = "struct<tool_calls:array<struct<id:string,name:string,arguments:string,depends_on:array<string>>>,tool_call_id:string,content:string>"


def parsed_messages(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(calls, results) of the messages whose text is JSON."""
    rows = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("text").cast("string").alias("text"))
    rows = rows.where("ltrim(text) LIKE '{%' AND conv_id IS NOT NULL AND turn IS NOT NULL")
    read = rows.select("conv_id", "turn", F.expr(f"from_json(text, '{_CALLS}', map('maxStringLen', '2147483647'))").alias("m"))
    each = read.select("conv_id", "turn", F.explode("m.tool_calls").alias("c"))
    calls = each.select("conv_id", "turn", F.col("c.id").alias("id"), F.col("c.name").alias("name"), F.col("c.arguments").alias("arguments"), F.col("c.depends_on").alias("depends_on"))
    results = read.where("m.tool_call_id IS NOT NULL").select("conv_id", "turn", F.col("m.tool_call_id").alias("id"), F.col("m.content").alias("content"))
    return calls.where("id IS NOT NULL"), results


def turns_as_calls(messages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(calls, results) of plain conversations."""
    rows = messages.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.where("conv_id IS NOT NULL AND turn IS NOT NULL")
    name = F.expr("CASE role WHEN 'user' THEN 'reply' WHEN 'system' THEN 'setup' END")
    setup = F.when(F.col("role") == "user", F.array(F.concat_ws(":", "conv_id", F.lit("setup"))))
    ident = F.when(F.col("role") == "system", F.concat_ws(":", "conv_id", F.lit("setup"))).otherwise(F.concat_ws(":", "conv_id", "turn"))
    calls = rows.where("role IN ('user', 'system')").select("conv_id", "turn", ident.alias("id"), name.alias("name"), F.to_json(F.struct(F.col("text").alias("prompt"), "turn")).alias("arguments"), setup.alias("depends_on"))
    results = rows.where("role = 'assistant'").select("conv_id", "turn", F.concat_ws(":", "conv_id", F.col("turn") - 1).alias("id"), F.col("text").alias("content"))
    return calls, results


def levels(calls: DataFrame) -> DataFrame:
    """(conv_id, id, level): 0 without dependencies, else one more than the highest of them; nothing for calls in a cycle.

    Calls with one dependency point at it, and pointers double each round, so
    that a chain of n calls takes log2(n) rounds. Then each round settles the
    calls with several dependencies whose ends are all settled: as many rounds
    as such calls follow each other, each written to the shared folder.
    """
    key = ["conv_id", "id"]
    known = calls.select("conv_id", F.col("id").alias("parent"))
    edges = cut(calls.select(*key, F.explode("depends_on").alias("parent")).distinct().join(known, ["conv_id", "parent"], "left_semi"))
    need = cut(edges.groupBy(*key).agg(F.count("*").alias("need"), F.min("parent").alias("one")))
    settled = calls.select(*key).join(need, key, "left_anti").withColumn("level", F.lit(0).cast("long"))
    if need.isEmpty():
        return settled
    # pointers to the first call up the chain that has no dependency or several
    chains = chain_ends(need.where("need = 1").select(*key, F.col("one").alias("to"), F.lit(1).cast("long").alias("far")))
    ahead = chains.select("conv_id", F.col("id").alias("parent"), "to", "far", "open")
    several = edges.join(need.where("need > 1").select(*key, "need"), key).join(ahead, ["conv_id", "parent"], "left")
    # what hangs on a cycle stays open
    open_ = cut(several.where("open IS NULL OR NOT open").select(*key, "need", F.coalesce("to", "parent").alias("to"), F.coalesce("far", F.lit(0)).alias("far")))
    settled = cut(settled)
    while True:
        got = open_.join(settled.select("conv_id", F.col("id").alias("to"), "level"), ["conv_id", "to"]).groupBy(*key, "need").agg(F.count("*").alias("n"), F.max(F.col("level") + F.col("far")).alias("m"))
        fresh = cut(got.where("n = need").select(*key, (F.col("m") + 1).alias("level")))
        if fresh.isEmpty():
            break
        settled, open_ = cut(settled.unionByName(fresh)), cut(open_.join(fresh, key, "left_anti"))
    chained = chains.where("NOT open").join(settled.select("conv_id", F.col("id").alias("to"), "level"), ["conv_id", "to"]).select(*key, (F.col("level") + F.col("far")).alias("level"))
    return settled.unionByName(chained)


def chain_ends(pointers: DataFrame) -> DataFrame:
    """Of calls that point at one other (conv_id, id, to, far) the end of each one's chain and how far it is; ``open`` where the chain is a cycle or leads into one."""
    key, total, reach = ["conv_id", "id"], pointers.count(), 1
    held = cut(pointers.withColumn("open", F.lit(True)))
    while reach <= 2 * total and not held.where("open").isEmpty():
        ahead = held.select("conv_id", F.col("id").alias("to"), F.col("to").alias("next"), F.col("far").alias("more"), F.col("open").alias("on"))
        joined = held.join(ahead, ["conv_id", "to"], "left")
        held = cut(joined.select(*key, F.coalesce("next", "to").alias("to"), (F.col("far") + F.coalesce("more", F.lit(0))).alias("far"), F.coalesce("on", F.lit(False)).alias("open")))
        reach *= 2
    return held


def errors(schemas: Schemas):
    """An array column of what is wrong with the arguments (columns name, v and ks)."""

    def of(parameters):
        found = []
        for key, (kind, required) in sorted(parameters.items()):
            kind_of = F.expr(f"schema_of_variant(try_variant_get(v, '$[\"{key}\"]', 'variant'))")
            there = F.array_contains("ks", key)
            if required:
                found.append(F.when(~there, F.lit(f"missing:{key}")))
            found.append(F.when(there & ~kind_of.rlike(f"^({TYPES[kind]})$"), F.lit(f"type:{key}")))
        extra = F.transform(F.array_except("ks", F.array(*map(F.lit, parameters))), lambda k: F.concat(F.lit("unknown:"), k))
        return F.concat(F.array_compact(F.array(*found)), extra)

    chain = reduce(lambda c, kv: c.when(F.col("name") == kv[0], of(kv[1])), schemas.items(), F.when(F.col("v").isNull(), F.array(F.lit("malformed"))))
    return chain.otherwise(F.array(F.lit("unknown tool")))


def link(calls: DataFrame, results: DataFrame, schemas: Schemas = SCHEMAS) -> DataFrame:
    """One row per call and per orphan result, with level, status, errors and canonical JSON."""
    key = ["conv_id", "id"]
    first = calls.groupBy(*key).agg(F.min(F.struct("turn", "arguments", "name", "depends_on")).alias("c"), F.count("*").alias("copies"))
    first = cut(first.select(*key, "c.*", "copies"))
    answer = results.groupBy(*key).agg(F.min(F.struct("turn", "content")).alias("r"), F.count("*").alias("answers"))
    ranked = first.join(cut(levels(first)), key, "left")
    both = ranked.join(answer, key, "full_outer")
    refused = f"if(octet_length(arguments) > {VARIANT_BYTES}, raise_error('arguments of ' || octet_length(arguments) || ' bytes are beyond what a variant holds'), NULL)"
    both = both.withColumn("v", F.expr(f"coalesce(from_json(arguments, 'variant', {READ}), {refused})")).withColumn("ks", F.coalesce(F.expr("json_object_keys(arguments)"), F.array().cast("array<string>")))
    status = F.when(F.col("copies").isNull(), "orphan").when(F.col("r").isNull(), "open").otherwise("linked")
    wrong = F.when(F.col("copies").isNotNull(), errors(schemas))
    malformed = "to_json(named_struct('malformed', arguments), map('ignoreNullFields', 'false'))"
    given = F.expr(f"CASE WHEN v IS NULL THEN {malformed} ELSE to_json(v) END")
    rest = F.to_json(F.struct("id", "name", F.col("r.content").alias("result")), {"ignoreNullFields": "false"})
    canonical = F.when(F.col("copies").isNotNull(), F.concat(F.lit('{"arguments":'), given, F.lit(","), F.substring(rest, 2, 2**31 - 1)))
    return both.select(
        "conv_id", F.coalesce("turn", "r.turn").alias("turn"), F.col("id").alias("call_id"), "name", F.col("level").cast("long").alias("level"),
        status.alias("status"), F.array_join(wrong, ",").alias("errors"), F.coalesce("copies", F.lit(0)).cast("long").alias("copies"), F.coalesce("answers", F.lit(0)).cast("long").alias("answers"), canonical.alias("canonical"),
    )


def op5_chat_formatting(spark, sf_dir: str) -> DataFrame:
    messages = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    plain, told = turns_as_calls(messages)
    calls, results = parsed_messages(messages)
    return link(plain.unionByName(calls), told.unionByName(results))


ORACLE_SQL = """
WITH m AS (SELECT * REPLACE (coalesce(text, '') AS text) FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
c AS (SELECT CASE role WHEN 'system' THEN conv_id || ':setup' ELSE conv_id || ':' || turn END AS call_id, conv_id, turn,
             CASE role WHEN 'user' THEN 'reply' ELSE 'setup' END AS name, text FROM m WHERE role IN ('user', 'system')),
c1 AS (SELECT call_id, min((turn, text, conv_id, name)) AS s, count(*) AS copies FROM c GROUP BY call_id),
r1 AS (SELECT conv_id || ':' || (turn - 1) AS call_id, min((turn, text, conv_id)) AS s, count(*) AS answers FROM m WHERE role = 'assistant' GROUP BY 1),
j AS (SELECT call_id, c1.s AS cs, copies, r1.s AS rs, answers, sys.call_id IS NOT NULL AS has_setup
      FROM c1 FULL JOIN r1 USING (call_id) LEFT JOIN (SELECT call_id FROM c1 WHERE call_id LIKE '%:setup') sys ON sys.call_id = split_part(c1.call_id, ':', 1) || ':setup')
SELECT coalesce(cs[3], rs[3])::BIGINT AS conv_id, coalesce(cs[1], rs[1])::BIGINT AS turn, call_id, cs[4] AS name,
       (CASE WHEN copies IS NULL THEN NULL WHEN cs[4] = 'reply' AND has_setup THEN 1 ELSE 0 END)::BIGINT AS level,
       CASE WHEN copies IS NULL THEN 'orphan' WHEN answers IS NULL THEN 'open' ELSE 'linked' END AS status,
       CASE WHEN copies IS NOT NULL THEN '' END AS errors, coalesce(copies, 0)::BIGINT AS copies, coalesce(answers, 0)::BIGINT AS answers,
       CASE WHEN copies IS NOT NULL THEN '{"arguments":{"prompt":' || to_json(cs[2]) || ',"turn":' || cs[1] || '},"id":' || to_json(call_id) || ',"name":"' || cs[4] || '","result":' ||
            CASE WHEN rs IS NULL THEN 'null' ELSE to_json(rs[2])::VARCHAR END || '}' END AS canonical
FROM j
"""
