"""Tool-call linking (DataFrame functions only): calls and results meet by identifier, in an order that their references allow.

Calls: (conv_id, turn, call_id, name, arguments, after), where arguments is JSON text and after is the id of the call that
it builds on, or null. Results: (conv_id, turn, call_id, content). Calls join results by conversation and identifier;
depth along references comes from doubling (each round looks twice as far up), so a chain of n calls takes log n
rounds; arguments are read under the tool's schema, and the linked call is written as JSON with sorted keys.

Status of a call: linked; orphan (no result); early (the result stands before the call); cyclic (its references return to it);
dangling (it builds on a call that the conversation lacks).

Arguments are read as typed JSON: a number in quotes is no number, 5 is no string. Canonical JSON has the keys of every level in
order, no blanks, and numbers in their shortest form; a call's arguments stand in it as JSON, not as text.

Defined cases: rows without conversation or identifier are left out; of calls with one identifier the one of least turn counts,
and of results likewise, and repeated rows are one; a tool without a schema, or no name, makes valid null; arguments that are null, no
JSON object, or repeat a key are not valid and have no canonical form; chains of any length are followed; empty tables
give an empty result; very long texts are no special case; other columns, whatever their names, are not looked at.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .work import settle

#: Types of schemas, and what Spark calls a value of them.
TYPES = {"integer": r"^BIGINT$", "number": r"^(BIGINT|DOUBLE|FLOAT|DECIMAL.*)$", "boolean": r"^BOOLEAN$", "string": r"^STRING$", "object": r"^OBJECT", "array": r"^ARRAY", "null": r"^VOID$"}


def _one_each(rows: DataFrame, *cols: str) -> DataFrame:
    """Of rows with one identifier in a conversation, the one of least turn; repeated rows are one."""
    kept = rows.where(F.col("conv_id").isNotNull() & F.col("call_id").isNotNull())
    return kept.groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", *cols)).alias("x")).select("conv_id", "call_id", "x.*")


def depths(calls: DataFrame) -> DataFrame:
    """(conv_id, call_id, depth, ends): the number of calls below; ends: root, lacking or cycle.

    What n rounds of doubling leave open goes up 2 ** n calls, which is a cycle where the conversation has fewer."""
    longest = calls.groupBy("conv_id").count().agg(F.max("count")).first()[0] or 0
    lacking = calls.select("conv_id", F.col("call_id").alias("after"), F.lit(True).alias("there"))
    known = calls.select("conv_id", "call_id", "after").join(lacking, ["conv_id", "after"], "left")
    up = F.when(F.col("there"), F.col("after"))
    now = settle(known.select("conv_id", "call_id", up.alias("up"), F.when(up.isNull(), 0).otherwise(1).cast("long").alias("depth"), (F.col("after").isNotNull() & up.isNull()).alias("lacking")))
    for _ in range(longest.bit_length()):
        if now.where("up is not null").limit(1).count() == 0:
            break
        above = now.select("conv_id", F.col("call_id").alias("up"), F.col("up").alias("next"), F.col("depth").alias("more"), F.col("lacking").alias("gone"), F.lit(True).alias("met"))
        open_ = now.where("up is not null").join(above, ["conv_id", "up"])
        moved = open_.select("conv_id", "call_id", F.col("next").alias("up"), (F.col("depth") + F.col("more")).alias("depth"), F.col("gone").alias("lacking"))
        now = settle(now.where("up is null").unionByName(moved))
    ends = F.when(F.col("up").isNotNull(), "cycle").when(F.col("lacking"), "lacking").otherwise("root")
    return now.select("conv_id", "call_id", F.when(ends != "cycle", F.col("depth")).alias("depth"), ends.alias("ends"))


def _object(arguments: Column) -> Column:
    """The arguments as a variant if they are a JSON object, else null."""
    parsed = F.try_parse_json(arguments)
    return F.when(F.schema_of_variant(parsed).startswith("OBJECT"), parsed)


def valid_arguments(arguments: Column, name: Column, schemas: dict[str, dict[str, str]]) -> Column:
    """Whether arguments are a JSON object with every field of the tool's schema, of its type, and no other field."""
    out, parsed = F.lit(None).cast("boolean"), _object(arguments)
    for tool, fields in schemas.items():
        ok = parsed.isNotNull() & F.coalesce(F.array_sort(F.json_object_keys(arguments)) == F.array(*[F.lit(f) for f in sorted(fields)]).cast("array<string>"), F.lit(False))
        for field, kind in fields.items():
            value = F.try_variant_get(parsed, f'$["{field}"]', "variant")
            ok = ok & F.coalesce(F.schema_of_variant(value).rlike(TYPES[kind]), F.lit(False))
        out = F.when(name == tool, ok).otherwise(out)
    return out


def canonical(arguments: Column) -> Column:
    """A JSON object with the keys of every level in order and no blanks; what is no object is null."""
    return F.to_json(_object(arguments))


def link(calls: DataFrame, results: DataFrame, schemas: dict[str, dict[str, str]]) -> DataFrame:
    """A row per call: conv_id, call_id, turn, depth, status, valid, linked_json."""
    calls = settle(_one_each(calls, "name", "arguments", "after"))
    results = _one_each(results, "content").withColumnsRenamed({"turn": "result_turn"})
    every = calls.join(results, ["conv_id", "call_id"], "left").join(depths(calls), ["conv_id", "call_id"])
    status = F.when(F.col("ends") == "cycle", "cyclic").when(F.col("ends") == "lacking", "dangling").when(F.col("result_turn").isNull(), "orphan").when(F.col("result_turn") <= F.col("turn"), "early").otherwise("linked")
    json = F.to_json(F.struct(F.col("after"), _object(F.col("arguments")).alias("arguments"), F.col("call_id").alias("id"), F.col("name"), F.col("content").alias("result")))
    return every.select("conv_id", "call_id", "turn", "depth", status.alias("status"), valid_arguments(F.col("arguments"), F.col("name"), schemas).alias("valid"), json.alias("linked_json"))


def topological(linked: DataFrame) -> DataFrame:
    """linked in an order in which a call comes after the one that it builds on: by conversation, depth, turn."""
    return linked.orderBy("conv_id", F.col("depth").asc_nulls_last(), "turn", "call_id")


#: The table of conversations has no tool calls. They are made from its turns: each assistant turn is a call of the tool `say`, whose
#: result is the next turn where that is a user's; a call builds on the assistant turn before unless its text's md5 begins with 0 to 3.
#: By the second digit of the md5, some arguments are not valid: a number as text, a field missing, one too many (nested, its keys
#: out of order), no JSON, a fraction.
SCHEMAS = {"say": {"length": "integer", "words": "integer"}}


def made_calls(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    named = F.concat(F.lit("c"), F.col("turn").cast("string"))
    text = F.coalesce(F.col("text"), F.lit(""))
    n_words, n_chars, mark = F.size(F.split(text, " ")).cast("string"), F.length(text).cast("string"), F.substring(F.md5(text), 2, 1)
    made = lambda form: F.format_string(form, n_words, n_chars)
    forms = {"0": '{"words": %s, "length": "%s"}', "2": '{"x": {"b": 1, "a": [true, null]}, "words": %s, "length": %s}', "4": '{"words": %s.50, "length": %s}'}
    arguments = F.when(mark == "1", F.concat(F.lit('{ "length": '), n_chars, F.lit("}"))).when(mark == "3", F.lit("no"))
    for digit, form in forms.items():
        arguments = arguments.when(mark == digit, made(form))
    arguments = arguments.otherwise(made('{"words": %s, "length": %s}'))
    after = F.when((F.col("turn") > 1) & ~F.substring(F.md5(text), 1, 1).isin("0", "1", "2", "3"), F.concat(F.lit("c"), (F.col("turn") - 2).cast("string")))
    calls = turns.where("role = 'assistant'").select("conv_id", "turn", named.alias("call_id"), F.lit("say").alias("name"), arguments.alias("arguments"), after.alias("after"))
    results = turns.where("role = 'user'").select("conv_id", "turn", F.concat(F.lit("c"), (F.col("turn") - 1).cast("string")).alias("call_id"), F.md5(text).alias("content"))
    return calls, results


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link(*made_calls(spark.read.parquet(f"{sf_dir}/conversations.parquet")), SCHEMAS)


OP4_SQL = r"""
WITH RECURSIVE t AS (SELECT *, md5(coalesce(text, ''))[2] AS mark, length(coalesce(text, ''))::VARCHAR AS l, len(string_split(coalesce(text, ''), ' '))::VARCHAR AS w FROM conversations),
c0 AS (SELECT conv_id, turn, 'c' || turn AS call_id,
    CASE mark WHEN '0' THEN '{"length":"' || l || '","words":' || w || '}' WHEN '1' THEN '{"length":' || l || '}' WHEN '2' THEN '{"length":' || l || ',"words":' || w || ',"x":{"a":[true,null],"b":1}}'
        WHEN '3' THEN NULL WHEN '4' THEN '{"length":' || l || ',"words":' || w || '.5}' ELSE '{"length":' || l || ',"words":' || w || '}' END AS args, mark NOT IN ('0', '1', '2', '3', '4') AS valid,
    CASE WHEN turn > 1 AND md5(coalesce(text, ''))[1] NOT IN ('0', '1', '2', '3') THEN 'c' || (turn - 2) END AS after FROM t WHERE role = 'assistant' AND conv_id IS NOT NULL AND turn IS NOT NULL),
c AS (SELECT conv_id, call_id, min(struct_pack(turn := turn, args := args, after := after, valid := valid)) AS x FROM c0 GROUP BY ALL),
d AS (SELECT conv_id, call_id, x.turn AS turn, x.args AS args, x.after AS after, x.valid AS valid FROM c),
r AS (SELECT conv_id, 'c' || (turn - 1) AS call_id, min(struct_pack(turn := turn, content := md5(coalesce(text, '')))) AS y FROM conversations WHERE role = 'user' AND conv_id IS NOT NULL AND turn IS NOT NULL GROUP BY ALL),
w AS (SELECT conv_id, call_id, 0 AS depth, false AS lacking FROM d WHERE after IS NULL
    UNION ALL SELECT d.conv_id, d.call_id, 0, true FROM d LEFT JOIN d p ON p.conv_id = d.conv_id AND p.call_id = d.after WHERE d.after IS NOT NULL AND p.call_id IS NULL
    UNION ALL SELECT d.conv_id, d.call_id, w.depth + 1, w.lacking FROM w JOIN d ON d.conv_id = w.conv_id AND d.after = w.call_id)
SELECT d.conv_id, d.call_id, d.turn, CAST(w.depth AS BIGINT) AS depth,
    CASE WHEN w.lacking THEN 'dangling' WHEN r.y IS NULL THEN 'orphan' WHEN r.y.turn <= d.turn THEN 'early' ELSE 'linked' END AS status, d.valid,
    '{' || CASE WHEN d.after IS NULL THEN '' ELSE '"after":"' || d.after || '",' END || CASE WHEN d.args IS NULL THEN '' ELSE '"arguments":' || d.args || ',' END || '"id":"' || d.call_id || '","name":"say"' || CASE WHEN r.y IS NULL THEN '' ELSE ',"result":"' || r.y.content || '"' END || '}' AS linked_json
FROM d JOIN w USING (conv_id, call_id) LEFT JOIN r USING (conv_id, call_id)
"""
