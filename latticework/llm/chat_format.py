"""Chat formatting with linked tool calls, in DataFrame functions only.

Messages are rows (conv_id, turn, role, text). A text that is a JSON object with a
non-empty array ``tool_calls`` makes calls, one with ``tool_call_id`` is a result. Results
meet calls in a hash join on (conversation, identifier); arguments are checked against
the tools' schemas, which any message may declare as ``tools``. Calls and results come in an
order in which each result follows its call, and a call whose arguments hold the object
``{"$ref": id}`` at any depth follows the result it mentions: ``level`` is the longest
chain of such needs, found round by round; sorting by (conv_id, place, level, step)
gives the conversation. No conversation is gathered into one row, so it may be of any length.

Every message becomes canonical JSON records: keys sorted at every depth, no blanks,
numbers in one form, all through the variant type. Nothing is dropped: a calling
message with content or further fields also has a plain record (step 0) that holds
them, and further fields of calls and results stay in theirs. A call is ``id``, ``name`` and
``arguments``, or has the last two under ``function``; arguments may be an object or a string of JSON.
A tool's ``parameters`` are a JSON schema with ``properties`` and ``required``, or a plain
map from names to ``type`` and ``required``; declared twice in a conversation, the
schema with more parameters counts.

Defined cases: texts that are no JSON object (or repeat a key) are plain content, as are objects
without calls or result; with an empty ``tool_calls`` the message has its content alone;
null roles become ``user``, a null text has no content; null ``conv_id`` or identifiers
link nothing; null turns sort first. A result without call, a call without result, a
repeated identifier, a reference to no call and a cycle of references are kept and named
in ``status``; of calls with the same identifier the first by turn is linked; repeated
rows give repeated records; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import staged

ANY = "map<string,variant>"
# How Spark names a JSON value of each schema type.
TYPES = {"integer": r"^(BIGINT|DECIMAL\(\d+, ?0\))$", "number": "^(BIGINT|DECIMAL|DOUBLE|FLOAT)", "string": "^STRING$", "boolean": "^BOOLEAN$", "object": "^OBJECT", "array": "^ARRAY", "null": "^VOID$"}
REFERENCE = r'\{"\$ref":"((?:[^"\\]|\\.)*)"\}'


def _at(value: Column, path: str, kind: str) -> Column:
    return F.try_variant_get(value, path, kind)


def _text(value: Column) -> Column:
    """A JSON string literal (null for null)."""
    return F.to_json(value.cast("variant"))


def _object(fields: dict[str, Column], others: Column | None = None) -> Column:
    """A JSON object of ready JSON values and a map's further values, in key order; null fields are left out."""
    own = F.filter(F.array(*(F.struct(F.lit(k).alias("k"), v.alias("v")) for k, v in fields.items())), lambda x: x["v"].isNotNull())
    if others is not None:
        names = F.coalesce(F.map_keys(others), F.array().cast("array<string>"))
        own = F.concat(own, F.transform(F.array_except(names, F.array(*map(F.lit, fields))), lambda k: F.struct(k.alias("k"), F.to_json(others[k]).alias("v"))))
    return F.concat(F.lit("{"), F.array_join(F.transform(F.array_sort(own), lambda x: F.concat(_text(x["k"]), F.lit(":"), x["v"])), ","), F.lit("}"))


def _without(fields: Column, *names: str) -> Column:
    return F.map_filter(fields, lambda k, v: ~k.isin(*names))


def messages(chats: DataFrame) -> DataFrame:
    """Parsed messages: the object's fields, and the kind (plain, bare, call, result)."""
    own = chats.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.coalesce("role", F.lit("user")).alias("role"), "text")
    # The text is looked at once: only what can be such an object is parsed.
    maybe = F.ltrim("text").startswith("{") & (F.col("text").contains('"tool_calls"') | F.col("text").contains('"tool_call_id"'))
    parsed = own.withColumn("value", F.when(maybe, F.try_parse_json("text")))
    calls, result = _at(F.col("value"), "$.tool_calls", "array<variant>"), _at(F.col("value"), "$.tool_call_id", "string")
    kind = F.when(F.size(calls) > 0, "call").when(result.isNotNull(), "result").when(calls.isNotNull(), "bare").otherwise("plain")
    return parsed.withColumn("kind", F.when(F.col("value").isNull(), "plain").otherwise(kind))


def tool_calls(parsed: DataFrame) -> DataFrame:
    """(conv_id, turn, role, n, id, name, arguments, json_arguments, fields) of every call."""
    each = parsed.where("kind = 'call'").select("conv_id", "turn", "role", F.posexplode(_at(F.col("value"), "$.tool_calls", "array<variant>")).alias("n", "c"))
    either = lambda k, kind: F.coalesce(_at(F.col("c"), f"$.{k}", kind), _at(F.col("c"), f"$.function.{k}", kind))
    given = either("arguments", "variant")
    # A string that holds a JSON object counts as that object.
    inner = F.try_parse_json(_at(given, "$", "string"))
    arguments = F.when(_at(inner, "$", ANY).isNotNull(), inner).otherwise(given)
    found = each.select("conv_id", "turn", "role", "n", _at(F.col("c"), "$.id", "string").alias("id"), either("name", "string").alias("name"), arguments.alias("arguments"), F.coalesce(_at(F.col("c"), "$", ANY), F.create_map(F.lit("value"), F.col("c"))).alias("fields"))
    return found.withColumn("json_arguments", F.to_json("arguments"))


def schemas(chats: DataFrame) -> DataFrame:
    """(conv_id, name, parameters): the tools that a conversation's messages declare."""
    own = chats.where(F.ltrim("text").startswith("{") & F.col("text").contains('"tools"')).select(F.col("conv_id").cast("long"), F.explode(_at(F.try_parse_json("text"), "$.tools", "array<variant>")).alias("t"))
    either = lambda k, kind: F.coalesce(_at(F.col("t"), f"$.{k}", kind), _at(F.col("t"), f"$.function.{k}", kind))
    tools = own.select("conv_id", either("name", "string").alias("name"), either("parameters", "variant").alias("p"))
    properties, needed = _at(F.col("p"), "$.properties", ANY), F.coalesce(_at(F.col("p"), "$.required", "array<string>"), F.array().cast("array<string>"))
    kinds = lambda v: F.coalesce(_at(v, "$.type", "array<string>"), F.array(_at(v, "$.type", "string")))
    by_schema = F.transform_values(properties, lambda k, v: F.struct(kinds(v).alias("types"), F.array_contains(needed, k).alias("required")))
    by_map = F.transform_values(_at(F.col("p"), "$", ANY), lambda k, v: F.struct(kinds(v).alias("types"), F.coalesce(_at(v, "$.required", "boolean"), F.lit(False)).alias("required")))
    return tools.select("conv_id", "name", F.when(properties.isNotNull(), by_schema).otherwise(by_map).alias("parameters")).where("conv_id is not null and name is not null and parameters is not null").groupBy("conv_id", "name").agg(F.max_by("parameters", F.struct(F.size("parameters"), F.to_json("parameters"))).alias("parameters"))


def problems(arguments: Column, parameters: Column) -> Column:
    """Names of the arguments that break the schema, sorted, each with what is wrong."""
    fields = _at(arguments, "$", ANY)
    given, known = F.coalesce(F.map_keys(fields), F.array().cast("array<string>")), F.map_keys(parameters)
    missing = F.transform(F.filter(known, lambda k: parameters[k]["required"] & ~F.array_contains(given, k)), lambda k: F.concat(k, F.lit(": missing")))
    unknown = F.transform(F.array_except(given, known), lambda k: F.concat(k, F.lit(": unknown")))
    shape = F.create_map(*(F.lit(x) for pair in TYPES.items() for x in pair))

    def fits(k: Column) -> Column:
        """A type without a known shape takes every value, as does a reference, which has its value's type."""
        own = F.schema_of_variant(fields[k])
        return F.exists(parameters[k]["types"], lambda t: F.coalesce(F.regexp_like(own, shape[t]), F.lit(True))) | F.to_json(fields[k]).rlike(f"^{REFERENCE}$")

    wrong = F.transform(F.filter(F.array_intersect(given, known), lambda k: ~fits(k)), lambda k: F.concat(k, F.lit(": not "), F.array_join(parameters[k]["types"], " or ")))
    return F.when(arguments.isNotNull() & fields.isNull(), F.array(F.lit("arguments: not object"))).otherwise(F.array_sort(F.concat(missing, unknown, wrong)))


def levels(calls: DataFrame, needs: DataFrame) -> DataFrame:
    """(conv_id, id, level): longest chain of references before each call; -1 on or behind a cycle.

    ``needs``: (conv_id, id, ref). Each round settles the calls whose needs are all settled.
    """
    settled = staged(calls.select("conv_id", "id").distinct().join(needs, ["conv_id", "id"], "left_anti").withColumn("level", F.lit(0)))
    open_ = staged(needs)
    while not open_.isEmpty():
        known = settled.select("conv_id", F.col("id").alias("ref"), "level")
        state = open_.join(known, ["conv_id", "ref"], "left").groupBy("conv_id", "id").agg(F.count_if(F.col("level").isNull()).alias("waiting"), (F.max("level") + 1).alias("level"))
        ready = staged(state.where("waiting = 0").select("conv_id", "id", "level"))
        if ready.isEmpty():
            break
        settled = settled.unionAll(ready)
        open_ = staged(open_.join(ready, ["conv_id", "id"], "left_anti"))
    return settled.unionAll(open_.select("conv_id", "id").distinct().withColumn("level", F.lit(-1)))


def references(calls: DataFrame) -> DataFrame:
    """(conv_id, id, ref): the identifiers that a call's arguments mention."""
    literal = F.explode(F.regexp_extract_all("json_arguments", F.lit(REFERENCE), F.lit(1))).alias("r")
    found = calls.where("conv_id is not null and id is not null and contains(json_arguments, '$ref')").select("conv_id", "id", literal)
    return found.select("conv_id", "id", _at(F.try_parse_json(F.concat(F.lit('"'), "r", F.lit('"'))), "$", "string").alias("ref")).distinct()


def records(chats: DataFrame) -> DataFrame:
    """(conv_id, place, level, step, turn, kind, call_id, status, json), one row a plain message, call or result."""
    parsed = messages(chats)
    role, nothing, zero = _text(F.col("role")), F.lit(None).cast("string"), F.lit(0)
    fields = _at(F.col("value"), "$", ANY)
    rest = _without(fields, "tool_calls")
    plain_json = F.when(F.col("kind") == "plain", _object({"role": role, "content": _text(F.col("text"))})).otherwise(_object({"role": role}, rest))
    plain = parsed.where((F.col("kind").isin("plain", "bare")) | ((F.col("kind") == "call") & F.exists(F.map_keys(rest), lambda k: ~((k == "content") & F.coalesce(F.schema_of_variant(rest[k]) == "VOID", F.lit(True))) & (k != "role"))))
    plain = plain.select("conv_id", F.col("turn").alias("place"), zero.alias("level"), zero.alias("step"), "turn", F.lit("plain").alias("kind"), nothing.alias("call_id"), F.lit("ok").alias("status"), plain_json.alias("json"))

    calls = tool_calls(parsed)
    results = parsed.where("kind = 'result'").select("conv_id", "turn", "role", _at(F.col("value"), "$.tool_call_id", "string").alias("id"), fields.alias("fields"))
    # One row an identifier: where its first call stands and whether it has a result.
    ends = calls.select("conv_id", "id", F.struct("turn", "n").alias("first"), F.lit(False).alias("answered")).unionAll(results.select("conv_id", "id", F.lit(None).cast("struct<turn:long,n:int>"), F.lit(True)))
    owner = ends.where("conv_id is not null and id is not null").groupBy("conv_id", "id").agg(F.min("first").alias("first"), F.max("answered").alias("answered"))
    needs = staged(references(calls))
    if needs.isEmpty():
        owner = owner.withColumn("level", zero).withColumn("lost", F.lit(False))
    else:
        known = owner.where("first is not null").select("conv_id", F.col("id").alias("ref"))
        lost = needs.join(known, ["conv_id", "ref"], "left_anti").select("conv_id", "id").distinct().withColumn("lost", F.lit(True))
        owner = owner.join(levels(calls.where("conv_id is not null and id is not null"), needs.join(known, ["conv_id", "ref"], "left_semi")), ["conv_id", "id"], "left").join(lost, ["conv_id", "id"], "left")

    linked = calls.join(schemas(chats), ["conv_id", "name"], "left").join(owner, ["conv_id", "id"], "left")
    wrong = F.when(F.col("parameters").isNotNull(), problems(F.col("arguments"), F.col("parameters"))).otherwise(F.array().cast("array<string>"))
    status = F.when(F.struct("turn", "n") != F.col("first"), "repeated id").when(F.col("level") < 0, "cycle").when(F.col("lost"), "unknown reference").when(F.size(wrong) > 0, F.concat(F.lit("invalid: "), F.array_join(wrong, "; "))).when(F.coalesce("answered", F.lit(False)), "ok").otherwise("no result")
    call = _object({"id": _text(F.col("id")), "name": _text(F.col("name")), "arguments": F.col("json_arguments")}, _without(F.col("fields"), "function"))
    level = F.coalesce("level", zero).alias("level")
    call_rows = linked.select("conv_id", F.col("turn").alias("place"), level, F.lit(1).alias("step"), "turn", F.lit("call").alias("kind"), F.col("id").alias("call_id"), status.alias("status"), _object({"role": role, "tool_call": call}).alias("json"))

    result_json = _object({"role": role}, F.col("fields"))
    result_status = F.when(F.col("first").isNull(), "no call").otherwise("ok")
    result_rows = results.join(owner, ["conv_id", "id"], "left").select("conv_id", F.coalesce("first.turn", "turn").alias("place"), level, F.lit(2).alias("step"), "turn", F.lit("result").alias("kind"), F.col("id").alias("call_id"), result_status.alias("status"), result_json.alias("json"))
    return plain.unionAll(call_rows).unionAll(result_rows)
