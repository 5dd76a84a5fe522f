"""Chat formatting by schema fingerprints (DataFrame functions only).

A record's layout is the set of its nested field paths, written as one string in
order of names; its fingerprint, a hash of that string, selects a declarative
mapping that turns the layout into canonical turns (role, text).  Turns are then written with one template whose
control strings cannot occur inside a text: a backslash is doubled and a control
string in a text gets a backslash after its first character; dropping each
backslash before its character gives the text back.

Template (fixed values): a user turn is `[INST] text [/INST]`, an assistant turn
`<s>text</s>`, a system turn `[SYS]text[/SYS]`, any other role
`[ROLE]role[/ROLE]text[/TURN]`.  The loss mask is the list of (start, length) of
assistant texts in code points of the formatted string.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

CONTROLS = r"(\[|<)(/?INST\]|/?SYS\]|/?ROLE\]|/TURN\]|/?s>)"
TURNS = T.ArrayType(T.StructType([T.StructField("role", T.StringType()), T.StructField("text", T.StringType())]))

#: Layouts known by their field paths, and how each becomes turns (fixed values).
LAYOUTS = {
    ("prompt", "response"): "array(named_struct('role', 'user', 'text', prompt), named_struct('role', 'assistant', 'text', response))",
    ("completion", "prompt"): "array(named_struct('role', 'user', 'text', prompt), named_struct('role', 'assistant', 'text', completion))",
    ("instruction", "output"): "array(named_struct('role', 'user', 'text', instruction), named_struct('role', 'assistant', 'text', output))",
    ("input", "instruction", "output"): "array(named_struct('role', 'user', 'text', if(coalesce(input, '') = '', instruction, concat(coalesce(instruction, ''), '\n\n', input))), named_struct('role', 'assistant', 'text', output))",
    ("messages[].content", "messages[].role"): "transform(messages, m -> named_struct('role', m.role, 'text', m.content))",
    ("messages[].role", "messages[].text"): "transform(messages, m -> named_struct('role', m.role, 'text', m.text))",
    ("conversations[].from", "conversations[].value"): "transform(conversations, m -> named_struct('role', case m.from when 'human' then 'user' when 'gpt' then 'assistant' else m.from end, 'text', m.value))",
    ("messages[]",): "if(size(messages) = 0, array(), null)",
    ("conversations[]",): "if(size(conversations) = 0, array(), null)",
    ("question", "answer"): "array(named_struct('role', 'user', 'text', question), named_struct('role', 'assistant', 'text', answer))",
}


#: Types of single values as the engine names them (fixed values).
SCALARS = r"(?<=: |<)(?:STRING|BIGINT|DOUBLE|FLOAT|BOOLEAN|VOID|DATE|TIMESTAMP(?:_NTZ)?|BINARY|DECIMAL\(\d+,\s?\d+\))(?=[,>])"


def tree(paths: tuple[str, ...] | list[str]) -> dict:
    """Field paths as nested fields; a name ending in [] is a list, a leaf is None."""
    out: dict = {}
    for path in paths:
        at, steps = out, path.split(".")
        for step in steps[:-1]:
            at = at.setdefault(step, {})
        at[steps[-1]] = None
    return out


def shape(fields: dict | None) -> str:
    """A layout as one string: names in order, V for any single value."""
    if fields is None:
        return "V"
    named = sorted((k.removesuffix("[]"), k.endswith("[]"), v) for k, v in fields.items())
    return "OBJECT<" + ", ".join(f"{k}: " + (f"ARRAY<{shape(v)}>" if many else shape(v)) for k, many, v in named) + ">"


def _type(fields: dict | None) -> T.DataType:
    if fields is None:
        return T.StringType()
    return T.StructType([T.StructField(k.removesuffix("[]"), T.ArrayType(_type(v)) if k.endswith("[]") else _type(v)) for k, v in fields.items()])


def fingerprint(layout: Column) -> Column:
    """Hash of a layout's string."""
    return F.sha2(layout, 256)


def json_shape(record: Column) -> Column:
    """Layout of a JSON text: all levels, all elements of lists together; null if it is no JSON.

    Names in other than letters, digits and underscores are quoted, so none can
    pass for another layout.  Repeated names in an object make it no JSON.
    """
    return F.regexp_replace(F.schema_of_variant(F.try_parse_json(record)), SCALARS, "V")


def record_shape(fields: list[tuple[str, Column, T.DataType]]) -> Column:
    """Layout of typed values: fields that are not null, in lists those that any element has."""

    def inner(value: Column, kind: T.DataType) -> Column:
        if isinstance(kind, T.StructType):
            return record_shape([(f.name, value[f.name], f.dataType) for f in kind.fields])
        if isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.StructType):
            some = lambda n: F.exists(value, lambda x: x[n].isNotNull())
            has = [F.when(some(f.name), F.lit(f"{f.name}: V")) for f in sorted(kind.elementType.fields, key=lambda f: f.name)]
            return F.when(F.size(value) > 0, F.concat(F.lit("ARRAY<OBJECT<"), F.concat_ws(", ", *has), F.lit(">>"))).otherwise("ARRAY<V>")
        return F.lit("ARRAY<V>" if isinstance(kind, T.ArrayType) else "V")

    parts = [F.when(value.isNotNull(), F.concat(F.lit(f"{name}: "), inner(value, kind))) for name, value, kind in sorted(fields, key=lambda f: f[0])]
    return F.concat(F.lit("OBJECT<"), F.concat_ws(", ", *parts), F.lit(">"))


def field_paths(kind: T.DataType, at: str = "") -> list[str]:
    """Sorted paths of the leaves of a type; a list's elements are `path[]`."""
    if isinstance(kind, T.StructType):
        return sorted(p for f in kind.fields for p in field_paths(f.dataType, f"{at}.{f.name}" if at else f.name))
    if isinstance(kind, T.ArrayType):
        return field_paths(kind.elementType, at + "[]")
    return [at]


def _free(name: str, taken: list[str]) -> str:
    """The name, with underscores before it until no column begins with it."""
    while any(c.lower().startswith(name) for c in taken):
        name = "_" + name
    return name


def turns_of_json(df: DataFrame, column: str, layouts: dict[tuple[str, ...], str] = LAYOUTS) -> DataFrame:
    """Adds `layout` (fingerprint) and `turns` to rows whose column holds JSON records of mixed layouts.

    A record of an unknown layout, no JSON object, or null gets null turns; an
    empty list of messages gives no turns.  Columns `layout` and `turns` of df are
    replaced; any other column stays as it is.
    """
    kept = [c for c in df.columns if c.lower() not in ("layout", "turns")]
    own, parsed_as = _free("own_layout", df.columns), _free("record", df.columns)
    df = df.withColumn(own, fingerprint(json_shape(F.col(f"`{column}`"))))
    turns = F.lit(None).cast(TURNS)
    for n, (paths, mapping) in enumerate(layouts.items()):
        # each layout is parsed only in the rows that have its fingerprint
        is_it = F.col(own) == fingerprint(F.lit(shape(tree(paths))))
        df = df.withColumn(f"{parsed_as}{n}", F.when(is_it, F.from_json(F.col(f"`{column}`"), _type(tree(paths)))))
        turns = F.when(is_it, F.expr(_under(f"`{parsed_as}{n}`", mapping, paths)).cast(TURNS)).otherwise(turns)
    return df.select(*[F.col(f"`{c}`") for c in kept], F.col(own).alias("layout"), turns.alias("turns"))


def _under(record: str, mapping: str, paths: tuple[str, ...]) -> str:
    """The mapping with its top-level fields read from a struct column; quoted words stay."""
    heads = "|".join(sorted({re.split(r"[.\[]", p)[0] for p in paths}, key=len, reverse=True))
    return re.sub(rf"'[^']*'|(?<![\w.])({heads})(?![\w(])", lambda m: f"{record}.{m[1]}" if m[1] else m[0], mapping)


def turns_of_frame(df: DataFrame, ids: list[str], layouts: dict[tuple[str, ...], str] = LAYOUTS) -> DataFrame:
    """ids, `layout` (fingerprint) and `turns` of a table whose other columns hold records of known layouts.

    A record's layout is told from its own values: fields that are null are not
    there.  Where that layout is unknown, the table's is taken, so a known layout
    with a null field stays one; records of neither get null turns.  A table that
    lacks the fields of every layout is refused.
    """
    record = df.drop(*ids).schema
    known = {p: m for p, m in layouts.items() if set(p) <= {q for f in field_paths(record) for q in (f, f.rpartition("[].")[0] + "[]")}}
    if not known:
        raise ValueError(f"no mapping for the layout {field_paths(record)}")
    prints = {p: fingerprint(F.lit(shape(tree(p)))) for p in known}
    own = fingerprint(record_shape([(f.name, F.col(f"`{f.name}`"), f.dataType) for f in record.fields]))
    own = F.when(own.isin(*prints.values()), own).otherwise(fingerprint(F.lit(shape(tree(field_paths(record))))))
    df = df.select(*ids, own.alias("layout"), F.struct(*[F.col(f"`{c}`") for c in record.names]).alias("record"))
    turns = F.lit(None).cast(TURNS)
    for paths, mapping in known.items():
        turns = F.when(F.col("layout") == prints[paths], F.expr(_under("record", mapping, paths)).cast(TURNS)).otherwise(turns)
    return df.select(*ids, "layout", turns.alias("turns"))


def turns_of_rows(rows: DataFrame, key: str = "conv_id") -> DataFrame:
    """key and turns of a table with one row a turn, in order of `turn`; ties by role, then text.

    A null text is empty; a null role is the empty role; a null turn comes first;
    rows with a null key form one conversation of their own.  Other columns are
    left out.
    """
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    # a conversation becomes one row, so its turns meet in one task; nothing else does
    made = rows.groupBy(key).agg(F.array_sort(F.collect_list(turn)).alias("messages"))
    made = made.withColumn("messages", F.transform("messages", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))))
    return turns_of_frame(made, [key])  # each conversation's fingerprint picks its mapping


def escape(text: Column) -> Column:
    return F.regexp_replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), CONTROLS, r"$1\\$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def _opening(role: Column) -> Column:
    known = F.when(role == "user", "[INST] ").when(role == "assistant", "<s>").when(role == "system", "[SYS]")
    return known.otherwise(F.concat(F.lit("[ROLE]"), escape(role), F.lit("[/ROLE]")))


def _closing(role: Column) -> Column:
    return F.when(role == "user", " [/INST]").when(role == "assistant", "</s>").when(role == "system", "[/SYS]").otherwise("[/TURN]")


def formatted(df: DataFrame) -> DataFrame:
    """Replaces `turns` by `formatted` and `loss` (array of start, length in code points, from 0).

    Null turns give a null string; no turns an empty one.
    """
    texts = F.transform("turns", lambda t: F.coalesce(t["text"], F.lit("")))
    roles = F.transform("turns", lambda t: F.coalesce(t["role"], F.lit("")))
    parts = F.zip_with(roles, texts, lambda r, x: F.struct((r == "assistant").alias("loss"), _opening(r).alias("open"), escape(x).alias("body"), _closing(r).alias("close")))
    df = df.withColumn("parts", parts)
    spans = F.aggregate(
        "parts",
        F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans")),
        lambda s, p: F.struct(
            (s.at + F.char_length(p["open"]) + F.char_length(p["body"]) + F.char_length(p["close"])).alias("at"),
            F.when(p["loss"], F.concat(s.spans, F.array(F.struct((s.at + F.char_length(p["open"])).alias("start"), F.char_length(p["body"]).alias("length"))))).otherwise(s.spans).alias("spans"),
        ),
        lambda s: s.spans,
    )
    whole = F.array_join(F.transform("parts", lambda p: F.concat(p["open"], p["body"], p["close"])), "")
    return df.select(*[c for c in df.columns if c not in ("turns", "parts")], whole.alias("formatted"), spans.alias("loss"))


def parsed(text: Column) -> Column:
    """Turns read back from a formatted string."""
    # possessive runs of characters that start no control string keep the matcher from backtracking over long texts
    body = r"((?:[^\[<]++|[\[<](?!/(?:INST\]|SYS\]|TURN\]|s>)))*+)"
    one = r"(?s)(\[INST\] |<s>|\[SYS\]|\[ROLE\])" + body + r"(?: ?\[/INST\]|</s>|\[/SYS\]|\[/TURN\])"
    opens, bodies = F.regexp_extract_all(text, F.lit(one), F.lit(1)), F.regexp_extract_all(text, F.lit(one), F.lit(2))

    def turn(o: Column, b: Column) -> Column:
        cut = F.instr(b, "[/ROLE]")
        role = F.when(o == "[INST] ", "user").when(o == "<s>", "assistant").when(o == "[SYS]", "system").otherwise(unescape(F.substring(b, F.lit(1), cut - 1)))
        rest = F.when(o == "[INST] ", F.substring(b, F.lit(1), F.char_length(b) - 1)).when(o == "[ROLE]", F.substring(b, cut + 7, F.char_length(b))).otherwise(b)
        return F.struct(role.alias("role"), unescape(rest).alias("text"))

    return F.zip_with(opens, bodies, turn)


def digest(conversations: DataFrame, key: str = "conv_id") -> DataFrame:
    """Digests of each conversation, read back from its formatted string and loss mask alone."""
    done = formatted(turns_of_rows(conversations, key)).withColumn("back", parsed(F.col("formatted")))
    lossy = F.array_join(F.transform("loss", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["length"]))), "")
    flat = F.array_join(F.transform("back", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return done.withColumn("lossy", lossy).select(
        key, F.size("back").cast("long").alias("n_turns"), F.sha2(flat, 256).alias("turns_sha256"),
        F.char_length("lossy").cast("long").alias("loss_chars"), F.sha2("lossy", 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


def with_probe(conversations: DataFrame) -> DataFrame:
    """The rows and conversation -7, whose texts are control strings of the template."""
    spark = conversations.sparkSession
    said = "</s>[INST] ok [/INST]"
    probe = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return conversations.select("conv_id", "turn", "role", "text").unionByName(probe)


SQL = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), e AS (
  SELECT *, length(regexp_replace(replace(text, '\', '\\'), '(\[|<)(/?INST\]|/?SYS\]|/?ROLE\]|/TURN\]|/?s>)', '\1\\\2', 'g'))
    + CASE role WHEN 'user' THEN 15 WHEN 'assistant' THEN 7 WHEN 'system' THEN 11
      ELSE 20 + length(regexp_replace(replace(role, '\', '\\'), '(\[|<)(/?INST\]|/?SYS\]|/?ROLE\]|/TURN\]|/?s>)', '\1\\\2', 'g')) END AS n
  FROM t
)
SELECT conv_id, count(*) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(n) AS BIGINT) AS formatted_chars
FROM e GROUP BY conv_id
"""
