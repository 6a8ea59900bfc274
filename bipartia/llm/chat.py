"""Chat formatting: layouts are recognised by the fingerprint of their field paths and mapped to canonical turns.

DataFrame functions only. A fingerprint hashes the sorted nested field paths of a record (``messages[].role`` and so
on), so two records of one layout agree whatever their values and types. Each known fingerprint selects a declared
mapping to canonical turns ``array<struct<role, text>>``.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

TURNS = "array<struct<role: string, text: string>>"

# The marks of a formatted conversation, and strings that common chat templates give a meaning.
OPEN, SEP, CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"
CONTROLS = ("<|im_start|>", "<|im_end|>", "<|endoftext|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|system|>", "<|user|>", "<|assistant|>")
#: Starts an escape; the next character names what stands there.
ESCAPE = "␛"
LITERAL, NEWLINE = "0", "n"


# --- fingerprints -----------------------------------------------------------------------------------------------------


def schema_paths(kind: T.DataType, at: str = "") -> list[str]:
    """Nested field paths of a type; ``[]`` marks an array's elements."""
    if isinstance(kind, T.StructType):
        return sorted(p for f in kind.fields for p in schema_paths(f.dataType, f"{at}.{f.name}" if at else f.name))
    if isinstance(kind, T.ArrayType):
        return schema_paths(kind.elementType, at + "[]")
    return [at]


def fingerprint(paths: list[str]) -> str:
    return hashlib.md5("\n".join(sorted(set(paths))).encode()).hexdigest()


@dataclass(frozen=True)
class Layout:
    """A declared mapping: the record's type, and SQL that makes canonical turns of a record ``r`` of that type."""

    name: str
    schema: str
    turns: str

    @property
    def fingerprint(self) -> str:
        return fingerprint(schema_paths(T._parse_datatype_string(self.schema)))


# Field names of common conversation layouts.
LAYOUTS = (
    Layout("turn row", "struct<conv_id: bigint, turn: bigint, role: string, text: string>", "array(named_struct('role', r.role, 'text', r.text))"),
    Layout("messages", "struct<messages: array<struct<role: string, content: string>>>", "transform(r.messages, m -> named_struct('role', m.role, 'text', m.content))"),
    Layout("conversations", "struct<conversations: array<struct<from: string, value: string>>>", "transform(r.conversations, m -> named_struct('role', case m.`from` when 'human' then 'user' when 'gpt' then 'assistant' else m.`from` end, 'text', m.value))"),
    Layout("prompt and response", "struct<prompt: string, response: string>", "array(named_struct('role', 'user', 'text', r.prompt), named_struct('role', 'assistant', 'text', r.response))"),
    Layout("prompt and completion", "struct<prompt: string, completion: string>", "array(named_struct('role', 'user', 'text', r.prompt), named_struct('role', 'assistant', 'text', r.completion))"),
    Layout("instruction", "struct<instruction: string, output: string>", "array(named_struct('role', 'user', 'text', r.instruction), named_struct('role', 'assistant', 'text', r.output))"),
    Layout("instruction with input", "struct<instruction: string, input: string, output: string>", "array(named_struct('role', 'user', 'text', r.instruction || case when coalesce(r.input, '') = '' then '' else '\\n\\n' || r.input end), named_struct('role', 'assistant', 'text', r.output))"),
    Layout("system and messages", "struct<system: string, messages: array<struct<role: string, content: string>>>", "concat(array(named_struct('role', 'system', 'text', r.system)), transform(r.messages, m -> named_struct('role', m.role, 'text', m.content)))"),
)


def layout_of(schema: T.StructType, layouts: tuple[Layout, ...] = LAYOUTS, columns: tuple[str, ...] | None = None) -> Layout:
    """The layout of a typed table, by the fingerprint of its columns (or of those named)."""
    own = T.StructType([f for f in schema.fields if columns is None or f.name in columns])
    print_ = fingerprint(schema_paths(own))
    for x in layouts:
        if x.fingerprint == print_:
            return x
    raise ValueError(f"no layout has the field paths {schema_paths(own)}")


def with_json_fingerprint(records: DataFrame, column: str) -> DataFrame:
    """Adds ``fingerprint``: that of each JSON record's own nested field paths; null if it isn't an object.

    ``schema_of_variant`` spells the nested fields of one value. Its tokens are folded over with a stack of the paths
    of open fields; types are dropped.
    """
    spelled = F.schema_of_variant(F.try_parse_json(F.col(column)))
    token = F.regexp_extract_all(F.col("__spelled"), F.lit(r"(`(?:[^`]|``)+`|[A-Za-z0-9_]+): |OBJECT<|ARRAY<|>|[A-Z]+(?:\([0-9, ]+\))?"), F.lit(0))
    start = "named_struct('open', cast(array() as array<string>), 'name', '', 'found', cast(array() as array<string>))"
    top = "coalesce(get(s.open, size(s.open) - 1), '')"
    path = f"({top} || case when {top} = '' or s.name = '' then '' else '.' end || s.name)"
    step = f"""
      case when t like '%: ' then named_struct('open', s.open, 'name', trim(both '`' from substring(t, 1, length(t) - 2)), 'found', s.found)
           when t = 'OBJECT<' then named_struct('open', array_append(s.open, {path}), 'name', '', 'found', s.found)
           when t = 'ARRAY<' then named_struct('open', array_append(s.open, {path} || '[]'), 'name', '', 'found', s.found)
           when t = '>' then named_struct('open', slice(s.open, 1, size(s.open) - 1), 'name', '', 'found', s.found)
           else named_struct('open', s.open, 'name', '', 'found', array_append(s.found, {path})) end"""
    folded = F.expr(f"aggregate(__tokens, {start}, (s, t) -> {step}, s -> md5(cast(array_join(array_sort(array_distinct(s.found)), '\\n') as binary)))")
    rows = records.withColumn("__spelled", spelled).withColumn("__tokens", F.when(F.col("__spelled").startswith("OBJECT<"), token))
    return rows.withColumn("fingerprint", folded).drop("__spelled", "__tokens")


def canonical_json(records: DataFrame, column: str = "record", layouts: tuple[Layout, ...] = LAYOUTS) -> DataFrame:
    """Adds ``fingerprint``, ``layout`` and ``turns`` to JSON records of any layouts.

    Records with an unknown fingerprint, broken JSON and nulls get null turns and a null layout; they stay.
    """
    rows = with_json_fingerprint(records, column)
    name, turns = F.lit(None).cast("string"), F.lit(None).cast(TURNS)
    for x in layouts:
        hit = F.col("fingerprint") == x.fingerprint
        name = F.when(hit, F.lit(x.name)).otherwise(name)
        made = F.expr(f"transform(array(from_json(`{column}`, '{x.schema}')), r -> {x.turns})[0]").cast(TURNS)
        turns = F.when(hit, made).otherwise(turns)
    return rows.withColumns({"layout": name, "turns": turns})


# --- the template -----------------------------------------------------------------------------------------------------


def escaped(text: Column, newlines: bool = False) -> Column:
    """``text`` (null: empty) without control strings; :func:`unescaped` gives it back."""
    out = F.replace(F.coalesce(text, F.lit("")), F.lit(ESCAPE), F.lit(ESCAPE + LITERAL))
    for k, c in enumerate(CONTROLS):
        out = F.replace(out, F.lit(c), F.lit(ESCAPE + chr(ord("A") + k)))
    return F.replace(out, F.lit("\n"), F.lit(ESCAPE + NEWLINE)) if newlines else out


def unescaped(text: Column) -> Column:
    out = F.replace(text, F.lit(ESCAPE + NEWLINE), F.lit("\n"))
    for k, c in enumerate(CONTROLS):
        out = F.replace(out, F.lit(ESCAPE + chr(ord("A") + k)), F.lit(c))
    return F.replace(out, F.lit(ESCAPE + LITERAL), F.lit(ESCAPE))


def formatted(turns: DataFrame, *, id_col: str = "conv_id", turn_col: str = "turn") -> DataFrame:
    """``id, formatted, loss_spans`` from a row per turn with ``turns`` (canonical) in it.

    Turns stand in order of ``turn_col``, nulls first; equal numbers stand in order of role and text. Each is a block:
    a mark, the role, a line feed, the text, a mark. ``loss_spans`` names, for each assistant turn, its block and the
    start and length of its text there, in code points; text under the mask is what a model learns to say. A null
    role is written as an empty one. A conversation is one row, so its turns meet in one task.
    """
    one = turns.select(id_col, turn_col, F.posexplode("turns").alias("__sub", "__t"))
    role, text = F.coalesce(F.col("__t.role"), F.lit("")), escaped(F.col("__t.text"))
    one = one.select(id_col, turn_col, "__sub", F.concat(F.lit(OPEN), escaped(role, newlines=True), F.lit(SEP)).alias("head"), text.alias("text"), (role == "assistant").alias("loss"))
    block = F.struct(turn_col, "__sub", "head", "text", "loss")
    grouped = one.groupBy(id_col).agg(F.array_sort(F.collect_list(block)).alias("b"))
    body = F.array_join(F.transform("b", lambda x: F.concat(x["head"], x["text"], F.lit(CLOSE))), "")
    spans = F.filter(F.transform("b", lambda x, k: F.when(x["loss"], F.struct(k.cast("long").alias("block"), F.length(x["head"]).cast("long").alias("start"), F.length(x["text"]).cast("long").alias("length")))), lambda x: x.isNotNull())
    return grouped.select(id_col, body.alias("formatted"), spans.alias("loss_spans"))


def read_back(out: DataFrame, *, id_col: str = "conv_id") -> DataFrame:
    """``id, turns, loss_text, formatted_chars`` from formatted conversations and their masks alone."""
    parts = F.split("formatted", r"<\|im_end\|>\n")
    rows = out.select(id_col, "loss_spans", F.length("formatted").cast("long").alias("formatted_chars"), F.slice(parts, 1, F.size(parts) - 1).alias("__b"))
    said = F.transform("__b", lambda x: F.struct(
        unescaped(F.regexp_extract(x, r"^<\|im_start\|>([^\n]*)\n", 1)).alias("role"),
        unescaped(F.regexp_replace(x, r"^<\|im_start\|>[^\n]*\n", "")).alias("text"),
    ))
    loss = F.transform("loss_spans", lambda s: unescaped(F.substring(F.get("__b", s["block"].cast("int")), (s["start"] + 1).cast("int"), s["length"].cast("int"))))
    return rows.select(id_col, said.alias("turns"), F.array_join(loss, "").alias("loss_text"), "formatted_chars")


def chat_digest(conversations: DataFrame) -> DataFrame:
    """``conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars``, read back from the output.

    Extra columns are ignored, whatever their names; the layout is found by the fingerprint of the four that matter.
    Rows with a null id are one conversation. Repeated rows are repeated turns. An empty table gives an empty result.
    """
    used = ("conv_id", "turn", "role", "text")
    layout = layout_of(conversations.schema, columns=used)
    rows = conversations.select(*used)
    rows = rows.select("conv_id", "turn", F.expr(f"transform(array(struct(*)), r -> {layout.turns})[0]").alias("turns"))
    back = read_back(formatted(rows))
    each = F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(each, "").cast("binary"), 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss_text").cast("binary"), 256).alias("loss_sha256"),
        "formatted_chars",
    )


ORACLE = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (
  SELECT *, length(text) + length(text) - length(replace(text, '␛', ''))
    + (SELECT -coalesce(sum(((length(text) - length(replace(text, k, ''))) / length(k)) * (length(k) - 2)), 0)
       FROM (VALUES ('<|im_start|>'), ('<|im_end|>'), ('<|endoftext|>'), ('<s>'), ('</s>'), ('[INST]'), ('[/INST]'), ('<<SYS>>'), ('<</SYS>>'), ('<|system|>'), ('<|user|>'), ('<|assistant|>')) v(k)) AS chars
  FROM c),
g AS (
  SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS turns,
         coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '') AS loss,
         CAST(sum(12 + length(role) + 1 + chars + 11) AS BIGINT) AS formatted_chars
  FROM e GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(turns) AS turns_sha256, length(loss) AS loss_chars, sha256(loss) AS loss_sha256, formatted_chars
FROM g
"""
