"""Chat formatting: layouts recognised by schema fingerprints, one template, a loss mask.

A record's layout is known by the hash of its nested field paths. Each known
fingerprint selects a declarative mapping from that layout to canonical turns
(role, text). The template marks turns with control strings; in texts and
roles, characters that could form one are escaped, so that reading back gives
the turns exactly. Assistant texts are under the loss mask, as spans of code
points in the formatted text.

Defined cases: null text and null role are empty; turns with one number are
ordered by role and text, null turn numbers first; repeated rows are repeated
turns; a record of unknown layout has no turns and keeps its fingerprint; an
empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fresh, load

OPEN, CLOSE = "<s>[INST] ", "</s>"
#: Escapes, in order; each character is replaced by & and a letter, & itself first.
ESCAPES = (("&", "&a"), ("<", "&l"), ("[", "&b"), ("\n", "&n"))

TURNS = "array<struct<role:string,text:string>>"


def field_paths(kind: T.DataType, at: str = "") -> list[str]:
    """Every nested field path with its leaf's kind; [] stands for array elements."""
    if isinstance(kind, T.StructType):
        return [p for f in kind.fields for p in field_paths(f.dataType, f"{at}.{f.name}" if at else f.name)]
    if isinstance(kind, T.ArrayType):
        return field_paths(kind.elementType, f"{at}[]")
    return [f"{at}:{'text' if isinstance(kind, T.StringType) else 'other'}"]


def fingerprint(schema: T.DataType) -> str:
    return hashlib.sha256("\n".join(sorted(field_paths(schema))).encode()).hexdigest()[:16]


@dataclass(frozen=True)
class Mapping:
    """A layout (as DDL) and SQL expressions, by source, that give its turns in order."""

    layout: str
    turns: str

    @property
    def fingerprint(self) -> str:
        return fingerprint(T.StructType.fromDDL(self.layout))


def _said(role: str, field: str) -> str:
    return f"named_struct('role', '{role}', 'text', {field})"


#: Known layouts of the payload.
MAPPINGS = (
    Mapping("messages ARRAY<STRUCT<role: STRING, content: STRING>>", "transform(messages, m -> named_struct('role', m.role, 'text', m.content))"),
    Mapping("conversations ARRAY<STRUCT<`from`: STRING, value: STRING>>", "transform(conversations, m -> named_struct('role', CASE m.`from` WHEN 'human' THEN 'user' WHEN 'gpt' THEN 'assistant' ELSE m.`from` END, 'text', m.value))"),
    Mapping("turns ARRAY<STRUCT<turn: BIGINT, role: STRING, text: STRING>>", "transform(sort_array(turns), m -> named_struct('role', m.role, 'text', m.text))"),
    Mapping("prompt STRING, completion STRING", f"array({_said('user', 'prompt')}, {_said('assistant', 'completion')})"),
    Mapping("prompt STRING, response STRING", f"array({_said('user', 'prompt')}, {_said('assistant', 'response')})"),
    Mapping("system STRING, prompt STRING, response STRING", f"array({_said('system', 'system')}, {_said('user', 'prompt')}, {_said('assistant', 'response')})"),
    Mapping("instruction STRING, output STRING", f"array({_said('user', 'instruction')}, {_said('assistant', 'output')})"),
    Mapping("instruction STRING, input STRING, output STRING", f"array({_said('user', "concat_ws('\\n', instruction, nullif(input, ''))")}, {_said('assistant', 'output')})"),
)


def canonical(df: DataFrame, payload: list[str], keep: list[str], mappings=MAPPINGS) -> DataFrame:
    """``keep`` columns, ``layout`` and ``turns``: the mapping is chosen by the fingerprint of the payload columns."""
    found = fingerprint(T.StructType([df.schema[c] for c in payload]))
    expr = next((m.turns for m in mappings if m.fingerprint == found), f"cast(array() AS {TURNS})")
    return df.select(*keep, F.lit(found).alias("layout"), F.expr(expr).cast(TURNS).alias("turns"))


def canonical_json(df: DataFrame, json_col: str, keep: list[str], mappings=MAPPINGS) -> DataFrame:
    """The same row by row, for JSON records of mixed layouts: the fingerprint hashes each record's own field paths.

    A record's shape is that of its parsed value; a null field of a known layout
    counts as text, and an empty array is one of any elements. Records are read
    once, with the fields of all layouts, and the fingerprint picks the mapping.
    """
    fields: dict[str, T.StructField] = {}
    for m in mappings:
        for f in T.StructType.fromDDL(m.layout).fields:
            if fields.setdefault(f.name, f).dataType != f.dataType:
                raise ValueError(f"two layouts have a field {f.name} of different kinds")
    shape = F.replace(F.schema_of_variant(F.try_parse_json(json_col)), F.lit("ARRAY<VOID>"), F.lit("ARRAY<>"))
    shape = F.regexp_replace(F.regexp_replace(shape, "VOID|STRING", "STRING"), r"\s+", "")
    mine = fresh(fields, *[f"__{i}" for i in range(len(keep))])
    (own,) = fresh([*fields, *mine], "__shape")
    d = df.select(*[F.col(c).alias(n) for c, n in zip(keep, mine, strict=True)], F.sha2(shape, 256).alias(own), F.from_json(json_col, T.StructType(list(fields.values()))).alias("r")).select(*mine, own, "r.*")
    layout, turns = F.substring(own, 1, 16), F.array().cast(TURNS)
    for m in mappings:
        whole = _variant_shape(T.StructType.fromDDL(m.layout))
        known = F.col(own).isin(*{hashlib.sha256(x.encode()).hexdigest() for x in (whole, re.sub("ARRAY<.*>(?=[,>])", "ARRAY<>", whole))})
        layout = F.when(known, m.fingerprint).otherwise(layout)
        turns = F.when(known, F.expr(m.turns).cast(TURNS)).otherwise(turns)
    return d.select(*[F.col(n).alias(c) for c, n in zip(keep, mine, strict=True)], layout.alias("layout"), turns.alias("turns"))


def _variant_shape(kind: T.DataType) -> str:
    if isinstance(kind, T.StructType):
        return "OBJECT<" + ",".join(f"{f.name}:{_variant_shape(f.dataType)}" for f in sorted(kind.fields, key=lambda f: f.name)) + ">"
    if isinstance(kind, T.ArrayType):
        return f"ARRAY<{_variant_shape(kind.elementType)}>"
    return "STRING" if isinstance(kind, T.StringType) else "BIGINT"


def escaped(text: Column) -> Column:
    out = F.coalesce(text, F.lit(""))
    for plain, code in ESCAPES:
        out = F.replace(out, F.lit(plain), F.lit(code))
    return out


def unescaped(text: Column) -> Column:
    for plain, code in reversed(ESCAPES):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def formatted(canon: DataFrame) -> DataFrame:
    """Adds ``formatted`` and ``loss`` (start and end of each assistant text, in code points)."""
    parts = F.transform("turns", lambda t: F.struct(F.concat(F.lit(OPEN), escaped(t["role"]), F.lit("\n")).alias("head"), escaped(t["text"]).alias("body"), (t["role"] == "assistant").alias("learn")))
    d = canon.withColumn("__parts", parts)
    whole = F.array_join(F.transform("__parts", lambda p: F.concat(p["head"], p["body"], F.lit(CLOSE))), "")
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))

    def step(a, p):
        start = a["at"] + F.length(p["head"])
        end = start + F.length(p["body"])
        more = F.when(p["learn"], F.array(F.struct(start.alias("start"), end.alias("end")))).otherwise(F.array().cast("array<struct<start:int,end:int>>"))
        return F.struct((end + len(CLOSE)).alias("at"), F.concat(a["spans"], more).alias("spans"))

    return d.select("*", whole.alias("formatted"), F.aggregate("__parts", zero, step, lambda a: a["spans"]).alias("loss")).drop("__parts")


def read_back(text: Column) -> Column:
    """The turns of a formatted text."""
    pieces = F.filter(F.split(text, CLOSE), lambda p: p != "")
    body = lambda p: F.substr(p, F.lit(len(OPEN) + 1))
    return F.transform(pieces, lambda p: F.struct(unescaped(F.substring_index(body(p), "\n", 1)).alias("role"), unescaped(F.substr(body(p), F.instr(body(p), "\n") + 1)).alias("text")))


def op9_chat_formatting(spark, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    control = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(control).alias("text"))
    turns = rows.unionByName(extra).withColumn("text", F.coalesce("text", F.lit("")))
    records = turns.groupBy("conv_id").agg(F.collect_list(F.struct("turn", "role", "text")).alias("turns"))
    d = formatted(canonical(records, ["turns"], ["conv_id"])).select("conv_id", "formatted", "loss")
    d = d.withColumn("__turns", read_back(F.col("formatted")))
    said = F.array_join(F.transform("__turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return _digest(d.withColumn("__said", said))


def _digest(d: DataFrame) -> DataFrame:
    learnt = F.array_join(F.transform("loss", lambda s: unescaped(F.substr(F.col("formatted"), s["start"] + 1, s["end"] - s["start"]))), "")
    d = d.withColumn("__learnt", learnt)
    return d.select(
        "conv_id",
        F.size("__turns").cast("long").alias("n_turns"),
        F.sha2("__said", 256).alias("turns_sha256"),
        F.length("__learnt").cast("long").alias("loss_chars"),
        F.sha2("__learnt", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


OP9_SQL = r"""
WITH c AS (
  SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (SELECT *, len(text) + len(regexp_replace(text, '[^&<\[\n]', '', 'g')) + len(coalesce(role, '')) + len(regexp_replace(coalesce(role, ''), '[^&<\[\n]', '', 'g')) + 15 AS chars FROM c),
g AS (
  SELECT conv_id, count(*) AS n_turns,
         string_agg(coalesce(role, '') || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text) AS said,
         coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role NULLS FIRST, text) FILTER (role = 'assistant'), '') AS learnt,
         sum(chars)::BIGINT AS formatted_chars
  FROM e GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(said) AS turns_sha256, len(learnt)::BIGINT AS loss_chars, sha256(learnt) AS loss_sha256, formatted_chars FROM g
"""
