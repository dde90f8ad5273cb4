"""Chat formatting: schema fingerprints choose the mapping to turns; a reversible template writes them.

Everything here is DataFrame expressions.

*Fingerprint.* The sorted nested field paths of a schema (arrays as ``[]``) are hashed. A registry maps
fingerprints to declarative mappings: the expression that gives the turns (role, text) of a row. It
holds for tables, whose schema is known, and for JSON lines, where each row has a schema of its own.

*Template.* A turn is ``<turn:ROLE>`` newline text newline ``</turn>`` newline. The control strings are
``<turn:`` and ``</turn>``; where a text has one, behind any number of backslashes, one more backslash
goes before it, and reading takes one away. So texts come back exactly, whatever they hold. Roles are
percent-encoded.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

OPEN, CLOSE = "<turn:", "</turn>"
CONTROL = r"(\\*)(<turn:|</turn>)"
TURNS = "array<struct<role:string,text:string>>"
#: Names that mean the same role.
ROLE_NAMES = {"human": "user", "prompter": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "chatgpt": "assistant"}
TRAINED = "assistant"


# ---------------------------------------------------------------- fingerprints and mappings


def field_paths(t: T.DataType, at: str = "") -> list[str]:
    """The paths of the leaves of a type, as ``a.b``, with ``[]`` for array elements."""
    if isinstance(t, T.StructType):
        return [p for f in t.fields for p in field_paths(f.dataType, f"{at}.{f.name.lower()}" if at else f.name.lower())]
    if isinstance(t, T.ArrayType):
        return field_paths(t.elementType, f"{at}[]")
    return [at]


def fingerprint(paths: list[str]) -> str:
    return hashlib.sha256("\n".join(sorted(set(paths))).encode()).hexdigest()


@dataclass(frozen=True)
class Mapping:
    """schema: DDL of the fields that matter; turns: from a column accessor to an array of turns."""

    name: str
    schema: str
    turns: Callable[[Callable[[str], Column]], Column]


def _turn(role: Column | str, text: Column) -> Column:
    r = F.lit(role) if isinstance(role, str) else role
    return F.struct(_role(r).alias("role"), F.coalesce(text.cast("string"), F.lit("")).alias("text"))


def _role(r: Column) -> Column:
    r = F.coalesce(r.cast("string"), F.lit(""))
    known = F.lower(F.trim(r))
    out = r
    for other, name in ROLE_NAMES.items():
        out = F.when(known == other, F.lit(name)).otherwise(out)
    return out


def _listed(field: str, role: str, text: str) -> Callable[[Callable[[str], Column]], Column]:
    return lambda col: F.transform(F.coalesce(col(field), F.array()), lambda m: _turn(m[role], m[text]))


def _fixed(*turns: tuple[str, tuple[str, ...]]) -> Callable[[Callable[[str], Column]], Column]:
    """Turns of given roles from fields joined by a blank line; empty system turns are left out."""

    def make(col: Callable[[str], Column]) -> Column:
        made = F.array(*(
            _turn(role, F.array_join(F.filter(F.array(*(F.coalesce(col(f).cast("string"), F.lit("")) for f in fields)), lambda x: x != ""), "\n\n"))
            for role, fields in turns
        ))
        return F.filter(made, lambda t: (t["role"] != "system") | (t["text"] != ""))

    return make


MAPPINGS = (
    Mapping("messages", "messages array<struct<role:string,content:string>>", _listed("messages", "role", "content")),
    Mapping("conversations", "conversations array<struct<from:string,value:string>>", _listed("conversations", "from", "value")),
    Mapping("dialog", "conversation array<struct<role:string,text:string>>", _listed("conversation", "role", "text")),
    Mapping("instruction", "instruction string, output string", _fixed(("user", ("instruction",)), ("assistant", ("output",)))),
    Mapping("instruction with input", "instruction string, input string, output string", _fixed(("user", ("instruction", "input")), ("assistant", ("output",)))),
    Mapping("prompt and completion", "prompt string, completion string", _fixed(("user", ("prompt",)), ("assistant", ("completion",)))),
    Mapping("prompt and response", "prompt string, response string", _fixed(("user", ("prompt",)), ("assistant", ("response",)))),
    Mapping("system prompt and response", "system string, prompt string, response string", _fixed(("system", ("system",)), ("user", ("prompt",)), ("assistant", ("response",)))),
    Mapping("question and answer", "question string, answer string", _fixed(("user", ("question",)), ("assistant", ("answer",)))),
)


def registry(mappings: tuple[Mapping, ...] = MAPPINGS) -> dict[str, Mapping]:
    return {fingerprint(field_paths(T.StructType.fromDDL(m.schema))): m for m in mappings}


def canonical_turns(df: DataFrame, keys: tuple[str, ...] = (), mappings: tuple[Mapping, ...] = MAPPINGS) -> DataFrame:
    """keys and turns (array of role, text) of a table whose other columns have a known layout.

    Null texts and roles become empty, null lists have no turn. An unknown fingerprint is an error
    that names the paths.
    """
    rest = T.StructType([f for f in df.schema.fields if f.name not in keys])
    paths = field_paths(rest)
    found = registry(mappings).get(fingerprint(paths))
    if found is None:
        raise ValueError(f"no mapping for the layout {sorted(paths)}")
    return df.select(*keys, found.turns(lambda name: df[name]).cast(TURNS).alias("turns"))


def canonical_turns_json(df: DataFrame, json_col: str, mappings: tuple[Mapping, ...] = MAPPINGS) -> DataFrame:
    """df with ``layout`` and ``turns`` for a column of JSON texts, each with a layout of its own.

    Every row's own field paths are hashed. Malformed or null JSON and unknown layouts give null
    layout and null turns; the rows stay.
    """
    # schema_of_variant writes OBJECT<a: ARRAY<OBJECT<b: STRING>>>; types of leaves do not matter
    shape = F.regexp_replace(F.schema_of_variant(F.try_parse_json(F.col(json_col))), r"\b(STRING|VOID|BIGINT|DOUBLE|BOOLEAN|DECIMAL\(\d+,\d+\)|VARIANT)", "_")
    mark = F.sha2(shape, 256)
    layout = turns = None
    for m in mappings:
        t = T.StructType.fromDDL(m.schema)
        hit = mark == hashlib.sha256(_variant_shape(t).encode()).hexdigest()
        row = F.from_json(F.col(json_col), t)
        made = m.turns(lambda name, row=row: row[name]).cast(TURNS)
        layout = F.when(hit, m.name) if layout is None else layout.when(hit, m.name)
        turns = F.when(hit, made) if turns is None else turns.when(hit, made)
    return df.withColumns({"layout": layout, "turns": turns})


def _variant_shape(t: T.DataType) -> str:
    if isinstance(t, T.StructType):
        return "OBJECT<" + ", ".join(f"{f.name}: {_variant_shape(f.dataType)}" for f in sorted(t.fields, key=lambda f: f.name)) + ">"
    if isinstance(t, T.ArrayType):
        return f"ARRAY<{_variant_shape(t.elementType)}>"
    return "_"


@dataclass(frozen=True)
class RowMapping:
    """A table with one row for each turn: names of its columns, in the order of ROW_FIELDS."""

    name: str
    columns: tuple[str, str, str, str]


ROW_FIELDS = ("conv_id", "turn", "role", "text")
ROW_MAPPINGS = (
    RowMapping("turn rows", ROW_FIELDS),
    RowMapping("message rows", ("conversation_id", "turn", "role", "content")),
    RowMapping("speaker rows", ("dialog_id", "position", "from", "value")),
)


def turn_rows(df: DataFrame, mappings: tuple[RowMapping, ...] = ROW_MAPPINGS) -> DataFrame:
    """conv_id, turn, role, text of a table of turns in a known layout; roles and texts as they are.

    Columns that no known layout has are left out before the fingerprint is taken.
    """
    known = {c for m in mappings for c in m.columns}
    paths = [f.name.lower() for f in df.schema.fields if f.name.lower() in known]
    marks = {fingerprint(list(m.columns)): m for m in mappings}
    found = marks.get(fingerprint(paths)) or next((m for m in mappings if set(m.columns) <= set(paths)), None)
    if found is None:
        raise ValueError(f"no mapping for the layout {sorted(f.name for f in df.schema.fields)}")
    return df.select(*(F.col(f"`{c}`").alias(f) for c, f in zip(found.columns, ROW_FIELDS, strict=True)))


# ---------------------------------------------------------------- template


def escape(text: Column) -> Column:
    return F.regexp_replace(text, CONTROL, r"\\$1$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"\\(\\*)(<turn:|</turn>)", "$1$2")


def _head(role: Column) -> Column:
    return F.concat(F.lit(OPEN), F.url_encode(role), F.lit(">\n"))


def format_turn_rows(rows: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans from rows (conv_id, turn, role, text).

    Turns stand by turn, then role and text; nulls come first, null roles and texts become empty.
    Rows with a null conv_id are one conversation. loss_spans are (start, length), in code points from
    0, of the texts of the assistant's turns. One shuffle; places come from a running sum, so a
    conversation of n turns costs time proportional to n log n. An empty table gives an empty table.
    """
    body = escape(F.coalesce(F.col("text"), F.lit("")))
    r = rows.select(F.col("conv_id").cast("long").alias("conv_id"), "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    r = r.withColumn("head", _head(F.col("role"))).withColumn("body", body)
    r = r.withColumn("piece", F.concat("head", "body", F.lit(f"\n{CLOSE}\n")))
    over = "PARTITION BY conv_id ORDER BY turn, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND"
    r = r.withColumns({
        "nth": F.expr(f"count(*) OVER ({over} CURRENT ROW)"),
        "before": F.expr(f"coalesce(sum(char_length(piece)) OVER ({over} 1 PRECEDING), 0L)"),
    })
    span = F.struct((F.col("before") + F.length("head")).alias("start"), F.length("body").cast("long").alias("length"))
    turn = F.struct("nth", "piece", F.when(F.col("role") == TRAINED, span).alias("span"))
    made = r.groupBy("conv_id").agg(F.array_sort(F.collect_list(turn)).alias("t"))
    return made.select(
        "conv_id",
        F.array_join(F.transform("t", lambda x: x["piece"]), "").alias("formatted"),
        F.filter(F.transform("t", lambda x: x["span"]), lambda s: s.isNotNull()).alias("loss_spans"),
    )


def read_turns(formatted: Column) -> Column:
    """The turns (role, text) that a formatted text was made from."""
    pieces = F.split(formatted, rf"(?<!\\){CLOSE}\n", -1)
    whole = F.filter(pieces, lambda p: p != "")

    def one(p: Column) -> Column:
        role = F.substring_index(F.substring(p, len(OPEN) + 1, 1 << 30), ">", 1)
        start = F.length(role) + len(OPEN) + 3
        return F.struct(F.url_decode(role).alias("role"), unescape(F.substring(p, start, F.length(p) - start)).alias("text"))

    return F.transform(whole, one)


def read_loss_texts(formatted: Column, spans: Column) -> Column:
    """The unescaped texts under the loss mask, in order."""
    return F.transform(spans, lambda s: unescape(F.substring(formatted, (s["start"] + 1).cast("int"), s["length"].cast("int"))))
