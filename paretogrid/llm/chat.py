r"""Chat formatting by schema fingerprints, in built-in functions only.

Records in different layouts are brought to turns of (role, text).  A record's layout is
the set of its nested field paths: those of the schema for a table with typed columns,
those of each record for JSON text.  It picks the mapping from ``MAPPINGS``, which is data
(where the turns are, or which fields make which turns), by the hash of the mapping's
paths; all of them must be there, and any others are ignored.  Turns are then written in one
template:

    <|turn|>ROLE<|text|>TEXT<|end|>

Control strings inside roles and texts are escaped: a backslash is doubled, and one is
put after the first character of each control string of this and other common
templates.  No control string is left, and dropping one backslash of each pair or
before any character gives the text back.  The loss mask is a list of code-point spans of
the formatted string, one for each assistant text.

Defined results: a null text or role is empty; turns are ordered by turn number (null last), then
role and text; a conversation's repeated rows are turns of their own; a record in an unknown
layout has null turns and stays a row of its own, as does one without any turn; if several
layouts fit, the one of most paths counts, then the first; an empty table gives an empty
result.  A conversation is one string and must fit in one.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window, functions as F, types as T

#: Control strings that must not occur inside a text.
CONTROL = ("<|", "[INST]", "[/INST]", "<s>", "</s>", "<<SYS>>", "<</SYS>>")
TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>"
#: Levels of a JSON record that its fingerprint takes in; mappings reach no deeper.
DEPTH = 4
#: Assistant texts bear the loss.
LOSS_ROLE = "assistant"


def escaped(text: Column) -> Column:
    out = F.replace(F.coalesce(text, F.lit("")), F.lit("\\"), F.lit("\\\\"))
    for c in CONTROL:
        out = F.replace(out, F.lit(c), F.lit(c[0] + "\\" + c[1:]))
    return out


def unescaped(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


@dataclass(frozen=True)
class Mapping:
    """Turns of a layout: an array of messages, fields in order with their roles, or one turn.

    ``turns``: path of the array, with the role and text fields of its elements.
    ``fields``: (path, role) for each turn; empty and missing ones give no turn.
    Without either, a record is one turn of a longer conversation, its role is taken as it
    is, and ``number`` is the field (not a part of the layout) that orders the turns.
    """

    paths: tuple[str, ...]
    turns: str | None = None
    role: str | None = None
    text: str | None = None
    fields: tuple[tuple[str, str], ...] = ()
    number: str | None = None


#: Known layouts.
MAPPINGS = (
    Mapping(("messages", "messages.content", "messages.role"), "messages", "role", "content"),
    Mapping(("conversations", "conversations.from", "conversations.value"), "conversations", "from", "value"),
    Mapping(("conversation", "conversation.role", "conversation.text"), "conversation", "role", "text"),
    Mapping(("data", "data.messages", "data.messages.content", "data.messages.role"), "data.messages", "role", "content"),
    Mapping(("completion", "prompt"), fields=(("prompt", "user"), ("completion", "assistant"))),
    Mapping(("prompt", "response"), fields=(("prompt", "user"), ("response", "assistant"))),
    Mapping(("prompt", "response", "system"), fields=(("system", "system"), ("prompt", "user"), ("response", "assistant"))),
    Mapping(("answer", "question"), fields=(("question", "user"), ("answer", "assistant"))),
    Mapping(("input", "instruction", "output"), fields=(("instruction", "user"), ("input", "user"), ("output", "assistant"))),
    Mapping(("instruction", "output"), fields=(("instruction", "user"), ("output", "assistant"))),
    Mapping(("input", "instruction", "output", "system"), fields=(("system", "system"), ("instruction", "user"), ("input", "user"), ("output", "assistant"))),
    Mapping(("role", "text"), role="role", text="text", number="turn"),
)
#: Names that layouts use for the roles.
ROLES = {"human": "user", "user": "user", "gpt": "assistant", "assistant": "assistant", "bot": "assistant", "model": "assistant", "system": "system", "tool": "tool"}


def fingerprint(paths: Sequence[str]) -> str:
    """Hash of a layout, as ``layout_fingerprint`` computes it from a record."""
    import hashlib

    return hashlib.sha256("\n".join(sorted(set(paths))).encode()).hexdigest()


def _hashed(paths: Column) -> Column:
    return F.sha2(F.array_join(F.array_sort(F.array_distinct(paths)), "\n").cast("binary"), 256)


def layout_paths(record: Column, depth: int = DEPTH) -> Column:
    """A JSON object's field paths, ``depth`` levels deep, arrays looked through at all their elements."""
    none = F.expr("cast(map() as map<string,string>)")

    def inside(value: Column, prefix: Column | None, left: int) -> Column:
        fields = F.coalesce(F.when(F.substring(F.ltrim(value), 1, 1) == "{", F.from_json(value, "map<string,string>")), none)

        def paths(field: Column) -> Column:
            name = field["key"] if prefix is None else F.concat(prefix, F.lit("."), field["key"])
            if left == 1:
                return F.array(name)
            elements = F.coalesce(F.from_json(field["value"], "array<string>"), F.array(field["value"]))
            return F.concat(F.array(name), F.flatten(F.transform(elements, lambda e: inside(e, name, left - 1))))

        return F.flatten(F.transform(F.map_entries(fields), paths))

    return inside(F.coalesce(record, F.lit("")), None, depth)


def layout_fingerprint(record: Column) -> Column:
    """SHA-256 of all sorted field paths of a JSON object."""
    return _hashed(layout_paths(record))


def _specific(mappings: Sequence[Mapping]) -> list[Mapping]:
    return sorted(mappings, key=lambda m: -len(set(m.paths)))


def known_fingerprint(record: Column, mappings: Sequence[Mapping] = MAPPINGS) -> Column:
    """Fingerprint of the known layout within a JSON object's paths, or of all its paths if there is none."""

    def pick(paths: Column) -> Column:
        out = _hashed(paths)
        for m in reversed(_specific(mappings)):
            own = F.array_distinct(F.array(*[F.lit(x) for x in m.paths]))
            out = F.when(F.size(F.array_except(own, paths)) == 0, F.lit(fingerprint(m.paths))).otherwise(out)
        return out

    # The one-element array binds the paths, so that they are found once for a record.
    return F.get(F.transform(F.array(layout_paths(record)), pick), F.lit(0))


def _element(kind: T.DataType) -> T.DataType:
    while isinstance(kind, T.ArrayType):
        kind = kind.elementType
    return kind


def schema_paths(schema: T.StructType) -> list[str]:
    """Field paths of a table's columns, at any depth, arrays looked through."""
    out = []
    for f in schema.fields:
        kind = _element(f.dataType)
        out += [f.name, *[f"{f.name}.{x}" for x in (schema_paths(kind) if isinstance(kind, T.StructType) else ())]]
    return out


def _messages(schema: T.StructType, path: str) -> Column | None:
    """The array of messages at a path of a table, a single one as an array; None if it lies within an array itself."""
    kind: T.DataType = schema
    for name in path.split("."):
        if not isinstance(kind, T.StructType):
            return None
        kind = kind[name].dataType
    column = F.col(".".join(f"`{x}`" for x in path.split(".")))
    return column if isinstance(kind, T.ArrayType) else F.array(column)


def _canonical(m: Mapping):
    names = F.create_map(*[F.lit(x) for kv in ROLES.items() for x in kv])
    role, text = (lambda t: t[m.role].cast("string")), (lambda t: t[m.text].cast("string"))
    return lambda t: F.struct(F.coalesce(F.element_at(names, F.lower(role(t))), role(t), F.lit("")).alias("role"), F.coalesce(text(t), F.lit("")).alias("text"))


def _mapped(m: Mapping, messages: Column | None, value) -> Column:
    """Turns by one mapping, from the array of messages or the value of each field."""
    if m.turns:
        return F.transform(messages, _canonical(m))
    if m.fields:
        made = F.array(*[F.struct(F.lit(role).alias("role"), value(path).alias("text")) for path, role in m.fields])
        return F.filter(made, lambda t: F.length(t["text"]) > 0)
    return F.array(F.struct(F.coalesce(value(m.role), F.lit("")).alias("role"), F.coalesce(value(m.text), F.lit("")).alias("text")))


def canonical_turns(record: Column, print_: Column, mappings: Sequence[Mapping] = MAPPINGS) -> Column:
    """array<struct<role, text>> of a JSON record whose layout has the given fingerprint."""
    out = F.lit(None).cast("array<struct<role:string,text:string>>")
    for m in mappings:
        raw = F.from_json(F.get_json_object(record, f"$.{m.turns}"), f"array<struct<`{m.role}`:string,`{m.text}`:string>>") if m.turns else None
        out = F.when(print_ == fingerprint(m.paths), _mapped(m, raw, lambda path: F.get_json_object(record, f"$.{path}"))).otherwise(out)
    return out


def _exploded(rows: DataFrame, number: Column) -> DataFrame:
    """conv_id, layout, n_turns, turn, role, text; a row without turns stays, with null ones.  ``number`` overrides the place."""
    counted = rows.withColumns({"n_turns": F.when(F.col("turns").isNotNull(), F.size("turns")).cast("bigint"), "number": number})
    return counted.select("*", F.posexplode_outer("turns").alias("place", "t")).select(
        "conv_id", "layout", "n_turns", F.when(F.col("number").isNotNull(), F.col("number")["turn"]).otherwise(F.col("place").cast("bigint")).alias("turn"), "t.role", "t.text"
    )


def record_turns(records: DataFrame, record: str, conv_id: str, mappings: Sequence[Mapping] = MAPPINGS) -> DataFrame:
    """Turns of JSON records: conv_id, layout, n_turns, turn, role, text.

    A record in an unknown layout is one row with null n_turns; one without turns a row with 0.
    """
    printed = records.select(F.col(conv_id).alias("conv_id"), F.col(record).alias("record")).withColumn("layout", known_fingerprint(F.col("record"), mappings))
    number = F.lit(None).cast("struct<turn:bigint>")
    for m in mappings:
        if m.number:
            number = F.when(F.col("layout") == fingerprint(m.paths), F.struct(F.get_json_object("record", f"$.{m.number}").try_cast("bigint").alias("turn"))).otherwise(number)
    return _exploded(printed.withColumn("turns", canonical_turns(F.col("record"), F.col("layout"), mappings)), number)


def table_turns(table: DataFrame, conv_id: str, mappings: Sequence[Mapping] = MAPPINGS) -> DataFrame:
    """Turns of a table with typed columns, as of ``record_turns``; the schema's fingerprint picks the mapping.

    If the schema holds several known layouts, each row goes by the first one whose columns
    are not null in it, and by the last one if there is none.
    """
    paths = schema_paths(table.drop(conv_id).schema)
    fits = [m for m in _specific(mappings) if set(m.paths) <= set(paths) and (not m.turns or _messages(table.schema, m.turns) is not None)]
    kinds = {f.name: f.dataType for f in table.schema.fields}
    value = lambda path: F.col(f"`{path}`").cast("string")
    number = lambda m: (F.col(f"`{m.number}`") if m.number in kinds else F.lit(None)).try_cast("bigint")
    own = F.col(conv_id).alias("conv_id")
    if len(fits) == 1 and not fits[0].turns and not fits[0].fields:
        m = fits[0]
        return table.select(own, F.lit(fingerprint(m.paths)).alias("layout"), F.lit(1).cast("bigint").alias("n_turns"), number(m).alias("turn"), F.coalesce(value(m.role), F.lit("")).alias("role"), F.coalesce(value(m.text), F.lit("")).alias("text"))
    layout, turns = F.lit(fingerprint(paths)), F.lit(None).cast("array<struct<role:string,text:string>>")
    numbered = F.lit(None).cast("struct<turn:bigint>")
    for i, m in enumerate(reversed(fits)):
        here = F.lit(True)
        for name in {x.split(".")[0] for x in m.paths} if i else ():
            here &= F.col(f"`{name}`").isNotNull()
        messages = _messages(table.schema, m.turns) if m.turns else None
        layout = F.when(here, F.lit(fingerprint(m.paths))).otherwise(layout)
        turns = F.when(here, _mapped(m, messages, value)).otherwise(turns)
        numbered = F.when(here, F.struct(number(m).alias("turn")) if m.number else F.lit(None).cast("struct<turn:bigint>")).otherwise(numbered)
    return _exploded(table.select(own, layout.alias("layout"), turns.alias("turns"), numbered.alias("own_number")), F.col("own_number"))


def conversation_turns(table: DataFrame, conv_id: str = "conv_id", record: str = "record", mappings: Sequence[Mapping] = MAPPINGS) -> DataFrame:
    """Turns of a table in a known layout, or else of the JSON records in its column ``record`` if it has one."""
    typed = any(set(m.paths) <= set(schema_paths(table.drop(conv_id).schema)) for m in mappings)
    return record_turns(table, record, conv_id, mappings) if record in table.columns and not typed else table_turns(table, conv_id, mappings)


def turn_rows(records: DataFrame, record: str, conv_id: str) -> DataFrame:
    """(conv_id, turn, role, text) of the turns of JSON records; ``record_turns`` also has the records without any."""
    return record_turns(records, record, conv_id).where("n_turns > 0").select("conv_id", "turn", "role", "text")


def format_turns(turns: DataFrame, *, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row for each conversation: conv_id, formatted, loss_spans (start, end in code points).

    Places are running sums over a conversation's rows, so the work grows with its
    length and not with its square.
    """
    own = turns.select(
        F.col(conv_id).alias("conv_id"),
        F.col(turn).cast("bigint").alias("turn"),
        F.coalesce(F.col(role), F.lit("")).alias("role"),
        F.coalesce(F.col(text), F.lit("")).alias("text"),
    )
    written = own.select("*", F.concat(F.lit(TURN), escaped(F.col("role")), F.lit(TEXT)).alias("head"), escaped(F.col("text")).alias("body"))
    earlier = Window.partitionBy("conv_id").orderBy(F.asc_nulls_last("turn"), "role", "text").rowsBetween(Window.unboundedPreceding, -1)
    size = F.length("head") + F.length("body") + len(END)
    placed = written.withColumn("at", F.coalesce(F.sum(size).over(earlier), F.lit(0)).cast("bigint"))
    start = F.col("at") + F.length("head")
    pieces = placed.select(
        "conv_id",
        F.struct("at", F.concat("head", "body", F.lit(END)).alias("piece")).alias("p"),
        F.when(F.col("role") == LOSS_ROLE, F.struct(start.alias("start"), (start + F.length("body")).alias("end"))).alias("span"),
    )
    return pieces.groupBy("conv_id").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list("p")), lambda p: p["piece"]), "").alias("formatted"),
        F.array_sort(F.collect_list("span")).alias("loss_spans"),
    )


def parsed_turns(formatted: Column) -> Column:
    """array<struct<role, text>> read back from a formatted conversation."""
    pieces = F.split(formatted, r"<\|turn\|>")
    return F.transform(
        F.slice(pieces, F.lit(2), F.size(pieces)),
        lambda p: F.struct(
            unescaped(F.substring_index(p, TEXT, 1)).alias("role"),
            unescaped(F.substring_index(F.substring_index(p, TEXT, -1), END, 1)).alias("text"),
        ),
    )


def masked_text(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped.

    Spans are cut from the string's UTF-32 bytes, where a place is found at once; the
    one-element array binds those bytes, so that they are made once for a conversation.
    The decoder takes one leading byte-order mark away, so each cut gets one of its own
    and a text that begins with U+FEFF keeps it.
    """
    mark = F.unhex(F.lit("0000FEFF"))
    cut = lambda b: F.array_join(
        F.transform(spans, lambda s: unescaped(F.decode(F.concat(mark, F.substring(b, (s["start"] * 4 + 1).cast("int"), ((s["end"] - s["start"]) * 4).cast("int"))), "UTF-32"))), ""
    )
    return F.get(F.transform(F.array(F.encode(formatted, "UTF-32")), cut), F.lit(0))
