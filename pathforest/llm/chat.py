"""Chat formatting: layouts found by a fingerprint of their field paths, one reversible template.

A layout's fingerprint is the SHA-256 of its sorted nested field paths (names and
kinds, not values). It selects a declarative mapping into canonical turns,
``(conversation, position, role, text)``; the template then writes the turns of a
conversation as one text. Everything is built-in column functions.

Template: ``<turn>`` role ``<turn:text>`` text ``</turn>`` newline, for each turn.
Each control string starts with ``<turn`` or ``</turn``. Inside roles and texts a
backslash is doubled first, then a backslash is put after the ``<`` of those two
prefixes; so no escaped text holds a control string, and as doubled backslashes
come in even runs, the steps undone in reverse order give the text back.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

OPEN, MIDDLE, CLOSE = "<turn>", "<turn:text>", "</turn>\n"


def field_paths(schema: T.DataType, prefix: str = "") -> list[str]:
    """Every leaf as ``a.b[].c:kind``, sorted; integer widths and nullability don't count."""
    if isinstance(schema, T.StructType):
        return sorted(p for f in schema.fields for p in field_paths(f.dataType, f"{prefix}.{f.name}" if prefix else f.name))
    if isinstance(schema, T.ArrayType):
        return field_paths(schema.elementType, f"{prefix}[]")
    if isinstance(schema, T.IntegralType):
        return [f"{prefix}:int"]
    return [f"{prefix}:{schema.simpleString()}"]


def fingerprint(schema: T.StructType, columns: set[str] | None = None) -> str:
    """Hash of the field paths, of ``columns`` only if given."""
    kept = T.StructType([f for f in schema.fields if columns is None or f.name in columns])
    return hashlib.sha256("\n".join(field_paths(kept)).encode()).hexdigest()


@dataclass(frozen=True)
class Layout:
    """A declarative mapping. ``turns`` is either ``rows`` (a row is a turn), ``list`` or ``fields``."""

    name: str
    ddl: str
    turns: str
    #: rows/list: role, text and position fields; fields: (role, field) pairs in turn order.
    fields: tuple
    list_field: str = ""
    #: Fields that a record may lack.
    optional: tuple[str, ...] = ()

    @property
    def schema(self) -> T.StructType:
        return T.StructType.fromDDL(self.ddl)


LAYOUTS = (
    Layout("turn_rows", "turn bigint, role string, text string", "rows", ("turn", "role", "text")),
    Layout("messages", "messages array<struct<role:string,content:string>>", "list", ("role", "content"), "messages"),
    Layout("from_value", "conversations array<struct<from:string,value:string>>", "list", ("from", "value"), "conversations"),
    Layout("prompt_completion", "prompt string, completion string", "fields", (("user", "prompt"), ("assistant", "completion"))),
    Layout("prompt_response", "prompt string, response string", "fields", (("user", "prompt"), ("assistant", "response"))),
    Layout("question_answer", "question string, answer string", "fields", (("user", "question"), ("assistant", "answer"))),
    Layout(
        "instruction",
        "instruction string, input string, output string",
        "fields",
        (("user", ("instruction", "input")), ("assistant", "output")),
        optional=("input",),
    ),
    Layout(
        "system_instruction",
        "system string, instruction string, input string, output string",
        "fields",
        (("system", "system"), ("user", ("instruction", "input")), ("assistant", "output")),
        optional=("input",),
    ),
)

#: Other names of the three roles.
ROLE_NAMES = {"human": "user", "gpt": "assistant", "bot": "assistant", "model": "assistant", "chatgpt": "assistant"}


class UnknownLayout(ValueError):
    """No registered mapping has this fingerprint."""


def select_layout(df: DataFrame, layouts: tuple[Layout, ...] = LAYOUTS) -> Layout:
    """The mapping whose fingerprint equals that of the same-named columns of ``df``; the widest wins."""
    for layout in sorted(layouts, key=lambda x: (-len(x.schema.fields), x.name)):
        here = set(layout.schema.fieldNames()) & set(df.columns)
        if set(layout.schema.fieldNames()) - set(layout.optional) <= here and fingerprint(df.schema, here) == fingerprint(layout.schema, here):
            return layout
    raise UnknownLayout(f"no mapping for the fields {field_paths(df.schema)}")


def _role(c: Column, rename: bool) -> Column:
    role = F.coalesce(c, F.lit(""))
    if not rename:
        return role
    names = F.create_map(*[F.lit(x) for kv in ROLE_NAMES.items() for x in kv])
    return F.coalesce(names[F.lower(role)], role)


def _turn(position: Column, role: Column, text: Column) -> Column:
    return F.struct(position.cast("long").alias("position"), role.alias("role"), F.coalesce(text, F.lit("")).alias("text"))


def canonical_turns(df: DataFrame, id_col: str = "conv_id", layout: Layout | None = None) -> DataFrame:
    """``id_col, turns array<struct<position, role, text>>``, one row per conversation.

    Null texts and roles become empty; turns of a conversation are ordered by
    position (null first), then role and text, so ties and repeated rows have a fixed
    order and all are kept. Null ids form one conversation of a turn-per-row layout.
    A conversation becomes one value, as its formatted text is one value too.
    """
    layout = layout or select_layout(df)
    if layout.turns == "rows":
        place, role, text = layout.fields
        turn = _turn(F.col(place), _role(F.col(role), False), F.col(text))
        return df.groupBy(F.col(id_col)).agg(F.sort_array(F.collect_list(turn)).alias("turns"))
    if layout.turns == "list":
        return df.select(F.col(id_col), _list_turns(layout, F.col(layout.list_field)).alias("turns"))
    return df.select(F.col(id_col), _field_turns(layout, lambda name: F.col(name) if name in df.columns else F.lit(None).cast("string")).alias("turns"))


def _list_turns(layout: Layout, listed: Column) -> Column:
    """Turns of a list of messages; null messages are passed over, a null list has no turns."""
    role, text = layout.fields
    kept = F.filter(F.coalesce(listed, F.array().cast(layout.schema[layout.list_field].dataType)), lambda m: m.isNotNull())
    return F.transform(kept, lambda m, i: _turn(i, _role(m[role], True), m[text]))


def _field_turns(layout: Layout, field_of) -> Column:
    """Turns of named fields; several fields of a turn are joined by an empty line, an empty system turn is left out."""

    def joined(field) -> Column:
        if isinstance(field, str):
            return field_of(field)
        parts = F.array(*[F.when(field_of(x) != "", field_of(x)) for x in field])
        return F.array_join(F.array_compact(parts), "\n\n")

    turns = [(role, joined(field), _turn(F.lit(i), F.lit(role), joined(field))) for i, (role, field) in enumerate(layout.fields)]
    return F.array_compact(F.array(*[F.when(text != "", turn) if role == "system" else turn for role, text, turn in turns]))


def _known_paths(layouts: tuple[Layout, ...]) -> list[tuple[str, str]]:
    """Top field and inner field (or none) of every path that a mapping reads."""
    return sorted({(f.name, inner) for x in layouts if x.turns != "rows" for f in x.schema.fields for inner in (f.dataType.elementType.fieldNames() if isinstance(f.dataType, T.ArrayType) else ("",))})


def _path_hash(paths: list[str]) -> str:
    return hashlib.sha256("\n".join(sorted(paths)).encode()).hexdigest()


def _path_text(top: str, inner: str) -> str:
    return f"{top}[].{inner}:string" if inner else f"{top}:string"


def json_fingerprint(record: Column, layouts: tuple[Layout, ...] = LAYOUTS) -> Column:
    """Hash of the nested field paths of one JSON record, with the kinds of their values, as far as a mapping reads them.

    Other fields don't count. A null is of any kind; an empty list, and null elements of a list, fit any inner
    fields. Null for text that is no JSON object.
    """
    parsed = F.try_parse_json(record)
    kind = lambda v: F.coalesce(F.schema_of_variant(v), F.lit("absent"))
    lists = {}

    def inner_kinds(top: str, inner: str) -> Column:
        listed = lists.setdefault(top, F.try_variant_get(parsed, f"$.{top}", "array<variant>"))
        full = F.filter(listed, lambda e: kind(e) != "VOID")
        kinds = F.array_distinct(F.transform(full, lambda e: F.when(kind(F.try_variant_get(e, f"$.{inner}", "variant")).isin("STRING", "VOID"), F.lit("string")).otherwise(F.lit("other"))))
        return F.when(F.size(kinds) == 0, F.lit("string")).otherwise(F.array_join(F.array_sort(kinds), "|"))

    found = []
    for top, inner in _known_paths(layouts):
        value = F.try_variant_get(parsed, f"$.{top}", "variant")
        own = kind(value)
        if inner:
            text = F.when(own.startswith("ARRAY"), F.concat(F.lit(f"{top}[].{inner}:"), inner_kinds(top, inner))).when(~own.isin("absent", "VOID", "STRING"), F.lit(f"{top}[].{inner}:other"))
        else:
            text = F.when(own.isin("STRING", "VOID"), F.lit(f"{top}:string")).when(own != "absent", F.lit(f"{top}:other"))
        found.append(text)
    paths = F.array_sort(F.array_compact(F.array(*found)))
    return F.when(kind(parsed).startswith("OBJECT"), F.sha2(F.array_join(paths, "\n"), 256))


def _fingerprints(layout: Layout) -> list[str]:
    """Those of records with all, some or none of the optional fields."""
    always = [_path_text(t, i) for t, i in _known_paths((layout,)) if t not in layout.optional]
    out = [always]
    for name in layout.optional:
        out += [[*paths, _path_text(name, "")] for paths in out]
    return [_path_hash(p) for p in out]


def turns_from_json(df: DataFrame, id_col: str, json_col: str, layouts: tuple[Layout, ...] = LAYOUTS) -> DataFrame:
    """Canonical turns of records whose layouts differ from row to row.

    Each row's fingerprint picks its mapping, and the turns are those that :func:`canonical_turns` gives for the
    same fields as columns. Fields that no mapping reads may be there, optional ones may be missing; a value
    of another kind than text, as an object for a message's content, makes a record unknown. An unknown,
    malformed or null record keeps its row with null turns and layout, so callers see it. Rows of
    turn-per-row layouts can't be completed from one record and count as unknown.
    """
    marked = df.select(F.col(id_col), F.col(json_col).alias("__json"), json_fingerprint(F.col(json_col), layouts).alias("fingerprint"))
    turns, name = F.when(F.lit(False), F.lit(None)), F.when(F.lit(False), F.lit(None))
    for layout in (x for x in layouts if x.turns != "rows"):
        record = F.from_json("__json", layout.schema)
        own = _list_turns(layout, record[layout.list_field]) if layout.turns == "list" else _field_turns(layout, lambda f, r=record: r[f])
        hit = F.col("fingerprint").isin(_fingerprints(layout))
        turns, name = turns.when(hit, own), name.when(hit, F.lit(layout.name))
    return marked.select(id_col, "fingerprint", name.alias("layout"), turns.alias("turns"))


def escape(c: Column) -> Column:
    doubled = F.replace(c, F.lit("\\"), F.lit("\\\\"))
    return F.replace(F.replace(doubled, F.lit("<turn"), F.lit("<\\turn")), F.lit("</turn"), F.lit("<\\/turn"))


def unescape(c: Column) -> Column:
    marks = F.replace(F.replace(c, F.lit("<\\/turn"), F.lit("</turn")), F.lit("<\\turn"), F.lit("<turn"))
    return F.replace(marks, F.lit("\\\\"), F.lit("\\"))


def format_turns(df: DataFrame, id_col: str = "conv_id", trained: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """``id_col, formatted, loss_spans array<struct<start, length>>`` (code points, from 0).

    A loss span covers exactly the escaped text of a turn whose role is in ``trained``.
    Null turns give a null text; no turns give an empty one.
    """
    pieces = F.transform(
        "turns",
        lambda t: F.struct(
            F.concat(F.lit(OPEN), escape(t["role"]), F.lit(MIDDLE)).alias("head"),
            escape(t["text"]).alias("body"),
            t["role"].isin(*trained).alias("trained"),
        ),
    )
    laid = df.select(F.col(id_col), pieces.alias("p"))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,length:bigint>>").alias("spans"))

    def place(state: Column, p: Column) -> Column:
        begin = state["at"] + F.length(p["head"])
        size = F.length(p["body"]).cast("long")
        span = F.array(F.struct(begin.alias("start"), size.alias("length")))
        return F.struct(
            (begin + size + F.lit(len(CLOSE))).alias("at"),
            F.when(p["trained"], F.concat(state["spans"], span)).otherwise(state["spans"]).alias("spans"),
        )

    text = F.array_join(F.transform("p", lambda p: F.concat(p["head"], p["body"], F.lit(CLOSE))), "")
    return laid.select(id_col, text.alias("formatted"), F.aggregate("p", start, place, lambda s: s["spans"]).alias("loss_spans"))


def read_back(df: DataFrame, id_col: str = "conv_id") -> DataFrame:
    """``id_col, formatted, turns array<struct<role, text>>, loss_text`` from formatted rows.

    Text between the last close mark and the end, or before an open mark, was not written by :func:`format_turns`:
    such rows have null turns and a null loss text, as have null texts.
    """
    parts = F.filter(F.split("formatted", CLOSE), lambda x: x != "")
    turns = F.transform(
        parts,
        lambda x: F.struct(
            unescape(F.substring_index(F.substr(x, F.lit(len(OPEN) + 1)), MIDDLE, 1)).alias("role"),
            unescape(F.substring_index(x, MIDDLE, -1)).alias("text"),
        ),
    )
    spans = F.transform("loss_spans", lambda s: unescape(F.substr("formatted", (s["start"] + 1).cast("int"), s["length"].cast("int"))))
    whole = (F.col("formatted") == "") | F.endswith("formatted", F.lit(CLOSE)) & F.forall(parts, lambda x: F.startswith(x, F.lit(OPEN)) & F.contains(x, F.lit(MIDDLE)))
    return df.select(id_col, "formatted", F.when(whole, turns).alias("turns"), F.when(whole, F.array_join(spans, "")).alias("loss_text"))
