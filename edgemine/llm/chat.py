"""Chat formatting by schema fingerprints, with DataFrame functions only.

The paths of a record's fields, hashed, select a declarative mapping to canonical turns (conversation, place, role,
text). Turns are rendered with control strings that no escaped text can contain, together with the spans of the
rendered text that a loss may count; both can be read back.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bound

TURN, END = "<|turn|>", "<|end|>\n"
#: What stands for characters that control strings need; the ampersand first, and last on the way back.
ESCAPES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&lsqb;"))


@dataclass(frozen=True)
class Mapping:
    """paths: the fields a layout has. turns: path of a list of turns, whose role and text lie at role and text; else
    each (role, path) of fields is a turn of its own, in that order, where it has a text. renamed: roles to others.
    """

    name: str
    paths: tuple[str, ...]
    turns: str | None = None
    role: str = "role"
    text: str = "content"
    fields: tuple[tuple[str, str], ...] = ()
    renamed: tuple[tuple[str, str], ...] = ()

    @property
    def fingerprint(self) -> str:
        return fingerprint(self.paths)


def fingerprint(paths) -> str:
    return hashlib.sha256("\n".join(sorted(paths)).encode()).hexdigest()


ROWS = Mapping("turn_rows", ("conv_id", "role", "text", "turn"))
#: Layouts of single records known from the start; json_turns() takes any others beside them.
LAYOUTS = (
    Mapping("messages", ("messages", "messages[].content", "messages[].role"), turns="messages"),
    Mapping("conversations", ("conversations", "conversations[].from", "conversations[].value"), turns="conversations", role="from", text="value", renamed=(("human", "user"), ("gpt", "assistant"))),
    Mapping("instruction_input", ("input", "instruction", "output"), fields=(("user", "instruction"), ("user", "input"), ("assistant", "output"))),
    Mapping("instruction", ("instruction", "output"), fields=(("user", "instruction"), ("assistant", "output"))),
    Mapping("prompt_response", ("prompt", "response"), fields=(("user", "prompt"), ("assistant", "response"))),
    Mapping("prompt_completion", ("completion", "prompt"), fields=(("user", "prompt"), ("assistant", "completion"))),
    Mapping("question_answer", ("answer", "question"), fields=(("user", "question"), ("assistant", "answer"))),
)


def field_paths(schema: T.StructType, above: str = "") -> list[str]:
    found = []
    for field in schema.fields:
        path, kind = above + field.name, field.dataType
        found.append(path)
        while isinstance(kind, T.ArrayType):
            path, kind = path + "[]", kind.elementType
        if isinstance(kind, T.StructType):
            found += field_paths(kind, path + ".")
    return found


def select_layout(schema: T.StructType, layouts=(ROWS, *LAYOUTS)) -> Mapping:
    """The layout whose fields, among the schema's, have its fingerprint; with several, the one with most fields.

    Fields that no layout names are passed over. Raises ValueError when none fits.
    """
    there = set(field_paths(schema))
    fits = [x for x in layouts if fingerprint(there & set(x.paths)) == x.fingerprint]
    if not fits:
        raise ValueError(f"no layout for the fields {sorted(there)}")
    return max(fits, key=lambda x: len(x.paths))


def _string(value: Column, path: str) -> Column:
    return F.try_variant_get(value, "$" + "".join(f"['{part}']" for part in path.split(".")), "string")


def _record_paths(value: Column) -> Column:
    """Sorted paths of a variant's fields: of its own, and of the fields of all elements of its lists of objects."""
    shape = F.schema_of_variant(value)
    own = F.json_object_keys(F.to_json(value))
    kinds = F.try_variant_get(value, "$", "map<string, variant>")
    inner = F.flatten(
        F.transform(
            F.map_entries(F.map_filter(kinds, lambda k, v: F.startswith(F.schema_of_variant(v), F.lit("ARRAY<OBJECT")))),
            lambda e: F.flatten(
                F.transform(
                    F.try_variant_get(e["value"], "$", "array<variant>"),
                    lambda m: F.transform(F.coalesce(F.json_object_keys(F.to_json(m)), F.array().cast("array<string>")), lambda k: F.concat(e["key"], F.lit("[]."), k)),
                )
            ),
        )
    )
    return F.when(F.startswith(shape, F.lit("OBJECT")), F.array_sort(F.array_distinct(F.concat(F.coalesce(own, F.array().cast("array<string>")), F.coalesce(inner, F.array().cast("array<string>"))))))


def json_turns(df: DataFrame, record: str, key: str, layouts=LAYOUTS) -> DataFrame:
    """Turns of JSON records, one record a row and each by the layout its own field paths select: conv_id, turn, role,
    text, layout. Fields that no layout names are passed over; of several layouts that fit, the one with most fields counts. A record that no layout fits, that is null or isn't JSON gives one row with null turn, role, text and
    layout, so that it can be counted. Records may differ from row to row.
    """
    parsed = df.select(df[key].alias("conv_id"), F.try_parse_json(df[record]).alias("value"))
    printed = parsed.withColumn("there", _record_paths(F.col("value")))
    turn = "struct<role: string, text: string>"
    chosen, name = F.lit(None).cast(f"array<{turn}>"), F.lit(None).cast("string")
    for x in sorted(reversed(layouts), key=lambda x: len(x.paths)):  # the last that fits counts
        named = F.array_intersect("there", F.array(*[F.lit(path) for path in sorted(x.paths)]))
        fits = F.sha2(F.array_join(F.array_sort(named), "\n"), 256) == x.fingerprint
        if x.turns:
            listed = F.try_variant_get(F.col("value"), f"$['{x.turns}']", "array<variant>")
            made = F.transform(listed, _message(x))
        else:
            made = F.filter(F.array(*[F.struct(F.lit(role).alias("role"), _string(F.col("value"), path).alias("text")) for role, path in x.fields]), lambda m: F.coalesce(m["text"], F.lit("")) != "")
        chosen, name = F.when(fits, made.cast(f"array<{turn}>")).otherwise(chosen), F.when(fits, F.lit(x.name)).otherwise(name)
    laid = printed.select("conv_id", name.alias("layout"), chosen.alias("turns"))
    return laid.select("conv_id", "layout", F.posexplode_outer("turns").alias("turn", "t")).select("conv_id", F.col("turn").cast("long").alias("turn"), "t.role", "t.text", "layout")


def _message(layout: Mapping):
    return lambda m: F.struct(_renamed(_string(m, layout.role), layout).alias("role"), _string(m, layout.text).alias("text"))


def _renamed(role: Column, layout: Mapping) -> Column:
    for old, new in layout.renamed:
        role = F.when(role == old, new).otherwise(role)
    return role


def table_turns(df: DataFrame, key: str = "conv_id", layouts=(ROWS, *LAYOUTS)) -> DataFrame:
    """Turns of a typed table, by the layout that its schema selects: conv_id, turn, role, text."""
    layout = select_layout(df.schema, layouts)
    if layout == ROWS:
        return df.select(df["conv_id"], df["turn"].cast("long").alias("turn"), df["role"], df["text"])
    return json_turns(df.select(df[key].alias("conv_id"), F.to_json(F.struct(*[df[x.split("[")[0].split(".")[0]] for x in layout.paths if "[" not in x]), {"ignoreNullFields": "false"}).alias("record")), "record", "conv_id", (layout,)).drop("layout")


def escaped(text: Column) -> Column:
    for plain, written in ESCAPES:
        text = F.replace(text, F.lit(plain), F.lit(written))
    return text


def unescaped(text: Column) -> Column:
    for plain, written in reversed(ESCAPES):
        text = F.replace(text, F.lit(written), F.lit(plain))
    return text


def escaped_role(role: Column) -> Column:
    return F.replace(escaped(role), F.lit("\n"), F.lit("&nl;"))


def unescaped_role(role: Column) -> Column:
    return unescaped(F.replace(role, F.lit("&nl;"), F.lit("\n")))


def render(turns: DataFrame, learned: str = "assistant") -> DataFrame:
    """conv_id, n_turns, formatted, loss: one row a conversation, its turns in the order of turn, role and text.

    loss lists the spans (start, stop; code points from 0) of formatted that hold texts of the role `learned`. A null
    role or text is empty; rows of the same turn all stay. Turns of a null conv_id are one conversation of that id. A
    conversation has to fit in one row; conversations share no task beyond the hash of their id.
    """
    said = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    written = said.withColumns(
        {
            "head": F.concat(F.lit(TURN), escaped_role(F.col("role")), F.lit("\n")),
            "body": escaped(F.col("text")),
            "place": F.row_number().over(order),
        }
    )
    length = (F.length("head") + F.length("body") + F.lit(len(END))).cast("long")
    placed = written.withColumn("end", F.sum(length).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    span = F.struct((F.col("end") - len(END) - F.length("body")).alias("start"), (F.col("end") - len(END)).alias("stop"))
    piece = F.struct("place", F.concat("head", "body", F.lit(END)).alias("piece"), F.when(F.col("role") == learned, span).alias("span"))
    whole = placed.groupBy("conv_id").agg(F.array_sort(F.collect_list(piece)).alias("pieces"))
    return whole.select(
        "conv_id",
        F.size("pieces").cast("long").alias("n_turns"),
        F.array_join(F.transform("pieces", lambda p: p["piece"]), "").alias("formatted"),
        F.filter(F.transform("pieces", lambda p: p["span"]), lambda s: s.isNotNull()).alias("loss"),
    )


def read_back(formatted: Column) -> Column:
    """The turns (role, text) of a rendered conversation."""

    def turn(part: Column) -> Column:
        role = F.substring_index(part, "\n", 1)
        body = F.substr(part, F.length(role) + F.lit(2), F.length(part) - F.length(role) - F.lit(1 + len(END)))
        return F.struct(unescaped_role(role).alias("role"), unescaped(body).alias("text"))

    parts = F.split(formatted, TURN.replace("|", r"\|"))
    return F.transform(F.slice(parts, 2, F.size(parts)), turn)


def masked_text(formatted: Column, loss: Column) -> Column:
    """All text under the loss spans, unescaped, in order."""
    return bound(formatted, lambda whole: F.array_join(F.transform(loss, lambda s: unescaped(F.substr(whole, (s["start"] + 1).cast("int"), (s["stop"] - s["start"]).cast("int")))), ""))


def digest(rendered: DataFrame) -> DataFrame:
    """conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, all read from the rendered text."""
    turns = F.transform(read_back(F.col("formatted")), lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    masked = masked_text(F.col("formatted"), F.col("loss"))
    return rendered.select(
        "conv_id",
        F.size(read_back(F.col("formatted"))).cast("long").alias("n_turns"),
        F.sha2(F.array_join(turns, "").cast("binary"), 256).alias("turns_sha256"),
        F.length(masked).cast("long").alias("loss_chars"),
        F.sha2(masked.cast("binary"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
