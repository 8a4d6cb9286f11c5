"""Chat formatting with typed content parts (native Spark only, no Python workers).

A visitor over each turn's parts flattens text, image, audio and document parts into
one body: text is escaped, every other part becomes an ordered placeholder whose
reference and expanded token count go into the conversation's ``attachments``. Turns
are then laid out in a marked template; ``segments`` carries the loss mask.

Escaping is reversible: a backslash is doubled, then ``<|`` becomes ``<\\|`` (and in
roles a newline becomes ``<\\n>``), so a control string in a text can't be taken for
one of the template. Neighbouring text parts are escaped as one text: where one ends in
``<`` and the next begins with ``|``, the backslash goes between them. Runs of backslashes of odd length occur only where escaping put
them, which is why undoing the two steps in reverse order is exact.

Edge cases: null text or null part list = empty body; null role = empty role; null
turn sorts first; tied turns are ordered by role, then body; repeated rows are kept as
repeated turns; rows with null conv_id form one conversation; an empty table gives no
rows; extra columns are ignored. A part of unknown type, or an attachment without
``units``, counts 0 tokens. One conversation is one output value, so its size is bound
by what a single string may hold (2 GB).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"
#: Tokens that one unit (image tile, audio frame, document page) expands to.
TOKENS_PER_UNIT = {"image": 256, "audio": 50, "document": 512}
PART_TYPE = "array<struct<type:string,text:string,ref:string,units:int>>"


def escape_text(c: Column) -> Column:
    c = F.replace(F.coalesce(c, F.lit("")), F.lit("\\"), F.lit("\\\\"))
    return F.replace(c, F.lit("<|"), F.lit("<\\|"))


def unescape_text(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def escape_role(c: Column) -> Column:
    return F.replace(escape_text(c), F.lit("\n"), F.lit("<\\n>"))


def unescape_role(c: Column) -> Column:
    return unescape_text(F.replace(c, F.lit("<\\n>"), F.lit("\n")))


def text_part(c: Column) -> Column:
    """A part list that holds one text part."""
    return F.array(F.struct(F.lit("text").alias("type"), c.alias("text"), F.lit(None).cast("string").alias("ref"), F.lit(None).cast("int").alias("units")))


def _said(part: Column) -> Column:
    """Whether a part has anything to show: text parts without text have not."""
    return ~F.coalesce((part["type"] == "text") & (F.coalesce(part["text"], F.lit("")) == ""), F.lit(False))


def _visit_body(parts: Column, at: Column) -> Column:
    """One of the parts that have something to show, as body text."""
    part, before = F.get(parts, at), F.get(parts, at - 1)
    placeholder = F.concat(F.lit("<|"), part["type"], F.lit("|>"))
    split = F.coalesce((before["type"] == "text") & before["text"].endswith("<") & part["text"].startswith("|"), F.lit(False))
    text = F.concat(F.when(split, F.lit("\\")).otherwise(F.lit("")), escape_text(part["text"]))
    return F.when(part["type"] == "text", text).when(part["type"].isin(*TOKENS_PER_UNIT), placeholder).otherwise(F.lit("<|unknown|>"))


def _visit_attachment(part: Column) -> Column:
    per_unit = F.lit(0)
    for kind, n in TOKENS_PER_UNIT.items():
        per_unit = F.when(part["type"] == kind, F.lit(n)).otherwise(per_unit)
    return F.struct(part["type"].alias("type"), part["ref"].alias("ref"), (per_unit * F.greatest(F.coalesce(part["units"], F.lit(0)), F.lit(0))).cast("bigint").alias("tokens"))


def format_conversations(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", parts: str = "parts", trained_role: str = "assistant") -> DataFrame:
    """``conv_id, formatted, segments(text, loss), attachments(type, ref, tokens), n_attachment_tokens``.

    ``parts`` is a column of type :data:`PART_TYPE`. ``formatted`` is the concatenation
    of the segments' texts; the loss mask covers the bodies of ``trained_role``.
    """
    visited = F.coalesce(F.col(parts), F.array().cast(PART_TYPE))
    named = turns.select(F.col(conv).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.filter(visited, _said).alias("shown"))
    rendered = named.select(
        "conv_id",
        F.struct(
            "turn",
            "role",
            F.array_join(F.transform("shown", lambda _, at: _visit_body(F.col("shown"), at)), "").alias("body"),
            F.transform(F.filter("shown", lambda p: ~F.coalesce(p["type"], F.lit("")).isin("text")), _visit_attachment).alias("attachments"),
        ).alias("t"),
    )
    ordered = rendered.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("ts"))

    def pieces(t: Column) -> Column:
        piece = lambda text, loss: F.struct(text.alias("text"), loss.alias("loss"))
        head = F.concat(F.lit(START), escape_role(t["role"]), F.lit("\n"))
        return F.array(piece(head, F.lit(False)), piece(t["body"], t["role"] == trained_role), piece(F.lit(f"{END}\n"), F.lit(False)))

    out = ordered.select(
        "conv_id",
        F.flatten(F.transform("ts", pieces)).alias("segments"),
        F.flatten(F.transform("ts", lambda t: t["attachments"])).alias("attachments"),
    )
    return out.select(
        "conv_id",
        F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("formatted"),
        "segments",
        "attachments",
        F.aggregate("attachments", F.lit(0).cast("bigint"), lambda a, x: a + x["tokens"]).alias("n_attachment_tokens"),
    )


def parse_formatted(formatted: Column) -> Column:
    """Turns ``array<struct<role, text>>`` read back from a formatted string."""
    blocks = F.filter(F.split(formatted, "<\\|im_start\\|>"), lambda b: b != "")

    def turn(b: Column) -> Column:
        inner = F.substring(b, F.lit(1), F.length(b) - len(END) - 1)
        head = F.substring_index(inner, "\n", 1)
        return F.struct(unescape_role(head).alias("role"), unescape_text(F.substring(inner, F.length(head) + 2, F.length(inner))).alias("text"))

    return F.transform(blocks, turn)


def loss_text(segments: Column) -> Column:
    """The unescaped text under the loss mask, in order."""
    return F.array_join(F.transform(F.filter(segments, lambda s: s["loss"]), lambda s: unescape_text(s["text"])), "")
