"""Chat formatting with typed content parts.

A turn's content is text, or an ordered array of parts (text, image, audio, document). A visitor per part kind
renders text as escaped text and everything else as a numbered placeholder, records the attachment reference and
counts the tokens that the placeholder will expand to. Control strings inside texts are escaped reversibly, so a
formatted conversation can be parsed back exactly.

Native: built-in functions only.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import cut, running

PART_TYPE = "struct<kind:string,text:string,ref:string,width:int,height:int,seconds:double,pages:int>"


@dataclass(frozen=True)
class Template:
    """Turn marks and token expansion. The marks use '<' and '>', which never occur in an escaped text."""

    opens: str = "<turn:"
    head_ends: str = ">"
    closes: str = "</turn>\n"
    patch: int = 28
    audio_tokens_per_second: float = 25.0
    tokens_per_page: int = 256
    trained_role: str = "assistant"


def escape(text: Column) -> Column:
    r"""Backslash, '<' and '>' become two-character codes that start with a backslash."""
    for raw, code in (("\\", "\\\\"), ("<", "\\l"), (">", "\\g")):
        text = F.replace(text, F.lit(raw), F.lit(code))
    return text


def unescape(text: Column) -> Column:
    """Inverse of escape. Doubled backslashes are cut out first; pairs are aligned from the left."""
    runs = F.split(text, r"\\\\", -1)
    plain = F.transform(runs, lambda x: F.replace(F.replace(x, F.lit("\\l"), F.lit("<")), F.lit("\\g"), F.lit(">")))
    return F.array_join(plain, "\\")


def _image_tokens(p: Column, t: Template) -> Column:
    side = lambda n: F.ceil(F.coalesce(n, F.lit(0)) / F.lit(t.patch))
    return side(p["width"]) * side(p["height"])


def _audio_tokens(p: Column, t: Template) -> Column:
    return F.ceil(F.coalesce(p["seconds"], F.lit(0.0)) * F.lit(t.audio_tokens_per_second))


def _document_tokens(p: Column, t: Template) -> Column:
    return F.coalesce(p["pages"], F.lit(0)).cast("long") * F.lit(t.tokens_per_page)


#: Part kinds other than text, with the tokens each expands to.
ATTACHMENTS: dict[str, Callable[[Column, Template], Column]] = {
    "image": _image_tokens,
    "audio": _audio_tokens,
    "document": _document_tokens,
}


def visit_parts(parts: Column, turn_no: Column, t: Template) -> Column:
    """Array of (body, loss, kind, ref, tokens), in order. An unknown kind counts as text of its text field."""
    attached = parts_kind_in(list(ATTACHMENTS))

    def visit(p: Column, i: Column) -> Column:
        tokens = F.lit(0).cast("long")
        for kind, count in ATTACHMENTS.items():
            tokens = F.when(p["kind"] == kind, count(p, t).cast("long")).otherwise(tokens)
        mark = F.concat(F.lit("<"), p["kind"], F.lit(":"), turn_no.cast("string"), F.lit("."), i.cast("string"), F.lit(">"))
        body = F.when(attached(p), mark).otherwise(escape(F.coalesce(p["text"], F.lit(""))))
        return F.struct(
            body.alias("body"),
            F.when(attached(p), p["kind"]).alias("kind"),
            F.when(attached(p), p["ref"]).alias("ref"),
            tokens.alias("tokens"),
        )

    return F.transform(parts, visit)


def parts_kind_in(kinds: list[str]) -> Callable[[Column], Column]:
    return lambda p: F.coalesce(p["kind"].isin(kinds), F.lit(False))


def text_part(text: Column) -> Column:
    """A text as the only part of a turn."""
    return F.array(F.struct(F.lit("text").alias("kind"), text.alias("text"), *(F.lit(None).cast(k).alias(n) for n, k in (("ref", "string"), ("width", "int"), ("height", "int"), ("seconds", "double"), ("pages", "int")))))


def format_chats(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", content: str = "text", template: Template = Template()) -> DataFrame:
    """One row per conversation: formatted text, loss spans, attachments, token counts.

    content is a string column or an array of PART_TYPE. Rows are ordered by turn; ties by role, then rendered body;
    null turns come first; null roles and texts count as empty. A null conversation id is a conversation of its own.
    Repeated rows are kept as repeated turns. An empty table gives no rows. Other columns are ignored.

    Columns: conv_id, formatted, loss_spans array<struct<start,stop>> (code points, stop exclusive), attachments
    array<struct<turn_no,kind,ref,tokens>>, attachment_tokens, n_turns. The spans cover trained-role bodies only.
    A conversation becomes one value, so its size is bounded by what a string can hold.
    """
    t = template
    is_text = dict(turns.dtypes)[content] == "string"
    parts = text_part(F.col(content)) if is_text else F.coalesce(F.col(content), F.array().cast(f"array<{PART_TYPE}>"))
    rows = turns.select(F.col(conv).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), parts.alias("parts"))
    seen = rows.select("conv_id", "turn", "role", visit_parts(F.col("parts"), F.coalesce(F.col("turn"), F.lit(0)), t).alias("v"))
    seen = seen.select(
        "conv_id", "turn", "role",
        F.array_join(F.transform("v", lambda x: x["body"]), "").alias("body"),
        F.filter("v", lambda x: x["kind"].isNotNull()).alias("att"),
    )
    whole = seen.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "body", "att"))).alias("ts"))
    shown = lambda x: F.concat(F.lit(t.opens), escape(x["role"]), F.lit(t.head_ends), x["body"], F.lit(t.closes))
    head = lambda x: F.length(escape(x["role"])) + F.lit(len(t.opens) + len(t.head_ends))
    ends = running(F.transform("ts", lambda x: (head(x) + F.length(x["body"]) + F.lit(len(t.closes))).cast("long")), lambda a, b: a + b)
    own = F.zip_with("ts", ends, lambda x, e: F.struct((e - len(t.closes) - F.length(x["body"])).alias("start"), (e - len(t.closes)).alias("stop"), (x["role"] == t.trained_role).alias("own")))
    spans = F.transform(F.filter(own, lambda s: s["own"]), lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop")))
    attachments = F.flatten(F.transform("ts", lambda x: F.transform(x["att"], lambda p: F.struct(x["turn"].alias("turn_no"), p["kind"].alias("kind"), p["ref"].alias("ref"), p["tokens"].alias("tokens")))))
    out = whole.select(
        "conv_id",
        F.array_join(F.transform("ts", shown), "").alias("formatted"),
        spans.alias("loss_spans"),
        attachments.alias("attachments"),
        F.size("ts").cast("long").alias("n_turns"),
    )
    return out.withColumn("attachment_tokens", F.aggregate("attachments", F.lit(0).cast("long"), lambda a, x: a + x["tokens"]))


def _turns(formatted: Column, t: Template, body: Callable[[Column], Column], name: str) -> Column:
    pieces = F.split(formatted, t.closes, -1)
    turns = F.slice(pieces, 1, F.greatest(F.size(pieces) - 1, F.lit(0)))

    def one(x: Column) -> Column:
        cut_at = F.instr(x, t.head_ends)
        return F.struct(
            unescape(x.substr(F.lit(len(t.opens) + 1), cut_at - F.lit(len(t.opens) + 1))).alias("role"),
            body(x.substr(cut_at + F.lit(len(t.head_ends)), F.length(x))).alias(name),
        )

    return F.transform(turns, one)


def parse_chat(formatted: Column, template: Template = Template()) -> Column:
    """Turns of a formatted text as array<struct<role,text>>, unescaped; placeholders stay as they are. Where texts may look
    like placeholders, parse_parts tells them apart."""
    return _turns(formatted, template, unescape, "text")


def parse_parts(formatted: Column, template: Template = Template()) -> Column:
    """Turns as array<struct<role,parts>>, parts being array<struct<kind,text,turn_no,part_no>>.

    A text has kind 'text' and no numbers; a placeholder has its kind, the numbers of its turn and part, and no text. Texts
    that follow one another come back as one; empty texts do not come back.
    """

    def part(x: Column) -> Column:
        inner = F.split(x.substr(F.lit(2), F.length(x) - 2), "[:.]")
        mark = F.startswith(x, F.lit("<"))
        return F.struct(
            F.when(mark, F.get(inner, F.lit(0))).otherwise("text").alias("kind"), F.when(~mark, unescape(x)).alias("text"),
            F.when(mark, F.get(inner, F.lit(1))).cast("long").alias("turn_no"), F.when(mark, F.get(inner, F.lit(2))).cast("int").alias("part_no"),
        )

    # An escaped text holds neither '<' nor '>', so these part it from placeholders.
    return _turns(formatted, template, lambda body: F.transform(F.filter(F.split(body, "(?=<)|(?<=>)", -1), lambda x: x != ""), part), "parts")


def loss_text(formatted: Column, spans: Column) -> Column:
    """What the loss mask covers, unescaped and joined without separators."""
    return F.array_join(F.transform(cut(formatted, spans), unescape), "")
