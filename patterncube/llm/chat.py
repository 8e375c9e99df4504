"""Chat formatting with typed content parts, in DataFrame functions only.

A message is a role and an ordered list of parts (text, image, audio, document).
The visitor walks the parts in order: a text part is escaped and inlined; any
other part becomes a placeholder that carries its running number, and the part's
reference, place and expanded token count are recorded as an attachment.

Template of a turn, with R the escaped role and C the visited parts:

    <turn role="R">C</turn>\\n

``&``, ``<``, ``>`` and ``"`` of texts and roles are written as entities, so no
control string can come from data, and reading back is exact for every text.

A null text or part list is empty, a null role is the empty role, a null kind is
text. Turns are ordered by turn number, then role, then parts (plain text first), so
repeated turn numbers have one defined order; a null turn number sorts first. Rows
that are equal throughout are turns of their own. An empty table has no conversation.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .arrays import running_sum, substrings

#: Characters that are written as entities, the ampersand first.
ENTITIES = (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;"), ('"', "&quot;"))
TURN_END = "</turn>\n"

#: A typed part: kind is text, image, audio or document; a, b are its measures
#: (width and height in pixels; seconds; pages).
PART = "struct<kind:string,text:string,ref:string,a:double,b:double>"


@dataclass(frozen=True)
class TokenCosts:
    """Placeholder tokens a part expands to."""

    patch: int = 14
    audio_per_second: float = 25.0
    document_per_page: int = 256


def escape(c: Column) -> Column:
    for plain, coded in ENTITIES:
        c = F.replace(c, F.lit(plain), F.lit(coded))
    return c


def unescape(c: Column) -> Column:
    for plain, coded in reversed(ENTITIES):
        c = F.replace(c, F.lit(coded), F.lit(plain))
    return c


def text_part(text: Column) -> Column:
    """A list of one text part."""
    none = F.lit(None)
    return F.array(F.struct(F.lit("text").alias("kind"), text.alias("text"), none.cast("string").alias("ref"), none.cast("double").alias("a"), none.cast("double").alias("b")))


def expanded_tokens(p: Column, costs: TokenCosts) -> Column:
    a, b = F.coalesce(p["a"], F.lit(0.0)), F.coalesce(p["b"], F.lit(0.0))
    return (
        F.when(p["kind"] == "image", F.ceil(a / costs.patch) * F.ceil(b / costs.patch))
        .when(p["kind"] == "audio", F.ceil(a * costs.audio_per_second))
        .when(p["kind"] == "document", F.ceil(a * costs.document_per_page))
        .otherwise(F.lit(0))
        .cast("long")
    )


def visit_parts(parts: Column, costs: TokenCosts) -> Column:
    """struct(content, attachments) of a part list: the parts flattened in order."""
    is_text = lambda p: F.coalesce(p["kind"], F.lit("text")) == "text"
    numbered = F.transform(F.coalesce(parts, F.expr(f"cast(array() as array<{PART}>)")), lambda p, i: F.struct(p.alias("p"), i.alias("i")))
    held = F.filter(numbered, lambda x: ~is_text(x["p"]))
    label = lambda x: F.concat(F.lit("<"), escape(x["p"]["kind"]), F.lit(" part="), x["i"].cast("string"), F.lit("/>"))
    content = F.array_join(F.transform(numbered, lambda x: F.when(is_text(x["p"]), escape(F.coalesce(x["p"]["text"], F.lit("")))).otherwise(label(x))), "")
    notes = F.transform(held, lambda x: F.struct(x["i"].alias("part"), x["p"]["kind"].alias("kind"), x["p"]["ref"].alias("ref"), expanded_tokens(x["p"], costs).alias("tokens")))
    return F.struct(content.alias("content"), notes.alias("attachments"))


def format_conversations(messages: DataFrame, costs: TokenCosts = TokenCosts(), loss_role: str = "assistant") -> DataFrame:
    """Messages (conv_id, turn, role, parts) to one row per conversation.

    Returns conv_id, formatted, loss_spans (start and end, end exclusive, in code
    points of ``formatted``: the contents of the turns of ``loss_role``) and
    attachments (turn index, part, kind, ref, tokens).
    """
    role = F.coalesce(F.col("role"), F.lit(""))
    empty = F.expr(f"cast(array() as array<{PART}>)")
    parts = F.transform(F.coalesce(F.col("parts"), empty), lambda p: p.withField("kind", F.coalesce(p["kind"], F.lit("text"))))
    turns = messages.select("conv_id", F.struct(F.col("turn").alias("turn"), role.alias("role"), parts.alias("parts")).alias("t"))
    whole = turns.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("turns"))
    visited = F.transform("turns", lambda t: F.struct(t["role"].alias("role"), visit_parts(t["parts"], costs).alias("v")))
    head = lambda t: F.concat(F.lit('<turn role="'), escape(t["role"]), F.lit('">'))
    pieces = F.transform("turns", lambda t: F.concat(head(t), t["v"]["content"], F.lit(TURN_END)))
    size = lambda t: F.length(t["v"]["content"])
    place = lambda t, end: F.struct(t["role"].alias("role"), (end - len(TURN_END) - size(t)).cast("long").alias("start"), (end - len(TURN_END)).cast("long").alias("end"))
    own = F.filter(F.zip_with("turns", running_sum(F.transform("pieces", F.length)), place), lambda x: x["role"] == loss_role)
    spans = F.transform(own, lambda x: F.struct(x["start"].alias("start"), x["end"].alias("end")))
    notes = F.flatten(F.transform("turns", lambda t, i: F.transform(t["v"]["attachments"], lambda a: F.struct(i.alias("turn"), a["part"].alias("part"), a["kind"].alias("kind"), a["ref"].alias("ref"), a["tokens"].alias("tokens")))))
    made = whole.select("conv_id", visited.alias("turns")).select("conv_id", "turns", pieces.alias("pieces"))
    return made.select("conv_id", F.array_join("pieces", "").alias("formatted"), spans.alias("loss_spans"), notes.alias("attachments"))


def read_back(formatted: Column) -> Column:
    """array<struct(role, text, content)> of a formatted conversation; ``text`` shows placeholders as text, ``read_parts`` tells them apart in ``content``."""
    cut = F.split(formatted, TURN_END)
    turns = F.slice(cut, 1, F.greatest(F.size(cut) - 1, F.lit(0)))

    def one(s: Column) -> Column:
        rest = F.substring(s, len('<turn role="') + 1, 2147483647)
        quote = F.instr(rest, '">')
        content = rest.substr(quote + 2, F.lit(2147483647))
        return F.struct(unescape(F.left(rest, quote - 1)).alias("role"), unescape(content).alias("text"), content.alias("content"))

    return F.transform(turns, one)


def read_parts(content: Column) -> Column:
    """array<struct(kind, text, part)> of a turn's content as formatted: placeholders by kind and number, texts between them (adjacent text parts are one).

    No text holds a bare ``<``, so a text that looks like a placeholder is never taken for one.
    """
    pieces = F.regexp_extract_all(content, F.lit("[^<]+|<[^<>]*>"), F.lit(0))
    mark = "^<([^<>]*) part=([0-9]+)/>$"
    kind = lambda x: unescape(F.regexp_extract(x, mark, 1))
    number = lambda x: F.regexp_extract(x, mark, 2).cast("int")
    none = F.lit(None)
    return F.transform(
        pieces,
        lambda x: F.when(x.startswith("<"), F.struct(kind(x).alias("kind"), none.cast("string").alias("text"), number(x).alias("part"))).otherwise(
            F.struct(F.lit("text").alias("kind"), unescape(x).alias("text"), none.cast("int").alias("part"))
        ),
    )


def masked_text(formatted: Column, spans: Column) -> Column:
    """The unescaped text under the loss mask, in order."""
    return F.array_join(F.transform(substrings(formatted, spans), unescape), "")


def conversation_digest(conversations: DataFrame) -> DataFrame:
    """op9: format text conversations and read the digest columns back from the output."""
    messages = conversations.select("conv_id", "turn", "role", text_part(F.coalesce(F.col("text"), F.lit(""))).alias("parts"))
    out = format_conversations(messages)
    return (
        out.withColumn("turns", read_back(F.col("formatted")))
        .withColumn("loss", masked_text(F.col("formatted"), F.col("loss_spans")))
        .select(
            "conv_id",
            F.size("turns").cast("long").alias("n_turns"),
            F.sha2(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
            F.length("loss").cast("long").alias("loss_chars"),
            F.sha2("loss", 256).alias("loss_sha256"),
            F.length("formatted").cast("long").alias("formatted_chars"),
        )
    )


def typed_digest(messages: DataFrame) -> DataFrame:
    """Conversations of typed parts, read back: placeholders, texts, attachments and their tokens as digests."""
    out = format_conversations(messages).withColumn("turns", read_back(F.col("formatted")))
    parts = F.flatten(F.transform("turns", lambda t: read_parts(t["content"])))
    shown = F.transform(parts, lambda p: F.concat(p["kind"], F.lit(":"), F.coalesce(p["text"], p["part"].cast("string")), F.lit("\n")))
    notes = F.transform("attachments", lambda a: F.concat_ws(":", a["turn"].cast("string"), a["part"].cast("string"), a["kind"], a["ref"], a["tokens"].cast("string")))
    return out.select(
        "conv_id",
        F.sha2(F.array_join(shown, ""), 256).alias("parts_sha256"),
        F.size("attachments").cast("long").alias("n_attachments"),
        F.array_join(notes, ",").alias("attachments"),
        F.aggregate("attachments", F.lit(0).cast("long"), lambda a, x: a + x["tokens"]).alias("tokens"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
