"""Chat formatting with a grammar round trip.

A conversation is rendered as one text, turn after turn:

    ### role: body</turn>
    
The grammar: a conversation is split at "### "; each piece is a role, ": ", a body up to the first
"</turn>", and a line end. In roles and bodies, backslash and digit stand for an escaped
character. A text is first rendered as it is and parsed again; where the parse does not give back
the same turns (it holds a control string, or something that reads as an escape) its backslashes,
hashes and angle brackets are escaped, and if the whole conversation still parsed otherwise, all
its texts would be. The loss mask is the list of spans of the assistants' bodies in the output.

Turns are ordered by turn, then role, then text; null turns come first. Null texts and null roles
are empty, a null conv_id is a conversation. Equal rows are turns like others. Extra columns are
ignored; an empty table gives an empty result. A conversation is one output row, so its turns
meet in one task. Only DataFrame functions are used.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template.
HEAD, AFTER_ROLE, END = "### ", ": ", "</turn>"
TEXT_ESCAPES = (("\\", "\\0"), ("#", "\\1"), ("<", "\\2"))
ROLE_ESCAPES = (*TEXT_ESCAPES, (":", "\\3"))

TURNS = "array<struct<role:string,text:string>>"


def escape(text: Column, pairs=TEXT_ESCAPES) -> Column:
    for plain, coded in pairs:
        text = F.replace(text, F.lit(plain), F.lit(coded))
    return text


def unescape(text: Column, pairs=ROLE_ESCAPES) -> Column:
    for plain, coded in reversed(pairs):
        text = F.replace(text, F.lit(coded), F.lit(plain))
    return text


def render_turn(role: Column, body: Column) -> Column:
    return F.concat(F.lit(HEAD), escape(role, ROLE_ESCAPES), F.lit(AFTER_ROLE), body, F.lit(END + "\n"))


def _pieces(formatted: Column) -> Column:
    return F.slice(F.split(formatted, HEAD), 2, 1 << 30)


def parse(formatted: Column) -> Column:
    """The turns of a formatted text; null where a piece breaks the grammar."""

    def turn(piece):
        role = F.substring_index(piece, AFTER_ROLE, 1)
        rest = F.substring(piece, F.char_length(role) + F.lit(len(AFTER_ROLE) + 1), F.lit(1 << 30))
        body = F.substring_index(rest, END, 1)
        good = piece.eqNullSafe(F.concat(role, F.lit(AFTER_ROLE), body, F.lit(END + "\n")))
        return F.when(good, F.struct(unescape(role).alias("role"), unescape(body).alias("text")))

    return F.when(formatted == "", F.array().cast(TURNS)).when(F.startswith(formatted, F.lit(HEAD)), F.transform(_pieces(formatted), turn))


def loss_spans(formatted: Column, role: str = "assistant") -> Column:
    """Spans (start, length; in characters from 0) of the bodies of one role in a formatted text."""

    def step(state, piece):
        head = F.substring_index(piece, AFTER_ROLE, 1)
        body = F.char_length(piece) - F.char_length(head) - len(AFTER_ROLE) - len(END) - 1
        start = state["at"] + len(HEAD) + F.char_length(head) + len(AFTER_ROLE)
        span = F.struct(start.alias("start"), body.alias("length"))
        spans = F.when(unescape(head) == role, F.concat(state["spans"], F.array(span))).otherwise(state["spans"])
        return F.struct((state["at"] + len(HEAD) + F.char_length(piece)).alias("at"), spans.alias("spans"))

    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans"))
    return F.aggregate(_pieces(formatted), zero, step)["spans"]


def loss_text(formatted: Column, spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: unescape(F.substring(formatted, s["start"] + 1, s["length"]))), "")


def format_conversations(rows: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, formatted, loss_spans): a row per conversation."""
    empty = F.lit("")
    turns = rows.select(F.col(conv_id).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), empty).alias("role"), F.coalesce(F.col(text), empty).alias("text"))
    # a turn that does not read back as itself is escaped
    plain = render_turn(F.col("role"), F.col("text"))
    same = F.array(F.struct("role", "text")).eqNullSafe(parse(plain))
    turns = turns.withColumn("rendered", F.when(same, plain).otherwise(render_turn(F.col("role"), escape(F.col("text")))))
    ordered = F.array_sort(F.collect_list(F.struct(F.col("turn").isNotNull().alias("k"), "turn", "role", "text", "rendered")))
    grouped = turns.groupBy("conv_id").agg(ordered.alias("t"))
    first = F.array_join(F.transform("t", lambda x: x["rendered"]), "")
    source = F.transform("t", lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text")))
    full = F.array_join(F.transform("t", lambda x: render_turn(x["role"], escape(x["text"]))), "")
    rendered = grouped.select("conv_id", "t", first.alias("first"))
    checked = rendered.select("conv_id", F.when(parse(F.col("first")).eqNullSafe(source), F.col("first")).otherwise(full).alias("formatted"))
    return checked.withColumn("loss_spans", loss_spans(F.col("formatted")))
