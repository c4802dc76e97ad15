"""Chat formatting by a grammar round trip, in DataFrame functions only.

A conversation is rendered as a run of turns::

    ### Assistant: <text>
    </turn>

A deterministic parser (``parse_turns``) reads a rendering back. A conversation is first rendered with
its texts as they are; if the parser does not return exactly the source turns, or finds marks where
the renderer put none, the control strings inside the texts are escaped and the result is parsed
again. One more backslash before each control string is the whole escape, so texts without control
strings never change, and a text that already holds an escaped control string gets one more.

Defined cases: null text and null role count as empty strings; rows with a null ``conv_id`` form one
conversation; turns are ordered by (turn, role, text) with nulls first, so repeated rows stay and ties
have one order; an empty table gives an empty result; further columns are ignored. A conversation's
rendering is one value, so the largest conversation must fit into one task's memory.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The display names of the roles that have one, and the turn's end mark.
NAMED_ROLES = {"user": "User", "assistant": "Assistant", "system": "System"}
TURN_END = "</turn>"

_NAMES = "|".join(NAMED_ROLES.values())
#: A role without a display name is written as "=" and its percent-encoded form.
_HEADER = rf"### (?:{_NAMES}|=[^:\s<#\\]*): "
_CONTROL = rf"</turn>|{_HEADER}"
_ENCODED = ["%", ":", "<", "#", "\\", "\n", "\r", "\t", "\x0b", "\x0c", " "]


def escape_control(text: Column) -> Column:
    """One more backslash before every control string (and the backslashes that precede it)."""
    return F.regexp_replace(text, rf"(\\*)({_CONTROL})", r"\\$1$2")


def unescape_control(text: Column) -> Column:
    """Inverse of :func:`escape_control`."""
    return F.regexp_replace(text, rf"\\(\\*)({_CONTROL})", "$1$2")


def _role_mark(role: Column) -> Column:
    other = role
    for ch in _ENCODED:
        other = F.replace(other, F.lit(ch), F.lit(f"%{ord(ch):02X}"))
    mark = F.concat(F.lit("="), other)
    for name, shown in NAMED_ROLES.items():
        mark = F.when(role == name, F.lit(shown)).otherwise(mark)
    return mark


def _mark_role(mark: Column) -> Column:
    role = F.substring(mark, 2, 2**31 - 1)
    for ch in reversed(_ENCODED):
        role = F.replace(role, F.lit(f"%{ord(ch):02X}"), F.lit(ch))
    for name, shown in NAMED_ROLES.items():
        role = F.when(mark == shown, F.lit(name)).otherwise(role)
    return role


def render_turns(turns: Column, escaped: bool) -> Column:
    """One string for an array of (role, text) structs."""

    def one(turn: Column) -> Column:
        text = escape_control(turn["text"]) if escaped else turn["text"]
        return F.concat(F.lit("### "), _role_mark(turn["role"]), F.lit(": "), text, F.lit(f"\n{TURN_END}\n"))

    return F.array_join(F.transform(turns, one), "")


def parse_turns(formatted: Column) -> Column:
    """Array of (role, text) structs read back from a rendering; a malformed turn has a null text.

    A turn ends at the first end mark without a backslash; a header without a backslash inside a
    turn's text is malformed, as it would open a turn for a reader that looks for headers.
    """
    pieces = F.split(formatted, rf"(?<!\\){TURN_END}\n", -1)
    turns = F.slice(pieces, 1, F.size(pieces) - 1)

    def one(piece: Column) -> Column:
        mark = F.regexp_extract(piece, rf"^### ({_NAMES}|=[^:\s<#\\]*): ", 1)
        body = F.substr(piece, F.length(mark) + 7, F.length(piece) - F.length(mark) - 7)
        sound = (mark != "") & piece.endswith("\n") & ~body.rlike(rf"(?<!\\)(?:{_CONTROL})")
        return F.struct(_mark_role(mark).alias("role"), F.when(sound, unescape_control(body)).alias("text"))

    return F.transform(turns, one)


def format_conversations(conversations: DataFrame) -> DataFrame:
    """One row per conversation: ``conv_id, turns, formatted, escaped``.

    ``turns`` is the array of (role, text) read back from ``formatted``, equal to the source turns;
    a rendering that still differed after escaping would raise. Loss spans follow from ``turns``:
    see :func:`loss_text`.
    """
    rows = conversations.select(
        "conv_id",
        F.struct(
            F.col("turn").alias("turn"),
            F.coalesce(F.col("role"), F.lit("")).alias("role"),
            F.coalesce(F.col("text"), F.lit("")).alias("text"),
        ).alias("row"),
    )
    grouped = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("row")).alias("rows"))
    source = grouped.select("conv_id", F.transform("rows", lambda r: F.struct(r["role"], r["text"])).alias("source"))
    plain = source.withColumn("plain", render_turns(F.col("source"), escaped=False))
    same = parse_turns(F.col("plain")) == F.col("source")
    chosen = plain.select(
        "conv_id",
        "source",
        (~F.coalesce(same, F.lit(False))).alias("escaped"),
        F.when(same, F.col("plain")).otherwise(render_turns(F.col("source"), escaped=True)).alias("formatted"),
    )
    back = chosen.withColumn("turns", parse_turns(F.col("formatted")))
    checked = F.when(F.coalesce(F.col("turns") == F.col("source"), F.lit(False)), F.col("turns")).otherwise(
        F.raise_error(F.lit("a rendered conversation does not parse back to its turns")).cast("array<struct<role:string,text:string>>")
    )
    return back.select("conv_id", checked.alias("turns"), "formatted", "escaped")


def loss_text(turns: Column) -> Column:
    """All text under the loss mask: the assistant texts, unescaped, in order."""
    spoken = F.filter(turns, lambda t: t["role"] == "assistant")
    return F.array_join(F.transform(spoken, lambda t: t["text"]), "")


def digest(formatted: DataFrame) -> DataFrame:
    """Counts and hashes of :func:`format_conversations`' rows."""
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return formatted.select(
        "conv_id",
        F.size("turns").cast("bigint").alias("n_turns"),
        F.sha2(told, 256).alias("turns_sha256"),
        F.length(loss_text(F.col("turns"))).cast("bigint").alias("loss_chars"),
        F.sha2(loss_text(F.col("turns")), 256).alias("loss_sha256"),
        F.length("formatted").cast("bigint").alias("formatted_chars"),
        "escaped",
    )
