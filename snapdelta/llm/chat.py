"""Chat formatting with column expressions only.

A declarative ``Template`` names the control strings; a finite-state machine over roles checks
the order of turns; the operator emits the formatted text and its segments, each with a loss
flag.  Control strings that occur inside texts or role names are broken by a backslash after
their first character (backslashes are doubled before), so a tokenizer never meets them there
and ``unescape`` gives the text back.

Defined results: null role or text counts as empty; turns are ordered by turn number (null last),
role and text, repeated rows are kept; null ``conv_id`` forms one conversation; a conversation
whose order the machine rejects is still formatted, with ``valid`` false and the first bad
position; an empty table gives an empty table; columns other than the four read are ignored, whatever their names.  Texts of any
length are formatted whole; a conversation is one row, so all its turns have to fit one value (2 GB).
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """Markers around a turn, which roles carry loss, and the moves that roles may make."""

    start: str = "<|turn|>"
    says: str = "<|says|>"
    end: str = "<|done|>\n"
    loss_roles: tuple[str, ...] = ("assistant",)
    loss_on_end: bool = False
    # Control strings of widespread chat formats, kept harmless inside texts as well.
    reserved: tuple[str, ...] = ("[INST]", "[/INST]", "<s>", "</s>", "<<SYS>>", "<</SYS>>")
    moves: dict[str, tuple[str, ...]] = field(
        default_factory=lambda: {
            "": ("system", "user"),
            "system": ("user",),
            "user": ("assistant",),
            "assistant": ("user",),
        }
    )

    @property
    def controls(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(s.strip("\n") for s in (self.start, self.says, self.end))) + self.reserved

    def __post_init__(self) -> None:
        for c in self.controls:
            if len(c) < 2 or "\\" in c or "\n" in c:
                raise ValueError(f"control string {c!r} needs two characters and no backslash or line break")
        for c in self.controls:
            if any(d != c and d.startswith(c) for d in self.controls):
                raise ValueError(f"control string {c!r} begins another")
            for marker in (self.start, self.says, self.end):
                for k in range(1, len(c)):
                    if marker.startswith(c[k:]) or c[k:].startswith(marker) or marker.endswith(c[:k]):
                        raise ValueError(f"control string {c!r} can arise where a text meets {marker!r}")


def _java_literal(text: str) -> str:
    return re.sub(r"([^A-Za-z0-9])", r"\\\1", text)


def escape(text: Column, template: Template) -> Column:
    """Double backslashes, then put one after the first character of each control string."""
    any_control = "|".join(_java_literal(c) for c in template.controls)
    return F.regexp_replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), f"(?=(?:{any_control}))(.)", "$1\\\\")


def unescape(text: Column) -> Column:
    """The text that ``escape`` was given."""
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def first_bad_turn(roles: Column, template: Template) -> Column:
    """Index of the first turn that the state machine refuses, or -1."""
    pairs = [f"{a}>{b}" for a, after in template.moves.items() for b in after]
    allowed = F.array(*[F.lit(p) for p in pairs])
    start = F.struct(F.lit("").alias("state"), F.lit(0).alias("at"), F.lit(-1).alias("bad"))

    def move(acc: Column, role: Column) -> Column:
        ok = F.array_contains(allowed, F.concat(acc["state"], F.lit(">"), role))
        return F.struct(
            role.alias("state"),
            (acc["at"] + 1).alias("at"),
            F.when((acc["bad"] < 0) & ~ok, acc["at"]).otherwise(acc["bad"]).alias("bad"),
        )

    return F.aggregate(roles, start, move, lambda acc: acc["bad"])


def format_chats(turns: DataFrame, template: Template | None = None) -> DataFrame:
    """One row per conversation: conv_id, n_rows, valid, bad_turn, formatted, segments(text, loss)."""
    t = template or Template()
    rows = turns.select(
        "conv_id",
        F.col("turn").isNull().alias("later"),
        "turn",
        F.coalesce(F.col("role"), F.lit("")).alias("role"),
        F.coalesce(F.col("text"), F.lit("")).alias("text"),
    )
    rows = rows.select(
        "conv_id",
        F.struct(
            "later",
            "turn",
            "role",
            "text",
            escape(F.col("role"), t).alias("safe_role"),
            escape(F.col("text"), t).alias("safe_text"),
        ).alias("row"),
    )
    chats = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("row")).alias("rows"))
    segment = lambda text, loss: F.struct(text.alias("text"), loss.alias("loss"))
    learns = lambda r: r["role"].isin(*t.loss_roles)
    segments = F.flatten(
        F.transform(
            "rows",
            lambda r: F.array(
                segment(F.concat(F.lit(t.start), r["safe_role"], F.lit(t.says)), F.lit(False)),
                segment(r["safe_text"], learns(r)),
                segment(F.lit(t.end), learns(r) & F.lit(t.loss_on_end)),
            ),
        )
    )
    bad = first_bad_turn(F.transform("rows", lambda r: r["role"]), t)
    return chats.select(
        "conv_id",
        F.size("rows").cast("long").alias("n_rows"),
        bad.alias("bad_turn"),
        segments.alias("segments"),
    ).select(
        "conv_id",
        "n_rows",
        (F.col("bad_turn") < 0).alias("valid"),
        "bad_turn",
        F.concat_ws("", F.col("segments.text")).alias("formatted"),
        "segments",
    )


def parse_turns(formatted: Column, template: Template | None = None) -> Column:
    """Read an array of (role, text) back from a formatted conversation."""
    t = template or Template()
    pieces = F.split(formatted, _java_literal(t.end), -1)
    pieces = F.slice(pieces, 1, F.size(pieces) - 1)  # nothing follows the last end marker
    head = len(t.start)

    def turn(p: Column) -> Column:
        role = F.substring_index(p, t.says, 1)
        text = F.substring(p, F.length(role) + F.lit(len(t.says) + 1), F.length(p))
        return F.struct(
            unescape(F.substring(role, F.lit(head + 1), F.length(role))).alias("role"), unescape(text).alias("text")
        )

    return F.transform(pieces, turn)


def chat_digests(chats: DataFrame, template: Template | None = None) -> DataFrame:
    """Digest columns of formatted conversations, all read back from the formatted string: its turns, and the texts of roles under the loss."""
    t = template or Template()
    turns = parse_turns(F.col("formatted"), t)
    said = F.concat_ws("", F.transform("turns", lambda r: F.concat(r["role"], F.lit("\n"), r["text"], F.lit("\n"))))
    learnt = F.concat_ws("", F.transform(F.filter("turns", lambda r: r["role"].isin(*t.loss_roles)), lambda r: r["text"]))
    return (
        chats.withColumn("turns", turns)
        .withColumn("learnt", learnt)
        .select(
            "conv_id",
            F.size("turns").cast("long").alias("n_turns"),
            F.sha2(said, 256).alias("turns_sha256"),
            F.length("learnt").cast("long").alias("loss_chars"),
            F.sha2("learnt", 256).alias("loss_sha256"),
            F.length("formatted").cast("long").alias("formatted_chars"),
            "valid",
        )
    )
