"""Chat formatting with DataFrame functions only.

A declarative template gives, per role, the text before and after a turn and
whether the turn's text is trained on; a finite-state machine over the roles
checks the order of turns. One row per conversation comes out:

- formatted: all segments joined
- segments: array of (text, loss), alternately marks and escaped turn texts
- loss_spans: array of (start, length) in code points of ``formatted``
- valid, bad_turn: whether the machine accepts, and the 0-based position of the
  first turn it refuses (null if none; the number of turns if only the end is
  refused)

Control strings inside texts are escaped reversibly: a text gets a backslash
after every "<" that is followed by any backslashes and "|", so "<|" cannot
occur inside a turn. In roles, backslashes and line ends are escaped too.
Null texts and roles count as empty. Roles outside the template use the entry
under DEFAULT. Turns are ordered by (turn, role, text), null turns first;
repeated rows are repeated turns. A conversation without rows does not exist,
so an empty table gives none. A conversation's rows meet in one place, as its
one output string does; other columns are not carried.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

DEFAULT = "*"
MARK = "<|im_start|>"
STOP = "<|im_end|>"


@dataclass(frozen=True)
class Template:
    """before and after may hold {role}."""

    before: str = MARK + "{role}\n"
    after: str = STOP + "\n"
    loss_roles: tuple[str, ...] = ("assistant",)
    #: state -> role -> next state; a missing entry is an error
    moves: dict[str, dict[str, str]] = field(
        default_factory=lambda: {
            "start": {"system": "opened", "user": "asked"},
            "opened": {"user": "asked"},
            "asked": {"assistant": "answered"},
            "answered": {"user": "asked", "tool": "asked"},
        }
    )
    start: str = "start"
    accepts: tuple[str, ...] = ("answered",)


def escape(c: Column) -> Column:
    return F.regexp_replace(c, r"<(\\*)\|", r"<\\$1|")


def unescape(c: Column) -> Column:
    return F.regexp_replace(c, r"<\\(\\*)\|", r"<$1|")


def escape_role(c: Column) -> Column:
    return F.replace(F.replace(escape(c), F.lit("\\"), F.lit("\\\\")), F.lit("\n"), F.lit("\\n"))


def unescape_role(c: Column) -> Column:
    parts = F.split(c, r"\\\\", -1)
    return unescape(F.array_join(F.transform(parts, lambda p: F.replace(p, F.lit("\\n"), F.lit("\n"))), "\\"))


def _run_machine(roles: Column, t: Template) -> Column:
    """(state, bad, seen) after all roles."""
    table = F.create_map(*[F.lit(x) for state, row in t.moves.items() for role, nxt in row.items() for x in (f"{state}\x00{role}", nxt)])
    first = F.struct(F.lit(t.start).alias("state"), F.lit(None).cast("int").alias("bad"), F.lit(0).alias("seen"))

    def step(acc, role):
        nxt = F.element_at(table, F.concat(acc["state"], F.lit("\x00"), role))
        return F.struct(
            F.coalesce(nxt, acc["state"]).alias("state"),
            F.when(acc["bad"].isNull() & nxt.isNull(), acc["seen"]).otherwise(acc["bad"]).alias("bad"),
            (acc["seen"] + 1).alias("seen"),
        )

    return F.aggregate(roles, first, step)


def format_chats(rows: DataFrame, template: Template | None = None) -> DataFrame:
    """rows(conv_id, turn, role, text) -> conv_id, n_turns, formatted, segments, loss_spans, valid, bad_turn."""
    t = template or Template()
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    packed = rows.select("conv_id", turn.alias("t")).groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("turns"))

    def filled(pattern: str, role: Column) -> Column:
        parts = pattern.split("{role}")
        out = [F.lit(parts[0])]
        for p in parts[1:]:
            out += [escape_role(role), F.lit(p)]
        return F.concat(*out)

    def segments(x: Column) -> Column:
        seg = lambda text, loss: F.struct(text.alias("text"), loss.alias("loss"))
        return F.array(seg(filled(t.before, x["role"]), F.lit(False)), seg(escape(x["text"]), x["role"].isin(*t.loss_roles)), seg(filled(t.after, x["role"]), F.lit(False)))

    made = packed.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.flatten(F.transform("turns", segments)).alias("segments"), _run_machine(F.transform("turns", lambda x: x["role"]), t).alias("m"))
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,length:bigint>>").alias("spans"))

    def span(acc, s):
        n = F.length(s["text"]).cast("long")
        here = F.array(F.struct(acc["at"].alias("start"), n.alias("length")))
        return F.struct((acc["at"] + n).alias("at"), F.when(s["loss"], F.concat(acc["spans"], here)).otherwise(acc["spans"]).alias("spans"))

    ends = F.col("m.state").isin(*t.accepts)
    return made.select(
        "conv_id", "n_turns",
        F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("formatted"),
        "segments",
        F.aggregate("segments", zero, span)["spans"].alias("loss_spans"),
        (F.col("m.bad").isNull() & ends).alias("valid"),
        F.coalesce("m.bad", F.when(~ends, F.col("n_turns").cast("int"))).alias("bad_turn"),
    )


def parse_chats(formatted: Column) -> Column:
    """The turns (role, text) of a string formatted with the standard marks."""
    pieces = F.slice(F.split(formatted, r"<\|im_start\|>", -1), 2, 2147483647 - 1)

    def turn(p: Column) -> Column:
        role = F.substring_index(p, "\n", 1)
        text = p.substr(F.length(role) + 2, F.length(p) - F.length(role) - 1 - len(STOP) - 1)
        return F.struct(unescape_role(role).alias("role"), unescape(text).alias("text"))

    return F.transform(pieces, turn)


def loss_texts(formatted: Column, spans: Column) -> Column:
    """The trained-on texts, cut out of the formatted string by their spans and unescaped."""
    return F.transform(spans, lambda s: unescape(formatted.substr((s["start"] + 1).cast("int"), s["length"].cast("int"))))
