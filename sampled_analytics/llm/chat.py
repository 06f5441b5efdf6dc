"""Chat formatting: a finite-state machine over roles and a declarative template, in SQL expressions only.

A template names, for each role, what opens and closes its turn.  Control strings that occur inside a text are escaped by
one backslash after their first character (more if there are some already), so that a formatted conversation contains a
control string only where the template put one, and reading it back gives every text as it was.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """Marks of a format.  ``roles``: role -> (opening, closing); any other role is written out by ``other``."""

    begin: str = "<s>"
    roles: dict[str, tuple[str, str]] = field(default_factory=lambda: {"system": ("[SYS] ", " [/SYS]"), "user": ("[INST] ", " [/INST]"), "assistant": ("[ANS] ", "</s>")})
    other: tuple[str, str, str] = ("[ROLE] ", " [/ROLE] ", " [/TURN]")
    #: What counts as a control string: its first character, then the rest.
    control: tuple[str, str] = (r"[\[<]", r"/?(?:(?:SYS|INST|ANS|ROLE|TURN)\]|s>)")
    trained: tuple[str, ...] = ("assistant",)


#: state -> role -> next state; a turn with no entry is out of order.
TURN_ORDER = {
    "start": {"system": "briefed", "user": "asked"},
    "briefed": {"user": "asked"},
    "asked": {"assistant": "answered"},
    "answered": {"user": "asked"},
}
ACCEPTED = ("answered", "asked")


def escape(text: Column, t: Template) -> Column:
    return F.regexp_replace(text, rf"({t.control[0]})(\\*{t.control[1]})", r"$1\\$2")


def unescape(text: Column, t: Template) -> Column:
    return F.regexp_replace(text, rf"({t.control[0]})\\(\\*{t.control[1]})", "$1$2")


def _opening(turn: Column, t: Template) -> Column:
    out = F.concat(F.lit(t.other[0]), escape(turn["role"], t), F.lit(t.other[1]))
    for role, (opening, _) in t.roles.items():
        out = F.when(turn["role"] == role, F.lit(opening)).otherwise(out)
    return out


def _closing(turn: Column, t: Template) -> Column:
    out = F.lit(t.other[2])
    for role, (_, closing) in t.roles.items():
        out = F.when(turn["role"] == role, F.lit(closing)).otherwise(out)
    return out


def _read_turn(turn: Column, t: Template) -> Column:
    """Role and unescaped text of one formatted turn."""
    inner = lambda a, z: F.substr(turn, F.lit(len(a) + 1), F.length(turn) - len(a) - len(z))
    rest = inner(t.other[0], t.other[2])
    cut = F.instr(rest, t.other[1])
    out = F.struct(unescape(F.substr(rest, F.lit(1), cut - 1), t).alias("role"), unescape(F.substr(rest, cut + len(t.other[1])), t).alias("text"))
    for role, marks in t.roles.items():
        out = F.when(F.startswith(turn, F.lit(marks[0])), F.struct(F.lit(role).alias("role"), unescape(inner(*marks), t).alias("text"))).otherwise(out)
    return out


def read_back(formatted: Column, t: Template) -> Column:
    """Turns (role, text) that a formatted conversation holds."""
    marks = [*t.roles.values(), (t.other[0], t.other[2])]
    pattern = "(?s)" + "|".join(f"{re.escape(a)}.*?{re.escape(z)}" for a, z in marks)
    return F.transform(F.regexp_extract_all(formatted, F.lit(pattern), F.lit(0)), lambda x: _read_turn(x, t))


def turn_state(roles: Column, order: dict[str, dict[str, str]] = TURN_ORDER) -> Column:
    """State of the machine after all roles; ``invalid`` once a turn is out of order."""
    table = F.create_map(*(F.lit(x) for s, steps in order.items() for r, to in steps.items() for x in (f"{s}>{r}", to)))
    return F.aggregate(roles, F.lit("start"), lambda s, r: F.coalesce(F.try_element_at(table, F.concat(s, F.lit(">"), r)), F.lit("invalid")))


def format_chats(turns: DataFrame, template: Template | None = None) -> DataFrame:
    """One row per conversation: conv_id, segments (text, loss), formatted, state, valid.

    Turns go by ``turn``, ties by role and text; repeated rows are turns of their own.  Null roles and texts are empty; a
    null conv_id is one conversation.  Every conversation is formatted, valid or not.  Other columns are ignored and an empty table gives an
    empty result.  A conversation's turns meet in one row, since its text is one value.
    """
    t = template or Template()
    text = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    rows = turns.select("conv_id", F.struct(F.col("turn"), text("role").alias("role"), text("text").alias("text")).alias("t"))
    whole = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    segment = lambda s, loss: F.struct(s.alias("text"), loss.alias("loss"))
    parts = F.flatten(
        F.transform("turns", lambda x: F.array(segment(_opening(x, t), F.lit(False)), segment(escape(x["text"], t), x["role"].isin(*t.trained)), segment(_closing(x, t), F.lit(False))))
    )
    state = turn_state(F.transform("turns", lambda x: x["role"]))
    whole = whole.select("conv_id", F.concat(F.array(segment(F.lit(t.begin), F.lit(False))), parts).alias("segments"), state.alias("state"))
    return whole.select("conv_id", "segments", F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("formatted"), "state", F.col("state").isin(*ACCEPTED).alias("valid"))


def chat_digests(turns: DataFrame, template: Template | None = None) -> DataFrame:
    """Digests of what can be read back from the formatted conversations."""
    t = template or Template()
    made = format_chats(turns, t)
    loss = F.array_join(F.transform(F.filter("segments", lambda s: s["loss"]), lambda s: unescape(s["text"], t)), "")
    made = made.select("conv_id", "formatted", "state", "valid", loss.alias("loss"), read_back(F.col("formatted"), t).alias("back"))
    spelled = F.array_join(F.transform("back", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    return made.select(
        "conv_id", F.size("back").cast("long").alias("n_turns"), F.sha2(spelled, 256).alias("turns_sha256"), F.length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"), "valid",
    )
