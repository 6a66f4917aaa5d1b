"""Chat formatting by a finite-state machine over roles and a declarative template. DataFrame functions only.

Each turn gives three segments: header, escaped text, footer; the text of a role in ``loss_roles`` carries
the loss flag. Escaping doubles backslashes and then breaks ``<|`` with one, so a text can never show a
control string, and undoing it in reverse is exact. The machine walks the roles of a conversation and
reports the first turn that its table does not allow; formatting goes on all the same.

Edge cases: a null text or role is empty; turns that tie are ordered by role, then text, and all stay; a
null turn number sorts first; rows of a null conversation form one conversation; an empty table gives an
empty result; other columns are ignored. The text of one conversation is one value, by its very contract.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    start: str = "<|im_start|>"
    after_role: str = "\n"
    end: str = "<|im_end|>\n"
    loss_roles: tuple[str, ...] = ("assistant",)
    #: (state, role) -> state; a state is the role before, or start.
    moves: dict[str, str] = field(default_factory=lambda: {"start>system": "system", "start>user": "user", "system>user": "user", "user>assistant": "assistant", "assistant>user": "user", "assistant>tool": "tool", "tool>assistant": "assistant"})
    final: tuple[str, ...] = ("assistant",)


def escaped(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescaped(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def escaped_role(c: Column) -> Column:
    return F.replace(escaped(c), F.lit("\n"), F.lit("<\\n>"))


def unescaped_role(c: Column) -> Column:
    return unescaped(F.replace(c, F.lit("<\\n>"), F.lit("\n")))


def format_chats(rows: DataFrame, template: Template = Template()) -> DataFrame:
    """(conv_id, segments array<struct<text, loss>>, formatted, first_bad_turn, complete) of rows (conv_id, turn, role, text).

    first_bad_turn: 0-based position of the first turn out of order, null if none; complete: the machine ends in a final state.
    """
    t = template
    one = rows.select("conv_id", F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")).alias("t"))
    conv = one.groupBy("conv_id").agg(F.array_sort(F.collect_list("t")).alias("t"))
    part = lambda c, loss: F.struct(c.alias("text"), loss.alias("loss"))
    three = lambda x: F.array(
        part(F.concat(F.lit(t.start), escaped_role(x["role"]), F.lit(t.after_role)), F.lit(False)),
        part(escaped(x["text"]), x["role"].isin(*t.loss_roles)),
        part(F.lit(t.end), F.lit(False)),
    )
    moves = F.create_map(*(F.lit(v) for kv in t.moves.items() for v in kv))
    step = lambda acc, x: F.struct(
        F.coalesce(F.element_at(moves, F.concat(acc["state"], F.lit(">"), x["role"])), x["role"]).alias("state"),
        (acc["i"] + 1).alias("i"),
        F.coalesce(acc["bad"], F.when(F.element_at(moves, F.concat(acc["state"], F.lit(">"), x["role"])).isNull(), acc["i"])).alias("bad"),
    )
    walk = F.aggregate("t", F.struct(F.lit("start").alias("state"), F.lit(0).alias("i"), F.lit(None).cast("int").alias("bad")), step)
    out = conv.select("conv_id", F.flatten(F.transform("t", three)).alias("segments"), walk.alias("walk"))
    return out.select("conv_id", "segments", F.array_join(F.col("segments.text"), "").alias("formatted"), F.col("walk.bad").alias("first_bad_turn"), F.col("walk.state").isin(*t.final).alias("complete"))


def read_back(chats: DataFrame, template: Template = Template()) -> DataFrame:
    """chats with turns (array<struct<role, text>>) and loss_text (what the loss covers) added, both parsed from formatted alone."""
    t = template
    body = lambda p: F.substr(p, F.lit(len(t.start) + 1))
    cut = lambda p: F.instr(body(p), t.after_role)
    turn = lambda p: F.struct(unescaped_role(F.substr(body(p), F.lit(1), cut(p) - 1)).alias("role"), unescaped(F.substr(body(p), cut(p) + len(t.after_role))).alias("text"))
    chats = chats.withColumn("__pieces", F.split("formatted", "\\Q" + t.end + "\\E"))
    pieces = F.slice("__pieces", F.lit(1), F.size("__pieces") - 1)
    chats = chats.withColumn("turns", F.transform(pieces, turn)).drop("__pieces")
    loss = F.transform(F.filter("turns", lambda x: x["role"].isin(*t.loss_roles)), lambda x: x["text"])
    return chats.withColumn("loss_text", F.array_join(loss, ""))
