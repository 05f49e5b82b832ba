"""Chat formatting by a finite-state machine over roles, from a declarative template; SQL functions only.

The template says which role may follow in which state, which strings mark a turn, and whose text
carries loss. Control strings inside roles and texts are escaped one to one, so the formatted text
reads back exactly. A conversation whose turns break the machine is formatted all the same and has
valid = false and the first bad turn's position.

Null text is empty; a null role is the empty role, which no machine accepts. Turns go by turn, then
role, then text (a null turn first), so repeated rows are repeated turns. A null conversation id is
one conversation. Extra columns are not read.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Template:
    """Turn marks, loss roles, the machine (state, role) -> state, and what else counts as control."""

    turn: str = "<|turn|>"
    body: str = "<|body|>"
    end: str = "<|end|>"
    reserved: tuple[str, ...] = ("[/INST]", "[INST]", "</s>", "<s>")
    escape: str = "␛"
    loss_roles: tuple[str, ...] = ("assistant",)
    start: str = "open"
    accept: tuple[str, ...] = ("answered",)
    moves: dict[tuple[str, str], str] = field(
        default_factory=lambda: {
            ("open", "system"): "briefed",
            ("open", "user"): "asked",
            ("briefed", "user"): "asked",
            ("asked", "assistant"): "answered",
            ("answered", "user"): "asked",
        }
    )

    def controls(self) -> list[str]:
        out = [self.turn, self.body, self.end, *self.reserved]
        if len(out) > 9 or any(self.escape in c or not c for c in out):
            raise ValueError("at most nine control strings, none empty or with the escape sign")
        return out

    def escaped(self, text: Column) -> Column:
        text = F.replace(text, F.lit(self.escape), F.lit(self.escape + "0"))
        for k, c in enumerate(self.controls(), 1):
            text = F.replace(text, F.lit(c), F.lit(f"{self.escape}{k}"))
        return text

    def plain(self, text: Column) -> Column:
        for k, c in reversed(list(enumerate(self.controls(), 1))):
            text = F.replace(text, F.lit(f"{self.escape}{k}"), F.lit(c))
        return F.replace(text, F.lit(self.escape + "0"), F.lit(self.escape))


def format_chat(rows: DataFrame, template: Template = Template(), conv_col: str = "conv_id") -> DataFrame:
    """conv_id, n_turns, valid, bad_turn (0-based; null where valid or cut short), segments, formatted, loss_spans.

    segments: array of (text, loss), whose texts joined are `formatted`; loss_spans: array of
    (start, end) code points of the text under the loss mask, end exclusive.
    """
    t = template
    turns = rows.groupBy(F.col(conv_col)).agg(
        F.array_sort(
            F.collect_list(
                F.struct(
                    F.col("turn"),
                    F.coalesce(F.col("role"), F.lit("")).alias("role"),
                    F.coalesce(F.col("text"), F.lit("")).alias("text"),
                )
            )
        ).alias("turns")
    )
    moves = F.create_map(*[F.lit(x) for (s, r), n in t.moves.items() for x in (f"{s}\n{r}", n)])
    machine = F.aggregate(
        "turns",
        F.struct(F.lit(t.start).alias("state"), F.lit(0).alias("at"), F.lit(None).cast("int").alias("bad")),
        lambda acc, turn: F.struct(
            F.coalesce(F.try_element_at(moves, F.concat_ws("\n", acc["state"], turn["role"])), F.lit("broken")).alias("state"),
            (acc["at"] + 1).alias("at"),
            F.when(
                acc["bad"].isNull() & F.try_element_at(moves, F.concat_ws("\n", acc["state"], turn["role"])).isNull(), acc["at"]
            ).otherwise(acc["bad"]).alias("bad"),
        ),
    )
    segments = F.flatten(
        F.transform(
            "turns",
            lambda x: F.array(
                F.struct(F.concat(F.lit(t.turn), t.escaped(x["role"]), F.lit(t.body)).alias("text"), F.lit(False).alias("loss")),
                F.struct(t.escaped(x["text"]).alias("text"), x["role"].isin(*t.loss_roles).alias("loss")),
                F.struct(F.lit(t.end).alias("text"), F.lit(False).alias("loss")),
            ),
        )
    )
    spans = F.aggregate(
        "segments",
        F.struct(F.lit(0).cast("long").alias("at"), F.expr("cast(array() as array<struct<start:bigint,end:bigint>>)").alias("spans")),
        lambda acc, s: F.struct(
            (acc["at"] + F.length(s["text"])).alias("at"),
            F.when(
                s["loss"],
                F.array_append(
                    acc["spans"], F.struct(acc["at"].alias("start"), (acc["at"] + F.length(s["text"])).cast("long").alias("end"))
                ),
            ).otherwise(acc["spans"]).alias("spans"),
        ),
    )
    out = turns.withColumn("fsm", machine).withColumn("segments", segments)
    return out.select(
        F.col(conv_col),
        F.size("turns").cast("long").alias("n_turns"),
        (F.col("fsm.bad").isNull() & F.col("fsm.state").isin(*t.accept)).alias("valid"),
        F.col("fsm.bad").alias("bad_turn"),
        "segments",
        F.array_join(F.transform("segments", lambda s: s["text"]), "").alias("formatted"),
        spans["spans"].alias("loss_spans"),
    )


def read_chat(formatted: DataFrame, template: Template = Template(), conv_col: str = "conv_id") -> DataFrame:
    """conv_id, turns (array of role, text) and loss_text (array of texts) from formatted and loss_spans alone."""
    t = template
    pieces = F.filter(F.split("formatted", _literal(t.end), -1), lambda x: x != "")
    turns = F.transform(
        pieces,
        lambda x: F.struct(
            t.plain(F.substring_index(F.substr(x, F.lit(len(t.turn) + 1)), t.body, 1)).alias("role"),
            t.plain(F.substring_index(x, t.body, -1)).alias("text"),
        ),
    )
    loss = F.transform(
        "loss_spans",
        lambda s: t.plain(F.substr(F.col("formatted"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))),
    )
    return formatted.select(F.col(conv_col), turns.alias("turns"), loss.alias("loss_text"), F.length("formatted").cast("long").alias("formatted_chars"))


def _literal(text: str) -> str:
    return "\\Q" + text + "\\E"
