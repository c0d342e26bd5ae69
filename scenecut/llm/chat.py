"""Chat formatting by event sourcing: logs are partitioned by conversation, ordered by sequence, and folded into final messages."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What an event does to its message: set starts it or replaces all of it, delta appends, edit replaces all of it, regenerate empties it (deltas follow), drop removes it.
KINDS = ("set", "delta", "edit", "regenerate", "drop")


@dataclass(frozen=True)
class Template:
    """Marks of a turn. Control strings are a prefix, then a suffix; inside texts a backslash goes between the two (and one more where some are there), so
    no text can hold a control string, and taking one out gives the text back."""

    start: str = "<s>"
    end: str = "</s>\n"
    prefixes: str = r"</?|\[/?|<</?"
    suffixes: str = r"s>|INST\]|SYS>>"
    learned_role: str = "assistant"

    def escaped(self, text: Column) -> Column:
        return F.regexp_replace(text, rf"({self.prefixes})(\\*)({self.suffixes})", r"$1\\$2$3")

    def unescaped(self, text: Column) -> Column:
        return F.regexp_replace(text, rf"({self.prefixes})\\(\\*)({self.suffixes})", "$1$2$3")

    def escaped_role(self, role: Column) -> Column:
        return self.escaped(F.replace(F.replace(role, F.lit("~"), F.lit("~0")), F.lit("\n"), F.lit("~1")))

    def unescaped_role(self, role: Column) -> Column:
        return F.replace(F.replace(self.unescaped(role), F.lit("~1"), F.lit("\n")), F.lit("~0"), F.lit("~"))


def folded(events: DataFrame) -> DataFrame:
    """(conv_id, turns ARRAY<STRUCT<role, text>>) of events(conv_id, seq, message, kind, role, text), one row a conversation.

    A message's text is what its last set, edit or regenerate holds plus the deltas after it, in seq order; its place is that of its
    first event, then by role and text; its role is the first that one of its events names. A message whose last such event is a drop is left out; deltas before
    any other event start from nothing. Null text is empty, null role is empty, null seq comes first. Events of equal seq apply by kind's name, then text:
    repeated rows are applied as often as they come. A null conv_id or message is a key like any other.
    One shuffle, by conversation: messages, then conversations, are aggregated within it. No row is larger than the conversation it returns and its edits.
    """
    by_conversation = events.repartition("conv_id")
    e = F.struct(
        F.col("seq").alias("seq"), F.col("kind").alias("kind"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce("role", F.lit("")).alias("role")
    )
    messages = by_conversation.groupBy("conv_id", "message").agg(F.sort_array(F.collect_list(e)).alias("log"))
    steps = F.aggregate(
        "log",
        F.struct(F.lit("").alias("text"), F.lit("").alias("role"), F.lit(False).alias("gone")),
        lambda s, x: F.struct(
            F.when(x["kind"] == "delta", F.concat(s["text"], x["text"])).otherwise(F.when(x["kind"] == "drop", F.lit("")).otherwise(x["text"])).alias("text"),
            F.when(s["role"] == "", x["role"]).otherwise(s["role"]).alias("role"),
            F.when(x["kind"] == "delta", s["gone"]).otherwise(x["kind"] == "drop").alias("gone"),
        ),
    )
    done = messages.select("conv_id", "message", F.col("log")[0]["seq"].alias("at"), steps.alias("m")).where(~F.col("m.gone"))
    turns = F.sort_array(F.collect_list(F.struct(F.col("at"), F.col("m.role").alias("role"), F.col("m.text").alias("text"))))
    return done.groupBy("conv_id").agg(F.transform(turns, lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def rendered(conversations: DataFrame, template: Template = Template()) -> DataFrame:
    """conversations(conv_id, turns) plus formatted STRING and loss ARRAY<STRUCT<start, len>>: spans, in code points of formatted, of
    the learned role's texts, ends of turns excluded."""
    t = template
    piece = F.transform(
        "turns",
        lambda x: F.struct(
            F.concat(F.lit(t.start), t.escaped_role(x["role"]), F.lit("\n")).alias("head"), t.escaped(x["text"]).alias("body"), (x["role"] == t.learned_role).alias("learned")
        ),
    )
    spans = F.aggregate(
        "pieces",
        F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,len:bigint>>").alias("spans")),
        lambda s, x: F.struct(
            (s["at"] + F.char_length(x["head"]) + F.char_length(x["body"]) + len(t.end)).alias("at"),
            F.when(
                x["learned"],
                F.concat(s["spans"], F.array(F.struct((s["at"] + F.char_length(x["head"])).alias("start"), F.char_length(x["body"]).cast("long").alias("len")))),
            ).otherwise(s["spans"]).alias("spans"),
        ),
        lambda s: s["spans"],
    )
    whole = F.array_join(F.transform("pieces", lambda x: F.concat(x["head"], x["body"], F.lit(t.end))), "")
    return conversations.withColumn("pieces", piece).select(*conversations.columns, whole.alias("formatted"), spans.alias("loss"))


def read_back(formatted: DataFrame, template: Template = Template()) -> DataFrame:
    """formatted(conv_id, formatted, loss) plus turns_back ARRAY<STRUCT<role, text>> and learned ARRAY<STRING>, both taken from the rendered string alone."""
    t = template
    parts = F.filter(F.split("formatted", t.end.replace("\n", r"\n")), lambda x: x != "")
    turn = lambda x: F.struct(
        t.unescaped_role(F.substring_index(F.substring(x, len(t.start) + 1, 1 << 30), "\n", 1)).alias("role"),
        t.unescaped(F.substr(x, F.instr(x, "\n") + 1)).alias("text"),
    )
    return formatted.withColumns({
        "turns_back": F.transform(parts, turn),
        "learned": F.transform("loss", lambda s: t.unescaped(F.substr(F.col("formatted"), (s["start"] + 1).cast("int"), s["len"].cast("int")))),
    })


def from_turns(conversations: DataFrame) -> DataFrame:
    """Events of a table (conv_id, turn, role, text) of whole messages: each row sets a message of its own, at its turn; ties by role, then text."""
    return conversations.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("seq"),
        F.monotonically_increasing_id().alias("message"),
        F.lit("set").alias("kind"), "role", "text",
    )
