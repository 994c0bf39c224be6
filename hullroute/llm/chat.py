"""Chat formatting from event logs; DataFrame functions only.

A log row is (conv_id, seq, event, message, role, text). Events: ``message`` starts a message, ``delta`` adds
to its text, ``edit`` replaces it, ``regenerate`` empties it and drops what the later messages had been sent by
then (new deltas follow); of those only the messages that a new ``message`` starts again come back. Logs are
partitioned by conversation once; within a message the events are folded in order of seq, within a conversation
the messages are rendered in order of their number.

The template writes each turn as <|im_start|>role, a line end, the text, <|im_end|>, a line end. Inside roles
and texts every ``<`` followed by any number of backslashes and ``|`` gets one more backslash, so no control
string can occur there and removing one backslash restores the text; line ends and backslashes in roles are
written as \\n and \\\\. The loss mask is the spans of assistant texts, in code points of the formatted string.

Nulls and edge cases: a null text or role is empty; null seq or message sorts first, also against a base or a
regenerate; a null conv_id is a conversation of its own; repeated rows are events each (a repeated ``message``
restarts the same text); ties of seq are ordered by event name, then text, and an event of the same seq as a
regenerate of an earlier message is dropped; an empty log gives an empty result. A conversation is one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, running

#: Fixed values of the template.
START, END = "<|im_start|>", "<|im_end|>"
EVENTS = "conv_id, seq, event, message, role, text"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, r"<(\\*)\|", r"<$1\\|")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"<\\(\\*)\|", r"<$1|")


def _escape_role(role: Column) -> Column:
    return escape(F.replace(F.replace(role, F.lit("\\"), F.lit("\\\\")), F.lit("\n"), F.lit("\\n")))


def _unescape_role(role: Column) -> Column:
    # a backslash pair or \n, whichever comes first: split at pairs, restore line ends between them
    return F.array_join(F.transform(F.split(unescape(role), r"\\\\", -1), lambda x: F.replace(x, F.lit("\\n"), F.lit("\n"))), "\\")


def fold(events: DataFrame, dealt: bool = False) -> DataFrame:
    """conv_id, message, role, text: the final messages. One shuffle, by conversation, none if the log is so dealt."""
    events = events.select("conv_id", "seq", "event", "message", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    dealt = events if dealt else events.repartition("conv_id")
    log = F.array_sort(F.collect_list(F.struct("seq", "event", "text", "role")))
    messages = dealt.groupBy("conv_id", "message").agg(log.alias("log"))
    again = F.filter("log", lambda x: x["event"] == "regenerate")
    again = F.when(F.size(again) > 0, F.struct(F.array_max(F.transform(again, lambda x: x["seq"])).alias("seq")))  # a null seq is the lowest
    earlier = Window.partitionBy("conv_id").orderBy("message").rowsBetween(Window.unboundedPreceding, -1)
    messages = messages.withColumn("again", again).withColumn("cut", F.max("again").over(earlier))
    left = F.filter("log", lambda x: F.col("cut").isNull() | (x["seq"].isNotNull() & F.coalesce(x["seq"] > F.col("cut")["seq"], F.lit(True))))
    messages = messages.select("conv_id", "message", F.size("log").alias("n"), left.alias("log"))
    messages = messages.where((F.size("log") == F.col("n")) | F.exists("log", lambda x: x["event"].eqNullSafe("message")))
    at = F.array_max(F.transform("log", lambda x, i: F.when(x["event"] != "delta", i)))
    base = F.get("log", at)
    after = F.filter(F.slice("log", F.coalesce(at + 2, F.lit(1)), F.size("log")), lambda x: x["event"] == "delta")
    body = F.concat(F.when(at.isNull() | (base["event"] == "regenerate"), "").otherwise(base["text"]), F.array_join(F.transform(after, lambda x: x["text"]), ""))
    named = F.filter("log", lambda x: x["role"] != "")
    return messages.select("conv_id", "message", F.coalesce(F.get(named, F.size(named) - 1)["role"], F.lit("")).alias("role"), body.alias("text"))


def render(messages: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans (start, end in code points), one row per conversation."""
    head = F.concat(F.lit(START), _escape_role(F.col("role")), F.lit("\n"))
    piece = F.struct("message", head.alias("head"), escape(F.col("text")).alias("body"), (F.col("role") == "assistant").alias("loss"))
    turns = messages.groupBy("conv_id").agg(F.array_sort(F.collect_list(piece)).alias("turns"))
    shown = F.array_join(F.transform("turns", lambda t: F.concat(t["head"], t["body"], F.lit(END + "\n"))), "")
    size = F.transform("turns", lambda t: F.char_length(t["head"]) + F.char_length(t["body"]) + len(END) + 1)
    before = running(size, lambda x, y: x + y, F.lit(0))

    def span(turn: Column, at: Column) -> Column:
        start = at + F.char_length(turn["head"])
        return F.struct(turn["loss"].alias("loss"), start.alias("start"), (start + F.char_length(turn["body"])).alias("end"))

    spans = F.filter(F.zip_with("turns", before, span), lambda x: x["loss"])
    return turns.select("conv_id", shown.alias("formatted"), F.transform(spans, lambda x: F.struct(x["start"], x["end"])).alias("loss_spans"))


def parse(formatted: Column) -> Column:
    """The turns (role, text) of a formatted string."""
    parts = F.split(formatted, r"<\|im_start\|>", -1)
    turns = F.slice(parts, 2, F.greatest(F.size(parts) - 1, F.lit(0)))
    cut = F.transform(turns, lambda x: F.struct(F.substring_index(x, "\n", 1).alias("head"), x.alias("whole")))
    return F.transform(
        cut,
        lambda x: F.struct(
            _unescape_role(x["head"]).alias("role"),
            unescape(F.substring(x["whole"], F.char_length(x["head"]) + 2, F.char_length(x["whole"]) - F.char_length(x["head"]) - 1 - len(END) - 1)).alias("text"),
        ),
    )


def masked(formatted: Column, spans: Column) -> Column:
    """The unescaped text under the loss mask."""
    return F.array_join(F.transform(cut(formatted, spans), unescape), "")


def events_of(conversations: DataFrame) -> DataFrame:
    """A table of turns as an event log, dealt by conversation: each row is a message of its own, in order of turn."""
    number = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    return conversations.select("conv_id", F.col("turn").cast("long").alias("seq"), F.lit("message").alias("event"), number.alias("message"), "role", "text")


def format_conversations(conversations: DataFrame) -> DataFrame:
    return render(fold(events_of(conversations), dealt=True))


def digest(rendered: DataFrame) -> DataFrame:
    """Read back from the formatted strings: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars."""
    read = rendered.select("conv_id", F.char_length("formatted").cast("long").alias("formatted_chars"), parse(F.col("formatted")).alias("turns"), masked(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    sha = lambda c: F.sha2(F.encode(c, "utf-8"), 256)
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), sha(said).alias("turns_sha256"), F.char_length("loss").cast("long").alias("loss_chars"), sha(F.col("loss")).alias("loss_sha256"), "formatted_chars")
