"""Event-sourced chat reconstruction and rendering with DataFrame functions only.

An event log (conversation, sequence number, event, message, role, text) is partitioned by conversation
and folded: ``message`` starts a message, ``delta`` appends to it, ``edit`` replaces its text,
``regenerate`` empties it for the deltas that follow, ``delete`` removes it. The final messages are
rendered in one template; control strings inside texts are escaped and can be read back.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

START, END = "<|im_start|>", "<|im_end|>"
#: Control strings all begin so; the escapes keep it out of texts. Fixed values.
OPEN, AMP, OPEN_ESCAPED, AMP_ESCAPED, LINE_ESCAPED = "<|", "&", "&lt;|", "&amp;", "&#10;"
RESETS = ("message", "edit", "regenerate")


def _swap(text: Column, old: str, new: str) -> Column:
    return F.replace(text, F.lit(old), F.lit(new))


def escape(text: Column) -> Column:
    return _swap(_swap(text, AMP, AMP_ESCAPED), OPEN, OPEN_ESCAPED)


def unescape(text: Column) -> Column:
    return _swap(_swap(text, OPEN_ESCAPED, OPEN), AMP_ESCAPED, AMP)


def escape_role(role: Column) -> Column:
    return _swap(escape(role), "\n", LINE_ESCAPED)


def unescape_role(role: Column) -> Column:
    return unescape(_swap(role, LINE_ESCAPED, "\n"))


def fold(events: DataFrame) -> DataFrame:
    """conv_id, pos, role, text of each final message; ``events``: conv_id, seq, event, message_id, role, text.

    Events of a message are taken by sequence number, ties by event, role and text. The text is what
    the last resetting event left, and the deltas after it. A null text adds nothing, a null role is
    that of the message's first event that has one, or empty; events of an unknown kind change
    nothing. Messages stand in the order of their first events.
    """
    item = F.struct("seq", "event", "role", "text")
    grouped = events.groupBy("conv_id", "message_id").agg(F.sort_array(F.collect_list(item)).alias("log"))
    last = F.coalesce(F.array_max(F.transform("log", lambda x, i: F.when(x["event"].isin(*RESETS), i + 1))), F.lit(1))
    kept = F.filter(F.slice("log", last, F.size("log")), lambda x: x["event"].isin("message", "edit", "delta"))
    role = F.coalesce(F.get(F.filter(F.transform("log", lambda x: x["role"]), lambda r: r.isNotNull()), F.lit(0)), F.lit(""))
    gone = F.exists("log", lambda x: x["event"] == "delete")
    final = grouped.where(~F.coalesce(gone, F.lit(False)))
    return final.select(
        "conv_id", "message_id", F.get("log", F.lit(0))["seq"].alias("pos"), role.alias("role"), F.array_join(F.transform(kept, lambda x: F.coalesce(x["text"], F.lit(""))), "").alias("text")
    )


def render(messages: DataFrame, loss_roles: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """conv_id, formatted, loss_spans: one row per conversation.

    ``loss_spans`` has an entry for each message, null or (start, end) in code points of ``formatted``,
    end exclusive: the escaped texts of the roles under the loss mask.
    """
    head = F.concat(F.lit(START), escape_role(F.col("role")), F.lit("\n"))
    rows = messages.withColumn("head", head).withColumn("body", escape(F.col("text")))
    rows = rows.withColumn("turn", F.concat("head", "body", F.lit(f"{END}\n")))
    before = Window.partitionBy("conv_id").orderBy("pos", "message_id").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("start", F.coalesce(F.sum(F.length("turn").cast("long")).over(before), F.lit(0)) + F.length("head"))
    span = F.when(F.col("role").isin(*loss_roles), F.struct(F.col("start").alias("start"), (F.col("start") + F.length("body")).alias("end")))
    rows = rows.select("conv_id", F.struct("pos", "message_id", "turn", span.alias("span")).alias("x"))
    grouped = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("x")).alias("xs"))
    return grouped.select("conv_id", F.array_join(F.transform("xs", lambda x: x["turn"]), "").alias("formatted"), F.transform("xs", lambda x: x["span"]).alias("loss_spans"))


def parse(formatted: Column) -> Column:
    """array<struct<role, body, text>> read back from a rendered conversation; body is still escaped."""
    parts = F.split(formatted, r"<\|im_start\|>")
    turns = F.slice(parts, F.lit(2), F.greatest(F.size(parts) - 1, F.lit(0)))

    def turn(x: Column) -> Column:
        role = F.substring_index(x, "\n", 1)
        body = F.substr(x, F.length(role) + 2, F.length(x) - F.length(role) - (len(END) + 2))
        return F.struct(unescape_role(role).alias("role"), body.alias("body"), unescape(body).alias("text"))

    return F.transform(turns, turn)


def digest(rendered: DataFrame) -> DataFrame:
    """Counts and digests per conversation, all read back: turns from ``formatted``, the loss from what its mask covers there."""
    under = lambda s: F.substr("formatted", (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))
    rows = rendered.withColumn("turns", parse(F.col("formatted")))
    rows = rows.withColumn("loss", F.array_join(F.transform(F.filter("loss_spans", lambda s: s.isNotNull()), lambda s: unescape(under(s))), ""))
    record = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return rows.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(record.cast("binary"), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


def turns_as_events(turns: DataFrame) -> DataFrame:
    """Each row (conv_id, turn, role, text) as an event that makes a message of its own.

    Rows with equal turns stay separate messages, ordered by role and text; null turns come first.
    """
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    return turns.select("conv_id", F.col("turn").alias("seq"), F.lit("message").alias("event"), F.row_number().over(order).alias("message_id"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
