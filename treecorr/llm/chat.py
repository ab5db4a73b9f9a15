"""Chat formatting from event logs.  DataFrame operations only.

A log holds events (conversation, sequence, message, kind, role, text).  Kinds: ``message`` opens a message with its
text, ``delta`` appends, ``edit`` replaces the text, ``regenerate`` discards the text so far and every message that was
opened after this one but before the event (the abandoned branch).  Unknown kinds act like ``delta``.  Events without a
message id are whole messages.  The sequence may be of any type that has an order, also a struct.

The fold first reduces each message by itself (pre-aggregated, so repeated events shrink before the shuffle), then puts
the messages of a conversation in order and renders each as ``<|role|>R<|text|>T<|end|>``.  Inside roles and texts a
control string gets one backslash more after its ``<``; reading back takes one away, so any text survives.  The loss mask
is a list of spans over the UTF-8 bytes of the formatted conversation: assistant texts, without any control string.

Edge cases: null roles and texts are empty; ties in the sequence are ordered by role, text and message id; repeated
rows without a message id are messages of their own; a conversation without events has no row; a message that only
deltas mention is opened by its first delta; null conversation ids are one conversation; an empty log gives an empty
table; a long text is one value of its row, so a conversation must fit a row (2 GB); further columns are ignored,
whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecorr.llm.common import let

OPEN, MIDDLE, CLOSE = "<|role|>", "<|text|>", "<|end|>"
#: The control strings, and others that chat models reserve; none may occur bare inside a text.
_ANGLE, _SQUARE = r"(\|role\|>|\|text\|>|\|end\|>|/?s>)", r"(/?INST\])"


#: Code points of a delta of a streamed turn.
DELTA = 1024


def escape(text: Column) -> Column:
    """Adds a backslash inside every control string, escaped or not."""
    angle = F.regexp_replace(text, r"<(\\*)" + _ANGLE, r"<\\$1$2")
    return F.regexp_replace(angle, r"\[(\\*)" + _SQUARE, r"[\\$1$2")


def unescape(text: Column) -> Column:
    """The inverse of ``escape``."""
    angle = F.regexp_replace(text, r"<\\(\\*)" + _ANGLE, r"<$1$2")
    return F.regexp_replace(angle, r"\[\\(\\*)" + _SQUARE, r"[$1$2")


def as_events(rows: DataFrame, conversation: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """The event log of a table of whole turns: each turn is opened and then streamed in deltas of ``DELTA`` code points.

    Rows that are alike are counted before anything is sent, and share one message with that many ``copies``.
    """
    whole = rows.select(F.col(conversation).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    whole = whole.groupBy("conv_id", "turn", "role", "text").agg(F.count(F.lit(1)).alias("copies"))
    told = whole.withColumn("message_id", F.sha2(F.to_json(F.struct("turn", "role", "text")), 256))
    parts = F.concat(F.array(F.lit("")), F.regexp_extract_all("text", F.lit(f"(?s).{{1,{DELTA}}}"), F.lit(0)))
    each = told.select("conv_id", "turn", "role", "copies", "message_id", F.posexplode(parts).alias("step", "text"))
    return each.select("conv_id", F.struct("turn", "step").alias("seq"), "message_id", F.when(F.col("step") == 0, "message").otherwise("delta").alias("kind"), "role", "text", "copies")


def fold_events(events: DataFrame) -> DataFrame:
    """events: conv_id, seq, message_id, kind, role, text and, if like messages are told once, copies.

    One row per distinct message: conv_id, seq, role, text, copies.
    """
    copies = F.col("copies") if "copies" in events.columns else F.lit(1).cast("long")
    e = events.select("conv_id", "seq", F.col("message_id").cast("string").alias("message_id"), F.coalesce("kind", F.lit("message")).alias("kind"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), copies.alias("copies"))
    alone = e.filter(F.col("message_id").isNull()).groupBy("conv_id", "seq", "role", "text").agg(F.sum("copies").alias("copies"))
    parts = F.sort_array(F.collect_list(F.struct("seq", "kind", "role", "text")))
    one = e.filter(F.col("message_id").isNotNull()).groupBy("conv_id", "message_id").agg(parts.alias("parts"), F.max("copies").alias("copies"))
    resets = F.transform("parts", lambda x, i: F.when(x["kind"].isin("message", "edit", "regenerate"), i + 1).otherwise(0))
    one = one.withColumn("from", F.greatest(F.array_max(resets), F.lit(1))).select(
        "conv_id",
        "message_id",
        F.col("parts")[0]["seq"].alias("seq"),
        F.coalesce(F.get(F.filter(F.transform("parts", lambda x: x["role"]), lambda r: r != ""), F.lit(0)), F.lit("")).alias("role"),
        F.array_join(F.transform(F.slice("parts", F.col("from"), F.size("parts")), lambda x: x["text"]), "").alias("text"),
        F.array_max(F.transform("parts", lambda x: F.when(x["kind"] == "regenerate", x["seq"]))).alias("regenerated"),
        "copies",
    )
    earlier = Window.partitionBy("conv_id").orderBy("seq", "message_id").rowsBetween(Window.unboundedPreceding, -1)
    live = one.withColumn("cut", F.max("regenerated").over(earlier)).filter(F.col("cut").isNull() | (F.col("cut") < F.col("seq")))
    return alone.unionByName(live.select("conv_id", "seq", "role", "text", "copies"))


def render(messages: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans (array of start and length, in UTF-8 bytes of formatted)."""
    m = messages.withColumns({"own": escape(F.col("role")), "said": escape(F.col("text"))})
    head = F.octet_length("own") + len(OPEN) + len(MIDDLE)
    m = m.withColumns({"head": head.cast("long"), "body": F.octet_length("said").cast("long")}).withColumn("bytes", F.col("head") + F.col("body") + len(CLOSE))
    before = Window.partitionBy("conv_id").orderBy("seq", "role", "text").rowsBetween(Window.unboundedPreceding, -1)
    m = m.withColumn("at", F.coalesce(F.sum(F.col("bytes") * F.col("copies")).over(before), F.lit(0)))
    numbers = F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)
    spans = F.when(F.col("role") == "assistant", F.transform(numbers, lambda i: F.struct((F.col("at") + i * F.col("bytes") + F.col("head")).alias("start"), F.col("body").alias("length"))))
    shown = F.concat(F.lit(OPEN), F.col("own"), F.lit(MIDDLE), F.col("said"), F.lit(CLOSE))
    m = m.select("conv_id", "at", F.repeat(shown, F.col("copies").cast("int")).alias("shown"), spans.alias("spans"))
    told = m.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("at", "shown", "spans"))).alias("m"))
    return told.select("conv_id", F.array_join(F.transform("m", lambda x: x["shown"]), "").alias("formatted"), F.flatten(F.filter(F.transform("m", lambda x: x["spans"]), lambda s: s.isNotNull())).alias("loss_spans"))


def format_conversations(events: DataFrame) -> DataFrame:
    return render(fold_events(events))


def read_back(formatted: Column) -> Column:
    """The turns of a formatted conversation as an array of (role, text), parsed from the string alone."""
    parts = F.filter(F.split(formatted, r"<\|end\|>", -1), lambda p: p.startswith(OPEN))
    halves = F.transform(parts, lambda p: F.split(F.substr(p, F.lit(len(OPEN) + 1)), r"<\|text\|>", 2))
    return F.transform(halves, lambda h: F.struct(unescape(h[0]).alias("role"), unescape(h[1]).alias("text")))


def under_loss(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped: the spans are cut out of the formatted conversation's bytes."""
    cut = lambda whole: F.transform(spans, lambda s: unescape(F.substr(whole, s["start"].cast("int") + 1, s["length"].cast("int")).cast("string")))
    return let(formatted.cast("binary"), lambda whole: F.array_join(cut(whole), ""))


def digests(formatted: DataFrame) -> DataFrame:
    """Per conversation what its output says: turns, their digest, the loss text's length and digest, the length."""
    read = formatted.withColumn("t", read_back(F.col("formatted"))).withColumn("loss", under_loss(F.col("formatted"), F.col("loss_spans")))
    flat = F.array_join(F.transform("t", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))), "")
    return read.select(
        "conv_id",
        F.size("t").cast("long").alias("n_turns"),
        F.sha2(flat, 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
