"""Chat formatting from an event log of conversations.

An event has a conversation, a sequence number, a kind, the turn it belongs to, a role and a
text. ``message`` opens a message of a turn with its text, ``delta`` appends to the turn's last
message, ``edit`` replaces its text, ``regenerate`` empties it and withdraws all that came before
of later turns. Folding is done by running counts over one partitioning by conversation: a message
is the count of openings so far, its text the appended texts since the last event that set it.

Rendered, a turn is ``<s>role[INST]text[/INST]</s>``. In roles and texts a backslash and the four
control strings are written as a backslash and a digit, which no control string contains, so the
written form is read back exactly whatever the texts hold. The loss mask is a list of spans of
code points, one for the text of each assistant turn.

Defined results: a null text is empty and a null role an empty role; rows of one conversation and
sequence number are ordered by turn, role and text; repeated rows are repeated turns; a null
conversation id is a conversation of its own; an event on a turn that has no message opens one; an
empty log gives an empty result. Added columns carry the prefix ``c_``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

from boolsel.llm.columns import only

# What is escaped, with its code after a backslash.
CODES = (("\\", "0"), ("<s>", "1"), ("</s>", "2"), ("[INST]", "3"), ("[/INST]", "4"))
OPEN, CLOSE, BEGIN, END = "<s>", "</s>", "[INST]", "[/INST]"
LEARNED = "assistant"


def escape(text: Column) -> Column:
    for plain, code in CODES:
        text = F.replace(text, F.lit(plain), F.lit("\\" + code))
    return text


def unescape(text: Column) -> Column:
    for plain, code in reversed(CODES):
        text = F.replace(text, F.lit("\\" + code), F.lit(plain))
    return text


def as_events(rows: DataFrame) -> DataFrame:
    """A table of finished messages (conv_id, turn, role, text) as an event log of one event to a message."""
    return only(rows, "conv_id", "turn", "role", "text").select("conv_id", F.col("turn").alias("seq"), F.lit("message").alias("kind"), "turn", "role", "text")


def as_streamed(rows: DataFrame) -> DataFrame:
    """The log that a chat server would keep of the same messages, of which ``fold`` makes them again.

    An assistant's message begins as a draft that a following message answers; it is regenerated, which
    withdraws both, and its text then comes in two deltas. Any other message is a draft that an edit sets
    right. A message's events follow each other, messages go by turn, role and text.
    """
    rows = only(rows, "conv_id", "turn", "role", "text")
    order = ["turn", F.coalesce("role", F.lit("")), F.coalesce("text", F.lit(""))]
    text = F.coalesce("text", F.lit(""))
    half = F.floor(F.length(text) / 2).cast("int")
    event = lambda kind, said, turn=F.col("turn"), role=F.col("role"): F.struct(F.lit(kind).alias("kind"), turn.alias("turn"), role.alias("role"), said.alias("text"))
    nobody = F.lit(None).cast("string")
    edited = F.array(event("message", F.concat(text, F.lit(" ..."))), event("edit", text, role=nobody))
    answered = F.array(
        event("message", F.lit("Let me think")), event("delta", F.lit(" ..."), role=nobody), event("message", F.lit("Go on"), F.col("turn") + 1, F.lit("user")), event("regenerate", nobody, role=nobody),
        event("delta", F.substring(text, F.lit(1), half), role=nobody), event("delta", F.substring(text, half + 1, F.length(text)), role=nobody),
    )
    log = F.when((F.col("role") == LEARNED) & F.col("turn").isNotNull(), answered).otherwise(edited)
    placed = rows.select("conv_id", F.row_number().over(Window.partitionBy("conv_id").orderBy(*order)).alias("c_row"), log.alias("log"))
    made = placed.select("conv_id", "c_row", F.posexplode("log").alias("c_step", "e"))
    return made.select("conv_id", (F.col("c_row") * 8 + F.col("c_step")).cast("bigint").alias("seq"), "e.kind", "e.turn", "e.role", "e.text")


def fold(events: DataFrame) -> DataFrame:
    """The final messages: conv_id, turn, c_no (which message of the turn), role, text."""
    order = ["seq", "turn", "kind", "role", "text"]
    events = only(events, "conv_id", "seq", "kind", "turn", "role", "text")
    e = events.select("conv_id", "seq", "kind", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    later = Window.partitionBy("conv_id").orderBy(F.col("seq").desc()).rangeBetween(Window.unboundedPreceding, -1)
    withdrawn = F.min(F.when(F.col("kind") == "regenerate", F.col("turn"))).over(later)
    live = e.withColumn("c_from", withdrawn).where("c_from is null or turn is null or turn <= c_from")
    so_far = Window.partitionBy("conv_id", "turn").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    opens, sets = F.col("kind") == "message", F.col("kind").isin("message", "edit", "regenerate")
    counted = live.select(
        "*",
        F.sum(F.when(opens, 1).otherwise(0)).over(so_far).alias("c_no"),
        F.sum(F.when(sets, 1).otherwise(0)).over(so_far).alias("c_set"),
        F.row_number().over(so_far).alias("c_at"),
    )
    whole = Window.partitionBy("conv_id", "turn", "c_no")
    latest = counted.withColumn("c_last", F.max("c_set").over(whole))
    part = F.struct("c_at", F.when(F.col("kind") == "regenerate", F.lit("")).otherwise(F.col("text")).alias("text"))
    grouped = latest.groupBy("conv_id", "turn", "c_no").agg(
        F.sort_array(F.collect_list(F.when(F.col("c_set") == F.col("c_last"), part))).alias("parts"),
        F.min_by("role", "c_at").alias("role"),
    )
    text = F.array_join(F.transform("parts", lambda p: p["text"]), "")
    return grouped.select("conv_id", "turn", "c_no", "role", text.alias("text"))


def render(messages: DataFrame) -> DataFrame:
    """One row per conversation: conv_id, c_formatted and c_loss, the spans (start, end) to learn from."""
    head = F.concat(F.lit(OPEN), escape(F.col("role")), F.lit(BEGIN))
    body = escape(F.col("text"))
    turn = messages.select("conv_id", "turn", "c_no", "role", "text", head.alias("head"), body.alias("body"))
    turn = turn.withColumn("shown", F.concat("head", "body", F.lit(END + CLOSE)))
    order = ["turn", "c_no", "role", "text"]
    upto = Window.partitionBy("conv_id").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    turn = turn.withColumn("c_at", F.row_number().over(upto)).withColumn("till", F.sum(F.length("shown")).over(upto))
    start = F.col("till") - F.length("shown") + F.length("head")
    span = F.when(F.col("role") == LEARNED, F.struct(start.alias("start"), (start + F.length("body")).alias("end")))
    grouped = turn.groupBy("conv_id").agg(
        F.sort_array(F.collect_list(F.struct("c_at", "shown"))).alias("turns"), F.sort_array(F.collect_list(span)).alias("c_loss")
    )
    return grouped.select("conv_id", F.array_join(F.transform("turns", lambda t: t["shown"]), "").alias("c_formatted"), "c_loss")


def read_back(formatted: DataFrame) -> DataFrame:
    """From what ``render`` wrote alone: conv_id, c_turns (role, text) and c_learned, the unescaped masked texts."""
    pieces = F.filter(F.split("c_formatted", CLOSE, -1), lambda p: p != "")
    parts = F.transform(pieces, lambda p: F.split(p, r"\[/?INST\]", -1))
    turns = F.transform(parts, lambda p: F.struct(unescape(F.substring(p[0], len(OPEN) + 1, 2**31 - 1)).alias("role"), unescape(p[1]).alias("text")))
    learned = F.transform("c_loss", lambda s: unescape(F.substring(F.col("c_formatted"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))))
    return formatted.select("conv_id", "c_formatted", "c_loss", turns.alias("c_turns"), learned.alias("c_learned"))


def digest(formatted: DataFrame) -> DataFrame:
    """Per conversation, from the written output: turns, their digest, and what the mask lets learn."""
    back = read_back(formatted)
    told = F.array_join(F.transform("c_turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    learned = F.array_join("c_learned", "")
    return back.select(
        "conv_id",
        F.size("c_turns").cast("bigint").alias("n_turns"),
        F.sha2(told.cast("binary"), 256).alias("turns_sha256"),
        F.length(learned).cast("bigint").alias("loss_chars"),
        F.sha2(learned.cast("binary"), 256).alias("loss_sha256"),
        F.length("c_formatted").cast("bigint").alias("formatted_chars"),
    )
