"""Chat formatting: event-sourced conversations folded into final messages, then rendered. DataFrame functions only.

Events are ``(conv_id, msg_id, seq, kind, role, text)``. A message begins anew with each ``message``, ``edit`` or
``regenerate`` event (an edit or regeneration replaces what was there), ``delta`` appends to it, and ``delete`` removes
it. Messages stand in the order of their first event.

Rendering. A turn is ``<s>[ROLE] role [/ROLE] text </s>`` and a newline. Wherever a control string stands inside a role
or a text, after any number of backslashes, one backslash is put before those; reading takes it away again. Markers are
fenced by blanks, so a text that ends in backslashes doesn't touch the marker behind it, and no control string can arise
from a text and its surroundings. The loss mask covers the assistant's texts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Strings with a meaning in this template or in common ones, which texts mustn't contain bare.
CONTROLS = ("<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "[ROLE]", "[/ROLE]")
_ANY = r"(?:</?s>|\[/?INST\]|<</?SYS>>|\[/?ROLE\])"
OPEN, MID, CLOSE = "<s>[ROLE] ", " [/ROLE] ", " </s>\n"
CHUNK = 64  # turns put together at first, so that a long conversation isn't sorted as single turns in one task
RESETS = ("message", "edit", "regenerate")


def escape(text: Column) -> Column:
    return F.regexp_replace(text, rf"(\\*)({_ANY})", r"\\$1$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, rf"\\(\\*)({_ANY})", "$1$2")


def fold_events(events: DataFrame, within: tuple[str, ...] = ()) -> DataFrame:
    """Final messages (conv_id, msg_id, seq, role, text) of ``events``, with the columns ``within``.

    ``within`` names columns that don't differ inside a message and by which, with conv_id, ``events`` are partitioned
    already, so that they needn't be shuffled again.

    Only events from a message's last reset on count; its text is theirs, in order of seq (ties by text). Null texts
    are empty. A message whose last event by seq is ``delete`` is gone; a delta without a reset before it starts from an
    empty text; the role is that of the last event that has one. Unknown kinds are ignored.
    """
    key = ["conv_id", *within, "msg_id"]
    known = events.select(*key, "seq", "kind", "role", F.coalesce("text", F.lit("")).alias("text")).filter(F.col("kind").isin(*RESETS, "delta", "delete"))
    message = Window.partitionBy(*key)
    reset = F.max(F.when(F.col("kind").isin(*RESETS), F.col("seq"))).over(message)
    live = (
        known.withColumn("_from", reset)
        .withColumn("_last", F.max_by("kind", F.struct("seq", F.col("kind") == "delete")).over(message))
        .withColumn("_first", F.min("seq").over(message))
        .withColumn("_role", F.max_by("role", F.when(F.col("role").isNotNull(), F.col("seq"))).over(message))
        .filter((F.col("_last") != "delete") & (F.col("_from").isNull() | (F.col("seq") >= F.col("_from"))) & (F.col("kind") != "delete"))
    )
    parts = F.sort_array(F.collect_list(F.struct("seq", F.when(F.col("kind").isin(*RESETS), 0).otherwise(1).alias("late"), "text")))
    return (
        live.groupBy(*key)
        .agg(F.first("_first").alias("seq"), F.first("_role").alias("role"), parts.alias("parts"))
        .select(*key, "seq", F.coalesce("role", F.lit("")).alias("role"), F.array_join(F.transform("parts", lambda p: p["text"]), "").alias("text"))
    )


def chunk_of(seq: Column) -> Column:
    return F.floor(seq / CHUNK)


def render(messages: DataFrame, chunk: Column | None = None) -> DataFrame:
    """One row for each conversation: conv_id, n_turns, formatted, turns.

    ``turns`` has, in order, for each turn its length in ``formatted`` and where inside it the loss mask begins and how
    long it is (code points, -1 and 0 outside assistants' turns). Messages are ordered by (seq, msg_id, role, text).
    ``chunk``: where messages are partitioned by conv_id and their ``chunk_of(seq)`` already, the column that holds it.
    """
    role, text = escape(F.coalesce("role", F.lit(""))), escape(F.coalesce("text", F.lit("")))
    head = F.concat(F.lit(OPEN), role, F.lit(MID))
    lossy = F.coalesce(F.col("role") == "assistant", F.lit(False))
    turn = messages.select(
        "conv_id",
        (chunk_of(F.col("seq")) if chunk is None else chunk).alias("chunk"),
        F.struct("seq", "msg_id", "role", F.concat(head, text, F.lit(CLOSE)).alias("out"), F.when(lossy, F.length(head)).otherwise(-1).alias("begin"), F.when(lossy, F.length(text)).otherwise(0).alias("size")).alias("turn"),
    )
    chunks = turn.groupBy("conv_id", "chunk").agg(F.sort_array(F.collect_list("turn")).alias("t"))
    short = chunks.select(
        "conv_id",
        F.struct(
            "chunk",
            F.array_join(F.transform("t", lambda t: t["out"]), "").alias("out"),
            F.transform("t", lambda t: F.struct(F.length(t["out"]).alias("length"), t["begin"].alias("begin"), t["size"].alias("size"))).alias("turns"),
        ).alias("c"),
    )
    return (
        short.groupBy("conv_id")
        .agg(F.sort_array(F.collect_list("c")).alias("c"))
        .select(
            "conv_id",
            F.aggregate("c", F.lit(0).cast("long"), lambda n, c: n + F.size(c["turns"])).alias("n_turns"),
            F.array_join(F.transform("c", lambda c: c["out"]), "").alias("formatted"),
            F.flatten(F.transform("c", lambda c: c["turns"])).alias("turns"),
        )
    )


def read_back(formatted: Column) -> Column:
    """The (role, text) turns of a formatted conversation."""
    turns = F.filter(F.split(formatted, r"(?<!\\)</s>\n"), lambda t: t != "")
    inner = F.transform(turns, lambda t: F.substring(t, len(OPEN) + 1, 2**31 - 1))
    cut = F.transform(inner, lambda t: F.split(t, r" (?<!\\)\[/ROLE\] ", 2))
    return F.transform(cut, lambda p: F.struct(unescape(p[0]).alias("role"), unescape(F.substring(p[1], F.lit(1), F.length(p[1]) - 1)).alias("text")))


def loss_texts(messages_out: DataFrame) -> DataFrame:
    """conv_id and the array of texts under the loss mask, unescaped, cut out of ``formatted`` by the spans."""
    ends = F.split("formatted", r"(?<=(?<!\\)</s>\n)")
    masked = F.filter(F.arrays_zip(ends.alias("out"), F.col("turns").alias("turn")), lambda z: z["turn"]["begin"] >= 0)
    return messages_out.select("*", F.transform(masked, lambda z: unescape(F.substring(z["out"], z["turn"]["begin"] + 1, z["turn"]["size"]))).alias("loss"))


def turns_as_events(conversations: DataFrame) -> DataFrame:
    """Rows by turn as complete messages; rows that repeat a turn are messages of their own, ordered by role and text.

    They are partitioned by conv_id and ``chunk``, a run of turns: one shuffle serves numbering, folding and rendering.
    """
    dealt = conversations.select("conv_id", chunk_of(F.col("turn")).alias("chunk"), "turn", "role", "text").repartition("conv_id", "chunk")
    again = F.row_number().over(Window.partitionBy("conv_id", "chunk", "turn").orderBy("role", "text"))
    place = F.lpad(F.coalesce(F.col("turn").cast("string"), F.lit("")), 20, "0")
    message = F.concat_ws(":", place, F.lpad(again.cast("string"), 10, "0"))
    return dealt.select("conv_id", "chunk", message.alias("msg_id"), F.col("turn").alias("seq"), F.lit("message").alias("kind"), "role", "text")


def format_turns(conversations: DataFrame) -> DataFrame:
    """``conversations(conv_id, turn, role, text)`` rendered: texts move once by (conv_id, chunk) and once by conv_id."""
    return render(fold_events(turns_as_events(conversations), within=("chunk",)), F.col("chunk"))
