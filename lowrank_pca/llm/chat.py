"""Chat formatting in Spark expressions only: collect turns, sort them, merge neighbours of one role, concatenate.

The template: ``<|im_start|>role``, a line feed, the texts, ``<|im_end|>`` and a line feed for each run of turns of
one role; ``<|part|>`` parts the turns of a run. In roles and texts every backslash is doubled and ``<|`` becomes
``<\\|``, so no text can hold a control string and reading back gives every turn as it was.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template.
START, END, PART, LINE = "<|im_start|>", "<|im_end|>\n", "<|part|>", "<|nl|>"
ASSISTANT = "assistant"
TURNS = "array<struct<role:string,text:string>>"


def escaped(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescaped(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def format_chats(rows: DataFrame) -> DataFrame:
    """rows (conv_id, turn, role, text) to conv_id, segments (text, loss) and formatted.

    Turns go by turn, then role, then text (nulls first); repeated rows stay; null roles and texts are empty; a
    null conv_id is a conversation of its own; other columns are not read. Loss falls on assistant texts only.
    """
    own = rows.select(rows["conv_id"], F.struct(rows["turn"].alias("turn"), F.coalesce(rows["role"], F.lit("")).alias("role"), F.coalesce(rows["text"], F.lit("")).alias("text")).alias("t"))
    chats = own.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    turns = F.col("turns")

    def pieces(t: Column, i: Column) -> Column:
        first = (i == 0) | (F.get(turns, i - 1)["role"] != t["role"])
        last = (i == F.size(turns) - 1) | (F.get(turns, i + 1)["role"] != t["role"])
        head = F.concat(F.lit(START), F.replace(escaped(t["role"]), F.lit("\n"), F.lit(LINE)), F.lit("\n"))
        piece = lambda text, loss: F.struct(text.alias("text"), loss.alias("loss"))
        return F.array(
            piece(F.when(first, head).otherwise(F.lit(PART)), F.lit(False)),
            piece(escaped(t["text"]), t["role"] == ASSISTANT),
            piece(F.when(last, F.lit(END)).otherwise(F.lit("")), F.lit(False)),
        )

    chats = chats.select("conv_id", F.flatten(F.transform(turns, pieces)).alias("segments"))
    return chats.withColumn("formatted", F.array_join(F.col("segments")["text"], ""))


def read_chats(chats: DataFrame, *more: str) -> DataFrame:
    """conv_id, turns (role, text), from ``formatted`` alone, formatted and the columns named ``more``."""
    blocks = F.filter(F.split("formatted", F.lit(r"<\|im_end\|>\n")), lambda b: b != "")

    def parsed(b: Column) -> Column:
        body = F.substring(b, F.lit(len(START) + 1), F.length(b))
        head = F.substring_index(body, "\n", 1)
        texts = F.split(F.substring(body, F.length(head) + 2, F.length(body)), F.lit(r"<\|part\|>"))
        role = unescaped(F.replace(head, F.lit(LINE), F.lit("\n")))
        return F.transform(texts, lambda x: F.struct(role.alias("role"), unescaped(x).alias("text")))

    return chats.select("conv_id", F.flatten(F.transform(blocks, parsed)).cast(TURNS).alias("turns"), "formatted", *more)


def read_loss(chats: DataFrame) -> DataFrame:
    """``chats`` (of ``format_chats``) with loss: the unescaped texts under the mask, one after the other.

    The mask lies on the segments; it holds for ``formatted`` only while they make it up, so another text raises.
    """
    under = F.array_join(F.transform(F.filter("segments", lambda s: s["loss"]), lambda s: unescaped(s["text"])), "")
    fits = F.array_join(F.col("segments")["text"], "") == F.col("formatted")
    return chats.withColumn("loss", F.when(fits, under).otherwise(F.raise_error(F.lit("the mask's segments don't make up the formatted text")).cast("string")))


def chat_digest(rows: DataFrame) -> DataFrame:
    """What the formatted output holds of each conversation, read back from it: turns from its control strings, loss
    from its mask. Raises if the mask covers anything but the assistant's texts. For nulls, ties and repeated rows see
    ``format_chats``; an empty table gives no rows."""
    back = read_chats(read_loss(format_chats(rows)), "loss")
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    owed = F.array_join(F.transform(F.filter("turns", lambda t: t["role"] == ASSISTANT), lambda t: t["text"]), "")
    loss = F.when(F.col("loss") == owed, F.col("loss")).otherwise(F.raise_error(F.lit("the loss mask is not that of the assistant's texts")).cast("string"))
    back = back.select("conv_id", F.size("turns").cast("long").alias("n_turns"), said.alias("said"), loss.alias("loss"), "formatted")
    return back.select(
        "conv_id", "n_turns", F.sha2("said", 256).alias("turns_sha256"), F.length("loss").cast("long").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars")
    )
