"""Chat formatting by prefix-target expansion (DataFrame functions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Reversible escapes: after them a text holds none of the characters that open or close a control string.
ESCAPES = (("\\", "\\b"), ("[", "\\i"), ("]", "\\j"), ("<", "\\l"))
#: One formatted turn: tag, space, escaped text, closing mark.
TURN = r"\[(INST|REPLY|ROLE [^\[\]<]*)\] ([^\[\]<]*)(?:\[/INST\]|</s>|\[/ROLE\])"


def escape(text: Column) -> Column:
    for plain, code in ESCAPES:
        text = F.replace(text, F.lit(plain), F.lit(code))
    return text


def unescape(text: Column) -> Column:
    for plain, code in reversed(ESCAPES):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def _opening(role: Column) -> Column:
    return F.when(role == "user", F.lit("[INST] ")).when(role == "assistant", F.lit("[REPLY] ")).otherwise(F.concat(F.lit("[ROLE "), escape(role), F.lit("] ")))


def _closing(role: Column) -> Column:
    return F.when(role == "user", F.lit("[/INST]")).when(role == "assistant", F.lit("</s>")).otherwise(F.lit("[/ROLE]"))


def format_chats(turns: DataFrame) -> DataFrame:
    """One row per assistant turn: all earlier turns and it as text, with only the reply's own text trainable.

    turns: conv_id, turn, role, text and any other columns. Returns conv_id, example (from 0 within its
    conversation), text, loss_start (characters before the mask), loss_length (characters under the mask), complete (the
    text has every turn of the conversation). Turns after the last reply, and conversations without any, come
    as one further example with nothing trainable, so no turn is lost.

    Null role or text: empty. Turns are ordered by turn (nulls first), equal turns by role and text; repeated
    rows stay. Null conv_id: one conversation of its own. No rows: no rows.
    """
    role, text = F.coalesce(F.col("role"), F.lit("")), F.coalesce(F.col("text"), F.lit(""))
    one = F.struct(F.col("turn").alias("t"), role.alias("r"), text.alias("x"))
    conv = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list(one)).alias("turns"))
    parts = conv.select(
        "conv_id",
        F.transform("turns", lambda t: F.struct(
            (t.r == "assistant").alias("reply"), F.length(_opening(t.r)).cast("long").alias("head"),
            F.length(escape(t.x)).cast("long").alias("body"), F.concat(_opening(t.r), escape(t.x), _closing(t.r)).alias("text"),
        )).alias("parts"),
    )
    ends = F.aggregate("parts", F.array(F.lit(0).cast("long")), lambda acc, p: F.concat(acc, F.array(F.element_at(acc, -1) + F.length(p.text))))
    laid = parts.select("conv_id", "parts", F.array_join(F.transform("parts", lambda p: p.text), "").alias("whole"), ends.alias("ends"))
    places = F.filter(
        F.transform("parts", lambda p, i: F.struct(
            i.alias("i"), p.reply.alias("reply"), (F.get(F.col("ends"), i) + p.head).alias("start"), p.body.alias("body"),
            F.get(F.col("ends"), i + 1).alias("end"), (i == F.size("parts") - 1).alias("last"),
        )),
        lambda s: s.reply | s.last,
    )
    return laid.select("conv_id", "whole", F.posexplode(places).alias("example", "s")).select(
        "conv_id", F.col("example").cast("int").alias("example"),
        F.substring(F.col("whole"), F.lit(1), F.col("s.end").cast("int")).alias("text"),
        F.when(F.col("s.reply"), F.col("s.start")).otherwise(F.col("s.end")).alias("loss_start"),
        F.when(F.col("s.reply"), F.col("s.body")).otherwise(F.lit(0)).cast("long").alias("loss_length"),
        F.col("s.last").alias("complete"),
    )


def read_back(examples: DataFrame) -> DataFrame:
    """Per conversation what its examples say: turns parsed from the complete example, loss text from the masks."""
    under = unescape(F.substring(F.col("text"), (F.col("loss_start") + 1).cast("int"), F.col("loss_length").cast("int")))
    got = examples.select(
        "conv_id", "example", under.alias("loss"), F.length("text").cast("long").alias("chars"),
        F.when(F.col("complete"), F.col("text")).alias("all"),
    ).groupBy("conv_id").agg(
        F.sort_array(F.collect_list(F.struct("example", "loss"))).alias("losses"), F.sum("chars").alias("formatted_chars"),
        F.max("all").alias("all"),
    )
    tags, texts = F.regexp_extract_all("all", F.lit(TURN), 1), F.regexp_extract_all("all", F.lit(TURN), 2)
    role = lambda tag: F.when(tag == "INST", "user").when(tag == "REPLY", "assistant").otherwise(unescape(F.substr(tag, F.lit(6))))
    turns = F.zip_with(tags, texts, lambda tag, x: F.concat(role(tag), F.lit("\n"), unescape(x), F.lit("\n")))
    loss = F.array_join(F.transform("losses", lambda s: s.loss), "")
    return got.select(
        "conv_id", F.size(tags).cast("long").alias("n_turns"), F.sha2(F.array_join(turns, ""), 256).alias("turns_sha256"),
        F.length(loss).cast("long").alias("loss_chars"), F.sha2(loss, 256).alias("loss_sha256"), "formatted_chars",
    )
