"""Chat formatting with a grammar round trip.

A conversation is rendered as ``<s>`` and, for each turn,
``[INST]`` level role ``[/INST]`` text ``</s>``. A deterministic parser cuts the
rendered text at every control string, accepts it only if the control strings
follow the grammar, and gives the turns back. Where they differ from the source
the conversation is rendered again at the next level: 0 leaves texts alone, 1
escapes the backslash and the first sign of each control string, 2 writes texts
in hexadecimal. The first level that comes back identical is kept.

Turns are ordered by turn, then role and text, nulls first. Null texts and roles
are empty. Repeated rows are turns of their own. A null conv_id is a conversation
like others. Empty tables give empty results. Extra columns are not read. A whole
conversation is one rendered value, so it has to fit one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let

CONTROL = r"</?s>|\[/?INST\]"
LEVELS = 3


def escaped(text: Column, level: int) -> Column:
    if level == 0:
        return text
    if level == 1:
        out = F.replace(text, F.lit("\\"), F.lit("\\b"))
        out = F.regexp_replace(out, r"<(/?s>)", r"\\l$1")
        return F.regexp_replace(out, r"\[(/?INST\])", r"\\q$1")
    return F.lower(F.hex(F.encode(text, "utf-8")))


def unescaped(text: Column, level: Column) -> Column:
    plain = F.replace(F.replace(F.replace(text, F.lit("\\q"), F.lit("[")), F.lit("\\l"), F.lit("<")), F.lit("\\b"), F.lit("\\"))
    return F.when(level == "0", text).when(level == "1", plain).otherwise(F.decode(F.unhex(text), "utf-8"))


def render(turns: Column, level: int) -> Column:
    one = lambda t: F.concat(F.lit(f"[INST]{level}"), escaped(t["role"], level), F.lit("[/INST]"), escaped(t["text"], level), F.lit("</s>"))
    return F.concat(F.lit("<s>"), F.array_join(F.transform(turns, one), ""))


def parse(formatted: Column) -> Column:
    """array<struct<role,text>>, or null where the control strings break the grammar."""
    def turns(parts: Column, marks: Column) -> Column:
        n = F.floor(F.size(marks) / 3).cast("int")
        grammar = F.concat(F.lit("<s>"), F.repeat(F.lit("[INST][/INST]</s>"), n))
        gaps = F.forall(F.sequence(F.lit(0), n), lambda i: F.get(parts, F.when(i == 0, F.lit(0)).otherwise(3 * i + 1)) == "") & (F.get(parts, F.lit(1)) == "")
        cut = F.transform(F.sequence(F.lit(1), n), lambda i: let(F.get(parts, 3 * i - 1), lambda head: F.struct(
            unescaped(F.substring(head, 2, 1 << 30), F.substring(head, 1, 1)).alias("role"),
            unescaped(F.get(parts, 3 * i), F.substring(head, 1, 1)).alias("text"))))
        return F.when((F.array_join(marks, "") == grammar) & gaps & (n >= 1), cut)

    return let(F.split(formatted, CONTROL, -1), lambda p: let(F.regexp_extract_all(formatted, F.lit(CONTROL), F.lit(0)), lambda m: turns(p, m)))


def format_conversations(turns: DataFrame) -> DataFrame:
    """conv_id, level, formatted, loss_spans (code points, end exclusive, of the assistant texts as rendered)."""
    row = F.struct(F.col("turn"), F.coalesce(F.col("role"), F.lit("")).alias("role"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    source = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list(row)).alias("_rows"))
    source = source.withColumn("_turns", F.transform("_rows", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))))
    level = F.lit(-1)
    for k in reversed(range(LEVELS)):
        level = F.when(parse(render(F.col("_turns"), k)) == F.col("_turns"), F.lit(k)).otherwise(level)
    chosen = source.withColumn("level", level)
    text = F.raise_error(F.lit("a conversation does not come back from any level")).cast("string")
    for k in reversed(range(LEVELS)):
        text = F.when(F.col("level") == k, render(F.col("_turns"), k)).otherwise(text)
    return chosen.select("conv_id", "level", text.alias("formatted")).withColumn("loss_spans", loss_spans(F.col("formatted")))


def loss_spans(formatted: Column) -> Column:
    """Places of assistant texts, from the rendered text alone."""
    def walk(parts: Column) -> Column:
        n = F.floor((F.size(parts) - 2) / 3).cast("int")
        heads = F.transform(F.sequence(F.lit(1), n), lambda i: F.struct(
            F.get(parts, 3 * i - 1).alias("head"), F.char_length(F.get(parts, 3 * i)).alias("body")))
        start = F.struct(F.lit(3).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))

        def step(state: Column, x: Column) -> Column:
            begin = state["at"] + 13 + F.char_length(x["head"])
            spans = F.when(is_assistant(x["head"]), F.concat(state["spans"], F.array(F.struct(begin.alias("start"), (begin + x["body"]).alias("end"))))).otherwise(state["spans"])
            return F.struct((begin + x["body"] + 4).alias("at"), spans.alias("spans"))

        return F.aggregate(heads, start, step)["spans"]

    return let(F.split(formatted, CONTROL, -1), walk)


def is_assistant(head: Column) -> Column:
    return unescaped(F.substring(head, 2, 1 << 30), F.substring(head, 1, 1)) == "assistant"


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, n_turns, turns_sha256, loss_chars, loss_sha256, formatted_chars, level: all from the rendered text."""
    out = formatted.withColumn("_turns", parse(F.col("formatted")))
    joined = F.array_join(F.transform("_turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    masked = F.transform("loss_spans", lambda s: unescaped(F.substring(F.col("formatted"), s["start"] + 1, s["end"] - s["start"]), F.col("level").cast("string")))
    return out.withColumn("_loss", F.array_join(masked, "")).select(
        "conv_id", F.size("_turns").cast("long").alias("n_turns"), F.sha2(joined, 256).alias("turns_sha256"),
        F.char_length("_loss").cast("long").alias("loss_chars"), F.sha2("_loss", 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"), F.col("level").cast("long").alias("level"))
