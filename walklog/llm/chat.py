"""Chat formatting with Spark expressions only.

A conversation's rows become one array of turns, sorted by turn; neighbours of one role share a block. Texts and roles
are escaped so that no angle bracket of theirs is left: a backslash becomes backslash 0, "<" backslash 1, ">"
backslash 2. Markers are the only angle brackets in the output, and reading back is plain splitting.

Nulls: a null text or role counts as empty, null turns sort first, rows without conv_id form one conversation. Equal
turn numbers are ordered by role and text; repeated rows are repeated turns. One conversation is one output row, so its
turns meet in one task by nature.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The template's markers.
OPEN, SHUT, NEXT = "<turn ", "</turn>\n", "<next>"


def escape(c: Column) -> Column:
    for old, new in (("\\", "\\0"), ("<", "\\1"), (">", "\\2")):
        c = F.replace(c, F.lit(old), F.lit(new))
    return c


def unescape(c: Column) -> Column:
    for old, new in (("\\2", ">"), ("\\1", "<"), ("\\0", "\\")):
        c = F.replace(c, F.lit(old), F.lit(new))
    return c


def format_chats(rows: DataFrame) -> DataFrame:
    """conv_id, n_blocks, formatted, loss: array of start and end (code points, end exclusive) of assistant texts."""
    blank = lambda c: F.coalesce(F.col(c), F.lit(""))
    turns = rows.groupBy(F.col("conv_id")).agg(
        F.sort_array(F.collect_list(F.struct(F.col("turn").alias("turn"), blank("role").alias("role"), blank("text").alias("text")))).alias("_turns")
    )
    # each piece: what stands before its text, and its escaped text
    lead = F.transform(
        F.col("_turns"),
        lambda t, i: F.struct(
            F.when(
                (i > 0) & (F.coalesce(F.get(F.col("_turns"), i - 1)["role"], F.lit("")) == t["role"]), F.lit(NEXT)
            ).otherwise(
                F.concat(F.when(i > 0, F.lit(SHUT)).otherwise(F.lit("")), F.lit(OPEN), escape(t["role"]), F.lit(">\n"))
            ).alias("lead"),
            escape(t["text"]).alias("body"),
            (t["role"] == "assistant").alias("learn"),
        ),
    )
    out = turns.select("conv_id", lead.alias("_pieces"))
    out = out.withColumn(
        "formatted",
        F.concat(F.array_join(F.transform("_pieces", lambda p: F.concat(p["lead"], p["body"])), ""), F.lit(SHUT)),
    )
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))
    spans = F.aggregate(
        F.col("_pieces"),
        start,
        lambda a, p: F.struct(
            (a["at"] + F.length(p["lead"]) + F.length(p["body"])).alias("at"),
            F.when(
                p["learn"],
                F.array_append(
                    a["spans"],
                    F.struct(
                        (a["at"] + F.length(p["lead"])).alias("start"),
                        (a["at"] + F.length(p["lead"]) + F.length(p["body"])).alias("end"),
                    ),
                ),
            ).otherwise(a["spans"]).alias("spans"),
        ),
    )["spans"]
    blocks = F.size(F.filter("_pieces", lambda p: p["lead"] != NEXT)).cast("long")
    return out.select("conv_id", blocks.alias("n_blocks"), "formatted", spans.alias("loss"))


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns (array of role and text, as they were before merging) and learned, from formatted and loss alone."""
    blocks = F.filter(F.split(F.col("formatted"), SHUT, -1), lambda b: b != "")

    def turns_of(b: Column) -> Column:
        at = F.instr(b, ">\n")  # roles are escaped: the first ">" ends the marker
        role = unescape(F.substr(b, F.lit(len(OPEN) + 1), at - len(OPEN) - 1))
        return F.transform(
            F.split(F.substr(b, at + 2), NEXT, -1), lambda t: F.struct(role.alias("role"), unescape(t).alias("text"))
        )

    learned = F.array_join(
        F.transform(
            F.col("loss"), lambda s: unescape(F.substr(F.col("formatted"), s["start"] + 1, s["end"] - s["start"]))
        ),
        "",
    )
    return formatted.select("*", F.flatten(F.transform(blocks, turns_of)).alias("turns"), learned.alias("learned"))
