"""Chat formatting with Spark expressions only.

A conversation becomes one string. Every run of turns with the same role is one block

    ``<s>`` role ``[HEAD]`` text ``[NEXT]`` text ... ``</s>``

so adjacent turns of one role are merged, yet can be told apart again. Inside roles and texts a backslash is put
after every ``<`` and ``[``; since each of them gets exactly one, taking it away again restores the text, and no
control string of this or of another bracketed template can appear verbatim inside a text.

Defined results: a null text or role is empty; turns are ordered by (turn, role, text), a null turn comes first;
repeated rows stay; rows with a null conversation id form one conversation; an empty table gives an empty result;
other columns are left behind. A conversation is one row of the result and so has to fit in a task's memory.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ndv.llm.common import cells_of, cut_out, prefixes

# fixed values of the template
OPEN, HEAD, NEXT, CLOSE = "<s>", "[HEAD]", "[NEXT]", "</s>"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, r"([<\[])", r"$1\\")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"([<\[])\\", "$1")


def format_chats(
    turns: DataFrame,
    conv_col: str = "conv_id",
    turn_col: str = "turn",
    role_col: str = "role",
    text_col: str = "text",
    learn_role: str = "assistant",
) -> DataFrame:
    """``conv_col, formatted, mask, n_blocks``; ``mask`` lists (start, length) in code points of what is learned."""
    row = F.struct(
        F.col(turn_col).alias("turn"),
        F.coalesce(F.col(role_col), F.lit("")).alias("role"),
        F.coalesce(F.col(text_col), F.lit("")).alias("text"),
    )
    chats = turns.groupBy(F.col(conv_col).alias("conv")).agg(F.array_sort(F.collect_list(row)).alias("turns"))
    # per turn: the string that stands before its text, its escaped text, and whether it is learned
    last = F.size("turns") - 1
    pieces = F.transform(
        "turns",
        lambda t, i: F.struct(
            F.when((i > 0) & (F.get(F.col("turns"), i - 1)["role"] == t["role"]), F.lit(NEXT))
            .otherwise(F.concat(F.when(i > 0, F.lit(CLOSE)).otherwise(F.lit("")), F.lit(OPEN), escape(t["role"]), F.lit(HEAD)))
            .alias("lead"),
            escape(t["text"]).alias("text"),
            (t["role"] == learn_role).alias("learned"),
            F.when(i == last, F.lit(CLOSE)).otherwise(F.lit("")).alias("tail"),
        ),
    )
    chats = chats.select("conv", pieces.alias("pieces"))
    size = lambda p: F.length(p["lead"]) + F.length(p["text"]) + F.length(p["tail"])
    begin = prefixes(F.col("pieces"), size, F.lit(0), lambda a, b: a + b, "int")
    learned = F.filter(F.arrays_zip(F.col("pieces").alias("piece"), begin.alias("begin")), lambda x: x["piece"]["learned"])
    placed = F.transform(learned, lambda x: F.struct((x["begin"] + F.length(x["piece"]["lead"])).alias("start"), F.length(x["piece"]["text"]).alias("length")))
    return chats.select(
        F.col("conv").alias(conv_col),
        F.array_join(F.transform("pieces", lambda p: F.concat(p["lead"], p["text"], p["tail"])), "").alias("formatted"),
        placed.alias("mask"),
        F.size(F.filter("pieces", lambda p: p["lead"] != NEXT)).cast("long").alias("n_blocks"),
    )


def read_back(formatted: Column) -> Column:
    """Array of (role, text) of all turns, parsed from a formatted string alone."""
    blocks = F.filter(F.split(formatted, OPEN, -1), lambda b, i: i > 0)
    parsed = F.transform(
        blocks,
        lambda b: F.struct(
            F.substring_index(b, HEAD, 1).alias("role"),
            F.split(F.substring_index(F.substring_index(b, HEAD, -1), CLOSE, 1), r"\[NEXT\]", -1).alias("texts"),
        ),
    )
    return F.flatten(
        F.transform(
            parsed,
            lambda b: F.transform(
                b["texts"], lambda t: F.struct(unescape(b["role"]).alias("role"), unescape(t).alias("text"))
            ),
        )
    )


def learned_text(formatted: Column, mask: Column) -> Column:
    """All text under the mask, unescaped, in order, nothing between."""
    # bound by a lambda, so that the cells are made once
    whole = F.array(F.struct(cells_of(formatted).alias("cells"), mask.alias("mask")))
    piece = lambda s: lambda m: unescape(cut_out(s["cells"], m["start"], m["start"] + m["length"]))
    return F.get(F.transform(whole, lambda s: F.array_join(F.transform(s["mask"], piece(s)), "")), F.lit(0))
