"""Preference formatting: one prompt and two masked completions from a chosen and a rejected conversation.

The prompt is the longest run of turns with which both begin (same role and text); it is rendered once. What follows is
rendered for each side, with the character spans that a loss may look at: the assistant's texts. All of it is built from
DataFrame functions.

Edge cases: a null role or text renders as empty, and equals another null; of turns that share a number the smaller role and text come first; if one side
is a prefix of the other its completion is empty, for equal conversations both are; rows with a null conversation id, pairs with a side that has no
turns, and conversations without a partner give no row; empty tables give no rows; other columns are not read. A conversation is a row, so the
longest one must fit in memory, as any text must.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Whose texts are learnt.
LEARNT = "assistant"


def conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, turns): turns in order, as structs of role and text."""
    each = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    held = turns.where("conv_id is not null").groupBy(F.col("conv_id").cast("long").alias("conv_id")).agg(F.array_sort(F.collect_list(each)).alias("all"))
    return held.select("conv_id", F.transform("all", lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text"))).alias("turns"))


def common_prefix(a: Column, b: Column) -> Column:
    """How many turns both begin with."""
    equal = F.zip_with(a, b, lambda x, y: x.eqNullSafe(y))
    first = F.array_position(equal, False)
    return F.when(first == 0, F.size(a)).otherwise(first - 1).cast("int")


def head(turn: Column) -> Column:
    """What stands before a turn's text."""
    return F.concat(F.lit("<"), turn["role"], F.lit(">\n"))


def render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda x: F.concat(head(x), x["text"], F.lit("\n"))), "")


def learnt_spans(turns: Column) -> Column:
    """Begin-end of each learnt text within the rendered turns, in characters, with the line end that closes it."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + F.char_length(head(x))
        end = begin + F.char_length(x["text"]) + 1
        span = F.concat(begin.cast("string"), F.lit("-"), end.cast("string"))
        spans = F.when(x["role"] == LEARNT, F.array_append(acc["spans"], span)).otherwise(acc["spans"])
        return F.struct(end.cast("long").alias("at"), spans.alias("spans"))

    return F.aggregate(turns, start, step, lambda acc: F.array_join(acc["spans"], " "))


def preference_rows(turns: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs has pair_id, chosen_id, rejected_id; gives prompt_turns, prompt, chosen, rejected and both sides' learnt spans."""
    held = conversations(turns)
    chosen, rejected = (held.select(F.col("conv_id").alias(f"{side}_id"), F.col("turns").alias(f"{side}_turns")) for side in ("chosen", "rejected"))
    both = pairs.select("pair_id", "chosen_id", "rejected_id").join(chosen, "chosen_id").join(rejected, "rejected_id")
    return split_pairs(both)


def adjacent_pairs(turns: DataFrame) -> DataFrame:
    """Conversation 2k is the chosen and 2k + 1 the rejected one of pair k: one grouping, no join."""
    held = conversations(turns).select(F.floor(F.col("conv_id") / 2).cast("long").alias("pair_id"), F.pmod("conv_id", F.lit(2)).alias("side"), "turns")
    sides = held.groupBy("pair_id").agg(F.max(F.when(F.col("side") == 0, F.col("turns"))).alias("chosen_turns"), F.max(F.when(F.col("side") == 1, F.col("turns"))).alias("rejected_turns"))
    return split_pairs(sides.where("chosen_turns is not null and rejected_turns is not null"))


def split_pairs(both: DataFrame) -> DataFrame:
    n = common_prefix(F.col("chosen_turns"), F.col("rejected_turns"))
    cut = both.select("pair_id", "chosen_turns", "rejected_turns", n.alias("prompt_turns"))

    def rest(c: str) -> Column:
        return F.slice(c, F.col("prompt_turns") + 1, F.size(c) + 1)

    return cut.select(
        "pair_id", "prompt_turns", render(F.slice("chosen_turns", F.lit(1), F.col("prompt_turns"))).alias("prompt"),
        render(rest("chosen_turns")).alias("chosen"), learnt_spans(rest("chosen_turns")).alias("chosen_spans"),
        render(rest("rejected_turns")).alias("rejected"), learnt_spans(rest("rejected_turns")).alias("rejected_spans"),
    )
