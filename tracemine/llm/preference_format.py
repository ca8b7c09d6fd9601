"""Preference pairs as one shared prompt and two masked completions.

A pair is a chosen and a rejected conversation. Their longest common prefix of turns (equal
role and text) is rendered once as the prompt; what follows is rendered for each side, with
the character ranges that count for the loss: an assistant's text and its end mark. All of
it is built-in functions over one grouping by pair, so a pair's turns meet once. Pairs come
labelled (``format_pairs``) or are made from conversations (``format_branches``): a conversation
against itself with its last answer broken off.

Edge cases: exact repeats of a row count once; rows with one turn number are ordered by role
and text; a null role is ``unknown`` and a null text empty; rows without a conversation id
belong to no pair; a pair with one side has an empty completion on the other; a pair counts
as ``usable`` only if both completions hold an assistant turn. The marks of the template are
taken apart where they occur in a text. A conversation is one output row, however many turns it has.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

END = "<|end|>\n"
#: Characters of the end mark that a completion is trained on.
END_KEPT = len(END) - 1


def _safe(text: Column) -> Column:
    return F.replace(text, F.lit("<|"), F.lit("< |"))


def _head(turn: Column) -> Column:
    return F.concat(F.lit("<|"), turn["role"], F.lit("|>\n"))


def _render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(_head(t), t["text"], F.lit(END))), "")


def _mask(turns: Column) -> Column:
    """``start:end`` of every trained range, by running over the turns once."""
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(state: Column, t: Column) -> Column:
        begin = state["at"] + F.length(_head(t))
        end = begin + F.length(t["text"])
        span = F.concat(begin.cast("string"), F.lit(":"), (end + END_KEPT).cast("string"))
        spans = F.when(t["role"] == "assistant", F.array_append(state["spans"], span)).otherwise(state["spans"])
        return F.struct((end + len(END)).alias("at"), spans.alias("spans"))

    return F.aggregate(turns, start, step, lambda s: F.array_join(s["spans"], ","))


def _rows(turns: DataFrame, *keys: str) -> DataFrame:
    """Different turns with the keys, their role and their safe text."""
    known = " AND ".join(f"{k} IS NOT NULL" for k in keys)
    return turns.where(known).select(*keys, F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role"), F.lit("unknown")).alias("role"), _safe(F.coalesce(F.col("text"), F.lit(""))).alias("text")).distinct()


def _pairs(sides: DataFrame) -> DataFrame:
    """One row per pair from (pair_id, c, r): the turns of the chosen and of the rejected side, in order."""
    same = F.zip_with("c", "r", lambda a, b: F.coalesce((a["role"] == b["role"]) & (a["text"] == b["text"]), F.lit(False)))
    differ = F.array_position(F.col("same"), False)
    found = sides.withColumn("same", same).withColumn("n", F.when(differ == 0, F.size("same")).otherwise(differ - 1).cast("int"))
    rest = lambda name: F.slice(F.col(name), F.col("n") + 1, F.greatest(F.size(name), F.lit(1)))
    parted = found.select("pair_id", "n", F.slice("c", F.lit(1), F.col("n")).alias("p"), rest("c").alias("c"), rest("r").alias("r"))
    speaks = lambda name: F.exists(F.col(name), lambda t: t["role"] == "assistant")
    return parted.select(
        "pair_id",
        F.col("n").cast("long").alias("n_common"),
        _render(F.col("p")).alias("prompt"),
        _render(F.col("c")).alias("chosen"),
        _mask(F.col("c")).alias("chosen_mask"),
        _render(F.col("r")).alias("rejected"),
        _mask(F.col("r")).alias("rejected_mask"),
        (speaks("c") & speaks("r")).alias("usable"),
    )


def format_pairs(turns: DataFrame) -> DataFrame:
    """One row per pair from rows (pair_id, chosen boolean, turn, role, text)."""
    rows = _rows(turns, "pair_id", "chosen")
    grouped = rows.groupBy("pair_id").agg(F.array_sort(F.collect_list(F.struct("chosen", "turn", "role", "text"))).alias("all"))
    side = lambda flag: F.filter(F.col("all"), lambda t: t["chosen"] == F.lit(flag))
    return _pairs(grouped.select("pair_id", side(True).alias("c"), side(False).alias("r")))


def format_branches(conversations: DataFrame) -> DataFrame:
    """One row per conversation (conv_id, turn, role, text), which is its pair's chosen side.

    The rejected side is the same up to the last assistant turn, breaks that answer off in its
    middle, and ends there. Without an assistant turn both sides are equal and not usable.
    """
    rows = _rows(conversations.withColumn("pair_id", F.col("conv_id").cast("long")), "pair_id")
    grouped = rows.groupBy("pair_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("c"))
    places = F.array_position(F.reverse(F.transform("c", lambda t: t["role"])), "assistant")
    last = F.when(places > 0, F.size("c") - places + 1).otherwise(F.size("c") + 1).cast("int")
    half = F.substring(F.col("answer.text"), F.lit(1), F.floor(F.length("answer.text") / 2).cast("int"))
    broken = F.struct(F.col("answer.turn").alias("turn"), F.col("answer.role").alias("role"), half.alias("text"))
    found = grouped.withColumn("last", last).withColumn("answer", F.get("c", F.col("last") - 1))
    kept = F.slice(F.col("c"), F.lit(1), F.col("last") - 1)
    return _pairs(found.select("pair_id", "c", F.when(F.col("answer").isNull(), kept).otherwise(F.concat(kept, F.array(broken))).alias("r")))
