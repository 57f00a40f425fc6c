"""Preference formatting of chosen and rejected conversations, by DataFrame functions alone.

Of each pair the longest common prefix of turns is rendered once, as the prompt; what follows in either is its
completion. The mask of a completion gives the characters that count for a loss: the assistant's turns with their
end marks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

LEARNT = "assistant"


def _mark(role: Column) -> Column:
    return F.concat(F.lit("<|"), role, F.lit("|>\n"))


def render(turns: Column) -> Column:
    """Turns as one text: the role's mark, the text, the end mark."""
    return F.array_join(F.transform(turns, lambda t: F.concat(_mark(t.role), t.text, F.lit("<|end|>\n"))), "")


def learnt(turns: Column) -> Column:
    """Ranges (start, end) of characters of the rendered turns that the assistant wrote, each with its end mark."""
    sized = F.transform(turns, lambda t: F.struct((t.role == LEARNT).alias("own"), F.length(_mark(t.role)).alias("head"), (F.length(t.text) + F.length(F.lit("<|end|>\n"))).alias("body")))
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("found"))
    step = lambda a, t: F.struct((a.at + t["head"] + t.body).alias("at"), F.when(t.own, F.array_append(a.found, F.struct((a.at + t["head"]).alias("start"), (a.at + t["head"] + t.body).alias("end")))).otherwise(a.found).alias("found"))
    return F.aggregate(sized, start, step, lambda a: a.found)


def conversations(rows: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """conv_id and turns (role, text), in order of turn, of each conversation.

    Repeated rows count once; turns of one number are ordered by role and text, those without a number come first;
    a null role or text is empty. Rows without conv_id belong to no conversation.
    """
    clean = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    rows = rows.where(F.col(conv).isNotNull()).select(F.col(conv).cast("long").alias("conv_id"), F.struct(F.col(turn).cast("long").alias("turn"), clean(role).alias("role"), clean(text).alias("text")).alias("t"))
    return rows.groupBy("conv_id").agg(F.transform(F.array_sort(F.collect_set("t")), lambda t: F.struct(t.role.alias("role"), t.text.alias("text"))).alias("turns"))


def answered_otherwise(turns: DataFrame) -> DataFrame:
    """pair_id (the conv_id), chosen and rejected turns, one row for each row of ``conversations``.

    Rejected is the conversation with its last answer replaced by the last answer of the conversation whose id differs
    in the last bit, or by an empty one where there is none. Without an answer both sides are equal.
    """
    own = lambda t: t.role == LEARNT
    last = F.array_max(F.transform("turns", lambda t, i: F.when(own(t), i)))
    other = turns.select(F.col("conv_id").bitwiseXOR(F.lit(1)).alias("conv_id"), F.try_element_at(F.filter("turns", own), F.lit(-1)).getField("text").alias("other")).where("other IS NOT NULL")
    rows = turns.select("conv_id", "turns", last.alias("last")).join(other, "conv_id", "left")
    swapped = F.transform("turns", lambda t, i: F.struct(t.role.alias("role"), F.when(i == F.col("last"), F.coalesce("other", F.lit(""))).otherwise(t.text).alias("text")))
    return rows.select(F.col("conv_id").alias("pair_id"), F.col("turns").alias("chosen"), swapped.alias("rejected"))


def preference_pairs(chosen: DataFrame, rejected: DataFrame, key: str = "pair_id") -> DataFrame:
    """What ``formatted`` gives for each key that both sides have.

    Both sides hold ``key`` and turns (as of ``conversations``). Keys of several rows give all combinations of them;
    an empty side, or keys of one side only, give no row.
    """
    a, b = (side.select(F.col(key).alias("pair_id"), F.col("turns").alias(name)) for side, name in ((chosen, "chosen"), (rejected, "rejected")))
    return formatted(a.join(b, "pair_id"))


def formatted(pairs: DataFrame) -> DataFrame:
    """pair_id, n_prompt_turns, prompt, and of both sides completion and mask, of rows (pair_id, chosen, rejected).

    Of equal conversations all is prompt, and both completions are empty. Texts of any length are rendered whole.
    """
    rows = pairs.select("pair_id", F.col("chosen").alias("a"), F.col("rejected").alias("b"))
    n = F.least(F.size("a"), F.size("b"))
    same = F.zip_with(F.slice("a", 1, n), F.slice("b", 1, n), lambda x, y: (x.role == y.role) & (x.text == y.text))
    first = F.array_position(same, F.lit(False)).cast("int")
    rows = rows.withColumn("k", F.when(first > 0, first - 1).otherwise(n))
    tail = lambda side: F.slice(side, F.col("k") + 1, F.greatest(F.size(side), F.lit(1)))
    rows = rows.select("pair_id", F.col("k").cast("long").alias("n_prompt_turns"), F.slice("a", F.lit(1), F.col("k")).alias("p"), tail("a").alias("a"), tail("b").alias("b"))
    return rows.select("pair_id", "n_prompt_turns", render(F.col("p")).alias("prompt"), render(F.col("a")).alias("chosen"), learnt(F.col("a")).alias("chosen_mask"), render(F.col("b")).alias("rejected"), learnt(F.col("b")).alias("rejected_mask"))
