"""Preference formatting by DataFrame functions only.

Two conversations, chosen and rejected, share their longest common prefix of turns (same role and text). The prefix is
rendered once as the prompt; what follows on either side is rendered as a completion with its loss mask: spans of
characters [begin, end) of the completion that are an assistant's text and end mark. Everything else is masked.

A text or role can't forge a turn: a backslash parts each ``<|`` in them.

Defined cases: rows without a conversation id or turn belong to no conversation; repeated rows count once; a null text is
empty, a null role is ``user``; several texts at one turn stand in the order of role and text; equal conversations give
empty completions; a pair that lacks a side has an empty one; texts are kept whole, however long; other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BEGIN, MIDDLE, END = "<|", "|>\n", "<|end|>\n"


def _safe(text: Column) -> Column:
    return F.replace(text, F.lit(BEGIN), F.lit("<\\|"))


def conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, turns array<struct<turn, role, text>>), in order."""
    rows = turns.where("conv_id is not null and turn is not null").select("conv_id", "turn", _safe(F.coalesce("role", F.lit("user"))).alias("role"), _safe(F.coalesce("text", F.lit(""))).alias("text")).distinct()
    return rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))


def _render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(BEGIN), t["role"], F.lit(MIDDLE), t["text"], F.lit(END))), "")


def _mask(turns: Column) -> Column:
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<begin:int,end:int>>").alias("spans"))

    def step(a: Column, t: Column) -> Column:
        begin = a["at"] + F.length(t["role"]) + len(BEGIN) + len(MIDDLE)
        end = begin + F.length(t["text"]) + len(END)
        own = F.array(F.struct(begin.alias("begin"), end.alias("end")))
        return F.struct(end.alias("at"), F.when(t["role"] == "assistant", F.concat(a["spans"], own)).otherwise(a["spans"]).alias("spans"))

    return F.aggregate(turns, start, step, lambda a: a["spans"])


def preference_pairs(pairs: DataFrame) -> DataFrame:
    """pairs: (pair_id, chosen, rejected), both array<struct<turn, role, text>>. Gives pair_id, n_prompt_turns, prompt,
    chosen, chosen_mask, rejected, rejected_mask."""
    none = F.array().cast("array<struct<turn:bigint,role:string,text:string>>")
    rows = pairs.select("pair_id", *[F.coalesce(F.col(c).cast("array<struct<turn:bigint,role:string,text:string>>"), none).alias(c) for c in ("chosen", "rejected")])
    differs = F.expr("filter(transform(chosen, (t, i) -> if(i < size(rejected) and t.role = rejected[i].role and t.text = rejected[i].text, -1, i)), i -> i >= 0)")
    rows = rows.withColumn("n", F.coalesce(F.array_min(differs), F.size("chosen")))
    rest = {c: F.slice(c, F.col("n") + 1, F.greatest(F.size(c) - F.col("n"), F.lit(0))) for c in ("chosen", "rejected")}
    return rows.select(
        "pair_id",
        F.col("n").alias("n_prompt_turns"),
        _render(F.slice("chosen", F.lit(1), F.col("n"))).alias("prompt"),
        *[e.alias(c + s) for c, r in rest.items() for s, e in (("", _render(r)), ("_mask", _mask(r)))],
    )


def swapped_replies(turns: DataFrame) -> DataFrame:
    """Pairs out of a table of single conversations: each, up to its last assistant turn, is the chosen one; the
    rejected one has the last reply of its neighbour (id exclusive-or 1) instead, or no reply where the neighbour has none.
    Conversations without an assistant's turn make no pair."""
    upto = F.array_max(F.transform("turns", lambda t, i: F.when(t["role"] == "assistant", i + 1).otherwise(0)))
    convs = conversations(turns).withColumn("upto", upto).where("upto > 0").select("conv_id", F.slice("turns", F.lit(1), F.col("upto")).alias("turns"))
    other = convs.select(F.col("conv_id").bitwiseXOR(F.lit(1).cast("long")).alias("conv_id"), F.col("turns")[F.size("turns") - 1].alias("reply"))
    rows = convs.join(other, "conv_id", "left")
    last = F.col("turns")[F.size("turns") - 1]
    head = F.slice("turns", F.lit(1), F.size("turns") - 1)
    reply = F.struct(last["turn"].alias("turn"), F.col("reply.role").alias("role"), F.col("reply.text").alias("text"))
    return rows.select(F.col("conv_id").alias("pair_id"), F.col("turns").alias("chosen"), F.when(F.col("reply").isNull(), head).otherwise(F.concat(head, F.array(reply))).alias("rejected"))
