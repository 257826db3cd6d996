"""Preference formatting: pairs of conversations as one prompt and two masked completions.

For each pair the longest common prefix of turns (equal role and equal text, turn after turn) is
found and rendered once as the prompt; what follows in the chosen and in the rejected conversation
is rendered as the two completions. The loss masks name, as character spans of each completion, the texts
of assistant turns; the prompt carries no loss. Everything is a DataFrame expression: a conversation is
gathered into one row (it is one training sample, so its size is bounded by what a model is trained
on), the hot sides are the joins' keys, of which each occurs once.

Defined cases: a null role or text is rendered as empty and equals only another null; turns are ordered
by number, then by role and text, so that repeated turn numbers and repeated rows have one order; rows
with a null conv_id belong to no conversation; identical conversations have an empty completion on both sides; a pair with a
missing side keeps the whole of the other as its prompt-free completion and an empty one for the missing side;
no rows give no rows; other columns are not touched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The markers put around a turn.
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "\n<|end|>\n"


def gather(turns: DataFrame) -> DataFrame:
    """(conv_id, turns): one row a conversation, its turns in order."""
    one = F.struct(F.col("turn"), F.col("role"), F.col("text"))
    return turns.where(F.col("conv_id").isNotNull()).groupBy("conv_id").agg(F.sort_array(F.collect_list(one)).alias("turns"))


def common_prefix(a: Column, b: Column) -> Column:
    """Number of leading turns that are the same in role and text."""
    same = F.zip_with(a, b, lambda x, y: x["role"].eqNullSafe(y["role"]) & x["text"].eqNullSafe(y["text"]) & x.isNotNull() & y.isNotNull())
    differs = F.array_position(same, F.lit(False))
    return F.when(differs > 0, differs - 1).otherwise(F.size(same)).cast("int")


def _head(t: Column) -> Column:
    return F.concat(F.lit(OPEN), F.coalesce(t["role"], F.lit("")), F.lit(MIDDLE))


def _body(t: Column) -> Column:
    return F.coalesce(t["text"], F.lit(""))


def render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(_head(t), _body(t), F.lit(CLOSE))), "")


def loss_spans(turns: Column) -> Column:
    """[start, end) character spans of the assistant texts in render(turns)."""
    span = "array<struct<start:int,end:int>>"
    start = F.struct(F.lit(0).alias("at"), F.array().cast(span).alias("spans"))

    def step(s: Column, t: Column) -> Column:
        begin = s["at"] + F.length(_head(t))
        end = begin + F.length(_body(t))
        mine = F.array(F.struct(begin.cast("int").alias("start"), end.cast("int").alias("end"))).cast(span)
        return F.struct((end + len(CLOSE)).cast("int").alias("at"), F.when(t["role"] == "assistant", F.concat(s["spans"], mine)).otherwise(s["spans"]).alias("spans"))

    return F.aggregate(turns, start, step, lambda s: s["spans"])


def format_pairs(turns: DataFrame, pairs: DataFrame) -> DataFrame:
    """pairs (pair_id, chosen_id, rejected_id) -> pair_id, chosen_id, rejected_id, n_prompt_turns, prompt,
    chosen, rejected, chosen_spans, rejected_spans."""
    conversations = gather(turns)
    none = F.array().cast("array<struct<turn:bigint,role:string,text:string>>")
    both = (
        pairs.join(conversations.select(F.col("conv_id").alias("chosen_id"), F.col("turns").alias("a")), "chosen_id", "left")
        .join(conversations.select(F.col("conv_id").alias("rejected_id"), F.col("turns").alias("b")), "rejected_id", "left")
        .withColumns({"a": F.coalesce("a", none), "b": F.coalesce("b", none)})
    )
    return _formatted(both)


def _formatted(both: DataFrame) -> DataFrame:
    n = F.col("n_prompt_turns")
    cut = both.withColumn("n_prompt_turns", common_prefix(F.col("a"), F.col("b")))
    rest = lambda c: F.slice(F.col(c), n + 1, F.greatest(F.size(c) - n, F.lit(0)))
    cut = cut.withColumns({"p": F.slice("a", 1, n), "x": rest("a"), "y": rest("b")})
    return cut.select(
        "pair_id", "chosen_id", "rejected_id", "n_prompt_turns", render(F.col("p")).alias("prompt"), render(F.col("x")).alias("chosen"), render(F.col("y")).alias("rejected"),
        loss_spans(F.col("x")).alias("chosen_spans"), loss_spans(F.col("y")).alias("rejected_spans"),
    )


def adjacent_pairs(turns: DataFrame) -> DataFrame:
    """format_pairs for conversations 2i (chosen) and 2i + 1 (rejected), in one grouping without joins."""
    one = F.struct(F.col("turn"), F.col("role"), F.col("text"))
    pair = F.shiftright("conv_id", 1)
    odd = F.pmod("conv_id", F.lit(2)) == 1
    none = F.array().cast("array<struct<turn:bigint,role:string,text:string>>")
    both = (
        turns.where(F.col("conv_id").isNotNull()).withColumn("pair_id", pair).groupBy("pair_id")
        .agg(*(F.sort_array(F.collect_list(F.when(side, one))).alias(x) for x, side in (("a", ~odd), ("b", odd))), F.min(F.when(~odd, F.col("conv_id"))).alias("chosen_id"), F.min(F.when(odd, F.col("conv_id"))).alias("rejected_id"))
        .withColumns({"a": F.coalesce("a", none), "b": F.coalesce("b", none)})
    )
    return _formatted(both)
