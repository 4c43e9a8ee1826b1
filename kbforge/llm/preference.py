"""Preference formatting: one prompt for the turns that two conversations share, and a completion of each.

Turns of a conversation are in order of turn (then role and text, for equal numbers). The longest common
prefix of the chosen and the rejected conversation, turn by turn in role and text, is rendered once as
prompt; the turns behind it are rendered as the two completions. The mask of a completion is the list of
character spans (begin:end, end exclusive) that a model is trained on: what the assistant says,
with its closing mark. All of it is built-in functions over one shuffle by pair.

Defined cases: a null role counts as empty, a null text as empty; a side that is missing is a conversation
of no turns, so the prompt is empty; rows that repeat are turns each; rows without a pair id are left
out; an empty table gives none; other columns are not read. All turns of one pair meet in one row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"


def _rendered(turns):
    parts = F.transform(turns, lambda t: F.concat(F.lit(OPEN), t["role"], F.lit(MIDDLE), t["text"], F.lit(CLOSE)))
    return F.array_join(parts, "")


def _mask(turns):
    """Spans of the assistant's words in the rendered turns."""
    head = lambda t: F.length(t["role"]) + len(OPEN) + len(MIDDLE)
    whole = lambda t: head(t) + F.length(t["text"]) + len(CLOSE)
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(a, t):
        begin, end = a["at"] + head(t), a["at"] + whole(t)
        spans = F.when(t["role"] == "assistant", F.concat(a["spans"], F.array(F.concat_ws(":", begin, end)))).otherwise(a["spans"])
        return F.struct(end.alias("at"), spans.alias("spans"))

    return F.array_join(F.aggregate(turns, start, step)["spans"], ",")


def pairs(turns: DataFrame) -> DataFrame:
    """turns: pair_id, side (chosen or rejected), turn, role, text.

    Returns pair_id, n_chosen, n_rejected, n_shared (turns), prompt, chosen, rejected, chosen_mask, rejected_mask."""
    t = turns.where(F.col("pair_id").isNotNull() & F.col("side").isin("chosen", "rejected")).select(
        "pair_id", F.struct("side", F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).alias("t")
    )
    both = t.groupBy("pair_id").agg(F.array_sort(F.collect_list("t")).alias("ts"))
    side = lambda name: F.transform(F.filter("ts", lambda x: x["side"] == name), lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text")))
    split = both.select("pair_id", side("chosen").alias("c"), side("rejected").alias("r"))
    n = F.least(F.size("c"), F.size("r"))
    differ = F.filter(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: (i > F.size("c")) | (i > F.size("r")) | (F.try_element_at("c", i) != F.try_element_at("r", i)))
    shared = F.when(F.size(differ) > 0, F.element_at(differ, 1) - 1).otherwise(n)
    at = split.withColumn("n", F.when(n == 0, F.lit(0)).otherwise(shared).cast("int"))
    tail = lambda c: F.when(F.size(c) > F.col("n"), F.slice(c, F.col("n") + 1, F.size(c))).otherwise(F.slice(c, 1, 0))
    cut = at.select("pair_id", F.size("c").cast("long").alias("n_chosen"), F.size("r").cast("long").alias("n_rejected"), F.col("n").cast("long").alias("n_shared"), F.slice("c", F.lit(1), F.col("n")).alias("p"), tail("c").alias("c"), tail("r").alias("r"))
    return cut.select("pair_id", "n_chosen", "n_rejected", "n_shared", _rendered(F.col("p")).alias("prompt"), _rendered(F.col("c")).alias("chosen"), _rendered(F.col("r")).alias("rejected"), _mask(F.col("c")).alias("chosen_mask"), _mask(F.col("r")).alias("rejected_mask"))


def alternate(conversations: DataFrame) -> DataFrame:
    """Turns of a table of conversations as pairs: 2n is the chosen, 2n + 1 the rejected of pair n."""
    c = conversations
    return c.select(F.floor(F.col("conv_id") / 2).alias("pair_id"), F.when(F.pmod("conv_id", F.lit(2)) == 0, "chosen").otherwise("rejected").alias("side"), "turn", "role", "text")
