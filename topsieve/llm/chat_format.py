"""Preference formatting: the turns that two conversations share are rendered once, then either's own completion. DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def render(role: Column, text: Column) -> Column:
    """A turn in the chat template; a null role is "user", a null text is empty."""
    return F.concat(F.lit("<|"), F.coalesce(role, F.lit("user")), F.lit("|>\n"), F.coalesce(text, F.lit("")), F.lit("<|end|>\n"))


def header(role: Column) -> Column:
    """Code points of a turn before its text."""
    return F.length(F.coalesce(role, F.lit("user"))) + 5


def preference_turns(turns: DataFrame, pair_of: Column, is_chosen: Column, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row per rendered turn: pair_id, part (prompt, chosen, rejected or single), conv_id, turn, role, rendered, loss_mask, loss_start, first_difference (the turn; null if none).

    pair_of and is_chosen say for each row which pair its conversation is in and on which side. The prompt is the longest common prefix: all turns
    before the first turn number whose messages (role and text, as a multiset, so repeated and tied rows are compared whatever their order) differ or that only
    one side has; it is given once, from the chosen side. The rest of either side is its completion, where the loss mask is 1 on assistant turns, from code point loss_start of `rendered` on (behind the role's header; null where the mask is 0); prompts
    have mask 0. A null role or text equals only a null one. A conversation without a partner, and rows whose pair or turn is null, are given as part "single" with mask 0. If both sides are
    equal, the whole is prompt. Order within a pair: turn, then role and text.

    Nothing is collected per conversation: turns are compared by (pair, turn) from 16-byte digests, the first difference is a minimum that is
    aggregated before the shuffle, and the texts move once, in the join by pair (left to the size-checked choice of adaptive execution). A conversation
    of any length stays in as many rows as it has turns."""
    rows = turns.select(F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), F.col(role_col).alias("role"), F.col(text_col).alias("text"), pair_of.alias("pair_id"), is_chosen.alias("__chosen"))
    # hashes pass over nulls: whether a part is null goes in beside it
    no_role, no_text = F.col("role").isNull(), F.col("text").isNull()
    mark = F.struct(F.xxhash64(no_role, "role", no_text, "text").alias("h"), F.xxhash64(F.lit(1), no_text, "text", no_role, "role").alias("g"))
    side = rows.where("pair_id is not null and turn is not null").groupBy("pair_id", "turn", "__chosen", mark.alias("mark")).agg(F.count("*").alias("n"))
    # a message that either side has as often cancels out
    turn_ = side.groupBy("pair_id", "turn", "mark").agg(F.sum(F.when(F.col("__chosen"), F.col("n")).otherwise(-F.col("n"))).alias("more"), F.max("__chosen").alias("c"), F.max(~F.col("__chosen")).alias("r"))
    first = turn_.groupBy("pair_id").agg(F.min(F.when(F.col("more") != 0, F.col("turn"))).alias("__first"), F.max("c").alias("__c"), F.max("r").alias("__r"))
    pairs = first.where("__c and __r").select("pair_id", "__first")
    joined = rows.join(pairs.withColumn("__paired", F.lit(True)), "pair_id", "left")
    single = F.col("__paired").isNull() | F.col("turn").isNull()
    shared = F.col("__first").isNull() | (F.col("turn") < F.col("__first"))
    part = F.when(single, "single").when(shared, "prompt").when(F.col("__chosen"), "chosen").otherwise("rejected")
    masked = F.col("part").isin("chosen", "rejected") & (F.col("role") == "assistant")
    return (
        joined.withColumn("part", part)
        .where((F.col("part") != "prompt") | F.col("__chosen"))
        .select("pair_id", "part", "conv_id", "turn", "role", render(F.col("role"), F.col("text")).alias("rendered"), F.when(masked, 1).otherwise(0).alias("loss_mask"), F.when(masked, header(F.col("role"))).alias("loss_start"), F.when(~single, F.col("__first")).alias("first_difference"))
    )


def assemble(rows: DataFrame) -> DataFrame:
    """One training example per pair: prompt, chosen, rejected, and for both completions the spans [start, end) of code points that count for the loss. Only for
    conversations that fit a task's memory; preference_turns() has no such limit."""
    ordered = F.sort_array(F.collect_list(F.struct("turn", "role", "rendered", "loss_mask", "loss_start", "part")))
    pairs = rows.where("part != 'single'").groupBy("pair_id").agg(ordered.alias("__rows"))

    def text(part: str) -> Column:
        return F.array_join(F.transform(F.filter("__rows", lambda r: r["part"] == part), lambda r: r["rendered"]), "")

    def spans(part: str) -> Column:
        start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))

        def step(acc, r):
            end = acc["at"] + F.length(r["rendered"])
            more = F.array(F.struct((acc["at"] + r["loss_start"]).alias("start"), end.alias("end")))
            return F.struct(end.alias("at"), F.when(r["loss_mask"] == 1, F.concat(acc["spans"], more)).otherwise(acc["spans"]).alias("spans"))

        return F.aggregate(F.filter("__rows", lambda r: r["part"] == part), start, step)["spans"]

    return pairs.select("pair_id", text("prompt").alias("prompt"), text("chosen").alias("chosen"), spans("chosen").alias("chosen_spans"), text("rejected").alias("rejected"), spans("rejected").alias("rejected_spans"))
