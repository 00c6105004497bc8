"""Chat logs: cumulative snapshots collapse to maximal conversations, which are then rendered."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _turn_keys(turns: DataFrame, conv_col: str) -> DataFrame:
    """Each turn with its place and the two running hashes of the conversation up to it.

    A turn hashes with its place, so the XOR of the hashes of places 0..i stands for the whole
    ordered prefix; it rolls in one pass and cannot overflow.
    """
    order = Window.partitionBy("conv_id").orderBy(F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text").asc_nulls_first())
    placed = turns.select(
        F.col(conv_col).alias("conv_id"),
        "turn",
        "role",
        "text",
    ).withColumn("place", F.row_number().over(order))

    def h(seed: int) -> Column:
        # Nulls hash apart from empty strings.
        return F.xxhash64(F.lit(seed), "place", F.col("role").isNull(), "role", F.col("text").isNull(), "text")

    running = order.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = Window.partitionBy("conv_id")
    return (
        placed.withColumns({"a": h(1), "b": h(2)})
        .withColumns({"pa": F.bit_xor("a").over(running), "pb": F.bit_xor("b").over(running)})
        .withColumn("n", F.count(F.lit(1)).over(last))
    )


def collapse_snapshots(turns: DataFrame, conv_col: str = "conv_id") -> DataFrame:
    """Turns of the maximal conversations: no other conversation starts with all of theirs.

    Columns conv_id, place (1-based), role, text, n_turns. Of conversations with equal turns the
    one with the smallest id stays. Turns are ordered by turn, role, text (nulls first), so ties
    and repeated rows have a defined place. A null conv_id is a conversation of its own. An empty
    table gives an empty result.
    """
    keyed = _turn_keys(turns, conv_col)
    proper = keyed.filter("place < n").select("place", "pa", "pb").distinct()
    whole = keyed.filter("place = n").groupBy("n", "pa", "pb").agg(F.min("conv_id").alias("conv_id"))
    kept = whole.join(
        proper, (whole.n == proper.place) & (whole.pa == proper.pa) & (whole.pb == proper.pb), "left_anti"
    ).select(F.col("conv_id").alias("kept_id"))
    return keyed.join(kept, F.col("conv_id").eqNullSafe(F.col("kept_id")), "left_semi").select(
        "conv_id", "place", "role", "text", F.col("n").alias("n_turns")
    )


def render_turn(role: Column, text: Column) -> Column:
    """One turn in the chat layout; nulls render as empty strings."""
    return F.concat(F.lit("<|"), F.coalesce(role, F.lit("")), F.lit("|>\n"), F.coalesce(text, F.lit("")), F.lit("\n<|end|>\n"))


def render_conversations(turns: DataFrame, conv_col: str = "conv_id") -> DataFrame:
    """One row for each maximal conversation: conv_id, n_turns, rendered.

    The text of a conversation is one value, so its turns meet in one row; that is bounded by the
    conversation itself, not by the input.
    """
    kept = collapse_snapshots(turns, conv_col)
    return (
        kept.select("conv_id", "n_turns", "place", render_turn(F.col("role"), F.col("text")).alias("piece"))
        .groupBy("conv_id", "n_turns")
        .agg(F.sort_array(F.collect_list(F.struct("place", "piece"))).alias("pieces"))
        .select("conv_id", "n_turns", F.array_join(F.col("pieces.piece"), "").alias("rendered"))
    )
