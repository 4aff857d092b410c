"""Chat formatting with cumulative-snapshot collapse, in DataFrame operations only.

A log often holds the same conversation again and again, each time a turn longer. Every turn's
prefix gets a rolling hash: the running sum of keyed hashes of (turn, role, text), two sums of 44
bits each. A conversation whose whole hash equals that of a proper prefix of another one is
left out by an anti-join; of equal conversations the smallest conv_id stays. What stays is
rendered turn by turn between role markers.

Running sums take two steps (sums of CHUNK turns, then inside a chunk), and rendered text comes in
parts of at most CHUNK turn numbers, so the texts of a very long conversation never meet in one task. A part with
more than CHUNK rows, as turns may hold several, comes in pieces of CHUNK rows; ranking them is a sort that can spill.

Rows with a null conv_id or turn are left out: they can't be placed. Null roles render as
``user``, null texts as empty (but hash apart from both). Repeated rows count once. Two
different rows of one turn both stay, ordered by role and text. Markers inside texts are
broken up. Empty tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

CHUNK = 512
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def _turns(rows: DataFrame) -> DataFrame:
    t = rows.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return t.where("conv_id is not null and turn is not null").distinct()


def _hashed(turns: DataFrame) -> DataFrame:
    part = lambda seed: F.shiftright(F.xxhash64(F.lit(seed), "turn", F.col("role").isNull(), F.coalesce("role", F.lit("")), F.col("text").isNull(), F.coalesce("text", F.lit(""))), 20)
    return turns.select("conv_id", "turn", part(1).alias("h1"), part(2).alias("h2"), F.floor(F.col("turn") / CHUNK).alias("chunk"))


def _wrapped(c: Column) -> Column:
    """Sums are taken modulo 2**44, so they never overflow."""
    return F.pmod(c, F.lit(1 << 44))


def _chunk_sums(turns: DataFrame) -> DataFrame:
    g = _hashed(turns).groupBy("conv_id", "chunk")
    return g.agg(_wrapped(F.sum("h1")).alias("h1"), _wrapped(F.sum("h2")).alias("h2"), F.count("*").alias("n"), F.max("turn").alias("last"))


def prefixes(turns: DataFrame) -> DataFrame:
    """(conv_id, turn, h1, h2, n): hash and length of the prefix that ends with each turn."""
    by_turn = _hashed(turns).groupBy("conv_id", "chunk", "turn").agg(_wrapped(F.sum("h1")).alias("h1"), _wrapped(F.sum("h2")).alias("h2"), F.count("*").alias("n"))
    before = Window.partitionBy("conv_id").orderBy("chunk").rowsBetween(Window.unboundedPreceding, -1)
    starts = _chunk_sums(turns).select("conv_id", "chunk", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}_0") for c in ("h1", "h2", "n")])
    inside = Window.partitionBy("conv_id", "chunk").orderBy("turn").rowsBetween(Window.unboundedPreceding, 0)
    run = by_turn.select("conv_id", "chunk", "turn", *[F.sum(c).over(inside).alias(c) for c in ("h1", "h2", "n")])
    both = lambda c: _wrapped(_wrapped(F.col(c)) + _wrapped(F.col(f"{c}_0"))).alias(c)
    return run.join(starts, ["conv_id", "chunk"]).select("conv_id", "turn", both("h1"), both("h2"), (F.col("n") + F.col("n_0")).alias("n"))


def maximal(turns: DataFrame) -> DataFrame:
    """conv_id of the conversations that stay."""
    whole = _chunk_sums(turns).groupBy("conv_id").agg(_wrapped(F.sum("h1")).alias("h1"), _wrapped(F.sum("h2")).alias("h2"), F.sum("n").alias("n"), F.max("last").alias("last"))
    once = whole.groupBy("h1", "h2", "n").agg(F.min("conv_id").alias("conv_id"))
    last = whole.select("conv_id", "last")
    proper = prefixes(turns).join(last, "conv_id").where("turn < last").select("h1", "h2", "n").distinct()
    return once.join(proper, ["h1", "h2", "n"], "left_anti").select("conv_id")


def render(rows: DataFrame) -> DataFrame:
    """conv_id, part, piece, n_turns, rendered for every conversation that stays."""
    turns = _turns(rows).withColumn("part", F.floor(F.col("turn") / CHUNK).cast("long"))
    # a conversation's parts are looked up one by one, so texts are dealt by part, not by conversation
    parts = _chunk_sums(turns).select("conv_id", F.col("chunk").cast("long").alias("part"))
    stay = turns.join(parts.join(maximal(turns), "conv_id"), ["conv_id", "part"])
    in_part = Window.partitionBy("conv_id", "part").orderBy("turn", "role", "text")
    safe = lambda c: F.replace(F.replace(c, F.lit("<|"), F.lit("< |")), F.lit("|>"), F.lit("| >"))
    line = F.concat(F.lit(OPEN), safe(F.coalesce("role", F.lit("user"))), F.lit("\n"), safe(F.coalesce("text", F.lit(""))), F.lit(f"{CLOSE}\n"))
    cut = stay.withColumn("at", F.row_number().over(in_part) - 1).withColumn("piece", F.floor(F.col("at") / CHUNK).cast("long"))
    grouped = cut.groupBy("conv_id", "part", "piece").agg(F.sort_array(F.collect_list(F.struct("at", line.alias("line")))).alias("ts"))
    return grouped.select("conv_id", "part", "piece", F.size("ts").cast("long").alias("n_turns"), F.array_join(F.transform("ts", lambda t: t["line"]), "").alias("rendered"))
