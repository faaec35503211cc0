"""Counting model of index construction: messages, atomic operations and buffer memory by pair of processors."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.alphabet import djb2_once


def placed_seeds(seeds: DataFrame, k: int, p: int) -> DataFrame:
    """Counts of seed entries by (src, dst): src holds the target, dst owns the seed."""
    if p < 1:
        raise ValueError("p must be positive")
    once = seeds.groupBy("seed", F.pmod("target_id", F.lit(p)).alias("src")).agg(F.count(F.lit(1)).alias("n"))
    hashed = once.select("src", "n", djb2_once(F.col("seed"), k).alias("h"))
    return hashed.groupBy("src", (F.col("h") % p).alias("dst")).agg(F.sum("n").alias("cnt"))


def construction_cost(seeds: DataFrame, k: int, p: int, s: int = 1, mode: str = "aggregated") -> DataFrame:
    """One row: entries, local entries, messages, atomics, buffer entries a processor. Local entries cost no message.

    'fine': a message and a lock for each remote entry. 'aggregated': one message and one reservation for each full
    buffer of ``s`` entries, and for the last, partly filled one.
    """
    if s < 1 or mode not in ("fine", "aggregated"):
        raise ValueError("s must be positive and mode 'fine' or 'aggregated'")
    per = F.col("cnt") if mode == "fine" else F.ceil(F.col("cnt") / s)
    remote = F.when(F.col("src") != F.col("dst"), per).otherwise(0)
    return placed_seeds(seeds, k, p).agg(
        F.sum("cnt").alias("n_entries"), F.sum(F.when(F.col("src") == F.col("dst"), F.col("cnt")).otherwise(0)).alias("n_local"), F.sum(remote).cast("long").alias("n_messages"), F.sum(remote).cast("long").alias("n_atomics"),
    ).withColumn("buffer_entries", F.lit(0 if mode == "fine" else s * (p - 1)).cast("long"))


def stack_offsets(seeds: DataFrame, k: int, p: int, s: int) -> DataFrame:
    """(dst, src, block, size, position): where each bulk transfer lands on its destination's stack, in order of (src, block)."""
    remote = placed_seeds(seeds, k, p).where("src <> dst")
    blocks = remote.select("dst", "src", "cnt", F.explode(F.sequence(F.lit(0), F.floor((F.col("cnt") - 1) / s))).alias("block"))
    blocks = blocks.withColumn("size", F.least(F.lit(s), F.col("cnt") - F.col("block") * s))
    before = Window.partitionBy("dst").orderBy("src", "block").rowsBetween(Window.unboundedPreceding, -1)
    return blocks.select("dst", "src", "block", F.col("size").cast("long").alias("size"), F.coalesce(F.sum("size").over(before), F.lit(0)).cast("long").alias("position"))


def owner_balance(seeds: DataFrame, k: int, p: int) -> DataFrame:
    """Distinct seeds by owner under djb2."""
    return seeds.select("seed").distinct().select(djb2_once(F.col("seed"), k).alias("h")).groupBy((F.col("h") % p).alias("owner")).agg(F.count(F.lit(1)).alias("n_distinct"))
