"""Counting models of the per-node seed and target caches, and the observed against the predicted reuse.

Chunk of a query: ntile over the read order; node: chunk div processors per node. A key's owner node keeps it
locally; other nodes miss once per key with an infinite cache, and on every change of a slot with a finite one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.alphabet import djb2_once


def chunked(queries: DataFrame, p: int, ppn: int) -> DataFrame:
    """``queries`` (query_id, seq, ord) with chunk and node. One global window: a model, not the engine path."""
    if p < 1 or ppn < 1:
        raise ValueError("p and ppn must be positive")
    out = queries.withColumn("chunk", F.ntile(p).over(Window.orderBy("ord")) - 1)
    return out.withColumn("node", F.floor(F.col("chunk") / ppn).cast("int"))


def seed_lookups(seeds: DataFrame, chunks: DataFrame, k: int, p: int, ppn: int) -> DataFrame:
    """(node, owner, key, ord, q_pos) of every seed lookup; ``seeds``: query_id, q_pos, seed; ``chunks``: query_id, ord, node."""
    hashed = seeds.select("query_id", "q_pos", "seed", djb2_once(F.col("seed"), k).alias("hash"))
    rows = hashed.join(chunks.select("query_id", "ord", "node"), "query_id")
    return rows.select("node", F.floor((F.col("hash") % p) / ppn).cast("int").alias("owner"), F.col("seed").alias("key"), "hash", "ord", "q_pos")


def target_fetches(pairs: DataFrame, chunks: DataFrame, p: int, ppn: int) -> DataFrame:
    """The same of target fetches: one for each candidate pair."""
    rows = pairs.select("query_id", "target_id").join(chunks.select("query_id", "ord", "node"), "query_id")
    return rows.select("node", F.floor(F.pmod("target_id", F.lit(p)) / ppn).cast("int").alias("owner"), F.col("target_id").alias("key"), F.col("target_id").alias("hash"), "ord", F.col("target_id").alias("q_pos"))


def infinite_cache(lookups: DataFrame) -> DataFrame:
    """One row: lookups, local ones, remote ones without a cache and with an infinite one."""
    per_key = lookups.groupBy("node", "key").agg(F.count(F.lit(1)).alias("n"), F.first(F.col("owner") == F.col("node")).alias("local"))
    return per_key.agg(F.sum("n").alias("n_lookups"), F.sum(F.when(F.col("local"), F.col("n")).otherwise(0)).alias("n_local"), F.sum(F.when(~F.col("local"), F.col("n")).otherwise(0)).alias("n_remote"), F.sum(F.when(~F.col("local"), 1).otherwise(0)).cast("long").alias("n_misses"))


def direct_mapped_cache(lookups: DataFrame, capacity: int) -> DataFrame:
    """One row: remote lookups and hits of a cache of ``capacity`` slots a node, each holding its last key."""
    if capacity < 1:
        raise ValueError("capacity must be positive")
    remote = lookups.where("owner <> node").withColumn("slot", F.pmod("hash", F.lit(capacity)))
    last = F.lag("key").over(Window.partitionBy("node", "slot").orderBy("ord", "q_pos"))
    return remote.select((last == F.col("key")).alias("hit")).agg(F.count(F.lit(1)).alias("n_remote"), F.sum(F.when(F.col("hit"), 1).otherwise(0)).cast("long").alias("n_hits"))


def observed_reuse(lookups: DataFrame, nodes: int) -> DataFrame:
    """(f, n_seeds, observed, predicted): share of seeds of f occurrences whose first node holds another one.

    Seeds that repeat within a query are left out: their occurrences aren't dealt out independently.
    """
    per_query = lookups.groupBy("key", "ord").agg(F.count(F.lit(1)).alias("c"), F.first("node").alias("node"))
    # Occurrences are counted by node first: a hot seed is as many rows as nodes, never one list.
    per_node = per_query.groupBy("key", "node").agg(F.max("c").alias("c"), F.count(F.lit(1)).alias("n"), F.min("ord").alias("ord"))
    per_seed = per_node.groupBy("key").agg(F.max("c").alias("c"), F.sum("n").alias("f"), F.min_by("n", "ord").alias("at_home")).where("c = 1 and f > 1")
    reused = per_seed.select("f", (F.col("at_home") > 1).cast("int").alias("r"))
    out = reused.groupBy("f").agg(F.count(F.lit(1)).alias("n_seeds"), F.sum("r").cast("long").alias("n_reused"))
    return out.withColumn("predicted", F.round(1 - F.pow(F.lit(1 - 1 / nodes), F.col("f") - 1), 6))
