"""Lookup: query seeds joined with postings, and candidates collapsed to pairs."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .index import BROADCAST_BYTES, SeedIndex, seed_key
from .seeds import extract_seeds

def locate(queries: DataFrame, index: SeedIndex, *, strategy: str = "auto", max_hits: int | None = None, cap_mode: str = "truncate", dedupe: bool = False, stride: int = 1, verified: bool = True, limit: int = BROADCAST_BYTES) -> DataFrame:
    """(query_id, target_id, q_pos, t_pos): every place that shares a seed with a query.

    strategy: 'broadcast' sends the postings to every task and is an error beyond ``limit`` bytes, 'shuffle' joins by key, 'auto'
    broadcasts only postings that the size of the targets bounds to ``limit``. ``max_hits`` keeps the first places of each query seed
    (cap_mode 'truncate') or leaves out seeds with more places (cap_mode 'drop'). ``dedupe`` looks every distinct
    seed up once and joins the places back, for sets that repeat their seeds often. Hashed keys are verified, unless the
    caller looks at the texts anyway (``verified`` false).
    """
    if max_hits is not None and max_hits < 1:
        raise ValueError("max_hits must be positive")
    if strategy not in ("auto", "broadcast", "shuffle") or cap_mode not in ("truncate", "drop"):
        raise ValueError("unknown strategy or cap_mode")
    k = index.k
    asked = extract_seeds(queries, k, "query_id", pos="q_pos", stride=stride).select("query_id", "q_pos", seed_key(F.col("seed"), index.key, k).alias("seed_key"))
    places = index.postings.select("seed_key", "target_id", F.col("pos").alias("t_pos"), "n_occ")
    if max_hits is not None and cap_mode == "drop":
        places = places.where(F.col("n_occ") <= max_hits)
    places = places.drop("n_occ")
    if strategy == "broadcast" and index.posting_bytes() > limit and (size := index.counted_bytes()) > limit:
        raise ValueError(f"the postings have {size} bytes, more than the {limit} that may be sent to every task; use strategy='shuffle'")
    if strategy == "broadcast" or (strategy == "auto" and index.posting_bytes() <= limit):
        places = F.broadcast(places)
    else:
        places = places.hint("merge")  # else the planner would broadcast by the estimate before the generator
    if dedupe:
        once = asked.select("seed_key").distinct().join(places, "seed_key")
        hits = asked.join(once, "seed_key")
    else:
        hits = asked.join(places, "seed_key")
    hits = hits.select("query_id", "target_id", "q_pos", "t_pos")
    if max_hits is not None and cap_mode == "truncate":
        rank = F.row_number().over(Window.partitionBy("query_id", "q_pos").orderBy("target_id", "t_pos"))
        hits = hits.withColumn("_r", rank).where(F.col("_r") <= max_hits).drop("_r")
    return verify(hits, queries, index) if index.key == "hash64" and verified else hits


def verify(hits: DataFrame, queries: DataFrame, index: SeedIndex) -> DataFrame:
    """Hits whose seeds are equal text. Texts are fetched once per pair and diagonal, not once per hit."""
    k = index.k
    diag = hits.withColumn("diag", F.col("t_pos") - F.col("q_pos")).groupBy("query_id", "target_id", "diag").agg(F.collect_list("q_pos").alias("at"))
    full = diag.join(queries.select("query_id", F.col("seq").alias("q_seq")), "query_id").join(index.targets.select("target_id", F.col("seq").alias("t_seq")), "target_id")
    reach = F.substring("t_seq", F.greatest(F.col("diag"), F.lit(0)) + 1, F.length("q_seq"))
    part = full.select("query_id", "target_id", "diag", "at", "q_seq", reach.alias("t_part"), F.least(F.col("diag"), F.lit(0)).alias("shift"))
    rows = part.select("query_id", "target_id", "diag", "q_seq", "t_part", "shift", F.explode("at").alias("q_pos"))
    rows = rows.where(F.substring("q_seq", F.col("q_pos") + 1, F.lit(k)) == F.substring("t_part", F.col("q_pos") + F.col("shift") + 1, F.lit(k)))
    return rows.select("query_id", "target_id", "q_pos", (F.col("q_pos") + F.col("diag")).alias("t_pos"))


def collapse_diagonals(hits: DataFrame) -> DataFrame:
    """(query_id, target_id, diags): one row per pair, with the sorted array of (diag, n) of its diagonals and their seed hits.

    A pair has at most as many diagonals as both texts have symbols. All of it happens on one exchange of the hits.
    """
    rows = hits.select("query_id", "target_id", (F.col("t_pos") - F.col("q_pos")).alias("diag")).repartition("query_id", "target_id")
    per = rows.groupBy("query_id", "target_id", "diag").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("query_id", "target_id").agg(F.sort_array(F.collect_list(F.struct("diag", "n"))).alias("diags"))


def collapse_candidates(hits: DataFrame) -> DataFrame:
    """(query_id, target_id, n_seed_hits, min_diag, max_diag): one row per pair, however many seeds hit."""
    d = F.col("t_pos") - F.col("q_pos")
    return hits.groupBy("query_id", "target_id").agg(F.count(F.lit(1)).alias("n_seed_hits"), F.min(d).alias("min_diag"), F.max(d).alias("max_diag"))
