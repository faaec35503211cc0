"""Exact path: one lookup resolves a query that lies whole in a stretch of unique seeds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import SeedIndex, seed_key
from .seeds import extract_seeds


def exact_match(queries: DataFrame, index: SeedIndex, probe: str = "first") -> DataFrame:
    """(query_id, target_id, t_start, n): queries with provably one alignment, equal over their whole length.

    probe 'first' looks up the seed at 0 only; 'first_hit' the first seed that lands in a unique stretch. A
    query that crosses the edge of its fragment isn't resolved. (query_id, target_id) is unique. With uniqueness 'seed' the stretch is a run of
    unique seeds, which has no edges but repeated seeds.
    """
    if probe not in ("first", "first_hit"):
        raise ValueError("probe must be 'first' or 'first_hit'")
    k = index.k
    q = queries.select("query_id", "seq").where(F.length("seq") >= k)
    if probe == "first":
        probes = q.select("query_id", F.lit(0).alias("q_pos"), seed_key(F.substring("seq", 1, k), index.key, k).alias("seed_key"))
    else:
        probes = extract_seeds(q, k, "query_id", pos="q_pos").select("query_id", "q_pos", seed_key(F.col("seed"), index.key, k).alias("seed_key"))
    # The planner's estimate does not see that postings come from a generator: without the hint it may broadcast them.
    unique = index.postings.where("n_occ = 1").hint("merge")
    stretch = ["run_start", "run_end"] if index.uniqueness == "seed" else []
    hit = probes.join(unique.select("seed_key", "target_id", "frag", F.col("pos").alias("t_pos"), *stretch), "seed_key")
    flagged = index.fragments.where("is_singleton") if index.uniqueness == "fragment" else None
    if probe == "first_hit":
        if flagged is not None:  # the flag comes before the choice of a hit: a first hit in another fragment must not hide a later one
            hit = hit.join(flagged.select("target_id", "frag"), ["target_id", "frag"], "left_semi")
        first = F.min_by(F.struct("target_id", "frag", "t_pos", "q_pos", *stretch), "q_pos").alias("h")
        hit = hit.groupBy("query_id").agg(first).select("query_id", "h.*")
    hit = hit.join(q, "query_id").withColumn("t_start", F.col("t_pos") - F.col("q_pos")).withColumn("n", F.length("seq"))
    if index.uniqueness == "seed":
        # A hit inside the query says nothing about the seeds before it: the run must reach from the query's first place to its last.
        inside = hit.where((F.col("t_start") >= F.coalesce("run_start", F.lit(0))) & (F.col("run_end") >= F.col("t_start") + F.col("n") - k))
        text = inside.join(index.targets.select("target_id", F.col("seq").alias("t_seq")), "target_id")
        same = F.substring("t_seq", F.col("t_start") + 1, F.col("n")) == F.col("seq")
    else:
        text = hit.join(flagged.select("target_id", "frag", "frag_start", "frag_seq"), ["target_id", "frag"])
        at = F.col("t_start") - F.col("frag_start")
        same = (at >= 0) & (F.substring("frag_seq", at + 1, F.col("n")) == F.col("seq"))
    return text.where(same).select("query_id", "target_id", "t_start", "n")


def remaining(queries: DataFrame, resolved: DataFrame) -> DataFrame:
    """Queries that the exact path left."""
    return queries.join(resolved.select("query_id"), "query_id", "left_anti")
