"""Whole alignments: exact path first, general path for the rest; and the replicated-index baselines."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.store import scratch
from .exact import exact_match, remaining
from .extend import Scoring, attach_bands, attach_text, banded, beside, smith_waterman
from .index import SeedIndex, build_index
from .lookup import collapse_candidates, collapse_diagonals, locate

KERNELS = ("sw", "sw_linear", "sw_full", "ungapped", "hamming", "levenshtein")
#: Kernels that look at the texts of all hits.
IN_BANDS = ("sw", "sw_linear", "ungapped")
#: Columns of an alignment.
ALIGNMENT = ["query_id", "target_id", "score", "q_start", "q_end", "t_start", "t_end", "cigar", "is_exact", "n_seed_hits"]


def extend(hits: DataFrame, queries: DataFrame, index: SeedIndex, scoring: Scoring = Scoring(), kernel: str | Callable[[DataFrame], DataFrame] = "sw", cigar: bool = True) -> DataFrame:
    """(query_id, target_id, n_seed_hits, score, q_start, q_end, t_start, t_end, cigar) of candidate hits.

    'sw' finds the best local alignment with affine gaps that lies in reach of a seed hit; 'sw_linear' the same where every gap symbol
    costs gap_open; 'sw_full' the best one of query and whole target, beside seeds or not; 'ungapped' scores the diagonals that hold a seed hit, without gaps, and keeps the best. 'hamming' and
    'levenshtein' count differences beside the first diagonals and give only the score. A function takes pairs with q_seq and t_seq and adds score.
    """
    if kernel in IN_BANDS:
        return extend_bands(collapse_diagonals(hits), queries, index.targets, index.k, scoring, kernel, cigar)
    if kernel in ("hamming", "levenshtein"):
        pairs = beside(collapse_diagonals(hits), queries, index.targets)
        differ = F.levenshtein("q_seq", "t_seq") if kernel == "levenshtein" else F.size(F.filter(F.zip_with(F.split("q_seq", ""), F.split("t_seq", ""), lambda a, b: a != b), lambda x: x))
        return pairs.withColumn("score", differ).groupBy("query_id", "target_id").agg(F.min("score").alias("score"), F.sum("n_seed_hits").alias("n_seed_hits"))
    pairs = collapse_candidates(hits).select("query_id", "target_id", "n_seed_hits")
    if callable(kernel):
        return kernel(attach_text(pairs, queries, index.targets))
    if kernel == "sw_full":
        return smith_waterman(attach_text(pairs, queries, index.targets), scoring, cigar)
    raise ValueError(f"kernel must be one of {KERNELS} or a function")


def extend_bands(pairs: DataFrame, queries: DataFrame | None, targets: DataFrame, k: int, scoring: Scoring = Scoring(), kernel: str = "sw", cigar: bool = True) -> DataFrame:
    """The same for one of IN_BANDS and pairs as collapse_diagonals() gives them; without ``queries`` they have q_seq too."""
    scoring = scoring.linear() if kernel == "sw_linear" else scoring
    least = scoring.match * k
    gaps = kernel != "ungapped"
    pad = (lambda n: scoring.gaps_above(n, F.lit(least))) if gaps else (lambda n: F.lit(0))
    return banded(attach_bands(pairs, queries, targets, pad), scoring, cigar, gaps, least)


def _written(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once to the shared folder: several plans use it."""
    spark = df.sparkSession
    path = scratch(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def align(queries: DataFrame, targets: DataFrame | SeedIndex, k: int | None = None, *, exact: bool = True, probe: str = "first", scoring: Scoring = Scoring(), kernel: str | Callable = "sw", cigar: bool = True, strategy: str = "auto", max_hits: int | None = None, cap_mode: str = "truncate", dedupe: bool = False, permute: int | None = None, strand: str = "forward", reduce: bool = False, by: str = "seeds", **index_options) -> DataFrame:
    """ALIGNMENT of every pair that shares a seed; kernels that only count differences give no places.

    ``targets`` is an index, or a sequence set to be indexed with ``index_options``. The index and the queries that the exact path
    resolves are written once, because two branches use them. ``reduce`` keeps only target seeds that occur in a query (and runs of unique
    seeds in place of fragments): for query sets that are small beside the targets. ``permute`` deals the queries
    out at random by that number; ``strand='both'`` adds reverse complements, with ids ending in '-'.
    ``by='stretches'`` deals out stretches of seeds in place of seeds (``paired``), for query sets as large as the targets: with cap_mode 'drop', the exact path by the first seed, a kernel of IN_BANDS, targets with
    whole numbers as ids, and without cigars.
    """
    queries = queries.select("query_id", "seq")
    if by == "stretches":
        from .paired import align_capped

        if not exact or probe != "first" or cigar or max_hits is None or cap_mode != "drop" or strand != "forward" or permute is not None or reduce or dedupe or strategy == "broadcast" or isinstance(targets, SeedIndex) or index_options.keys() - {"frag_seeds"}:
            raise ValueError("by='stretches' has no such option")
        return align_capped(queries, targets, k, max_hits, scoring=scoring, kernel=kernel, **index_options)
    if by != "seeds":
        raise ValueError("by must be 'seeds' or 'stretches'")
    if strand == "both":
        from ..functions.alphabet import reverse_complement

        queries = queries.unionByName(queries.select(F.concat("query_id", F.lit("-")).alias("query_id"), reverse_complement(F.col("seq")).alias("seq")))
    if permute is not None:
        queries = queries.repartition(F.xxhash64("query_id", F.lit(permute)))
    if reduce:
        index_options |= {"uniqueness": "seed", "queries": queries}
    index = targets if isinstance(targets, SeedIndex) else build_index(targets, k, **index_options)
    nothing = [F.lit(None).cast("int").alias(c) for c in ("q_start", "q_end", "t_start", "t_end")] + [F.lit(None).cast("string").alias("cigar")]
    rest, parts = queries, []
    if exact:
        index = index if isinstance(targets, SeedIndex) else index.stored()
        resolved = _written(exact_match(queries, index, probe), "resolved")
        rest = remaining(queries, resolved)
        n = F.col("n").cast("int")
        places = [F.lit(0).alias("q_start"), n.alias("q_end"), F.col("t_start").cast("int").alias("t_start"), (F.col("t_start") + n).cast("int").alias("t_end"), F.concat(n.cast("string"), F.lit("=")).alias("cigar")]
        parts.append(resolved.select("query_id", "target_id", (n * scoring.match).cast("int").alias("score"), *places, F.lit(True).alias("is_exact"), (n - index.k + 1).cast("long").alias("n_seed_hits")))
    in_bands = kernel in IN_BANDS
    hits = locate(rest, index, strategy=strategy, max_hits=max_hits, cap_mode=cap_mode, dedupe=dedupe, verified=not in_bands)
    scored = extend(hits, rest, index, scoring, kernel, cigar)
    places = ["q_start", "q_end", "t_start", "t_end", "cigar"] if "t_end" in scored.columns else nothing
    parts.append(scored.select("query_id", "target_id", F.col("score").cast("int").alias("score"), *places, F.lit(False).alias("is_exact"), F.col("n_seed_hits").cast("long").alias("n_seed_hits")))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def best_hits(alignments: DataFrame) -> DataFrame:
    """Highest score of each query, then smallest target."""
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "target_id"))
    return alignments.withColumn("_r", rank).where("_r = 1").drop("_r")


#: Bytes of postings that the replicated-index baselines may hold in every task: the memory limit that the method runs into.
REPLICA_BYTES = 8 << 30


def baseline_replicated(queries: DataFrame, targets: DataFrame, k: int = 51, preset: str = "sensitive", stride: int = 10, kernel: str | Callable = "sw", cigar: bool = True, limit: int = REPLICA_BYTES) -> DataFrame:
    """Replicated-index aligners: the index is built in one task and sent whole to every task; no exact path. An index that may exceed ``limit`` bytes is an error.

    preset 'fast' takes every ``stride``-th query seed, the first place of each seed, and one best target.
    """
    index = build_index(targets.coalesce(1), k, num_partitions=1, hot_seeds=False)
    if preset == "sensitive":
        hits = locate(queries, index, strategy="broadcast", verified=kernel not in IN_BANDS, limit=limit)
    else:
        hits = locate(queries, index, strategy="broadcast", stride=stride, max_hits=1, limit=limit)
    scored = extend(hits, queries, index, kernel=kernel, cigar=cigar).withColumn("is_exact", F.lit(False))
    found = scored.select("query_id", "target_id", F.col("score").cast("int").alias("score"), "q_start", "q_end", "t_start", "t_end", "cigar", "is_exact", F.col("n_seed_hits").cast("long").alias("n_seed_hits"))
    return found if preset == "sensitive" else best_hits(found)


def partition_reads_serial(queries: DataFrame, chunks: int, path: str) -> None:
    """One task deals the queries to ``chunks`` folders: the serial step of the replication framework."""
    queries.coalesce(1).withColumn("chunk", F.pmod(F.monotonically_increasing_id(), F.lit(chunks))).write.mode("overwrite").partitionBy("chunk").parquet(path)


def brute_force(queries: DataFrame, targets: DataFrame) -> DataFrame:
    """All pairs whose target contains the query: the check of the others, for small sets."""
    q, t = queries.select("query_id", F.col("seq").alias("q_seq")), targets.select("target_id", F.col("seq").alias("t_seq"))
    return q.crossJoin(t).where(F.contains("t_seq", "q_seq")).select("query_id", "target_id")
