"""Seed index: flat postings dealt out by seed, occurrence counts and uniqueness flags.

The shuffle that deals postings out by key is the engine's bulk-buffered construction; counts and flags
reuse its partitioning. Lists of places per seed exist as a view only: a hot seed would be one row of any
size, so joins use the flat form.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.alphabet import pack_code
from ..plans.store import scratch
from .seeds import extract_seeds, fragment_targets

KEYS = ("string", "hash64", "pack2")


def seed_key(seed: Column, key: str, k: int) -> Column:
    """Join key of a seed: itself, 8 bytes of hash (matches are verified on the text), or its two-bit code."""
    if key == "string":
        return seed
    if key == "hash64":
        return F.xxhash64(seed)
    if key == "pack2":
        codes = pack_code(seed, k)
        return codes[0] if len(codes) == 1 else F.struct(*[c.alias(f"c{i}") for i, c in enumerate(codes)])
    raise ValueError(f"key must be one of {KEYS}")


def four_letters(seed: Column) -> Column:
    return ~seed.rlike("[^ACGT]")


#: Bytes of postings up to which they may be broadcast.
BROADCAST_BYTES = 64 << 20
#: Bytes of postings for a byte of the plan's estimate of the targets, compression included. The plan's own estimate does not see that a generator multiplies rows.
EXPANSION = 256
#: Bytes of a posting in memory.
POSTING_BYTES = 32
#: Bytes of a query set up to which its distinct seeds are sent to every task, to keep other target seeds out of the shuffle.
FEW_QUERIES = 1 << 20


def estimated_bytes(df: DataFrame) -> int:
    """Size estimate of the optimized plan: for files what they hold, otherwise an upper guess."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


@dataclass(frozen=True)
class SeedIndex:
    """postings: seed_key, target_id, pos, n_occ, frag [, run_end]; fragments: with is_singleton; targets: target_id, seq."""

    k: int
    key: str
    frag_seeds: int
    uniqueness: str
    postings: DataFrame
    fragments: DataFrame
    targets: DataFrame
    #: Bytes that the postings can't exceed, where that is known.
    most_bytes: int | None = None
    #: Whether a cap left postings out, so that flags can't be told from them.
    truncated: bool = False

    def posting_bytes(self) -> int:
        return estimated_bytes(self.targets) * EXPANSION if self.most_bytes is None else self.most_bytes

    def counted_bytes(self) -> int:
        """Bytes of the postings, from one pass over the targets' lengths."""
        n = self.targets.agg(F.sum(F.greatest(F.length("seq") - self.k + 1, F.lit(0)))).first()[0] or 0
        return int(n) * POSTING_BYTES

    def as_lists(self) -> DataFrame:
        """One row per seed with the sorted list of its places. A view for reports: the list of a hot seed is one row."""
        return self.postings.groupBy("seed_key").agg(F.sort_array(F.collect_list(F.struct("target_id", "pos"))).alias("places"))

    def save(self, path: str, buckets: int | None = None) -> None:
        """Parquet in buckets by key and sorted within them, beside fragments, targets and parameters: a lookup in a loaded index shuffles only the queries."""
        spark = self.postings.sparkSession
        n = buckets or max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
        index = self._bucketed(path, n)
        index.fragments.write.mode("overwrite").parquet(f"{path}/fragments")
        self.targets.write.mode("overwrite").parquet(f"{path}/targets")
        types = ", ".join(f"{c} {t}" for c, t in self.postings.dtypes)
        row = [(self.k, self.key, self.frag_seeds, self.uniqueness, n, types, min(self.posting_bytes(), 1 << 62))]
        spark.createDataFrame(row, "k int, key string, frag_seeds int, uniqueness string, buckets int, columns string, bytes long").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> SeedIndex:
        meta = spark.read.parquet(f"{path}/meta").first()
        postings = _bucket_table(spark, path, meta["columns"], meta["buckets"])
        return cls(meta["k"], meta["key"], meta["frag_seeds"], meta["uniqueness"], postings, *(spark.read.parquet(f"{path}/{t}") for t in ("fragments", "targets")), most_bytes=meta["bytes"])

    def stored(self) -> SeedIndex:
        """This index with its postings written once to the shared folder: several plans use them, and none builds them again."""
        spark = self.postings.sparkSession
        return self._bucketed(scratch(spark, "index"), max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1))

    def counted(self) -> SeedIndex:
        """This index with its postings written once and their bytes counted: one reduced to the seeds of a query set has far fewer than its targets tell."""
        index = self.stored()
        return replace(index, most_bytes=index.postings.count() * POSTING_BYTES)

    def _bucketed(self, path: str, buckets: int) -> SeedIndex:
        """Writes the postings in buckets; fragments are flagged anew from what was written."""
        spark, name = self.postings.sparkSession, _table()
        self.postings.write.format("parquet").mode("overwrite").bucketBy(buckets, "seed_key").sortBy("seed_key").option("path", f"{path}/postings").saveAsTable(name)
        spark.sql(f"DROP TABLE {name}")  # the name; the files of an external table stay
        postings = _bucket_table(spark, path, ", ".join(f"{c} {t}" for c, t in self.postings.dtypes), buckets)
        fragments = flagged_fragments(self.targets, postings, self.k, self.frag_seeds) if self.uniqueness == "fragment" and not self.truncated else self.fragments
        return replace(self, postings=postings, fragments=fragments)


def _table() -> str:
    return f"seed_postings_{uuid.uuid4().hex}"


def _bucket_table(spark: SparkSession, path: str, columns: str, buckets: int, key: str = "seed_key", folder: str = "postings") -> DataFrame:
    name = _table()
    spark.sql(f"CREATE TABLE {name} ({columns}) USING parquet CLUSTERED BY ({key}) SORTED BY ({key}) INTO {buckets} BUCKETS LOCATION '{path}/{folder}'")
    return spark.table(name)


def flagged_fragments(targets: DataFrame, postings: DataFrame, k: int, frag_seeds: int) -> DataFrame:
    """Fragments with is_singleton."""
    fragments = fragment_targets(targets, k, frag_seeds)
    return fragments.join(singleton_flags(postings), ["target_id", "frag"], "left").withColumn("is_singleton", F.coalesce("is_singleton", F.lit(False)))


def with_counts(postings: DataFrame, hot_seeds: bool = True) -> DataFrame:
    """Adds n_occ: partial sums and a join that can be split where a seed is hot; without ``hot_seeds`` a window, which puts a seed's places in one task."""
    if hot_seeds:
        many = postings.groupBy("seed_key").agg(F.count(F.lit(1)).alias("n_occ")).where("n_occ > 1")
        return postings.join(many, "seed_key", "left").withColumn("n_occ", F.coalesce("n_occ", F.lit(1)))
    return postings.withColumn("n_occ", F.count(F.lit(1)).over(Window.partitionBy("seed_key")))


def seed_stats(postings: DataFrame) -> DataFrame:
    return postings.groupBy("seed_key").agg(F.count(F.lit(1)).alias("n_occ"), F.count_distinct("target_id").alias("n_targets"))


def singleton_flags(postings: DataFrame) -> DataFrame:
    """(target_id, frag, is_singleton): true if every seed of the fragment has one place over all targets."""
    return postings.groupBy("target_id", "frag").agg((F.max("n_occ") == 1).alias("is_singleton"))


def unique_runs(postings: DataFrame) -> DataFrame:
    """Adds run_start and run_end: first and last place of the run of unique seeds that holds this one (null for a repeated seed)."""
    along = Window.partitionBy("target_id").orderBy("pos")
    rows = postings.withColumn("_run", F.sum(F.when(F.col("n_occ") > 1, 1).otherwise(0)).over(along))
    once = F.when(F.col("n_occ") == 1, F.col("pos"))
    run = Window.partitionBy("target_id", "_run")
    return rows.withColumns({"run_start": F.when(F.col("n_occ") == 1, F.min(once).over(run)), "run_end": F.when(F.col("n_occ") == 1, F.max(once).over(run))}).drop("_run")


def build_index(targets: DataFrame, k: int, *, alphabet: str = "text", frag_seeds: int = 1024, key: str = "hash64", uniqueness: str = "fragment", max_hits: int | None = None, num_partitions: int | None = None, hot_seeds: bool = True, queries: DataFrame | None = None) -> SeedIndex:
    """Index of ``targets`` (target_id, seq).

    ``max_hits`` truncates every seed's postings at build time. ``queries`` (with uniqueness 'seed') keeps only
    seeds that occur in them before the large shuffle, which unique runs allow and fragment flags do not.
    """
    if k < 1 or frag_seeds < 1 or (max_hits is not None and max_hits < 1):
        raise ValueError("k, frag_seeds and max_hits must be positive")
    if uniqueness not in ("fragment", "seed") or alphabet not in ("text", "symbols", "dna"):
        raise ValueError("unknown uniqueness or alphabet")
    if {"target_id", "seq"} - set(targets.columns):
        raise ValueError("targets need target_id and seq")
    targets = targets.select("target_id", "seq").where("seq <> ''")
    seeds = extract_seeds(targets, k)
    if alphabet == "dna":
        seeds = seeds.where(four_letters(F.col("seed")))
    rows = seeds.select(seed_key(F.col("seed"), key, k).alias("seed_key"), "target_id", "pos")
    if queries is not None:
        if uniqueness != "seed":
            raise ValueError("a reduced index has no fragment flags; use uniqueness='seed'")
        wanted = extract_seeds(queries, k, "query_id").select(seed_key(F.col("seed"), key, k).alias("seed_key")).distinct()
        small = estimated_bytes(queries) <= FEW_QUERIES
        rows = rows.join(F.broadcast(wanted) if small else wanted.hint("merge"), "seed_key", "left_semi")
    rows = rows.repartition(num_partitions, "seed_key") if num_partitions else rows
    postings = with_counts(rows, hot_seeds).withColumn("frag", F.floor(F.col("pos") / frag_seeds).cast("int"))
    if uniqueness == "seed":
        postings = unique_runs(postings)
        fragments = fragment_targets(targets, k, frag_seeds)
    else:
        fragments = flagged_fragments(targets, postings, k, frag_seeds)
    if max_hits is not None:
        rank = F.row_number().over(Window.partitionBy("seed_key").orderBy("target_id", "pos"))
        postings = postings.withColumn("_r", rank).where(F.col("_r") <= max_hits).drop("_r")
    return SeedIndex(k, key, frag_seeds, uniqueness, postings, fragments, targets, truncated=max_hits is not None)
