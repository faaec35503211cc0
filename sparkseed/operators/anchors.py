"""A saved index that holds stretches of seeds in place of seeds.

A stretch is a row: hash of the anchor that its neighbouring seeds share (``repeats``), first place, the anchor's offset from it, and number
of seeds; about 0.07 rows a symbol. Equal seeds name the same anchor at the same place in them, so stretches of queries and targets with one
anchor give every place where they can share seeds; which of these are equal is read from the texts. What a query set needs is taken out as a
seed index, complete for its seeds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .align import _written
from .index import POSTING_BYTES, SeedIndex, _bucket_table, _table
from .repeats import ANCHOR, _pieces, _records
from .seeds import fragment_targets

#: Columns of a stretch beside its id.
STRETCH = "first int, shift short, n short"


def _stretcher(k: int, ident: str, text_ids: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    m = min(ANCHOR, k // 2)
    kinds = [pa.int64(), pa.string() if text_ids else pa.int64(), pa.int32(), pa.int16(), pa.int16()]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, bases, texts in _pieces(batches, k):
            h, _, own, first, offset, count, _ = _records(np.array(ids, object if text_ids else np.int64), np.array(bases, np.int64), texts, k, m)
            columns = [h.view(np.int64), own, first.astype(np.int32), offset.astype(np.int16), count.astype(np.int16)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], names=["anchor", ident, "first", "shift", "n"])

    return cut


def stretches(seqs: DataFrame, k: int, ident: str = "target_id") -> DataFrame:
    """(anchor, id, first, shift, n) of all seeds of ``seqs`` (id, seq); ids are longs or strings."""
    if k < 2 or k > 250:
        raise ValueError("k must be from 2 to 250")
    text_ids = dict(seqs.dtypes)[ident] == "string"
    rows = seqs.select(ident if text_ids else F.col(ident).cast("long").alias(ident), "seq").where(F.length("seq") >= k)
    return rows.mapInArrow(_stretcher(k, ident, text_ids), f"anchor long, {ident} {'string' if text_ids else 'long'}, {STRETCH}")


@dataclass(frozen=True)
class AnchorIndex:
    """anchors: stretches of the targets; targets: target_id, seq."""

    k: int
    frag_seeds: int
    anchors: DataFrame
    targets: DataFrame

    @classmethod
    def build(cls, targets: DataFrame, k: int, frag_seeds: int = 1024) -> AnchorIndex:
        targets = targets.select(F.col("target_id").cast("long").alias("target_id"), "seq").where("seq <> ''")
        return cls(k, frag_seeds, stretches(targets, k), targets)

    def save(self, path: str, buckets: int | None = None) -> None:
        """Parquet in buckets by anchor, beside targets and parameters. Each task writes its own stretches, so nothing is shuffled, and a lookup shuffles only the queries'."""
        spark, name = self.anchors.sparkSession, _table()
        n = buckets or max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
        self.anchors.write.format("parquet").mode("overwrite").option("compression", "zstd").bucketBy(n, "anchor").sortBy("anchor").option("path", f"{path}/anchors").saveAsTable(name)
        spark.sql(f"DROP TABLE {name}")  # the name; the files of an external table stay
        self.targets.write.mode("overwrite").option("compression", "zstd").parquet(f"{path}/targets")
        spark.createDataFrame([(self.k, self.frag_seeds, n)], "k int, frag_seeds int, buckets int").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> AnchorIndex:
        meta = spark.read.parquet(f"{path}/meta").first()
        anchors = _bucket_table(spark, path, f"anchor long, target_id long, {STRETCH}", meta["buckets"], "anchor", "anchors")
        return cls(meta["k"], meta["frag_seeds"], anchors, spark.read.parquet(f"{path}/targets"))

    def _held(self, ids: DataFrame) -> DataFrame:
        """Targets with these ids, which are written first: their size tells whether they are sent to every task."""
        return self.targets.join(_written(ids.select("target_id").distinct(), "ids"), "target_id", "left_semi")

    def hits(self, queries: DataFrame) -> DataFrame:
        """(query_id, q_pos, target_id, t_pos, seed): every place that shares a seed with ``queries`` (query_id, seq)."""
        k, col = self.k, F.col
        asked = stretches(queries, k, "query_id").select("anchor", "query_id", col("first").alias("_f"), (col("first") + col("shift")).alias("_a"), col("n").alias("_n"))
        diag = col("first") + col("shift") - col("_a")
        rows = self.anchors.join(asked.hint("shuffle_hash"), "anchor").select("query_id", "target_id", diag.alias("diag"), "first", "n", "_f", "_n")
        low, high = F.greatest("_f", col("first") - col("diag")), F.least(col("_f") + col("_n"), col("first") + col("n") - col("diag"))
        runs = _written(rows.select("query_id", "target_id", "diag", low.alias("low"), (high - low).alias("n")).where("n > 0"), "runs")
        part = lambda at: F.substring("seq", at + 1, col("n") + (k - 1))
        asked = runs.join(queries.select("query_id", "seq"), "query_id").select("query_id", "target_id", "diag", "low", "n", part(col("low")).alias("q"))
        both = asked.join(self._held(runs), "target_id").select("query_id", "target_id", "diag", "low", "n", "q", part(col("low") + col("diag")).alias("t"))
        each = both.select("query_id", "target_id", "diag", "low", "q", "t", F.explode(F.sequence(F.lit(0), col("n") - 1)).alias("i"))
        seed = lambda c: F.substring(c, col("i") + 1, F.lit(k))
        q_pos = col("low") + col("i")
        return each.where(seed("q") == seed("t")).select("query_id", q_pos.alias("q_pos"), "target_id", (q_pos + col("diag")).alias("t_pos"), seed("q").alias("seed"))

    def reduced(self, queries: DataFrame) -> SeedIndex:
        """Seed index of the seeds that occur in ``queries``, with all their places, and of the targets that hold them.

        The fragments that hold a seed with one place are looked up themselves: one is flagged if its seeds have no place beyond their own.
        """
        k, frag = self.k, F.floor(F.col("pos") / self.frag_seeds).cast("int")
        found = self.hits(queries).select(F.xxhash64("seed").alias("seed_key"), "target_id", F.col("t_pos").alias("pos")).distinct()
        found = _written(found, "places")
        postings = found.join(found.groupBy("seed_key").agg(F.count(F.lit(1)).alias("n_occ")), "seed_key").withColumn("frag", frag)
        postings = _written(postings, "postings")
        targets = self._held(postings)
        fragments = fragment_targets(targets, k, self.frag_seeds)
        wanted = _written(postings.where("n_occ = 1").select("target_id", "frag").distinct(), "wanted")
        asked = fragments.join(wanted, ["target_id", "frag"], "left_semi").select(F.concat_ws(":", "target_id", "frag").alias("query_id"), "target_id", "frag", "n_seeds", F.col("frag_seq").alias("seq"))
        asked = _written(asked, "fragments")
        places = self.hits(asked).groupBy("query_id").agg(F.count(F.lit(1)).alias("n"))
        flags = _written(asked.join(places, "query_id").select("target_id", "frag", (F.col("n") == F.col("n_seeds")).alias("is_singleton")), "flags")
        fragments = fragments.join(flags, ["target_id", "frag"], "left").withColumn("is_singleton", F.coalesce("is_singleton", F.lit(False)))
        return SeedIndex(k, "hash64", self.frag_seeds, "fragment", postings, fragments, targets, most_bytes=postings.count() * POSTING_BYTES)
