"""Seeds: all overlapping substrings of a length."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Symbols of the physical chunk that is cut first: finding a place in a UTF-8 string walks from its start.
CHUNK = 256


def extract_seeds(seqs: DataFrame, k: int, id_col: str = "target_id", seq_col: str = "seq", pos: str = "pos", chunk: int = CHUNK, stride: int = 1) -> DataFrame:
    """(id, pos, seed): one row per place; sequences shorter than ``k`` have none.

    Two generators: overlapping chunks of a sequence, then places within a chunk, so cutting is linear in the
    sequence. ``stride`` keeps every stride-th place.
    """
    if k < 1 or chunk < 1 or stride < 1:
        raise ValueError("k, chunk and stride must be positive")
    n = F.length(seq_col) - k + 1
    parts = seqs.where(n > 0).select(F.col(id_col), F.col(seq_col).alias("_s"), n.alias("_n"))
    parts = parts.select(id_col, "_s", "_n", F.explode(F.sequence(F.lit(0), F.col("_n") - 1, F.lit(chunk))).alias("_c"))
    parts = parts.select(id_col, F.substring("_s", F.col("_c") + 1, F.lit(chunk + k - 1)).alias("_s"), F.least(F.lit(chunk), F.col("_n") - F.col("_c")).alias("_m"), "_c")
    rows = parts.select(id_col, "_s", "_c", F.explode(F.sequence(F.lit(0), F.col("_m") - 1)).alias("_i"))
    out = rows.select(id_col, (F.col("_c") + F.col("_i")).alias(pos), F.substring("_s", F.col("_i") + 1, F.lit(k)).alias("seed"))
    return out if stride == 1 else out.where(F.col(pos) % stride == 0)


def fragment_targets(targets: DataFrame, k: int, seeds_per_fragment: int | None = 1024, m: int | None = None) -> DataFrame:
    """(target_id, frag, frag_start, n_seeds, frag_seq): pieces that overlap by k - 1 symbols, so their seeds are disjoint.

    Either a fixed number of seeds a piece, or ``m`` pieces whose seed counts differ by one at most, longer first.
    """
    n = F.length("seq") - k + 1
    base = targets.where(n > 0).select("target_id", "seq", n.alias("n"))
    if m is not None:
        if m < 1:
            raise ValueError("m must be positive")
        pieces = F.least(F.lit(m), F.col("n"))
        rows = base.select("target_id", "seq", "n", pieces.alias("m"), F.explode(F.sequence(F.lit(0), pieces - 1)).alias("frag"))
        low, more = F.floor(F.col("n") / F.col("m")).cast("int"), F.col("n") % F.col("m")
        start = F.col("frag") * low + F.least(F.col("frag"), more)
        size = low + F.when(F.col("frag") < more, 1).otherwise(0)
    else:
        if not seeds_per_fragment or seeds_per_fragment < 1:
            raise ValueError("seeds_per_fragment must be positive")
        rows = base.select("target_id", "seq", "n", F.explode(F.sequence(F.lit(0), F.floor((F.col("n") - 1) / seeds_per_fragment).cast("int"))).alias("frag"))
        start = F.col("frag") * seeds_per_fragment
        size = F.least(F.lit(seeds_per_fragment), F.col("n") - start)
    rows = rows.select("target_id", "frag", start.alias("frag_start"), size.alias("n_seeds"), "seq")
    return rows.select("target_id", "frag", "frag_start", "n_seeds", F.substring("seq", F.col("frag_start") + 1, F.col("n_seeds") + (k - 1)).alias("frag_seq"))
