"""Load balance: chunks in file order or permuted, query costs in units, observed imbalance and its bound."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.formulas import imbalance_bound


@dataclass(frozen=True)
class UnitCosts:
    extract: int = 1
    lookup: int = 10
    fetch: int = 20
    compare: int = 1
    extend: int = 200

    def __post_init__(self):
        if self.compare > self.extend:
            raise ValueError("a comparison must not cost more than an extension")


def permutation_key(query_id: Column, number: int = 7) -> list[Column]:
    """Order of the random permutation with that number; ties by id."""
    return [F.md5(F.concat(F.lit(f"{number}:"), query_id)), query_id]


def chunks(queries: DataFrame, p: int, order: list[Column]) -> DataFrame:
    """``queries`` with chunk 0 to p - 1 of p contiguous runs of the order. A global window, for the model only."""
    return queries.withColumn("chunk", F.ntile(p).over(Window.orderBy(*order)) - 1)


def chunk_sums(queries: DataFrame, p: int, order: list[Column], bins: list[Column], value: str) -> DataFrame:
    """(chunk, value): sums of ``value`` over the chunks of ``chunks``, without ordering all queries.

    ``bins`` are ever finer ranges of the order. A range that lies in one chunk counts as a whole; only the ranges that hold an edge of chunks,
    fewer than p, are looked into, and only the queries of the last of them are ordered.
    """
    names = [f"_b{i}" for i in range(len(bins))]
    rows = queries.withColumns(dict(zip(names, bins)))
    out, opened = [], None
    for i in range(len(bins)):
        inside, own = rows, names[: i + 1]
        if i:
            inside = rows.join(F.broadcast(opened.select(*names[:i])), names[:i], "left_semi")
        per = inside.groupBy(*own).agg(F.count(F.lit(1)).alias("_n"), F.sum(value).alias(value))
        within = Window.partitionBy(*names[:i])
        before = F.coalesce(F.sum("_n").over(within.orderBy(names[i]).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        if i:
            per = per.join(F.broadcast(opened.select(*names[:i], "_first", "_total")), names[:i]).withColumn("_first", F.col("_first") + before)
        else:
            per = per.withColumns({"_first": before, "_total": F.sum("_n").over(within)})
        per = per.withColumns({"chunk": _tile(F.col("_first"), F.col("_total"), p), "_last": _tile(F.col("_first") + F.col("_n") - 1, F.col("_total"), p)})
        out.append(per.where("chunk = _last").select("chunk", value))
        opened = per.where("chunk < _last").select(*own, "_first", "_total")
    rest = rows.join(F.broadcast(opened), names)
    rank = F.col("_first") + F.row_number().over(Window.partitionBy(*names).orderBy(*order)) - 1
    parts = rest.select(_tile(rank, F.col("_total"), p).alias("chunk"), value)
    for x in out:
        parts = parts.unionByName(x)
    return parts.groupBy("chunk").agg(F.sum(value).alias(value))


def _tile(rank: Column, total: Column, p: int) -> Column:
    """Chunk of a place from 0 of ``total``, as ntile numbers them: the first ones are longer by one."""
    size, more = F.floor(total / p), total % p
    edge = more * (size + 1)
    return F.when(rank < edge, F.floor(rank / (size + 1))).otherwise(more + F.floor((rank - edge) / size)).cast("long")


def permute(queries: DataFrame, number: int = 7) -> DataFrame:
    """Engine path of the permutation: hash partitioning, no sort."""
    return queries.repartition(F.xxhash64(F.lit(number), "query_id"))


def query_cost(queries: DataFrame, resolved: DataFrame, pairs: DataFrame, k: int, costs: UnitCosts = UnitCosts()) -> DataFrame:
    """(query_id, is_fast, n_seeds, n_targets, cost): resolved queries pay one lookup, others all lookups and every candidate."""
    c = pairs.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_targets"))
    fast = resolved.select("query_id", F.lit(True).alias("is_fast"))
    rows = queries.select("query_id", F.greatest(F.length("seq") - k + 1, F.lit(0)).cast("long").alias("n_seeds")).join(fast, "query_id", "left").join(c, "query_id", "left")
    return costed(rows.select("query_id", F.coalesce("is_fast", F.lit(False)).alias("is_fast"), "n_seeds", F.coalesce("n_targets", F.lit(0)).alias("n_targets")), costs)


def costed(rows: DataFrame, costs: UnitCosts = UnitCosts()) -> DataFrame:
    """``rows`` (is_fast, n_seeds, n_targets) with cost."""
    slow = F.col("n_seeds") * (costs.extract + costs.lookup) + F.col("n_targets") * (costs.fetch + costs.extend)
    return rows.withColumn("cost", F.when(F.col("is_fast"), F.lit(fast_cost(costs))).otherwise(slow).cast("long"))


def fast_cost(costs: UnitCosts = UnitCosts()) -> int:
    return costs.extract + costs.lookup + costs.fetch + costs.compare


def cost_bound_violations(cost: DataFrame, costs: UnitCosts = UnitCosts()) -> DataFrame:
    """Slow queries cheaper than min(candidates, seeds) times a fast one: none, if a comparison costs no more than an extension."""
    return cost.where(~F.col("is_fast") & (F.col("cost") < F.least("n_targets", "n_seeds") * fast_cost(costs)))


def imbalance(chunked: DataFrame, p: int) -> DataFrame:
    """One row: slow queries h, most and mean a chunk, their distance, the bound, and whether h lies in the bound's range. ``chunked``: chunk, is_fast."""
    per = chunked.groupBy("chunk").agg(F.sum(F.when(F.col("is_fast"), 0).otherwise(1)).alias("slow"))
    out = per.agg(F.sum("slow").alias("h"), F.max("slow").alias("most"))
    h, pp = F.col("h").cast("double"), F.lit(float(p))
    return out.select("h", "most", F.round(h / pp, 6).alias("mean"), F.round(F.col("most") - h / pp, 6).alias("distance"), F.round(imbalance_bound(h, pp), 6).alias("bound"), (h > pp * F.log(pp)).alias("in_range"))
