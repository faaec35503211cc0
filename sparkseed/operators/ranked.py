"""First places of every lookup of a query set that is as large as its targets, with neither side dealt out seed by seed.

Stretches of seeds of queries and targets meet by their anchor (``repeats``). A seed's first places in the order of targets are a list with a name,
a hash of it; a query keeps the names and the lists are kept once. Anchors are taken in parts, one after the other: what a part shuffles
goes when its names and lists are written, so the disk holds one part and the names.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import scratch
from .align import _written
from .index import estimated_bytes
from .repeats import _BLOB, _MIX, _ODD, ANCHOR, BUCKET_BYTES, _cutter, _mixed, _opened, _seed_groups

#: Parts of the anchors that are looked up one after the other.
PARTS = 2
#: Queries with neighbouring numbers that stay together, as a power of two.
_BLOCK = 12
#: Names of a block of queries (zstd), or a list.
NAMED = "block int, n int, kind int, rows binary, name long, targets array<long>"
#: What is known of a block of queries: ALIGNED, HITS (a: cap), PAIRS and ORIGINS at any cap; of a set of lists a: queries, its lists b, targets b that its queries have by a list of one place, and origins b that they have not.
FACTS = "what int, a long, b long, n long"
ALIGNED, HITS, PAIRS, ORIGINS, QUERIES, LISTS, OTHERS, SOUGHT = range(8)
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Within, what an execution has shuffled is removed when it ends."""
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)


def _packed(columns: list[np.ndarray], differences: int = 1) -> bytes:
    """Columns of whole numbers, the first ``differences`` of them as differences of neighbours, by planes of bytes."""
    rows = np.stack([np.diff(c, prepend=0) for c in columns[:differences]] + columns[differences:]).astype("<i8")
    return pa.Codec("zstd", 3).compress(np.ascontiguousarray(rows.view(np.uint8).reshape(*rows.shape, 8).transpose(0, 2, 1)).tobytes(), asbytes=True)


def _unpacked(packed: bytes, n: int, columns: int, differences: int = 1) -> np.ndarray:
    raw = np.frombuffer(pa.Codec("zstd").decompress(packed, 8 * n * columns, asbytes=True), np.uint8).reshape(columns, 8, n)
    rows = np.ascontiguousarray(raw.transpose(0, 2, 1)).view("<i8")[:, :, 0]
    return np.concatenate([np.cumsum(rows[:differences], axis=1), rows[differences:]])


def _blocks(q: np.ndarray, blocks: int) -> np.ndarray:
    return ((_mixed((q >> _BLOCK).astype(np.uint64) + _ODD) >> np.uint64(32)) * np.uint64(blocks) >> np.uint64(32)).astype(np.int64)


def _by_block(columns: list[np.ndarray], blocks: int, differences: int = 1) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """Blocks of the queries whose numbers are the first of ``columns``, and how many rows and which each has."""
    block = _blocks(columns[0], blocks)
    order = np.lexsort((columns[0], block))
    edges = np.searchsorted(block[order], np.arange(blocks + 1))
    some = np.flatnonzero(np.diff(edges))
    return some, np.diff(edges)[some], [_packed([c[order[edges[i] : edges[i + 1]]] for c in columns], differences) for i in some]


def _named(columns: list[np.ndarray], blocks: int, kind: int) -> pa.Table:
    """NAMED rows of ``columns``."""
    some, size, rows = _by_block(columns, blocks)
    names, n = ["block", "n", "kind", "rows", "name", "targets"], len(some)
    return pa.table([pa.array(some, pa.int32()), pa.array(size, pa.int32()), pa.array(np.full(n, kind), pa.int32()), pa.array(rows, pa.binary()), pa.nulls(n, pa.int64()), pa.nulls(n, pa.list_(pa.int64()))], names=names)


def _counted(*columns: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Different rows of ``columns`` in their order, and where each row of them belongs."""
    order = np.lexsort(columns[::-1])
    rows = [c[order] for c in columns]
    new = np.zeros(len(order), bool)
    new[:1] = True
    for c in rows:
        new[1:] |= c[1:] != c[:-1]
    where = np.empty(len(order), np.int64)
    where[order] = np.cumsum(new) - 1
    return [c[new] for c in rows], where


def _namer(k: int, m: int, most: int, blocks: int) -> Callable[[pa.Table], pa.Table]:
    w = k - m

    def name(table: pa.Table) -> pa.Table:
        parts = []
        for which in (0, 1):
            mine = table.filter(pc.equal(table["kind"], which))
            if not len(mine):
                return _named([np.zeros(0, np.int64)], blocks, 0)
            opened = _opened(mine, w)
            parts.append((*opened, np.full(len(opened[0]), which, np.int8)))
        h, ident, at, offset, count, text, kind = (np.concatenate(x) for x in zip(*parts))
        del parts
        _, inverse = np.unique(h, return_inverse=True)
        both = (np.bincount(inverse, kind == 0) > 0) & (np.bincount(inverse, kind == 1) > 0)
        keep = np.flatnonzero(both[inverse])
        keep = keep[np.lexsort((at[keep], ident[keep], kind[keep]))]
        h, ident, at, offset, count, text, kind = (x[keep] for x in (h, ident, at, offset, count, text, kind))
        targets = int((kind == 0).sum())
        sizes, names = np.zeros((len(h) - targets, w + 1), np.int32), np.zeros((len(h) - targets, w + 1), np.int64)
        known, sides, held = [], [], []
        for o, own, first, _ in _seed_groups(h, ident, at, offset, count, text, w):
            mine, n = own < targets, np.diff(np.r_[first, len(own)])
            group = np.repeat(np.arange(len(first)), n)
            rank = np.arange(len(own)) - first[group]
            places = np.add.reduceat(mine.astype(np.int64), first)
            listed = mine & (rank < most)
            with np.errstate(over="ignore"):
                term = _mixed(_mixed(ident[own].astype(np.uint64) * _ODD + _MIX) + (rank + 1).astype(np.uint64) * _ODD)
                hashed = np.add.reduceat(np.where(listed, term, np.uint64(0)), first).view(np.int64)
            called, size = np.where(places == 1, ident[own[first]], hashed), np.minimum(places, most)
            x = np.flatnonzero(~mine & (places[group] > 0))
            sizes[own[x] - targets, o], names[own[x] - targets, o] = size[group[x]], called[group[x]]
            x = np.flatnonzero((places > 1) & (n > places))
            _, once = np.unique(called[x], return_index=True)
            x = x[once]
            known.append(called[x])
            sides.append(size[x])
            at_once = np.repeat(first[x] - np.r_[0, np.cumsum(size[x])[:-1]] if len(x) else first[:0], size[x]) + np.arange(size[x].sum())
            held.append(ident[own[at_once]])
        if not len(names):
            return _named([np.zeros(0, np.int64)], blocks, 0)
        new = np.ones(sizes.shape, bool)
        new[:, 1:] = (sizes[:, 1:] != sizes[:, :-1]) | (names[:, 1:] != names[:, :-1])
        r, o = np.nonzero(new)
        n = np.diff(np.r_[r * (w + 1) + o, sizes.size])
        x = np.flatnonzero(sizes[r, o])
        r, o, n = r[x], o[x], n[x]
        (q, size, called), where = _counted(ident[targets + r], sizes[r, o].astype(np.int64), names[r, o])
        out = _named([q, called, size, np.bincount(where, n).astype(np.int64)], blocks, 0)
        known, sides, held = np.concatenate(known), np.concatenate(sides), np.concatenate(held)
        lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sides)], pa.int32()), pa.array(held))
        _, once = np.unique(known, return_index=True)
        none = lambda kind: pa.nulls(len(once), kind)
        return pa.concat_tables([out, pa.table([none(pa.int32()), none(pa.int32()), none(pa.int32()), none(pa.binary()), pa.array(known[once]), lists.take(pa.array(once))], names=out.column_names)])

    return name


def _origins(blocks: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield from _named([b.column(0).to_numpy(), b.column(1).to_numpy()], blocks, 1).to_batches()

    return run


def _folder(caps: tuple[int, ...]) -> Callable[[pa.Table], pa.Table]:
    """Of a block of queries: FACTS."""

    def fold(table: pa.Table) -> pa.Table:
        found, origins, out = [], [np.zeros((2, 0), np.int64)], []
        for r in table.select(["n", "kind", "rows"]).to_pylist():
            (origins if r["kind"] else found).append(_unpacked(r["rows"], r["n"], 2 if r["kind"] else 4))
        put = lambda what, a, b, n: out.append(np.stack(np.broadcast_arrays(what, a, b, n)).reshape(4, -1))
        if found:
            q, called, size, n = np.concatenate(found, axis=1)
            for c in caps:
                put(HITS, c, 0, (n * np.minimum(size, c)).sum())
            (q, size, called), _ = _counted(q, size, called)
            every = np.unique(q)
            put(ALIGNED, 0, 0, len(every))
            one = size == 1
            # The set of a query's lists is named by a hash of their names and sizes; a query without such a list has the set 0.
            with np.errstate(over="ignore"):
                term = np.where(one, np.uint64(0), _mixed(called.view(np.uint64) * _ODD + size.astype(np.uint64)))
                total = np.add.reduceat(term, np.searchsorted(q, every))
            some = np.isin(every, q[~one])
            sets = np.where(some, _mixed(total + _MIX).view(np.int64), 0)
            of = np.searchsorted(every, q)
            put(PAIRS, 0, 0, (one & ~some[of]).sum())
            (s,), where = _counted(sets[some])
            put(QUERIES, s, 0, np.bincount(where, minlength=len(s)))
            (s, name), _ = _counted(sets[of[~one]], called[~one])
            put(LISTS, s, name, 1)
            x = one & some[of]
            (s, t), where = _counted(sets[of[x]], called[x])
            put(OTHERS, s, t, np.bincount(where, minlength=len(s)))
            asked, origin = np.concatenate(origins, axis=1)
            mine = np.isin(asked, every)
            asked, origin = asked[mine], origin[mine]
            _, where = _counted(np.r_[q[one], asked], np.r_[called[one], origin])
            has = np.isin(where[one.sum() :], where[: one.sum()])
            put(ORIGINS, 0, 0, has.sum())
            s = sets[np.searchsorted(every, asked)]
            x = ~has & some[np.searchsorted(every, asked)]
            (s, t), where = _counted(s[x], origin[x])
            put(SOUGHT, s, t, np.bincount(where, minlength=len(s)))
        rows = np.concatenate(out, axis=1) if out else np.zeros((4, 0), np.int64)
        return pa.table([pa.array(rows[0], pa.int32()), *(pa.array(x.astype(np.int64)) for x in rows[1:])], names=["what", "a", "b", "n"])

    return fold


def capped_lookups(queries: DataFrame, targets: DataFrame, k: int, caps: tuple[int, ...]) -> DataFrame:
    """(cap, n_aligned, n_pairs, n_hits, n_origins): what lookups of all seeds of ``queries`` (query_id, seq, origin) in ``targets`` (target_id, seq) give that keep ``cap`` places each, the first ones by target and place.

    Queries with a hit, pairs of query and target, hits, and queries with their origin among the targets. The queries are read once for each part and are numbered, so they
    are written first if their plan has a shuffle, which leaves no fixed order. Equal seeds are told by 64 bits of hash beside their anchor's.
    """
    if k < 2 or k > 250:
        raise ValueError("k must be from 2 to 250")
    spark, m, path = targets.sparkSession, min(ANCHOR, k // 2), scratch(targets.sparkSession, "names")
    queries = queries.select("seq", F.col("origin").cast("long").alias("origin")).where(F.length("seq") >= k)
    with shuffles_removed(spark):
        if "Exchange" in queries._jdf.queryExecution().executedPlan().toString():
            queries = _written(queries, "queries")
        queries = queries.withColumn("q", F.monotonically_increasing_id())
        rows = targets.select(F.col("target_id").cast("long").alias("target_id"), "seq").where(F.length("seq") >= k)
        buckets = min(max(16, 5 * estimated_bytes(targets) // BUCKET_BYTES), 1 << 16)
        blocks = max(buckets // 4, 8)
        for p in range(PARTS):
            cut = _cutter(k, m, buckets, (buckets, p * buckets // PARTS, (p + 1) * buckets // PARTS))
            sides = [df.mapInArrow(cut, _BLOB).withColumn("kind", F.lit(i)) for i, df in enumerate((rows, queries.select("q", "seq")))]
            sides[0].unionByName(sides[1]).groupBy("bucket").applyInArrow(_namer(k, m, max(caps), blocks), NAMED).write.option("compression", "zstd").parquet(f"{path}/{p}")
        named = spark.read.schema(NAMED).parquet(*[f"{path}/{p}" for p in range(PARTS)])
        asked = queries.where("origin IS NOT NULL").select("q", "origin").mapInArrow(_origins(blocks), NAMED)
        facts = named.where("block IS NOT NULL").unionByName(asked).select("block", "n", "kind", "rows")
        facts = _written(facts.groupBy("block").applyInArrow(_folder(caps), FACTS), "facts")
        lists = named.where("name IS NOT NULL").select("name", "targets").dropDuplicates(["name"])
        fact = lambda what, a, b="b": facts.where(F.col("what") == what).select(F.col("a").alias(a), F.col("b").alias(b), "n")
        sets = fact(LISTS, "s", "name").select("s", "name").distinct()
        held = sets.join(lists, "name").select("s", F.posexplode("targets").alias("r", "t")).groupBy("s", "t").agg((F.min("r") + 1).alias("r"))
        held = _written(held, "held")
    per = lambda df, name, at: df.select(F.explode(F.array(*[F.struct(F.lit(c).alias("cap"), F.when(at(c), F.col("n")).otherwise(0).alias("n")) for c in caps])).alias("c")).select("c.cap", F.lit(name).alias("name"), "c.n")
    whole = lambda what, name: per(fact(what, "s"), name, lambda c: F.lit(True))
    summed = lambda what, b: fact(what, "s", b).groupBy("s", b).agg(F.sum("n").alias("n"))
    parts = [
        whole(ALIGNED, "n_aligned"), whole(PAIRS, "n_pairs"), whole(ORIGINS, "n_origins"),
        fact(HITS, "cap").select(F.col("cap").cast("int").alias("cap"), F.lit("n_hits").alias("name"), "n"),
        per(held.join(summed(QUERIES, "b"), "s"), "n_pairs", lambda c: F.col("r") <= c),
        per(summed(OTHERS, "t").join(held, ["s", "t"], "left"), "n_pairs", lambda c: F.col("r").isNull() | (F.col("r") > c)),
        per(summed(SOUGHT, "t").join(held, ["s", "t"]), "n_origins", lambda c: F.col("r") <= c),
    ]
    nothing = spark.range(1).select(F.lit(0).cast("long").alias("n"))
    out = parts[0]
    for x in parts[1:] + [per(nothing, c, lambda _: F.lit(True)) for c in ("n_aligned", "n_pairs", "n_origins")]:
        out = out.unionByName(x)
    sums = [F.sum(F.when(F.col("name") == c, F.col("n"))).alias(c) for c in ("n_aligned", "n_pairs", "n_hits", "n_origins")]
    return out.groupBy("cap").agg(*sums)
