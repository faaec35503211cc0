"""Alignments of a query set that is as large as its targets, with seeds beyond a cap left out and no seed dealt out.

Stretches of seeds of queries and targets meet by their anchor (``repeats``), a part of the anchors after the other, as in ``ranked``. What is kept of them are the
diagonals of query and target with the number of their seeds, and the fragments that hold a repeated seed. Blocks of queries then meet their diagonals, again in parts.
A query all of whose seeds lie on one diagonal equals the target there, which no other alignment can beat; texts are fetched for the others only.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.store import scratch
from .align import ALIGNMENT, IN_BANDS, _written, extend_bands
from .extend import Scoring
from .index import estimated_bytes
from .ranked import _blocks, _by_block, _counted, _unpacked, shuffles_removed
from .repeats import _BLOB, _ODD, ANCHOR, BUCKET_BYTES, PIECE, _cutter, _mixed, _opened, _seed_groups

#: Parts of the anchors, and of the queries, that are taken one after the other.
PARTS, SHARES = 3, 2
#: Diagonals of a block of queries (zstd), or a fragment with a repeated seed.
DIAGONALS = "block int, n int, rows binary, target_id long, frag long"


def _pairer(k: int, m: int, most: int, blocks: int, frag_seeds: int) -> Callable[[pa.Table], pa.Table]:
    w = k - m
    names_out = [c.split(" ")[0] for c in DIAGONALS.split(", ")]

    def rows_of(columns: list[np.ndarray], target: np.ndarray, frag: np.ndarray) -> pa.Table:
        block, size, rows = _by_block(columns, blocks, 3)
        a, b = len(block), len(target)
        cells = [pa.array(block, pa.int32()), pa.array(size, pa.int32()), pa.array(rows, pa.binary())]
        top = pa.table([*cells, pa.nulls(a, pa.int64()), pa.nulls(a, pa.int64())], names=names_out)
        return pa.concat_tables([top, pa.table([*(pa.nulls(b, c.type) for c in cells), pa.array(target, pa.int64()), pa.array(frag, pa.int64())], names=names_out)])

    def pair(table: pa.Table) -> pa.Table:
        parts, none = [], np.zeros(0, np.int64)
        for which in (0, 1):
            mine = table.filter(pc.equal(table["kind"], which))
            if len(mine):
                opened = _opened(mine, w)
                parts.append((*opened, np.full(len(opened[0]), which, np.int8)))
        h, ident, at, offset, count, text, kind = (np.concatenate(x) for x in zip(*parts))
        del parts
        _, inverse = np.unique(h, return_inverse=True)
        keep = np.flatnonzero(((np.bincount(inverse, kind == 0) > 0) & (np.bincount(inverse) > 1))[inverse])
        keep = keep[np.lexsort((at[keep], ident[keep], kind[keep]))]
        h, ident, at, offset, count, text, kind = (x[keep] for x in (h, ident, at, offset, count, text, kind))
        targets = int((kind == 0).sum())
        # Of every seed of a query how many places it has, up to the cap, and the target's record or a name of the records.
        sizes, names = np.zeros((len(h) - targets, w + 1), np.int32), np.zeros((len(h) - targets, w + 1), np.int64)
        bad, known, sides, held = [], [], [], []
        for o, own, first, _ in _seed_groups(h, ident, at, offset, count, text, w):
            mine, n = own < targets, np.diff(np.r_[first, len(own)])
            group = np.repeat(np.arange(len(first)), n)
            places = np.add.reduceat(mine.astype(np.int64), first)
            x = own[mine & (places[group] > 1)]
            bad.append(np.stack(_counted(ident[x], (at[x] - o) // frag_seeds)[0]))
            with np.errstate(over="ignore"):
                hashed = np.add.reduceat(np.where(mine, _mixed((own + 1).astype(np.uint64) * _ODD), np.uint64(0)), first).view(np.int64)
            called, fits = np.where(places == 1, own[first], hashed), (places > 0) & (places <= most)
            x = np.flatnonzero(~mine & fits[group])
            sizes[own[x] - targets, o], names[own[x] - targets, o] = places[group[x]], called[group[x]]
            x = np.flatnonzero(fits & (places > 1) & (n > places))
            _, once = np.unique(called[x], return_index=True)
            x = x[once]
            known.append(called[x])
            sides.append(places[x])
            held.append(own[_spans(first[x], places[x])])
        if not bad:
            return rows_of([none] * 5, none, none)
        (target, frag), _ = _counted(*np.concatenate(bad, axis=1))
        new = np.ones(sizes.shape, bool)
        new[:, 1:] = (sizes[:, 1:] != sizes[:, :-1]) | (names[:, 1:] != names[:, :-1])
        r, o = np.nonzero(new)
        n = np.diff(np.r_[r * (w + 1) + o, sizes.size])
        x = np.flatnonzero(sizes[r, o])
        r, o, n = r[x], o[x], n[x]
        size, called = sizes[r, o].astype(np.int64), names[r, o]
        known, sides, held = np.concatenate(known), np.concatenate(sides), np.concatenate(held)
        begin = np.cumsum(sides) - sides
        _, once = np.unique(known, return_index=True)
        many = np.flatnonzero(size > 1)
        record = held[_spans(begin[once][np.searchsorted(known[once], called[many])], size[many])] if len(many) else none
        one = np.flatnonzero(size == 1)
        x = np.r_[one, np.repeat(many, size[many])]
        record, asked = np.r_[called[one], record], targets + r[x]
        (q, t, diag), where = _counted(ident[asked], ident[record], at[record] - at[asked])
        total = lambda v: np.bincount(where, v, minlength=len(q)).astype(np.int64)
        return rows_of([q, t, diag, total(n[x]), total(n[x] * (size[x] > 1))], target, frag)

    return pair


def _spans(first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """Numbers from every ``first`` on, ``size`` of them each."""
    return np.repeat(first - (np.cumsum(size) - size), size) + np.arange(size.sum())


def _asker(blocks: int, part: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Queries (q, query_id, seq) of the blocks of a part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        options = pa.ipc.IpcWriteOptions(compression="zstd")
        for b in batches:
            block = _blocks(b.column(0).to_numpy(), blocks)
            some = np.unique(block[block % SHARES == part])
            packed = []
            for i in some:
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, b.schema, options=options) as out:
                    out.write_batch(b.take(pa.array(np.flatnonzero(block == i))))
                packed.append(sink.getvalue().to_pybytes())
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(np.full(len(some), -1), pa.int32()), pa.array(packed, pa.binary())], names=["block", "n", "rows"])

    return run


def _joiner(k: int) -> Callable[[pa.Table], pa.Table]:
    """Pairs of a block: t_start and alone (no seed has another place) where a whole query lies on a diagonal, else its text and all diagonals."""

    def join(table: pa.Table) -> pa.Table:
        found, asked = [np.zeros((5, 0), np.int64)], []
        for r in table.select(["n", "rows"]).to_pylist():
            if r["n"] < 0:
                asked.append(pa.ipc.open_stream(r["rows"]).read_all())
            else:
                found.append(_unpacked(r["rows"], r["n"], 5, 3))
        q, t, diag, n, more = np.concatenate(found, axis=1)
        names = ["query_id", "target_id", "n_seed_hits", "size", "t_start", "alone", "q_seq", "diags"]
        (q, t, diag), where = _counted(q, t, diag)
        n, more = (np.bincount(where, v, minlength=len(q)).astype(np.int64) for v in (n, more))
        first = np.flatnonzero(np.r_[np.ones(min(len(q), 1), bool), (q[1:] != q[:-1]) | (t[1:] != t[:-1])])
        given = pa.concat_tables(asked)
        number = given["q"].to_numpy()
        order = np.argsort(number)
        given = given.take(pa.array(order[np.searchsorted(number[order], q[first])]))
        size = pc.utf8_length(given["seq"]).to_numpy().astype(np.int64)
        pair = np.repeat(np.arange(len(first)), np.diff(np.r_[first, len(q)]))
        full = n == (size - k + 1)[pair]
        least = np.full(len(first), np.iinfo(np.int64).max)
        np.minimum.at(least, pair[full], diag[full])
        whole = np.zeros(len(first), bool)
        whole[pair[full]] = True
        alone = np.zeros(len(first), bool)
        alone[pair[full & (more == 0)]] = True
        hits = np.bincount(pair, n, minlength=len(first)).astype(np.int64)
        rest = ~whole[pair]
        counts = np.bincount(pair[rest], minlength=len(first))
        edges = pa.array(np.r_[0, np.cumsum(counts)], pa.int32(), mask=np.r_[whole, False])
        diags = pa.ListArray.from_arrays(edges, pa.StructArray.from_arrays([pa.array(diag[rest], pa.int32()), pa.array(n[rest])], names=["diag", "n"]))
        text = pc.if_else(pa.array(whole), pa.scalar(None, pa.string()), given["seq"].combine_chunks().cast(pa.string()) if len(given) else pa.array([], pa.string()))
        return pa.table([given["query_id"], pa.array(t[first]), pa.array(hits), pa.array(size), pa.array(least, mask=~whole), pa.array(alone), text, diags], names=names)

    return join


def align_capped(queries: DataFrame, targets: DataFrame, k: int, max_hits: int, *, scoring: Scoring = Scoring(), kernel: str = "sw", frag_seeds: int = 1024) -> DataFrame:
    """ALIGNMENT without cigars, as ``align`` gives it with cap_mode 'drop' and the exact path: every pair that shares a seed with ``max_hits`` places at most.

    The queries are read once for each part and are numbered, so they are written first if their plan has a shuffle, which leaves no fixed order. Equal seeds are told by 64 bits of hash beside
    their anchor's. The alignments are written part by part.
    """
    if k < 2 or k > 250 or max_hits < 1:
        raise ValueError("k must be from 2 to 250 and max_hits positive")
    if kernel not in IN_BANDS or scoring.matrix:
        raise ValueError(f"kernel must be one of {IN_BANDS}, and scoring without a matrix")
    spark, m = targets.sparkSession, min(ANCHOR, k // 2)
    path, done = scratch(spark, "diagonals"), scratch(spark, "alignments")
    queries = queries.select("query_id", "seq").where(F.length("seq") >= k)
    with shuffles_removed(spark):
        if "Exchange" in queries._jdf.queryExecution().executedPlan().toString():
            queries = _written(queries, "queries")
        queries = queries.select(F.monotonically_increasing_id().alias("q"), F.col("query_id").cast("string").alias("query_id"), "seq")
        rows = targets.select(F.col("target_id").cast("long").alias("target_id"), "seq").where(F.length("seq") >= k)
        buckets = min(max(16, 4 * estimated_bytes(targets) // BUCKET_BYTES), 1 << 16)
        blocks = max(buckets // 4, 8)
        for p in range(PARTS):
            cut = _cutter(k, m, buckets, (buckets, p * buckets // PARTS, (p + 1) * buckets // PARTS), 2 * PIECE)
            sides = [df.mapInArrow(cut, _BLOB).withColumn("kind", F.lit(i)) for i, df in enumerate((rows, queries.select("q", "seq")))]
            found = sides[0].unionByName(sides[1]).groupBy("bucket").applyInArrow(_pairer(k, m, max_hits, blocks, frag_seeds), DIAGONALS)
            found.write.option("compression", "zstd").parquet(f"{path}/{p}")
        found = spark.read.schema(DIAGONALS).parquet(*[f"{path}/{p}" for p in range(PARTS)])
        bad = _written(found.where("frag IS NOT NULL").select("target_id", "frag").distinct(), "repeated")
        for p in range(SHARES):
            asked = queries.mapInArrow(_asker(blocks, p), "block int, n int, rows binary")
            both = found.where((F.col("block") % SHARES) == p).select("block", "n", "rows").unionByName(asked)
            pairs = both.groupBy("block").applyInArrow(_joiner(k), "query_id string, target_id long, n_seed_hits long, size long, t_start long, alone boolean, q_seq string, diags array<struct<diag: int, n: long>>")
            frag = lambda c: F.floor(c / frag_seeds)
            inside = F.col("alone") & (frag(F.col("t_start")) == frag(F.col("t_start") + F.col("size") - k))
            whole = pairs.where("t_start IS NOT NULL").withColumn("frag", F.when(inside, frag(F.col("t_start"))))
            whole = whole.join(bad.withColumn("_bad", F.lit(True)), ["target_id", "frag"], "left")
            exact = F.col("frag").isNotNull() & F.col("_bad").isNull()
            number = lambda c: c.cast("int")
            size, start = F.col("size"), F.col("t_start")
            whole = whole.select("query_id", "target_id", number(size * scoring.match).alias("score"), F.lit(0).alias("q_start"), number(size).alias("q_end"), number(start).alias("t_start"), number(start + size).alias("t_end"), F.lit(None).cast("string").alias("cigar"), exact.alias("is_exact"), "n_seed_hits")
            rest = extend_bands(pairs.where("t_start IS NULL").select("query_id", "target_id", "diags", "q_seq"), None, rows, k, scoring, kernel, False)
            whole.unionByName(rest.withColumn("is_exact", F.lit(False)).select(*ALIGNMENT)).write.option("compression", "zstd").parquet(f"{done}/{p}")
    return spark.read.parquet(*[f"{done}/{p}" for p in range(SHARES)]).select(*ALIGNMENT)
