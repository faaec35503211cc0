"""Repeated seeds without dealing out every seed: stretches of seeds travel with the part of the text that they share.

Each seed of ``k`` symbols names one anchor within itself: of its substrings of ``m`` symbols the one with the least hash, the
leftmost of equals. Equal seeds name the same anchor at the same place in them, and neighbours mostly share theirs, so a stretch of
neighbours with one anchor is one record: hash of the anchor, place, and the symbols on both sides of it. Records of an anchor
that occurs once hold unique seeds only; the seeds of the others are told apart by a 64-bit hash of their symbols beside the anchor,
and only against seeds of the same anchor at the same place.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .index import estimated_bytes

#: Symbols of an anchor, for seeds twice as long or more; shorter seeds have anchors of half their length.
ANCHOR = 24
#: Symbols that are cut at once; longer sequences are cut in pieces that share k - 1 symbols.
PIECE = 1 << 20
#: Bytes of a plan's estimate of the sequences that one bucket of anchors stands for.
BUCKET_BYTES = 3 << 20

_ODD, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_BLOB = "bucket int, n int, hashes binary, ids binary, docs binary, places binary, shape binary, low binary, high binary"
#: Counts of a bucket's seeds: n_occ places in n_targets targets have n_seeds seeds; sums over these of the first target and the last place.
COUNTS = "n_occ long, n_targets long, n_seeds long, sum_first_target long, sum_last_pos long"
#: Neighbouring repeated seeds of a target with one number of places.
RUNS = "target_id long, start long, n long, n_occ long"
#: First place of a seed among the most repeated of its bucket.
FIRSTS = "target_id long, pos long, n_occ long"


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * _MIX
    return h ^ (h >> np.uint64(32))


def _windows(symbols: np.ndarray, m: int) -> np.ndarray:
    """Hash of every window of ``m`` symbols, from hashes of windows of powers of two."""
    cur, out, size, done = _mixed(symbols.astype(np.uint64) + np.uint64(1)), None, 1, 0
    mul = _ODD
    with np.errstate(over="ignore"):
        while True:
            if m & size:
                out = cur if out is None else out[: len(symbols) - done - size + 1] * mul + cur[done : len(symbols) - size + 1]
                done += size
            if size * 2 > m:
                return _mixed(out[: len(symbols) - m + 1])
            cur = cur[: len(cur) - size] * mul + cur[size:]
            mul, size = mul * mul, size * 2


def _least(values: np.ndarray, w: int) -> np.ndarray:
    """Least of every ``w`` neighbours."""
    cur, size = values, 1
    while size * 2 <= w:
        cur, size = np.minimum(cur[: len(cur) - size], cur[size:]), size * 2
    return cur if size == w else np.minimum(cur[: len(values) - w + 1], cur[w - size : len(values) - size + 1])


def _buckets(h: np.ndarray, buckets: int) -> np.ndarray:
    return ((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)


def _records(ids: np.ndarray, bases: np.ndarray, texts: list[str], k: int, m: int, within: tuple[int, int, int] | None = None) -> tuple[np.ndarray, ...]:
    """Of texts of k symbols or more: hash, id, first place, anchor's offset from it, seeds, and symbols beside the anchor of every stretch.

    ``within`` (buckets, first, last): only stretches of these buckets.
    """
    lens = np.array([len(t) for t in texts])
    symbols = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
    hashes = _windows(symbols, m)
    at = np.arange(len(hashes), dtype=np.uint64)
    low = np.uint64(int(len(hashes)).bit_length())
    least = _least((hashes >> low << low) | at, k - m + 1)
    anchor = (least & ((np.uint64(1) << low) - np.uint64(1))).astype(np.int64)
    ends = np.cumsum(lens)
    starts = ends - lens
    inside = np.ones(len(anchor), bool)
    for e in ends[:-1]:
        inside[e - k + 1 : e] = False
    seeds = np.flatnonzero(inside)
    a = anchor[seeds]
    new = np.flatnonzero(np.r_[True, (a[1:] != a[:-1]) | (seeds[1:] != seeds[:-1] + 1)])
    first, count, a = seeds[new], np.diff(np.r_[new, len(seeds)]), a[new]
    h = _mixed(hashes[a] * _ODD)
    if within:
        bucket = _buckets(h, within[0])
        mine = np.flatnonzero((bucket >= within[1]) & (bucket < within[2]))
        h, first, count, a = h[mine], first[mine], count[mine], a[mine]
    doc = np.searchsorted(ends, first, "right")
    w, offset = k - m, a - first
    beside = np.r_[np.arange(-w, 0), np.arange(m, m + w)]
    text = symbols[np.clip(a[:, None] + beside, 0, len(symbols) - 1)]
    reach = offset - count + 1  # offset of the last seed
    text[(beside < -offset[:, None]) | (beside >= (k - reach)[:, None])] = 0
    return h, doc, ids[doc], bases[doc] + first - starts[doc], offset, count, text


def _pieces(batches: Iterator[pa.RecordBatch], k: int, most: int = PIECE) -> Iterator[tuple[list, list, list]]:
    """Texts of about ``most`` symbols together, with ids and places of their first symbols; a third column is the place of a text's first symbol."""
    ids, bases, texts, size = [], [], [], 0
    for b in batches:
        begins = b.column(2).to_pylist() if b.num_columns > 2 else [0] * len(b)
        for ident, text, begin in zip(b.column(0).to_pylist(), b.column(1), begins):
            text = text.as_py()
            for base in range(0, max(len(text) - k + 1, 0), most):
                ids.append(ident)
                bases.append(begin + base)
                texts.append(text[base : base + most + k - 1])
                size += len(texts[-1])
                if size >= most:
                    yield ids, bases, texts
                    ids, bases, texts, size = [], [], [], 0
    if texts:
        yield ids, bases, texts


def _cutter(k: int, m: int, buckets: int, within: tuple[int, int, int] | None = None, piece: int = PIECE) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd", 3)
        put = lambda x: codec.compress(np.ascontiguousarray(x).tobytes(), asbytes=True)
        for ids, bases, texts in _pieces(batches, k, piece):
            own = np.array(ids, np.int64)
            h, doc, _, place, offset, count, text = _records(own, np.array(bases, np.int64), texts, k, m, within)
            if not len(h):
                continue
            order = np.argsort(h)
            bucket = _buckets(h[order], buckets)
            edges = np.searchsorted(bucket, np.arange(buckets + 1))
            rows = []
            for i in np.flatnonzero(np.diff(edges)):
                x = order[edges[i] : edges[i + 1]]
                x = x[np.argsort(h[x] >> np.uint64(16), kind="stable")]
                used, local = np.unique(doc[x], return_inverse=True)
                high = (text[x] >> 8).astype(np.uint16)
                six = (h[x] >> np.uint64(16)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]
                planes = lambda v, n: np.ascontiguousarray(v.astype("<u4")).view(np.uint8).reshape(-1, 4)[:, :n].T
                rows.append((int(i), len(x), put(six), put(own[used]), put(planes(local, 4)), put(place[x].astype(np.int64)) if place.max() >> 32 else put(planes(place[x], 4)), put(np.stack([offset[x], count[x]]).astype(np.uint8)), put(text[x].astype(np.uint8)), put(high) if high.any() else None))
            names = [f.split(" ")[0] for f in _BLOB.split(", ")]
            kinds = [pa.int32(), pa.int32()] + [pa.binary()] * 7
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    return cut


def _planes(v: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(v.astype("<u4")).view(np.uint8).reshape(-1, 4).T


def _prober(k: int, m: int, buckets: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Seeds of the queries that cover them: every k symbols, and the last. Rows without symbols, in the buckets of their anchors."""
    w = k - m

    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = pa.Codec("zstd", 3)
        put = lambda x: codec.compress(np.ascontiguousarray(x).tobytes(), asbytes=True)
        for b in batches:
            names, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            if not texts:
                continue
            lens = np.array([len(x) for x in texts])
            named = [x.encode() for x in names]
            symbols = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
            hashes = _windows(symbols, m)
            low = np.uint64(int(len(hashes)).bit_length())
            least = _least((hashes >> low << low) | np.arange(len(hashes), dtype=np.uint64), w + 1)
            n = -(-lens // k)
            of = np.repeat(np.arange(len(texts)), n)
            at = np.minimum((np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)) * k, lens[of] - k)
            first = (np.cumsum(lens) - lens)[of] + at
            a = (least[first] & ((np.uint64(1) << low) - np.uint64(1))).astype(np.int64)
            o = a - first
            with np.errstate(over="ignore"):
                h = _mixed(hashes[a] * _ODD)
                right = h >> np.uint64(16)
                left = right * _MIX
                for i in range(w):
                    x = np.flatnonzero(i < w - o)
                    right[x] = _mixed(right[x] * _ODD + symbols[a[x] + m + i])
                    x = np.flatnonzero(i < o)
                    left[x] = _mixed(left[x] * _ODD + symbols[a[x] - 1 - i])
                key = _mixed(left * _MIX + right)
            bucket = (((h >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            edges = np.searchsorted(bucket[order], np.arange(buckets + 1))
            rows = []
            for i in np.flatnonzero(np.diff(edges)):
                x = order[edges[i] : edges[i + 1]]
                six = (h[x] >> np.uint64(16)).astype("<u8").view(np.uint8).reshape(-1, 8)[:, :6]
                own = [named[j] for j in of[x]]
                shape = np.concatenate([_planes(v) for v in (o[x], at[x], lens[of[x]], np.array([len(y) for y in own]))])
                rows.append((int(i), len(x), put(six), codec.compress(b"".join(own), asbytes=True), put(key[x]), b"", put(shape), None, None))
            kinds = [pa.int32(), pa.int32()] + [pa.binary()] * 7
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(zip(*rows), kinds)], names=[f.split(" ")[0] for f in _BLOB.split(", ")])

    return probe


def _probes(table: pa.Table) -> tuple[np.ndarray, ...] | None:
    """hash, key, offset, place in the query, length of the query, and query of all probes of a bucket."""
    codec, parts = pa.Codec("zstd"), []
    for r in table.to_pylist():
        n = r["n"]
        six = np.zeros((n, 8), np.uint8)
        six[:, :6] = np.frombuffer(codec.decompress(r["hashes"], 6 * n, asbytes=True), np.uint8).reshape(n, 6)
        key = np.frombuffer(codec.decompress(r["docs"], 8 * n, asbytes=True), np.uint64)
        shape = np.frombuffer(codec.decompress(r["shape"], 16 * n, asbytes=True), np.uint8).reshape(4, 4, n)
        o, at, length, size = (np.ascontiguousarray(x.T).view("<u4")[:, 0].astype(np.int64) for x in shape)
        ends = np.cumsum(size)
        text = codec.decompress(r["ids"], int(ends[-1]), asbytes=True)
        parts.append((six.view("<u8")[:, 0], key, o, at, length, np.array([text[e - s : e].decode() for s, e in zip(size, ends)], object)))
    return tuple(np.concatenate(x) for x in zip(*parts)) if parts else None


def _finder(k: int, m: int) -> Callable[[pa.Table], pa.Table]:
    """Of a bucket: runs of repeated seeds, and the places of probes whose seed has one place."""
    w, runs = k - m, _counter(k, m, "runs", 0)
    schema = pa.schema([("target_id", pa.int64()), ("start", pa.int64()), ("n", pa.int64()), ("query_id", pa.string()), ("q_pos", pa.int64())])

    def find(table: pa.Table) -> pa.Table:
        mine = pc.is_valid(table["low"])
        table, asked = table.filter(mine), _probes(table.filter(pc.invert(mine)))
        if not len(table):
            return schema.empty_table()
        repeated = runs(table).select(["target_id", "start", "n"])
        none = pa.nulls(len(repeated))
        out = [pa.Table.from_arrays([*repeated.columns, none.cast(pa.string()), none.cast(pa.int64())], schema=schema)]
        if asked:
            h, key, o, at, length, query = asked
            stretches = _opened(table, w)
            wanted = np.isin(stretches[0], h)
            for offset, own, first, keys in _seed_groups(*(x[wanted] for x in stretches), w):
                x = np.flatnonzero(o == offset)
                once = np.diff(np.r_[first, len(own)]) == 1
                i = np.searchsorted(keys[first], key[x])
                i[i == len(first)] = 0
                hit = once[i] & (keys[first][i] == key[x])
                x, place = x[hit], own[first[i[hit]]]
                ident, t = stretches[1][wanted][place], stretches[2][wanted][place] - offset
                out.append(pa.Table.from_arrays([pa.array(ident), pa.array(t), pa.array(length[x]), pa.array(query[x], pa.string()), pa.array(at[x])], schema=schema))
        return pa.concat_tables(out)

    return find


def unique_matches(queries: DataFrame, targets: DataFrame, k: int, frag_seeds: int | None = None, known: DataFrame | None = None) -> DataFrame:
    """(query_id, target_id, t_start, n): queries that lie whole in a target where every seed has one place over all targets.

    With ``frag_seeds`` all seeds of the fragment that holds the match must be unique, and a query across its edge isn't resolved; else those of the
    match. The queries' seeds that cover them are looked up, each where its anchor was dealt to, so that no text is fetched: equal
    seeds are told by 112 bits of hashes. All that is known of a target meets once, by its id.
    ``known`` (target_id, t_start, n): windows of targets that are queries too, named by target and start; they are not looked up.
    """
    if k < 2 or k > 250:
        raise ValueError("k must be from 2 to 250")
    m = min(ANCHOR, k // 2)
    rows = targets.select("target_id", "seq").where(F.length("seq") >= k)
    asked = queries.select("query_id", "seq").where(F.length("seq") >= k)
    buckets = min(max(16, estimated_bytes(targets) // BUCKET_BYTES), 1 << 16)
    blobs = rows.mapInArrow(_cutter(k, m, buckets), _BLOB).unionByName(asked.mapInArrow(_prober(k, m, buckets), _BLOB))
    found = blobs.groupBy("bucket").applyInArrow(_finder(k, m), "target_id long, start long, n long, query_id string, q_pos long")
    if known is not None:
        long = lambda c: F.col(c).cast("long")
        found = found.unionByName(known.select(long("target_id").alias("target_id"), long("t_start").alias("start"), long("n").alias("n"), F.lit(None).cast("string").alias("query_id"), F.lit(-1).cast("long").alias("q_pos")))
    run, hit = F.struct("start", (F.col("start") + F.col("n") - 1).alias("last")), F.struct("query_id", (F.col("start") - F.greatest("q_pos", F.lit(0))).alias("t_start"), "n", "q_pos")
    per = found.groupBy("target_id").agg(F.collect_list(F.when(F.col("q_pos").isNull(), run)).alias("repeats"), F.collect_list(F.when(F.col("q_pos").isNotNull(), hit)).alias("hits"))
    if frag_seeds:
        frag = lambda c: F.floor(c / frag_seeds)
        bad = F.array_distinct(F.flatten(F.transform("repeats", lambda r: F.sequence(frag(r["start"]), frag(r["last"])))))
        kept = per.select("target_id", "hits", bad.alias("bad")).select("target_id", F.filter("hits", lambda x: (x["t_start"] >= 0) & (frag(x["t_start"] + x["n"] - k) == frag(x["t_start"])) & ~F.array_contains("bad", frag(x["t_start"]))).alias("hits"))
    else:
        kept = per.select("target_id", F.filter("hits", lambda x: ~F.exists("repeats", lambda r: (r["start"] <= x["t_start"] + x["n"] - k) & (r["last"] >= x["t_start"]))).alias("hits"))
    hits = kept.select("target_id", F.explode("hits").alias("h")).select("target_id", "h.*")
    whole = hits.groupBy("target_id", "query_id", "t_start", "n").agg(F.size(F.collect_set("q_pos")).alias("_seeds"))
    return whole.where(F.col("query_id").isNull() | (F.col("_seeds") == F.ceil(F.col("n") / k))).select(F.coalesce("query_id", F.concat_ws(":", "target_id", "t_start")).alias("query_id"), "target_id", F.col("t_start").cast("int").alias("t_start"), F.col("n").cast("int").alias("n"))


def _opened(table: pa.Table, w: int) -> tuple[np.ndarray, ...]:
    """hash, id, anchor's place, offset, seeds, symbols on both sides of all records of a bucket, by id and place."""
    codec, parts = pa.Codec("zstd"), []
    for r in table.to_pylist():
        n = r["n"]
        get = lambda name, size: np.frombuffer(codec.decompress(r[name], size, asbytes=True), np.uint8)  # noqa: E731, B023
        six = np.zeros((n, 8), np.uint8)
        six[:, :6] = get("hashes", 6 * n).reshape(n, 6)
        number = lambda x: np.ascontiguousarray(x.reshape(4, n).T).view("<u4")[:, 0].astype(np.int64)  # noqa: E731, B023
        local = number(get("docs", 4 * n))
        own = np.frombuffer(codec.decompress(r["ids"], 8 * (int(local.max()) + 1), asbytes=True), np.int64)
        try:
            place = number(get("places", 4 * n))
        except (OSError, pa.ArrowException):
            place = get("places", 8 * n).view(np.int64)
        offset, count = get("shape", 2 * n).reshape(2, n).astype(np.int64)
        text = get("low", 2 * w * n).reshape(n, 2 * w)
        if r["high"] is not None:
            text = text | get("high", 4 * w * n).view(np.uint16).reshape(n, 2 * w).astype(np.uint32) << 8
        parts.append((six.view("<u8")[:, 0], own[local], place + offset, offset, count, text))
    return tuple(np.concatenate(x) for x in zip(*parts))


def _seed_groups(h, ident, at, offset, count, text, w):
    """For every offset of an anchor: records with a seed there in order of seeds, id and place, and the first of each seed among them."""
    with np.errstate(over="ignore"):
        right = np.empty((w + 1, len(h)), np.uint64)
        right[0] = h
        for i in range(w):
            right[i + 1] = _mixed(right[i] * _ODD + text[:, w + i])
        left = h * _MIX
        for o in range(w + 1):
            if o:
                left = _mixed(left * _ODD + text[:, w - o])
            own = np.flatnonzero((offset >= o) & (offset - count < o))
            if len(own):
                key = _mixed(left[own] * _MIX + right[w - o][own])
                by = np.argsort(key, kind="stable")
                key, own = key[by], own[by]
                yield o, own, np.flatnonzero(np.r_[True, key[1:] != key[:-1]]), key


def _counter(k: int, m: int, what: str, top: int) -> Callable[[pa.Table], pa.Table]:
    w = k - m
    columns = {"counts": COUNTS, "runs": RUNS, "firsts": FIRSTS}[what]
    schema = pa.schema([(c.split(" ")[0], pa.int64()) for c in columns.split(", ")])

    def count_seeds(table: pa.Table) -> pa.Table:
        h, ident, at, offset, count, text = _opened(table, w)
        _, inverse, times = np.unique(h, return_inverse=True, return_counts=True)
        once = times[inverse] == 1
        many = np.flatnonzero(~once)
        many = many[np.lexsort((at[many], ident[many]))]
        out = []
        if what == "counts" and once.any():
            c, s = count[once], at[once] - offset[once]
            out.append(np.array([[1, 1, c.sum(), (c * ident[once]).sum(), (c * s + c * (c - 1) // 2).sum()]]))
        h, ident, at, offset, count, text = (x[many] for x in (h, ident, at, offset, count, text))
        places = np.zeros((len(h), w + 1), np.int64) if what == "runs" else None
        for o, own, first, _ in _seed_groups(h, ident, at, offset, count, text, w):
            n = np.diff(np.r_[first, len(own)])
            if what == "runs":
                places[own, w - o] = np.repeat(n, n)
            elif what == "counts":
                t = ident[own]
                other = np.r_[True, t[1:] != t[:-1]]
                other[first] = True
                out.append(np.stack([n, np.add.reduceat(other.astype(np.int64), first), np.ones_like(n), t[first], at[own[first + n - 1]] - o], 1))
            else:
                keep = n > 1
                out.append(np.stack([ident[own[first]], at[own[first]] - o, n], 1)[keep])
        if what == "runs":
            # Places ascend with w - o: a run ends where the number changes, or the record.
            change = np.ones_like(places, bool)
            change[:, 1:] = places[:, 1:] != places[:, :-1]
            r, c = np.nonzero(change)
            size = np.diff(np.r_[r * (w + 1) + c, places.size])
            n = places[r, c]
            out.append(np.stack([ident[r], at[r] - w + c, size, n], 1)[n > 1])
        rows = np.concatenate(out) if out else np.zeros((0, len(schema)), np.int64)
        if what == "counts" and len(rows):
            order = np.lexsort((rows[:, 1], rows[:, 0]))
            rows = rows[order]
            first = np.flatnonzero(np.r_[True, (rows[1:, :2] != rows[:-1, :2]).any(1)])
            rows = np.concatenate([rows[first, :2], np.add.reduceat(rows[:, 2:], first)], 1)
        if what == "firsts" and len(rows) > top:
            rows = rows[rows[:, 2] >= np.partition(rows[:, 2], len(rows) - top)[len(rows) - top]]
        return pa.Table.from_arrays([pa.array(rows[:, i]) for i in range(len(schema))], schema=schema)

    return count_seeds


def seed_repeats(targets: DataFrame, k: int, what: str = "runs", top: int = 10) -> DataFrame:
    """COUNTS by bucket (to be summed), RUNS of repeated seeds, or FIRSTS: at least the ``top`` most repeated seeds, of two places or more.

    ``targets``: target_id long, seq. Every seed is counted; what is shuffled is about a fifteenth as many records as symbols.
    """
    if k < 2 or k > 250:
        raise ValueError("k must be from 2 to 250")
    m = min(ANCHOR, k // 2)
    rows = targets.select("target_id", "seq").where(F.length("seq") >= k)
    buckets = min(max(16, estimated_bytes(targets) // BUCKET_BYTES), 1 << 16)
    blobs = rows.mapInArrow(_cutter(k, m, buckets), _BLOB)
    schema = {"counts": COUNTS, "runs": RUNS, "firsts": FIRSTS}[what]
    return blobs.groupBy("bucket").applyInArrow(_counter(k, m, what, top), schema)
