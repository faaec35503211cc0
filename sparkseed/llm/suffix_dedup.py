"""Bytes of repeated 400-byte strings, found by suffix sorting of shards that together hold every repeat; and of repeated passages.

A passage is a repeated string of ``PASSAGE`` bytes or more, which running prose of 50 words has; it is counted beside the
400-byte strings, and only these are removed. Two equal strings of ``PASSAGE`` bytes contain the same least 64-byte gram (by hash). The starts of a text are cut into
segments of constant least gram; equal strings start in segments with the same gram, so a gram with one
segment only (and no second place in it) has no repeat. The segments of the other grams, with the 399 bytes
behind them as far as the text goes, are the contexts. Equal contexts are one, with a weight. All contexts of a gram go to one
shard; a shard's suffixes are sorted by induced sorting with disk-backed queues, neighbours' common
prefixes are measured, and a run of starts with 400 common bytes is a repeat if its weights sum to two.
The places are mapped back to the texts, and each text loses the union of its repeats.

Equal texts are one node. Copies of a text of 400 bytes or more repeat as a whole; one of them stands for
all in the search.

Defined results: a null text is empty; texts under 400 bytes lose nothing; matches never cross texts;
periodic texts repeat within themselves; repeated rows are copies, which repeat as a whole from 400 bytes; an empty table gives an
empty result; a very long text is cut into contexts; columns other than the id and the text are not read, so none clashes.
"""

from __future__ import annotations

import hashlib
import tempfile
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, give_back, stored
from .induced_sort import common_prefixes, suffix_array

#: Bytes of a repeat.
LENGTH = 400
#: Bytes of a repeated passage, at most LENGTH: 50 words of prose have more, with the blanks between them.
PASSAGE = 256
#: Bytes of a gram: a power of two.
GRAM = 64
#: Bytes sorted at once; a gram that alone has more is sorted alone.
SHARD_BYTES = 4 << 20
#: Bytes of different contexts of one gram beyond which they are no shard: their strings are compared by hash, file by file.
HOT_BYTES = 48 << 20
#: Contexts a task remembers to have sent.
SENT = 1 << 17


def _mix(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    z = x * np.uint64(0x9E3779B97F4A7C15) ^ y
    z ^= z >> np.uint64(29)
    z *= np.uint64(0xBF58476D1CE4E5B9)
    return z ^ (z >> np.uint64(32))


def _sliding(x: np.ndarray, width: int, best) -> np.ndarray:
    """best over x[i : i + width] for every i; the end is filled with the last value."""
    out, have = x, 1
    shift = lambda v, k: np.concatenate((v[k:], np.repeat(v[-1:], min(k, len(v)))))[: len(v)]
    while have * 2 <= width:
        out = best(out, shift(out, have))
        have *= 2
    return best(out, shift(out, width - have)) if have < width else out


def segments(data: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, ...]:
    """(text number, first start, last start, gram hash, twice) of every segment; ``data``: the bytes of texts of ``sizes``.

    twice: the gram has a second place in the text.
    """
    ends = np.cumsum(sizes)
    n = len(data)
    doc = np.repeat(np.arange(len(sizes)), sizes)
    h = data.astype(np.uint64) + np.uint64(1)
    have = 1
    while have < GRAM:
        h = _mix(h, np.concatenate((h[have:], np.zeros(min(have, n), np.uint64)))[:n])
        have *= 2
    left = ends[doc] - np.arange(n)
    top = np.uint64((1 << 64) - 1)
    h[left < GRAM] = top
    least = _sliding(h, PASSAGE - GRAM + 1, np.minimum)
    valid = left >= PASSAGE
    # A gram place is used if some window that holds it has it as least: counted per text to see second places.
    widest = _sliding(np.where(valid, least, np.uint64(0))[::-1], PASSAGE - GRAM + 1, np.maximum)[::-1]
    used = np.flatnonzero((h == widest) & (h != top))
    starts = np.flatnonzero(valid)
    if not len(starts):
        empty = np.zeros(0, np.int64)
        return empty, empty, empty, empty.astype(np.uint64), empty.astype(bool)
    v = least[starts]
    new = np.concatenate(([True], (v[1:] != v[:-1]) | (doc[starts[1:]] != doc[starts[:-1]]) | (starts[1:] != starts[:-1] + 1)))
    first = starts[new]
    last = starts[np.concatenate((np.flatnonzero(new)[1:] - 1, [len(starts) - 1]))]
    key = lambda i, g: _mix(g, doc[i].astype(np.uint64))
    places = np.sort(key(used, h[used]))
    mine = key(first, v[new])
    twice = np.searchsorted(places, mine, "right") - np.searchsorted(places, mine, "left") > 1
    begin = (ends - sizes)[doc[first]]
    return doc[first], first - begin, last - begin, v[new], twice


def repeats(contexts: list[bytes], starts: list[int], weights: list[int], memory: int = 256 << 20) -> list[list[tuple[int, int, int]]]:
    """(begin, end, bytes of the strings) of repeated ranges of each context, for strings of LENGTH and of PASSAGE bytes; only its first ``starts`` places can begin a repeat, and it stands for ``weights`` places of texts."""
    size = np.array([len(c) for c in contexts], np.int64)
    begin = np.cumsum(size + 1) - size - 1
    text = np.frombuffer(b"\0".join(contexts), np.uint8)
    order = suffix_array(text, LENGTH, memory)
    may = np.zeros(len(text) + 1, np.int32)
    np.add.at(may, begin, 1)
    np.add.at(may, begin + np.array(starts, np.int64), -1)
    order = order[np.cumsum(may)[order] > 0]
    which = np.searchsorted(begin, order, "right") - 1
    out: list[list[tuple[int, int, int]]] = [[] for _ in contexts]
    for length in (PASSAGE, LENGTH):
        inside = order + length <= (begin + size)[which]
        order, which = order[inside], which[inside]
        if not len(order):
            break
        same = common_prefixes(text, order, length) >= length
        group = np.cumsum(~same)
        total = np.bincount(group, weights=np.array(weights, np.int64)[which])
        hit = total[group] >= 2
        order, which = order[hit], which[hit]  # a longer repeat is a repeat of its first bytes
        at = np.sort(order)
        own = np.searchsorted(begin, at, "right") - 1
        cut = np.flatnonzero((at[1:] > at[:-1] + length) | (own[1:] != own[:-1])) + 1
        for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(at)]) if len(at) else ():
            d = own[lo]
            out[d].append((int(at[lo] - begin[d]), int(at[hi - 1] - begin[d]) + length, length))
    return out


class HotGram:
    """Repeats in the contexts of one gram that are too many to be sorted at once: every start is a 128-bit hash of its string, dealt over files.

    Contexts are taken as they come and not kept. Equal strings have equal hashes and meet in one file; each file is sorted alone, so
    memory is a ``FILES``-th of the starts. Strings that a hash confuses would need a collision of 128 bits.
    """

    FILES = 64
    START = np.dtype([("a", np.uint64), ("b", np.uint64), ("k", np.int64), ("p", np.int32), ("w", np.int32)])
    HIT = np.dtype([("k", np.int64), ("p", np.int32)])

    def __init__(self, gram: int):
        self.gram, self.count = gram, 0
        self.names = tempfile.TemporaryFile()
        self.starts = {n: [tempfile.TemporaryFile() for _ in range(self.FILES)] for n in (PASSAGE, LENGTH)}
        self.held: list[tuple] = []
        self.size = 0

    def add(self, c: bytes, n: int, context: bytes, weight: int) -> None:
        self.names.write(c)
        self.held.append((n, context, weight))
        self.size += len(context)
        if self.size > 1 << 20:
            self._deal()

    def _deal(self) -> None:
        sizes = np.array([len(x) for _, x, _ in self.held], np.int64)
        data = np.frombuffer(b"".join(x for _, x, _ in self.held), np.uint8)
        own = np.repeat(np.arange(len(sizes)), sizes)
        place = np.arange(len(data)) - (np.cumsum(sizes) - sizes)[own]
        may = np.array([n for n, _, _ in self.held])[own] > place
        weight = np.array([w for _, _, w in self.held], np.int32)
        shift = lambda h, k: np.concatenate((h[k:], np.zeros(min(k, len(h)), np.uint64)))[: len(h)]
        pair = []
        for salt in (1, 0x5851F42D4C957F2D):
            h, have = (data.astype(np.uint64) + np.uint64(1)) * np.uint64(salt), 1
            while have * 2 <= PASSAGE:
                h, have = _mix(h, shift(h, have)), have * 2
            short = _mix(h, shift(h, PASSAGE - have)) if have < PASSAGE else h
            pair.append((short, _mix(short, shift(short, LENGTH - PASSAGE))))
        for which, n in enumerate((PASSAGE, LENGTH)):
            ok = np.flatnonzero(may & (place + n <= sizes[own]))
            rows = np.zeros(len(ok), self.START)
            rows["a"], rows["b"], rows["k"], rows["p"], rows["w"] = pair[0][which][ok], pair[1][which][ok], own[ok] + self.count, place[ok], weight[own[ok]]
            file = (rows["a"] >> np.uint64(58)).astype(np.int64)
            for f in np.unique(file).tolist():
                self.starts[n][f].write(rows[file == f].tobytes())
        self.count += len(self.held)
        self.held, self.size = [], 0

    def found(self) -> Iterator[tuple[bytes, list[tuple[int, int, int]]]]:
        """(c, (begin, end, bytes of the strings) of its repeated ranges) of every context with a repeat."""
        self._deal()
        step = -(-self.count // self.FILES)
        hits = {n: [tempfile.TemporaryFile() for _ in range(self.FILES)] for n in (PASSAGE, LENGTH)}
        load = lambda f, kind: (f.seek(0), np.frombuffer(f.read(), kind))[1]
        for n, files in self.starts.items():
            for f in files:
                rows = load(f, self.START)
                f.close()
                if not len(rows):
                    continue
                rows = rows[np.lexsort((rows["b"], rows["a"]))]
                new = np.concatenate(([True], (rows["a"][1:] != rows["a"][:-1]) | (rows["b"][1:] != rows["b"][:-1])))
                hit = np.add.reduceat(rows["w"], np.flatnonzero(new))[np.cumsum(new) - 1] >= 2
                out = np.zeros(int(hit.sum()), self.HIT)
                out["k"], out["p"] = rows["k"][hit], rows["p"][hit]
                for g in np.unique(out["k"] // step).tolist():
                    hits[n][g].write(out[out["k"] // step == g].tobytes())
        for g in range(self.FILES):
            ranges: dict[int, list[tuple[int, int, int]]] = {}
            for n in (PASSAGE, LENGTH):
                rows = load(hits[n][g], self.HIT)
                hits[n][g].close()
                if not len(rows):
                    continue
                rows = rows[np.lexsort((rows["p"], rows["k"]))]
                cut = np.flatnonzero((rows["k"][1:] != rows["k"][:-1]) | (rows["p"][1:] > rows["p"][:-1] + n)) + 1
                for lo, hi in zip([0, *cut.tolist()], [*cut.tolist(), len(rows)]):
                    ranges.setdefault(int(rows["k"][lo]), []).append((int(rows["p"][lo]), int(rows["p"][hi - 1]) + n, n))
            for k in sorted(ranges):
                self.names.seek(16 * k)
                yield self.names.read(16), ranges[k]
        self.names.close()


def _raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column without nulls."""
    buffers = column.buffers()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    offsets = np.frombuffer(buffers[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    return (np.frombuffer(buffers[2], np.uint8) if buffers[2] is not None else np.zeros(0, np.uint8)), offsets


def _segments_of(docs: DataFrame) -> DataFrame:
    """(node, a, b, gram, twice) of the texts of ``docs`` (node, text)."""

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = _raw(batch.column("text"))
            lo = 0
            while lo < batch.num_rows:
                hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + (1 << 20), "right")) - 1)
                doc, a, b, gram, twice = segments(data[offsets[lo] : offsets[hi]], np.diff(offsets[lo : hi + 1]))
                if len(doc):
                    yield pa.RecordBatch.from_arrays([batch.column("node").take(pa.array(doc + lo)), pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(gram.view(np.int64)), pa.array(twice)], names=["node", "a", "b", "gram", "twice"])
                lo = hi
        give_back()

    return docs.where(F.octet_length("text") >= PASSAGE).mapInArrow(find, "node binary, a int, b int, gram long, twice boolean")


def _contexts(texts: DataFrame) -> DataFrame:
    """(node, a, gram, c, n, context): c identifies a context within its gram; ``texts``: node, text, segs.

    A context that the task has sent before is null: copies meet by c, so the bytes are shuffled once a task.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: set[bytes] = set()
        for batch in batches:
            if len(sent) > SENT:
                sent.clear()
            data, offsets = _raw(batch.column("text"))
            nodes = batch.column("node").to_pylist()
            segs = batch.column("segs")
            flat, bounds = segs.values, np.asarray(segs.offsets)
            a, b, gram = (np.asarray(flat.field(k)) for k in ("a", "b", "gram"))
            rows: list[tuple] = []
            size = 0
            for d in range(batch.num_rows):
                for k in range(bounds[d], bounds[d + 1]):
                    lo = offsets[d] + a[k]
                    raw = data[lo : min(offsets[d] + b[k] + LENGTH, offsets[d + 1])].tobytes()
                    c = hashlib.blake2b(raw, digest_size=16).digest()
                    new = (key := c + gram[k].tobytes()) not in sent
                    sent.add(key)
                    rows.append((nodes[d], int(a[k]), int(gram[k]), c, int(b[k] - a[k]) + 1, raw if new else None))
                    size += len(raw) if new else 64
                if size > 4 << 20 or (d == batch.num_rows - 1 and rows):
                    yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*rows), (pa.binary(), pa.int32(), pa.int64(), pa.binary(), pa.int32(), pa.binary()))], names=["node", "a", "gram", "c", "n", "context"])
                    rows, size = [], 0
        give_back()

    return texts.mapInArrow(cut, "node binary, a int, gram long, c binary, n int, context binary")


def _sorted_shards(contexts: DataFrame, shard_bytes: int, memory: int, hot_bytes: int) -> DataFrame:
    """(gram, c, ranges): ranges of repeated bytes within each context; ``contexts``: gram, c, n, context, weight, dealt by gram."""

    def sort(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = own = 0
        hot: HotGram | None = None

        def told(kept):
            kept = [(g, c, [{"lo": a, "hi": b, "of": n} for a, b, n in f]) for g, c, f in kept if f]
            if kept:
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*kept), (pa.int64(), pa.binary(), pa.list_(pa.struct([("lo", pa.int32()), ("hi", pa.int32()), ("of", pa.int32())]))))], names=["gram", "c", "ranges"])

        def flush(rows):
            if rows:
                yield from told((r[0], r[1], f) for r, f in zip(rows, repeats([r[3] for r in rows], [r[2] for r in rows], [r[4] for r in rows], memory)))

        def cooled(hot):
            some = []
            for c, f in hot.found():
                some.append((hot.gram, c, f))
                if len(some) == 10_000:
                    yield from told(some)
                    some = []
            yield from told(some)

        for batch in batches:
            for row in zip(*(batch.column(k).to_pylist() for k in ("gram", "c", "n", "context", "weight"))):
                if hot is not None and row[0] == hot.gram:
                    hot.add(*row[1:])
                    continue
                if hot is not None:
                    yield from cooled(hot)
                    hot = None
                if held and row[0] != held[-1][0]:
                    own = 0
                    if size >= shard_bytes:
                        yield from flush(held)
                        held, size = [], 0
                held.append(row)
                size, own = size + len(row[3]), own + len(row[3])
                if own > hot_bytes:  # this gram alone is more than a shard may hold
                    hot = HotGram(row[0])
                    for r in held:
                        if r[0] == row[0]:
                            hot.add(*r[1:])
                    yield from flush([r for r in held if r[0] != row[0]])
                    held, size, own = [], 0, 0
        if hot is not None:
            yield from cooled(hot)
        yield from flush(held)
        give_back()

    return contexts.sortWithinPartitions("gram").mapInArrow(sort, "gram long, c binary, ranges array<struct<lo: int, hi: int, of: int>>")


def _cleaned(rows: DataFrame, extra: str) -> DataFrame:
    """Adds n_bytes, n_removed, n_spans, n_passage_bytes, n_passages, kept (bytes) to rows with text, copies, found (array of ranges, shifted)."""

    def union(spans, copies: int, size: int, length: int) -> list[tuple[int, int]]:
        if copies > 1 and size >= length:
            return [(0, size)]
        out: list[tuple[int, int]] = []
        for a, b in sorted((int(r["lo"]), int(r["hi"])) for r in spans if r["of"] == length) if spans is not None else ():
            if out and a <= out[-1][1]:
                out[-1] = (out[-1][0], max(b, out[-1][1]))
            else:
                out.append((a, b))
        return out

    @F.pandas_udf("n_bytes long, n_removed long, n_spans long, n_passage_bytes long, n_passages long, kept binary")
    def strip(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.DataFrame]:
        for text, copies, found in batches:
            out = []
            for t, c, spans in zip(text, copies, found):
                raw = (t or "").encode("utf-8", "surrogatepass")
                merged, passages = union(spans, c, len(raw), LENGTH), union(spans, c, len(raw), PASSAGE)
                keep, at = [], 0
                for a, b in merged:
                    keep.append(raw[at:a])
                    at = b
                keep.append(raw[at:])
                kept = b"".join(keep)
                out.append((len(raw), len(raw) - len(kept), len(merged), sum(b - a for a, b in passages), len(passages), kept))
            yield pd.DataFrame(out, columns=["n_bytes", "n_removed", "n_spans", "n_passage_bytes", "n_passages", "kept"])

    return rows.withColumn("_r", strip("text", "copies", "found")).select(extra, "_r.*")


def dedup(docs: DataFrame, id_col: str = "doc_id", text: str = "text", shard_bytes: int = SHARD_BYTES, memory: int = 256 << 20, hot_bytes: int = HOT_BYTES) -> DataFrame:
    """One row per document: ``id_col``, n_bytes, n_removed, n_spans, n_passage_bytes, n_passages, kept (the remaining bytes)."""
    base = bounded_batches(docs).select(F.col(id_col).alias("id"), F.unhex(F.md5(F.coalesce(F.col(text), F.lit("")))).alias("node"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    segs = stored(_segments_of(base.select("node", "text")), "segments")
    crowded = segs.select("gram", F.xxhash64("node", "a").alias("p"), "twice").groupBy("gram").agg(F.min("p").alias("lo"), F.max("p").alias("hi"), F.max("twice").alias("twice")).where("lo <> hi or twice").select(F.col("gram").alias("g"))
    chosen = segs.join(crowded, F.col("gram") == F.col("g"), "left_semi").groupBy("node").agg(F.collect_set(F.struct("a", "b", "gram")).alias("segs")).select(F.col("node").alias("s_node"), "segs")
    copies = base.groupBy(F.col("node").alias("c_node")).agg(F.min("id").alias("one"), F.count(F.lit(1)).alias("copies"))
    wanted = chosen.join(copies, F.col("s_node") == F.col("c_node")).select("s_node", "one", "segs")
    # One copy stands for a text. Written as a range, so that the join is on the node alone and shares its exchange with the last one.
    one = F.col("one").isNull() | ((F.col("id") >= F.col("one")) & (F.col("id") <= F.col("one")))
    texts = base.join(wanted, F.col("node") == F.col("s_node")).where(one).select("node", "text", "segs")
    cut = _contexts(texts)
    place = F.xxhash64("node", "a")
    # Dealt by gram before contexts meet: one exchange serves both.
    distinct = cut.select("gram", "c", "n", "context", "node", "a").repartition("gram").groupBy("gram", "c").agg(F.first("context", ignorenulls=True).alias("context"), F.first("n").alias("n"), F.when(F.min(place) == F.max(place), 1).otherwise(2).alias("weight"))
    ranges = _sorted_shards(distinct.select("gram", "c", "n", "context", "weight"), shard_bytes, memory, hot_bytes).select(F.col("gram").alias("r_gram"), F.col("c").alias("r_c"), "ranges")
    back = cut.select("node", "a", "gram", "c").join(ranges, (F.col("gram") == F.col("r_gram")) & (F.col("c") == F.col("r_c")))
    shifted = F.transform("ranges", lambda r: F.struct((r["lo"] + F.col("a")).alias("lo"), (r["hi"] + F.col("a")).alias("hi"), r["of"].alias("of")))
    found = back.groupBy(F.col("node").alias("f_node")).agg(F.flatten(F.collect_list(shifted)).alias("found"))
    marked = copies.join(found, F.col("c_node") == F.col("f_node"), "left").select("c_node", "copies", "found")
    rows = base.join(marked, F.col("node") == F.col("c_node")).select(F.col("id").alias(id_col), "text", "copies", "found")
    return _cleaned(rows, id_col)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    return dedup(documents(spark, sf_dir)).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_passage_bytes", "n_passages")
