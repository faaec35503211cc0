"""Near-duplicate documents by weighted MinHash from darts, banded joining and an exact check.

A document is a bag of five-word shingles; the weight of a shingle is its count. Each unit of weight is a
region in which darts fall as a Poisson process along a rank axis, hashed from the region alone, so equal
regions of different documents get equal darts. A dart also hashes to one of ``BANDS * ROWS`` coordinates,
and the earliest dart of each coordinate is the signature: two signatures agree in a coordinate with the
weighted Jaccard similarity as probability. A document throws only the darts below the rank at which every
coordinate is expected to be hit, doubled where one was missed, so the cost is one hash per region plus
about k ln k darts.

Signatures are cut into bands. Within a bucket each text is checked against the text that meets most others
in all its buckets, the likely origin of a group, which joins most of a large group at linear cost. Buckets
whose texts are then in more than one component are gathered into clusters, cut into blocks of bounded size,
and each pair of blocks is searched in one task for the links that still join components: signatures are
compared as byte matrices, and pairs with ``AGREE`` of 96 coordinates are checked unless they are joined by
then. No pair is emitted but a link. The check is exact: weighted Jaccard of the shingle bags, 0.8 or more.
A true pair meets in no bucket with probability (1 - 0.8**4)**24 < 4e-6 and has fewer agreeing coordinates
with less than 1e-6. Exact copies are one node throughout.

Defined results: words are lower-cased; texts of one to four words are one shingle; texts without a word
are similar to exact copies only (null counts as empty); repeated rows are copies; the class id is the least
doc_id, null if a class has no other; a very long text is one bag of linear size; an empty table gives an empty result; extra columns pass through
whatever their names, but that one called class_id or class_size is replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, Shield, bounded_batches, give_back, stored
from .components import components

SHINGLE = 5
BANDS, ROWS = 24, 4
#: Similarity as a fraction.
NUMERATOR, DENOMINATOR = 4, 5
#: Coordinates of two signatures that agree before the exact check: five deviations below the mean at 0.8.
AGREE = 56
#: Weight of a block that is searched in one task.
BLOCK = 1 << 20

_GOLD = np.uint64(0x9E3779B97F4A7C15)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def regions(words: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(document number, region hash) of every unit of shingle weight, sorted; ``words`` are word hashes of documents of ``sizes`` words."""
    doc = np.repeat(np.arange(len(sizes)), sizes)
    begin = np.cumsum(sizes) - sizes
    place = np.arange(len(words)) - begin[doc]
    h = np.zeros(len(words), np.uint64)
    for k in range(SHINGLE):
        part = np.zeros(len(words), np.uint64)
        part[: len(words) - k] = words[k:]
        inside = place + k < sizes[doc]
        h = _mix(h * _GOLD + np.where(inside, part, np.uint64(k + 1)))
    whole = (place + SHINGLE <= sizes[doc]) | ((place == 0) & (sizes[doc] < SHINGLE))
    doc, h = doc[whole], h[whole]
    order = np.lexsort((h, doc))
    doc, h = doc[order], h[order]
    new = np.concatenate(([True], (h[1:] != h[:-1]) | (doc[1:] != doc[:-1]))) if len(h) else np.zeros(0, bool)
    run = np.flatnonzero(new)
    nth = np.arange(len(h)) - np.repeat(run, np.diff(np.concatenate((run, [len(h)]))))
    return doc, _mix(h + nth.astype(np.uint64) * _GOLD)


def signatures(doc: np.ndarray, region: np.ndarray, n_docs: int, k: int = BANDS * ROWS) -> np.ndarray:
    """Earliest dart of each coordinate, n_docs x k. Documents without a region get zeros."""
    weight = np.bincount(doc, minlength=n_docs)
    reach = (k * np.log(k) + 2 * k) / np.maximum(weight, 1)
    out = np.zeros((n_docs, k), np.uint64)
    todo = weight > 0
    while todo.any():
        use = todo[doc]
        d, r = doc[use], region[use]
        limit = reach[d]
        rank = np.zeros(len(d))
        dart_doc, dart_rank, dart_id = [], [], []
        step = 0
        while len(d):
            step += 1
            x = _mix(r + np.uint64(step * int(_GOLD) & (1 << 64) - 1))
            rank = rank - np.log(((x >> np.uint64(11)).astype(np.float64) + 0.5) / float(1 << 53))
            hit = rank < limit
            d, r, rank, limit = d[hit], r[hit], rank[hit], limit[hit]
            dart_doc.append(d)
            dart_rank.append(rank)
            dart_id.append(x[hit])
        d, rank, dart = (np.concatenate(v) for v in (dart_doc, dart_rank, dart_id))
        slot = d * k + (_mix(dart + np.uint64(77)) % np.uint64(k)).astype(np.int64)
        order = np.argsort(-rank, kind="stable")  # the earliest is written last
        flat = np.zeros(n_docs * k, np.uint64)
        hits = np.zeros(n_docs * k, bool)
        flat[slot[order]] = dart[order]
        hits[slot] = True
        done = todo & hits.reshape(n_docs, k).all(1)
        out[done] = flat.reshape(n_docs, k)[done]
        todo &= ~done
        reach = reach * 2
    return out


def band_keys(sig: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """One 64-bit key per band, n x bands; the band's number is part of it."""
    keys = np.tile(np.arange(1, bands + 1, dtype=np.uint64) * _GOLD, (len(sig), 1))
    for r in range(rows):
        keys = _mix(keys ^ sig[:, r::rows][:, :bands])
    return keys


def word_hashes(text: Column) -> Column:
    return F.transform(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0)), lambda w: F.xxhash64(w))


def node_of(text: Column) -> Column:
    """128-bit key of a text: exact copies are one node."""
    return F.unhex(F.md5(F.coalesce(text, F.lit(""))))


def _blocks(batch: pa.RecordBatch, most: int = 1 << 18) -> Iterator[tuple[list[bytes], np.ndarray, np.ndarray]]:
    """(nodes, word hashes, sizes) of runs of rows with about ``most`` words."""
    column = batch.column("w")
    offsets, values = np.asarray(column.offsets), np.asarray(column.values).view(np.uint64)
    nodes = batch.column("node").to_pylist()
    lo = 0
    while lo < len(nodes):
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + most, side="right")) - 1)
        yield nodes[lo:hi], values[offsets[lo] : offsets[hi]], np.diff(offsets[lo : hi + 1]).astype(np.int64)
        lo = hi


def sketches(docs: DataFrame, text: str = "text") -> DataFrame:
    """(node, weight, keys, marks): one row per distinct text with a word; marks: a byte of each coordinate."""

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for nodes, words, sizes in _blocks(batch):
                doc, region = regions(words, sizes)
                sig = signatures(doc, region, len(sizes))
                keys, marks = band_keys(sig).view(np.int64), (sig & np.uint64(255)).astype(np.uint8)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(nodes, pa.binary()), pa.array(np.bincount(doc, minlength=len(sizes))), pa.ListArray.from_arrays(np.arange(len(sizes) + 1, dtype=np.int32) * BANDS, keys.ravel()), pa.array([x.tobytes() for x in marks], pa.binary())],
                    schema=pa.schema([("node", pa.binary()), ("weight", pa.int64()), ("keys", pa.list_(pa.int64())), ("marks", pa.binary())]),
                )
        give_back()

    rows = bounded_batches(docs).select(node_of(F.col(text)).alias("node"), word_hashes(F.col(text)).alias("w")).where(F.size("w") > 0)
    return rows.mapInArrow(sketch, "node binary, weight long, keys array<long>, marks binary").groupBy("node").agg(*[F.first(c).alias(c) for c in ("weight", "keys", "marks")])


def _bags(docs: DataFrame, nodes: DataFrame, text: str) -> DataFrame:
    """(node, bag): region hashes of the texts of ``nodes``."""

    def bag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for found, words, sizes in _blocks(batch):
                doc, region = regions(words, sizes)
                ends = np.concatenate(([0], np.cumsum(np.bincount(doc, minlength=len(sizes))))).astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.binary()), pa.ListArray.from_arrays(ends, region.view(np.int64))], names=["node", "bag"])
        give_back()

    rows = docs.select(node_of(F.col(text)).alias("node"), F.col(text).alias("t"))
    one = rows.join(nodes, "node", "left_semi").groupBy("node").agg(F.first("t").alias("t"))
    return one.select("node", word_hashes(F.col("t")).alias("w")).mapInArrow(bag, "node binary, bag array<long>")


def _agreeing(pairs: DataFrame, sketch: DataFrame) -> DataFrame:
    """The pairs (a, b) that agree in AGREE coordinates."""

    @F.pandas_udf("boolean")
    def agree(x: pd.Series, y: pd.Series) -> pd.Series:
        p, q = (np.frombuffer(b"".join(v), np.uint8).reshape(len(v), -1) for v in (x, y))
        return pd.Series((p == q).sum(1) >= AGREE)

    side = lambda c: sketch.select(F.col("node").alias(c), F.col("marks").alias(f"m{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").where(agree("ma", "mb")).select("a", "b")


def _checked(pairs: DataFrame, bags: DataFrame) -> DataFrame:
    """The pairs (a, b) whose texts are similar."""
    side = lambda c: bags.select(F.col("node").alias(c), F.col("bag").alias(f"g{c}"))
    full = pairs.join(side("a"), "a").join(side("b"), "b")
    both = F.size(F.array_intersect("ga", "gb"))
    return stored(full.where(both * DENOMINATOR >= NUMERATOR * (F.size("ga") + F.size("gb") - both)).select("a", "b"), "links")


def _search(labels: np.ndarray, blocks: np.ndarray, marks: np.ndarray, bags: list[np.ndarray]) -> list[tuple[int, int]]:
    """Links that join different labels, a spanning set of them; within one block all pairs count, else those across."""
    n = len(labels)
    root: dict = {}

    def top(x):
        while root.setdefault(x, x) != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    size = np.array([len(x) for x in bags])
    across = len(np.unique(blocks)) > 1
    _, code = np.unique(labels, return_inverse=True)
    _, side = np.unique(blocks, return_inverse=True)
    pairs = []
    step = max(1, (8 << 20) // (n * marks.shape[1]))
    for lo in range(0, n, step):
        agree = (marks[lo : lo + step, None, :] == marks[None, :, :]).sum(2, dtype=np.int16)
        ok = (agree >= AGREE) & (code[lo : lo + step, None] != code[None, :])
        if across:
            ok &= side[lo : lo + step, None] != side[None, :]
        i, j = np.nonzero(ok)
        i += lo
        fits = (i < j) & (DENOMINATOR * np.minimum(size[i], size[j]) >= NUMERATOR * np.maximum(size[i], size[j]))
        pairs.append((agree[i[fits] - lo, j[fits]], i[fits], j[fits]))
    agree, i, j = (np.concatenate(v) for v in zip(*pairs))
    links = []
    for k in np.argsort(-agree, kind="stable"):
        a, b = int(i[k]), int(j[k])
        x, y = top(code[a]), top(code[b])
        if x != y:
            both = len(np.intersect1d(bags[a], bags[b], assume_unique=True))
            if both * DENOMINATOR >= NUMERATOR * (size[a] + size[b] - both):
                root[max(x, y)] = min(x, y)
                links.append((a, b))
    return links


def _within_clusters(nodes: DataFrame) -> DataFrame:
    """(a, b): links between labels of a cluster; ``nodes``: cluster, label, node, weight, marks, bag."""

    def search(rows: pd.DataFrame) -> pd.DataFrame:
        marks = np.frombuffer(b"".join(rows["marks"]), np.uint8).reshape(len(rows), -1)
        found = _search(rows["label"].to_numpy(), rows["block"].to_numpy(), marks, [np.asarray(x) for x in rows["bag"]])
        node = rows["node"].to_numpy()
        return pd.DataFrame({"a": pd.Series([node[a] for a, _ in found], dtype=object), "b": pd.Series([node[b] for _, b in found], dtype=object)})

    slim = nodes.select("cluster", "label", "node", "weight")
    label_weight = slim.groupBy("cluster", "label").agg(F.sum("weight").alias("lw"))
    small = label_weight.groupBy("cluster").agg(F.sum(F.when(F.col("lw") <= BLOCK, F.col("lw")).otherwise(0)).alias("sw"))
    parts = lambda w: F.ceil(F.col(w) / BLOCK)
    placed = slim.join(label_weight, ["cluster", "label"]).join(small, "cluster")
    large = F.col("lw") > BLOCK
    block = F.when(large, F.concat_ws(":", F.lit("l"), F.hex("label"), F.pmod(F.xxhash64("node"), parts("lw")).cast("string"))).otherwise(F.concat_ws(":", F.lit("s"), F.pmod(F.xxhash64("label"), F.greatest(parts("sw"), F.lit(1))).cast("string")))
    placed = stored(placed.select("cluster", "node", block.alias("block"), F.when(large, F.col("label")).alias("of")), "blocks")
    blocks = placed.select("cluster", "block", "of").distinct()
    x, y = blocks.alias("x"), blocks.alias("y")
    one_label = F.coalesce(F.col("x.of") == F.col("y.of"), F.lit(False))
    meet = x.join(y, (F.col("x.cluster") == F.col("y.cluster")) & (F.col("x.block") <= F.col("y.block")) & ~one_label)
    meet = meet.select(F.col("x.cluster").alias("cluster"), F.col("x.block").alias("b1"), F.col("y.block").alias("b2"))
    sides = meet.withColumn("block", F.explode(F.array_distinct(F.array("b1", "b2"))))
    dealt = nodes.join(placed.select("node", "block"), "node").join(sides, ["cluster", "block"])
    return dealt.select("cluster", "b1", "b2", "block", "label", "node", "marks", "bag").groupBy("cluster", "b1", "b2").applyInPandas(search, "a binary, b binary")


def links(docs: DataFrame, text: str = "text") -> tuple[DataFrame, DataFrame]:
    """(links, labels): checked pairs of distinct texts that hold every component together, and (node, label)."""
    sketch = stored(sketches(docs, text), "sketches")
    rows = sketch.select("node", "weight", F.explode("keys").alias("key"))
    shared = rows.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    members = stored(rows.join(shared, "key"), "members")  # only buckets of two texts or more
    met = members.groupBy("node").agg(F.sum("n").alias("met"))
    reps = members.join(met, "node").groupBy("key").agg(F.max(F.struct("met", "node", "weight")).alias("rep")).select("key", F.col("rep.node").alias("rep"), F.col("rep.weight").alias("rep_weight"))
    comparable = DENOMINATOR * F.least("weight", "rep_weight") >= NUMERATOR * F.greatest("weight", "rep_weight")
    star = members.join(reps, "key").where((F.col("node") != F.col("rep")) & comparable).select(F.col("rep").alias("a"), F.col("node").alias("b")).distinct()
    bags = stored(_bags(docs, members.select("node").distinct(), text), "bags")
    found = _checked(_agreeing(star, sketch), bags)
    labels = components(found)

    placed = stored(members.select("key", "node").join(labels, "node", "left").select("key", "node", F.coalesce("label", "node").alias("label")), "placed")
    mixed = placed.groupBy("key").agg(F.min("label").alias("least"), F.max("label").alias("most")).where("least <> most").select("key", "least")
    open_ = stored(placed.join(mixed, "key"), "open")
    clusters = components(open_.select(F.col("least").alias("a"), F.col("label").alias("b")))
    nodes = open_.select("node", "label").distinct().join(clusters.select(F.col("node").alias("label"), F.col("label").alias("cluster")), "label")
    nodes = nodes.join(sketch.select("node", "weight", "marks"), "node").join(bags, "node")
    more = stored(_within_clusters(nodes), "links")
    if not more.isEmpty():
        found = found.unionByName(more)
        labels = components(labels.where("node <> label").select(F.col("label").alias("a"), F.col("node").alias("b")).unionByName(more))
    return found, labels


def classes(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with class_id (least ``id_col`` of the class) and class_size (rows)."""
    held = Shield(docs)
    ident, text = F.col(held.of(id_col)), held.of(text)
    _, labels = links(held.df, text)
    keyed = held.df.select(ident.alias("_id"), node_of(F.col(text)).alias("_node"))
    per_node = keyed.groupBy("_node").agg(F.min("_id").alias("_first"), F.count(F.lit(1)).alias("_rows"))
    labelled = per_node.join(labels, F.col("_node") == F.col("node"), "left").select("_node", "_first", "_rows", F.coalesce("label", "_node").alias("_label"))
    named = labelled.groupBy(F.col("_label").alias("_l")).agg(F.min("_first").alias("class_id"), F.sum("_rows").alias("class_size"))
    table = labelled.join(named, F.col("_label") == F.col("_l")).select(F.col("_node").alias("_n"), "class_id", "class_size")
    out = held.df.withColumn("_node", node_of(F.col(text))).join(table, F.col("_node") == F.col("_n"), "left")
    return held.back(out, {"class_id": F.col("class_id"), "class_size": F.col("class_size").cast("long")})


def keep_first(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """One document of each class, the one with the least id; columns as in ``docs``. Rows that share that id and text are one document."""
    held = Shield(docs)
    ident, text = F.col(held.of(id_col)), F.col(held.of(text))
    slim = classes(held.df.select(ident.alias("_d"), text.alias("_text")), "_d", "_text")
    first = slim.where(F.col("_d").eqNullSafe(F.col("class_id"))).select("_d", node_of(F.col("_text")).alias("_n")).distinct()
    out = held.df.withColumn("_node", node_of(text))
    return held.back(out.join(first, (F.col("_node") == F.col("_n")) & ident.eqNullSafe(F.col("_d")), "left_semi"))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    return classes(documents(spark, sf_dir).select("doc_id", "text")).select("doc_id", "class_id", "class_size")
