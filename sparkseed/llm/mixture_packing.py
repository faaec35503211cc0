"""Mixture-controlled packing of token sequences by deficit round-robin.

A document is its token ids and one end id. Every source is a queue of its documents' ids. Sources are served a
quantum at a time, always the one whose credit, its target share of all ids served so far, has been due for
longest; what a source isn't served yet is carried on. The order that this gives has a closed form: the j-th
quantum of a source with weight w is due at (2 j + 1) / w, and the place of a quantum in the packed stream is
what all sources have due before it. So credits are carried exactly across windows, documents and partitions
without any state, however the sources are dealt over the partitions: every window holds each source's share of
it to within a quantum as long as its queue lasts, and the stream has no gap, so only the last window is short.

Three passes: the ids are written once, with each document's place in its source's part of the task; the parts'
sums give where each part begins (one row per task and source); then every document finds its pieces alone.
Nothing of a source meets in one task but those sums. Target shares default to the sources' shares of all ids. A
source that runs dry leaves its part of the windows to the others; sources without a target come after all others.

Defined results: a null or empty text is the end id alone; a null source is a source; every id lies in exactly
one piece; repeated rows are packed one by one; an empty table gives no piece; columns other than the id, text
and source are not read; a very long text is cut over as many windows as it needs. The names, sums and weights of the sources are held by every task, so more
than ``MAX_SOURCES`` of them are an error: give a coarser source column.
"""

from __future__ import annotations

import json
import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, give_back, stored

WINDOW = 2048
QUANTUM = 128
END_ID = 1
MAX_SOURCES = 100_000
#: Rows (task, source) of the table of beginnings up to which it is broadcast; beyond it both sides are dealt by task and source.
BROADCAST_ROWS = 1 << 19
#: Weights are whole numbers up to this, so that the order of quanta is exact.
HEAVIEST = 1 << 24

#: Fixed value: the word pattern of byte-level vocabularies.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

_ENCODERS: dict[str, Callable] = {}


def tokenizers_path(name: str) -> str:
    from sparkseed import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _byte_of() -> dict[str, int]:
    """Sign -> byte of a byte-level vocabulary: printable bytes stand for themselves, the others for signs from 256 on."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in own]
    return {chr(b): b for b in own} | {chr(256 + i): b for i, b in enumerate(rest)}


def _fast(path: str) -> Callable | None:
    """Encoder from the vocabulary of a ``tokenizers`` file, several times faster than the library; None where ids are no merge ranks."""
    import tiktoken

    with open(path, encoding="utf-8") as f:
        file = json.load(f)
    model, byte = file["model"], _byte_of()
    merges = [m if isinstance(m, list) else m.split(" ") for m in model.get("merges", [])]
    plain = model.get("type") == "BPE" and file["normalizer"] is None and file["post_processor"] is None and (file["pre_tokenizer"] or {}).get("type") == "ByteLevel" and not file["pre_tokenizer"].get("add_prefix_space") and file["pre_tokenizer"].get("use_regex", True)
    special = {a["content"]: a["id"] for a in file["added_tokens"]}
    words = {w: i for w, i in model["vocab"].items() if w not in special}
    first = 256
    if not plain or any(words.get(a + b) != first + k for k, (a, b) in enumerate(merges)) or any(a["lstrip"] or a["rstrip"] or a["single_word"] or a["normalized"] for a in file["added_tokens"]):
        return None
    ranks = {bytes(byte[c] for c in w): i for w, i in words.items()}
    enc = tiktoken.Encoding("vocabulary", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)
    names = tuple(special)
    return lambda text: enc.encode(text, allowed_special="all") if any(n in text for n in names) else enc.encode_ordinary(text)


def encoder(path: str) -> Callable[[str], list[int]]:
    """Text -> ids, as ``tokenizers`` gives them for the file at ``path`` with add_special_tokens=False."""
    if path not in _ENCODERS:
        found = _fast(path)
        if found is None:
            from tokenizers import Tokenizer

            tok = Tokenizer.from_file(path)
            found = lambda text: tok.encode(text, add_special_tokens=False).ids
        _ENCODERS[path] = found
    return _ENCODERS[path]


@dataclass(frozen=True)
class Plan:
    """Sources in a fixed order: ids held, weight, whether they come after all others, and the quantum."""

    names: tuple[str, ...]
    held: np.ndarray
    weight: np.ndarray
    late: np.ndarray
    quantum: int = QUANTUM

    @classmethod
    def of(cls, held: dict[str, int], shares: dict[str, float] | None, quantum: int) -> Plan:
        names = tuple(sorted(held))
        n = np.array([held[s] for s in names], np.int64)
        want = n.astype(float) if shares is None else np.array([max(0.0, float(shares.get(s, 0.0))) for s in names])
        late = want <= 0
        scaled = lambda x: np.maximum(np.round(x / max(x.max(initial=0.0), 1e-300) * HEAVIEST), 1).astype(np.int64)
        return cls(names, n, np.where(late, scaled(np.where(late, n, 0)), scaled(want)), late, quantum)

    def places(self, s: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Where quantum ``j`` of source ``s`` begins in the packed stream: the ids of all quanta due before it."""
        late, w = self.late, self.weight
        out = j * self.quantum + np.where(late[s], self.held[~late].sum(), 0)
        mine = w[s]
        for o in range(len(self.names)):
            due = (2 * j + 1) * w[o]
            served = np.where(o < s, (due + mine) // (2 * mine), -((mine - due) // (2 * mine)))
            out += np.where((s == o) | (late[s] != late[o]), 0, np.minimum(self.held[o], served * self.quantum))
        return out

    def pieces(self, s: np.ndarray, begin: np.ndarray, size: np.ndarray, window: int) -> tuple[np.ndarray, ...]:
        """(document number, start, length, sequence, offset) of documents of ``size`` ids that begin at ``begin`` of their source's ids."""
        q = self.quantum
        first = begin // q
        many = (begin + size - 1) // q - first + 1
        doc = np.repeat(np.arange(len(s)), many)
        j = first[doc] + np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many)
        lo, hi = np.maximum(begin[doc], j * q), np.minimum(begin[doc] + size[doc], (j + 1) * q)
        at = self.places(s[doc], j) + lo - j * q
        # Quanta that follow each other in the stream are one stretch.
        new = np.concatenate(([True], (doc[1:] != doc[:-1]) | (at[1:] != at[:-1] + hi[:-1] - lo[:-1])))
        last = np.concatenate((np.flatnonzero(new)[1:] - 1, [len(doc) - 1]))
        doc, lo, at, hi = doc[new], lo[new], at[new], hi[last]
        many = (at + hi - lo - 1) // window - at // window + 1
        own = np.repeat(np.arange(len(doc)), many)
        sequence = (at // window)[own] + np.arange(len(own)) - np.repeat(np.cumsum(many) - many, many)
        a, b = np.maximum(at[own], sequence * window), np.minimum((at + hi - lo)[own], (sequence + 1) * window)
        return doc[own], lo[own] - begin[doc[own]] + a - at[own], b - a, sequence, a - sequence * window


PIECES = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]


def _queue(source: Column) -> Column:
    """Name of a source's queue, never null."""
    return F.when(source.isNull(), F.lit("")).otherwise(F.concat(F.lit("="), source.cast("string")))


def tokenised(docs: DataFrame, vocabulary: str, end_id: int = END_ID, id_col: str = "doc_id", source: str = "source", text: str = "text") -> DataFrame:
    """(part, queue, d, ids, n, at): the ids of each document, their number, and how many of its queue its task has before them."""
    kind = dict(docs.dtypes)[id_col]

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        of, part, held = encoder(vocabulary), TaskContext.get().partitionId(), {}
        for b in batches:
            ids, at = [], []
            for t, q in zip(b.column("t").to_pylist(), b.column("queue").to_pylist()):
                ids.append(np.array([*of(t or ""), end_id], "<u4").tobytes())
                at.append(held.get(q, 0))
                held[q] = at[-1] + len(ids[-1]) // 4
            n = np.fromiter((len(x) // 4 for x in ids), np.int64, len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), part, np.int64)), b.column("queue"), b.column("d"), pa.array(ids, pa.binary()), pa.array(n), pa.array(at, pa.int64())], names=["part", "queue", "d", "ids", "n", "at"])
        give_back()

    rows = bounded_batches(docs).select(_queue(F.col(source)).alias("queue"), F.col(id_col).alias("d"), F.col(text).alias("t"))
    return rows.mapInArrow(encode, f"part long, queue string, d {kind}, ids binary, n long, at long")


def pack(docs: DataFrame, vocabulary: str, shares: dict | None = None, window: int = WINDOW, quantum: int = QUANTUM, end_id: int = END_ID, id_col: str = "doc_id", source: str = "source", text: str = "text", ids: bool = False, broadcast_rows: int = BROADCAST_ROWS) -> DataFrame:
    """One row per piece: PIECES (``doc_id`` holds ``id_col``), with ``ids`` also the piece's ids. ``shares``: source -> target share."""
    if window < 1 or quantum < 1:
        raise ValueError("window and quantum must be positive")
    tokens = stored(tokenised(docs, vocabulary, end_id, id_col, source, text), "tokens")
    parts = stored(tokens.groupBy("part", "queue").agg(F.sum("n").alias("held")), "token-sums")
    rows = parts.groupBy("queue").agg(F.sum("held").alias("held"), F.count(F.lit(1)).alias("parts")).limit(MAX_SOURCES + 1).collect()
    if len(rows) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    named = None if shares is None else {"" if s is None else f"={s}": v for s, v in shares.items()}
    plan = Plan.of({r["queue"]: r["held"] for r in rows}, named, quantum)
    number = {s: i for i, s in enumerate(plan.names)}
    before = Window.partitionBy("queue").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    begins = parts.select(F.col("part").alias("b_part"), F.col("queue").alias("b_queue"), F.coalesce(F.sum("held").over(before), F.lit(0)).alias("begin"))
    begins = F.broadcast(begins) if sum(r["parts"] for r in rows) <= broadcast_rows else begins.hint("merge")
    kind = dict(docs.dtypes)[id_col]
    columns = [*PIECES, *(["ids"] if ids else [])]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            size = np.asarray(b.column("n"))
            source = np.array([number[q] for q in b.column("queue").to_pylist()])
            doc, start, length, sequence, offset = plan.pieces(source, np.asarray(b.column("begin")), size, window)
            raw = b.column("ids").to_pylist()
            cut = [raw[d][4 * x : 4 * (x + n)] for d, x, n in zip(doc.tolist(), start.tolist(), length.tolist())]
            crc = np.fromiter(map(zlib.crc32, cut), np.int64, len(cut))
            arrays = [b.column("d").take(pa.array(doc)), *map(pa.array, (start, length, crc, size[doc], sequence, offset))]
            yield pa.RecordBatch.from_arrays([*arrays, pa.array(cut, pa.binary())] if ids else arrays, names=columns)
        give_back()

    dealt = tokens.join(begins, (F.col("part") == F.col("b_part")) & (F.col("queue") == F.col("b_queue"))).select("queue", "d", "ids", "n", (F.col("begin") + F.col("at")).alias("begin"))
    return dealt.mapInArrow(place, f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + (", ids binary" if ids else ""))


def sequences(pieces: DataFrame) -> DataFrame:
    """(sequence_id, n_ids, ids): the packed windows, from pieces with ids. A window is bounded, so its pieces meet in one row."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))
    return pieces.groupBy("sequence_id").agg(F.sum("length").alias("n_ids"), F.aggregate(parts, F.lit(b""), lambda a, x: F.concat(a, x["ids"])).alias("ids"))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    return pack(documents(spark, sf_dir), tokenizers_path("byte_bpe_50k.json"))
