"""Media columns: content-addressed payloads in tar shards, rows that carry digest, offset and length.

A text becomes an 8-bit grey PNG (192 samples a row, lossless), named by the SHA-256 of its payload and
appended to the tar shard of its task in a shared folder. Rows keep (digest, shard, offset, length).
Header-only range reads of a few bytes fill width, height and bit depth; a full range read gives the
payload back. Equal payloads in different shards point to one canonical copy, the first by
(shard, offset).

A shard is named by task attempt, so a lost executor's shard is only an unreferenced file. The folder is
any file system that pyarrow opens by its URI (file, hdfs, s3, gs). Defined results: a null text is
empty; the payload is padded with blanks to a positive multiple of 192 bytes; repeated rows and equal texts have equal
references; an empty table writes no shard; columns other than the id and the text are not read, and an id column called like a
column of the reference is an error; a very long text is one member.
"""

from __future__ import annotations

import hashlib
import struct
import tarfile
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, give_back, shared_dir, stored

#: Samples of a row; a payload is a multiple of it.
ROW = 192
#: Fixed value: the first eight bytes of a PNG file.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
#: Bytes that hold the signature and the header chunk.
HEADER_BYTES = 33
#: A task begins a new shard beyond so many bytes.
SHARD_BYTES = 1 << 28


def payload_of(text: str | None) -> tuple[bytes, int]:
    raw = (text or "").encode("utf-8", "surrogatepass")
    return raw.ljust(max(ROW, -(-len(raw) // ROW) * ROW), b" "), len(raw)


def _chunk(kind: bytes, data: bytes) -> bytes:
    return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))


def encode(payload: bytes, level: int = 6) -> bytes:
    height = len(payload) // ROW
    lines = np.zeros((height, ROW + 1), np.uint8)  # first sample of a line: its filter, 0
    lines[:, 1:] = np.frombuffer(payload, np.uint8).reshape(height, ROW)
    header = struct.pack(">IIBBBBB", ROW, height, 8, 0, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", header) + _chunk(b"IDAT", zlib.compress(lines.tobytes(), level)) + _chunk(b"IEND", b"")


def header_of(first: bytes) -> tuple[int, int, int]:
    """(width, height, bit depth) from the first HEADER_BYTES of a file."""
    if first[:8] != SIGNATURE or first[12:16] != b"IHDR":
        raise ValueError("no PNG header")
    return struct.unpack(">IIB", first[16:25])


def decode(media: bytes) -> bytes:
    width, height, _ = header_of(media)
    at, data = 8, []
    while at < len(media):
        size, kind = struct.unpack(">I4s", media[at : at + 8])
        if kind == b"IDAT":
            data.append(media[at + 8 : at + 8 + size])
        at += size + 12
    return np.frombuffer(zlib.decompress(b"".join(data)), np.uint8).reshape(height, width + 1)[:, 1:].tobytes()


class ShardWriter:
    """Appends members to tar shards; gives (shard, offset of the data, length) of each. A member that the task has written before is not written again."""

    def __init__(self, folder: str, stem: str, most: int = SHARD_BYTES):
        self.fs, self.root = pafs.FileSystem.from_uri(folder)
        self.stem, self.most, self.number, self.out, self.at = stem, most, 0, None, 0
        self.known: dict[bytes, tuple] = {}

    def add(self, digest: str, payload: bytes) -> tuple[str, int, int, str]:
        """(shard, offset of the data, length, SHA-256 of the media) of a payload."""
        key = bytes.fromhex(digest)
        if key in self.known:
            return self.known[key]
        media = encode(payload)
        if self.out is None or self.at > self.most:
            self.close()
            self.name = f"{self.stem}-{self.number:03d}.tar"
            self.fs.create_dir(self.root, recursive=True)
            self.out, self.at, self.number = self.fs.open_output_stream(f"{self.root}/{self.name}"), 0, self.number + 1
            self.known.clear()  # so it holds one shard's members at most
        info = tarfile.TarInfo(f"{digest[:2]}/{digest}.png")
        info.size = len(media)
        head = info.tobuf(tarfile.USTAR_FORMAT)
        self.out.write(head)
        self.out.write(media)
        self.out.write(b"\0" * (-len(media) % 512))
        self.known[key] = (self.name, self.at + len(head), len(media), hashlib.sha256(media).hexdigest())
        self.at += len(head) + len(media) + -len(media) % 512
        return self.known[key]

    def close(self) -> None:
        if self.out is not None:
            self.out.write(b"\0" * 1024)
            self.out.close()
            self.out = None


class ShardReader:
    """Range reads; keeps one shard open."""

    def __init__(self, folder: str):
        self.fs, self.root = pafs.FileSystem.from_uri(folder)
        self.name, self.file = None, None

    def read(self, shard: str, offset: int, length: int) -> bytes:
        if shard != self.name:
            if self.file is not None:
                self.file.close()
            self.name, self.file = shard, self.fs.open_input_file(f"{self.root}/{shard}")
        return self.file.read_at(length, offset)


REFERENCE = "digest string, shard string, offset long, length long, media_sha256 string, n_bytes long, payload_bytes long"


def store(docs: DataFrame, folder: str, id_col: str = "doc_id", text: str = "text", shard_bytes: int = SHARD_BYTES) -> DataFrame:
    """Writes the payloads of ``docs`` and returns one row per document: its id and REFERENCE. Write the result before using it twice."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        task = TaskContext.get()
        out = ShardWriter(folder, f"shard-{task.partitionId():06d}-{task.taskAttemptId()}", shard_bytes)
        for batch in batches:
            rows = []
            for t in batch["_text"]:
                payload, n = payload_of(t)
                digest = hashlib.sha256(payload).hexdigest()
                rows.append((digest, *out.add(digest, payload), n, len(payload)))
            got = pd.DataFrame(rows, columns=["digest", "shard", "offset", "length", "media_sha256", "n_bytes", "payload_bytes"])
            got.insert(0, id_col, batch[id_col].array)
            yield got
        out.close()
        give_back()

    if id_col in [c.split()[0] for c in REFERENCE.split(", ")]:
        raise ValueError(f"{id_col} is a column of the reference")
    kind = dict(docs.dtypes)[id_col]
    return bounded_batches(docs).select(id_col, F.col(text).alias("_text")).mapInPandas(write, f"{id_col} {kind}, {REFERENCE}")


def canonical(index: DataFrame) -> DataFrame:
    """One reference per digest, dealt out by place so that a task reads neighbours of a shard."""
    first = index.groupBy("digest").agg(F.min(F.struct("shard", "offset", "length", "media_sha256")).alias("r")).select("digest", "r.*")
    return first.repartition("shard", F.floor(F.col("offset") / (4 << 20))).sortWithinPartitions("shard", "offset")


def headers(references: DataFrame, folder: str) -> DataFrame:
    """The references with width, height and depth: reads HEADER_BYTES of each member and nothing else, in the order of their places."""

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        source = ShardReader(folder)
        for b in batches:
            got = pd.DataFrame([header_of(source.read(s, o, HEADER_BYTES)) for s, o in zip(b["shard"], b["offset"])], columns=["width", "height", "depth"], index=b.index)
            yield pd.concat([b, got], axis=1)

    return references.select("digest", "shard", "offset", "length").mapInPandas(read, "digest string, shard string, offset long, length long, width long, height long, depth int")


def feature_of(payload: bytes) -> str:
    """Mean and deviation of the samples, and entropy of their histogram in bits."""
    n = np.bincount(np.frombuffer(payload, np.uint8), minlength=256).astype(float)
    p, v = n / n.sum(), np.arange(256.0)
    mean = float(p @ v)
    dev = float(np.sqrt(max(0.0, p @ (v * v) - mean * mean)))
    seen = p[p > 0]
    return f"mean={mean:.4f};dev={dev:.4f};entropy={-float((seen * np.log2(seen)).sum()):.4f}"


def features(references: DataFrame, folder: str) -> DataFrame:
    """Per digest: the header's metadata as it came, and features of the payload as read back. ``references``: those of headers()."""

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        source = ShardReader(folder)
        for b in batches:
            rows = []
            for digest, shard, offset, length in zip(b["digest"], b["shard"], b["offset"], b["length"]):
                media = source.read(shard, offset, length)
                payload = decode(media)
                rows.append((len(media), hashlib.sha256(media).hexdigest(), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), feature_of(payload)))
            read_back = pd.DataFrame(rows, columns=["media_bytes", "read_sha256", "payload_sha256", "tail_crc32", "feature"], index=b.index)
            yield pd.concat([b[["digest", "width", "height", "depth"]], read_back], axis=1)

    return references.mapInPandas(
        read, "digest string, width long, height long, depth int, media_bytes long, read_sha256 string, payload_sha256 string, tail_crc32 long, feature string"
    )


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    folder = f"{shared_dir(spark)}/media-{uuid.uuid4().hex}"
    index = stored(store(documents(spark, sf_dir), folder), "media-index")
    found = features(headers(canonical(index), folder), folder).withColumnRenamed("digest", "_digest")
    out = index.join(found, F.col("digest") == F.col("_digest"), "left")
    return out.select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", F.col("read_sha256").alias("media_sha256"), F.concat_ws(";", F.format_string("%dx%dx%d", "width", "height", "depth"), "feature").alias("feature"), "width", "height", "depth")
