"""Sequence files: FASTA-like and FASTQ text, JSON lines, CSV, conversion to Parquet; alignment sinks."""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SEQUENCE = "query_id string, seq string, qual string"


def read_fasta(spark: SparkSession, path: str) -> DataFrame:
    """(query_id, seq) of multi-line records; a record is one split row, cut at the line that begins the next."""
    rows = spark.read.option("lineSep", "\n>").text(path).where("value <> ''")
    body = F.regexp_replace("value", "^>", "")
    head = F.substring_index(body, "\n", 1)
    return rows.select(F.substring_index(head, " ", 1).alias("query_id"), F.regexp_replace(F.substring(body, F.length(head) + 1, F.length(body)), "[\\r\\n]", "").alias("seq"))


class FastqRanges(DataSource):
    """Text records read by byte ranges: every range begins at the first record that starts in it. Files are opened by pyarrow (file, hdfs, s3, gs)."""

    @classmethod
    def name(cls):
        return "fastq_ranges"

    def schema(self):
        return SEQUENCE

    def reader(self, schema):
        return _RangeReader(self.options)


@dataclass
class _Range(InputPartition):
    uri: str
    start: int
    end: int


class _RangeReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.step = options["path"], int(options.get("rangebytes", options.get("rangeBytes", RANGE_BYTES)))

    def partitions(self):
        from pyarrow import fs

        files, root = fs.FileSystem.from_uri(self.path)
        info = files.get_file_info(root)
        found = [info] if info.is_file else files.get_file_info(fs.FileSelector(root, recursive=True))
        prefix = self.path[: len(self.path) - len(root)] if self.path.endswith(root) else "file://"
        keep = [f for f in found if f.is_file and not f.base_name.startswith(("_", "."))]
        return [_Range(prefix + f.path, at, min(at + self.step, f.size)) for f in sorted(keep, key=lambda f: f.path) for at in range(0, f.size, self.step)]

    def read(self, part):
        from pyarrow import fs

        files, root = fs.FileSystem.from_uri(part.uri)
        with files.open_input_file(root) as raw:
            raw.seek(max(part.start - 1, 0))
            lines = _Lines(raw, max(part.start - 1, 0))
            if part.start:
                lines.next()  # up to the end of the line that the range before holds the begin of
                while (head := lines.peek(0)) is not None and not _record(lines):
                    lines.next()
            while (head := lines.peek(0)) is not None and lines.at < part.end:
                seq, qual = lines.peek(1), lines.peek(3)
                if head.startswith(b"@") and qual is not None:
                    yield head[1:].decode(), _unescaped(seq.decode()), qual.decode()
                for _ in range(4):
                    lines.next()


class _Lines:
    """Lines of a file from a place on, some of them ahead; ``at`` is where the next one begins."""

    def __init__(self, raw, at: int):
        self.raw, self.at, self.rest, self.ahead = raw, at, b"", deque()

    def peek(self, k: int) -> bytes | None:
        while len(self.ahead) <= k:
            cut = self.rest.find(b"\n")
            if cut < 0:
                more = self.raw.read(1 << 20)
                if not more:
                    if not self.rest:
                        return None
                    line, self.rest = self.rest, b""
                    self.ahead.append((line, len(line)))
                    continue
                self.rest += more
                continue
            self.ahead.append((self.rest[:cut].removesuffix(b"\r"), cut + 1))
            self.rest = self.rest[cut + 1 :]
        return self.ahead[k][0]

    def next(self) -> None:
        if self.peek(0) is not None:
            self.at += self.ahead.popleft()[1]


def _record(lines: _Lines) -> bool:
    """Whether a record begins here. A quality line may look like a header, but not with a separator two lines on and a quality as long as its sequence."""
    got = [lines.peek(k) for k in range(4)]
    return got[3] is not None and got[0].startswith(b"@") and got[2].startswith(b"+") and len(got[3]) == len(_unescaped(got[1].decode("utf-8", "replace")))


#: Bytes of a range that one task reads.
RANGE_BYTES = 64 << 20

_ESCAPES = {"\\": "\\\\", "\n": "\\n", "\r": "\\r"}


def _unescaped(seq: str) -> str:
    if "\\" not in seq:
        return seq
    back = {v[1]: k for k, v in _ESCAPES.items()}
    out, at = [], iter(seq)
    for c in at:
        out.append(back.get(x, x) if c == "\\" and (x := next(at, "")) else c)
    return "".join(out)


def read_fastq(spark: SparkSession, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(query_id, seq, qual) of four-line records, in ranges of bytes, however large a file is."""
    spark.dataSource.register(FastqRanges)
    return spark.read.format("fastq_ranges").option("rangeBytes", str(range_bytes)).load(path)


def qualities(qual) -> F.Column:
    """Quality numbers of the quality characters."""
    return F.transform(F.split(qual, ""), lambda c: F.ascii(c) - 33)


def write_fastq(reads: DataFrame, path: str) -> None:
    """Records of (query_id, seq), quality ``I`` throughout. Symbols stay as they are; a line end or backslash, which no base is, is escaped."""
    seq = F.col("seq")
    for sign, written in _ESCAPES.items():
        seq = F.replace(seq, F.lit(sign), F.lit(written))
    reads.select(F.concat(F.lit("@"), "query_id", F.lit("\n"), seq, F.lit("\n+\n"), F.repeat(F.lit("I"), F.length("seq"))).alias("value")).write.mode("overwrite").text(path)


def write_container(reads: DataFrame, path: str) -> None:
    """The columnar container: compressed, split by row groups, read by column."""
    reads.write.mode("overwrite").option("compression", "zstd").parquet(path)


def convert_fastq(spark: SparkSession, source: str, target: str) -> None:
    """One-time lossless conversion to the columnar container, compressed."""
    write_container(read_fastq(spark, source), target)


def read_sequences(spark: SparkSession, path: str, kind: str) -> DataFrame:
    if kind == "fasta":
        return read_fasta(spark, path)
    if kind == "fastq":
        return read_fastq(spark, path)
    if kind == "json":
        return spark.read.schema(SEQUENCE).json(path)
    if kind == "csv":
        return spark.read.schema(SEQUENCE).option("header", True).csv(path)
    if kind == "parquet":
        return spark.read.parquet(path)
    raise ValueError("kind must be fasta, fastq, json, csv or parquet")


def write_alignments(df: DataFrame, path: str, kind: str = "parquet", buckets: int = 64) -> None:
    """Parquet by target bucket, tab-separated text, CSV with a header, or JSON lines."""
    if kind == "parquet":
        df.withColumn("bucket", F.pmod(F.xxhash64("target_id"), F.lit(buckets))).repartition("bucket").write.mode("overwrite").partitionBy("bucket").parquet(path)
    elif kind == "tsv":
        df.write.mode("overwrite").option("sep", "\t").csv(path)
    elif kind == "csv":
        df.write.mode("overwrite").option("header", True).csv(path)
    elif kind == "json":
        df.write.mode("overwrite").json(path)
    else:
        raise ValueError("kind must be parquet, tsv, csv or json")
