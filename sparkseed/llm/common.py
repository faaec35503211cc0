"""Small helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import gc
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import shared_dir

#: White space of the word rule: space and the controls 9 to 13.
SPACE_CLASS = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def stored(df: DataFrame, label: str) -> DataFrame:
    """``df`` written once to the shared folder and read again: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def bounded_batches(df: DataFrame, rows: int = 2000) -> DataFrame:
    """``df``, after lowering the session's rows per Arrow batch: texts are long, and a batch is held whole by a worker."""
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(key)) <= rows:
        conf.set(key, str(rows))
    return df


def give_back() -> None:
    """Returns a worker's free memory to the system at the end of a task: workers live on between stages."""
    import pyarrow

    gc.collect()
    pyarrow.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


class Shield:
    """The columns of a table under names that no operator uses, so that its own columns can't clash with them.

    ``df`` has them as ``_in0``, ``_in1``, ...; ``of(name)`` is the hidden name of one, ``back(out)`` gives the original
    columns again. An input column that is called like a result is replaced by the result.
    """

    def __init__(self, df: DataFrame):
        self.names = df.columns
        self.df = df.toDF(*[f"_in{i}" for i in range(len(df.columns))])

    def of(self, name: str) -> str:
        return f"_in{self.names.index(name)}"

    def has(self, name: str) -> bool:
        return name in self.names

    def back(self, df: DataFrame, results: dict[str, Column] | None = None) -> DataFrame:
        """The original columns of ``df``, those named in ``results`` replaced where they stand, the other results behind them."""
        results = results or {}
        # In two steps: beside new names, an expression could take one of them for the column it means.
        place = {n: f"_out{i}" for i, n in enumerate(results)}
        df = df.select(*[c for c in df.columns if c.startswith("_in")], *[c.alias(place[n]) for n, c in results.items()])
        own = [F.col(place.get(n, f"_in{i}")).alias(n) for i, n in enumerate(self.names) if n not in results or n not in self.names[:i]]
        return df.select(*own, *[F.col(place[n]).alias(n) for n in results if n not in self.names])


def fingerprint(*cols: Column) -> list[Column]:
    """Two seeded 64-bit hashes: a 128-bit key that stays collision-free at corpus scale."""
    return [F.xxhash64(F.lit(17), *cols), F.xxhash64(F.lit(89), *cols)]


def same(left: DataFrame, right: DataFrame, *names: str) -> Column:
    """Null-safe equality on ``names``, still a hashable equi-join."""
    out = None
    for n in names:
        c = left[n].eqNullSafe(right[n])
        out = c if out is None else out & c
    return out
