"""Query streams against a static index, event windows with a watermark, and a node cache as keyed state."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.index import SeedIndex
from ..operators.lookup import locate
from ..plans.store import scratch

DELAY = "1 hour"


def file_stream(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table as a stream of files; the schema is the batch one."""
    schema = spark.read.parquet(f"{sf_dir}/{name}.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with a zoned timestamp, which watermarks need."""
    return file_stream(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", DELAY)


def run_available(stream: DataFrame, label: str) -> DataFrame:
    """All available input through the stream into a Parquet sink, read back as a batch."""
    spark = stream.sparkSession
    path = scratch(spark, label)
    q = stream.writeStream.format("parquet").outputMode("append").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def run_counted(stream: DataFrame, label: str) -> tuple[DataFrame, int]:
    """As run_available, and the rows that came too late for the watermark: counted, and in no result."""
    spark = stream.sparkSession
    path = scratch(spark, label)
    q = stream.writeStream.format("parquet").outputMode("append").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    late = sum(int(o["numRowsDroppedByWatermark"]) for p in q.recentProgress for o in p["stateOperators"])
    return spark.read.schema(stream.schema).parquet(f"{path}/out"), late


def run_batches(stream: DataFrame, label: str, step: Callable[[DataFrame, int], None]) -> None:
    """All available input, one call of ``step`` per micro-batch: for joins and windows that only a batch can have."""
    path = scratch(stream.sparkSession, label)
    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()


def candidates(queries: DataFrame, index: SeedIndex) -> DataFrame:
    """Stream-static lookup: generators and equi-joins only, so it runs in append mode."""
    return locate(queries, index, verified=False)


def tumbling(events: DataFrame) -> DataFrame:
    w = events.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").alias("day"), "event_type", "n")


def sliding(events: DataFrame) -> DataFrame:
    w = events.groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"), F.approx_count_distinct("user_id").alias("about_users"))
    return w.select(F.col("window.start").alias("day"), "n")


def sessions(events: DataFrame) -> DataFrame:
    """Sessions of a user: events no more than a day apart."""
    w = events.groupBy(F.session_window("ts", "1 day"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return w.select("user_id", F.col("session_window.start").alias("started"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id", "event_type")


def cache_hits(lookups: DataFrame, capacity: int = 1024) -> DataFrame:
    """(node, n, hits) of each micro-batch: a direct-mapped cache a node, kept as state. ``lookups``: node, slot_key long."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        slots = dict(zip(*state.get)) if state.exists else {}
        n = hits = 0
        for b in batches:
            for k in b["slot_key"].tolist():
                n += 1
                hits += slots.get(k % capacity) == k
                slots[k % capacity] = k
        state.update((list(slots), list(slots.values())))
        yield pd.DataFrame({"node": [key[0]], "n": [n], "hits": [hits]})

    return lookups.groupBy("node").applyInPandasWithState(step, "node int, n long, hits long", "slot array<long>, held array<long>", "append", GroupStateTimeout.NoTimeout)
