"""Connected components of a graph given by edges, by contraction in the shared store."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, label): the least node of its component, for every node that has an edge.

    A round maps each vertex to the least among itself and its neighbours and contracts the edges along that
    map. Nodes are hashes, so their order is random and the number of rounds logarithmic. Nothing but the
    question whether edges are left comes to the driver; a hot vertex costs only partial minima.
    """
    left = stored(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b").distinct(), "edges")
    labels = None
    while not left.isEmpty():
        both = left.unionByName(left.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = stored(both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("m")), "least")
        if labels is None:
            labels = least.select(F.col("v").alias("node"), F.col("m").alias("label"))
        else:
            moved = labels.join(least, F.col("label") == F.col("v"), "left")
            labels = stored(moved.select("node", F.coalesce("m", "label").alias("label")), "labels")
        to_a = least.select(F.col("v").alias("a"), F.col("m").alias("ma"))
        to_b = least.select(F.col("v").alias("b"), F.col("m").alias("mb"))
        left = stored(left.join(to_a, "a").join(to_b, "b").select(F.col("ma").alias("a"), F.col("mb").alias("b")).where("a <> b").distinct(), "edges")
    if labels is None:
        labels = left.select(F.col("a").alias("node"), F.col("b").alias("label"))
    return labels
