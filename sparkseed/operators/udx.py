"""Arrow functions: scalar score, best alignment of a group, and table functions for seeds and cigar rows.

Types are objects: a type in text would ask for a session at import.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .extend import Scoring, align_whole


@F.pandas_udf(T.IntegerType())
def sw_score(q: pd.Series, t: pd.Series) -> pd.Series:
    """Affine local alignment score of two strings; null gives 0."""
    return pd.Series([f.score for f in align_whole(q.fillna("").tolist(), t.fillna("").tolist(), Scoring())], dtype="int32")


@F.pandas_udf(T.LongType())
def best_target(score: pd.Series, target: pd.Series) -> int:
    """Target of the highest score of a group, the smallest among equals."""
    return int(target[score == score.max()].min())


@F.udtf(useArrow=True, returnType=T.StructType([T.StructField("pos", T.IntegerType()), T.StructField("seed", T.StringType())]))
class SeedRows:
    """One row per seed of a string."""

    def eval(self, seq: str, k: int):
        for i in range(len(seq or "") - k + 1):
            yield i, seq[i : i + k]


@F.udtf(useArrow=True, returnType=T.StructType([T.StructField("step", T.IntegerType()), T.StructField("n", T.IntegerType()), T.StructField("op", T.StringType())]))
class CigarRows:
    """One row per run of a cigar."""

    def eval(self, cigar: str):
        n = step = 0
        for c in cigar or "":
            if c.isdigit():
                n = n * 10 + int(c)
            else:
                yield step, n, c
                n, step = 0, step + 1
