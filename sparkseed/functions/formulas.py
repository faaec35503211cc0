"""Closed formulas of the cost models, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def expected_seed_frequency(depth: Column, k: Column, length: Column) -> Column:
    """Expected occurrences of a seed among reads of ``length`` sampled at ``depth``."""
    return depth * (1 - (k - 1) / length)


def reuse_probability(f: Column, p: Column, ppn: Column) -> Column:
    """Chance that one of f - 1 further occurrences falls into the node of the first, for p / ppn nodes."""
    return 1 - F.pow(1 - ppn / p, f - 1)


def imbalance_bound(h: Column, p: Column) -> Column:
    """High-probability bound of max - mean for h slow queries over p processors."""
    return 2 * F.sqrt(2 * (h / p) * F.log(p))


def speedup(base: Column, time: Column) -> Column:
    return base / time


def parallel_efficiency(base: Column, time: Column, p_base: Column, p: Column) -> Column:
    return (base / time) / (p / p_base)
