"""The registry: names of queries and twins agree, and a sample runs on the smallest tables."""

import os

import pytest

import __spark_entry__ as E

SMALL = "/root/testdata/sf0.001"


def test_twins_are_queries():
    assert set(E.oracle_sql()) <= set(E.queries())


@pytest.mark.skipif(not os.path.isdir(SMALL), reason="needs the given tables")
@pytest.mark.parametrize("name", ["align_benchmark", "fragments", "scaling_report", "stream_candidates", "stream_dedup", "stream_tumbling", "stream_sliding", "stream_session", "aligned_rollup", "sql_functions", "fastq_roundtrip"])
def test_runs(spark, name):
    assert len(E.queries()[name](spark, SMALL).collect()) > 0
