"""Queries whose plans must hold on large tables: what is sent to every task, what is dealt out, and the same results as their SQL."""

import math
import re

import pytest

import __spark_entry__ as E

SF = "/root/testdata/sf0.001"


def _value(v):
    return round(v, 6) if isinstance(v, float) else v


def same_as_sql(spark, name, sf=SF):
    """Rows of a query, after a comparison with its SQL."""
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "conversations", "benchmark", "events", "orders", "lineitem", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = E.queries()[name](spark, sf)
    got = sorted((tuple(map(_value, r)) for r in df.collect()), key=repr)
    rel = con.sql(E.oracle_sql()[name]).select(", ".join(df.columns))
    assert got == sorted((tuple(map(_value, r)) for r in rel.fetchall()), key=repr)
    return got


def broadcasts(df):
    """Text of what a plan sends to every task."""
    out, depth = [], None
    for line in df._jdf.queryExecution().executedPlan().toString().splitlines():
        at = re.search(r"[A-Za-z]", line)
        if at and depth is not None and at.start() > depth:
            out[-1] += line
        elif at and "BroadcastExchange" in line:
            depth = at.start()
            out.append(line)
        elif at:
            depth = None
    return out


@pytest.mark.parametrize("name", ["seeds_union", "seeds_intersect", "seeds_except"])
def test_seed_sets_send_no_growing_side(spark, name):
    assert not any("conversations.parquet" in x for x in broadcasts(E.queries()[name](spark, SF)))
    assert len(same_as_sql(spark, name)) == 1


#: Queries about repeated seeds, which deal out stretches of seeds and not every seed.
REPEATS = ["fragment_singletons", "seed_counts", "seed_index_lists", "singleton_targets", "unique_runs", "distinct_seeds", "top_seeds"]


@pytest.mark.parametrize("name", REPEATS)
def test_repeated_seeds_are_dealt_out_in_stretches(spark, name):
    plan = E.queries()[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "cut(" in plan or name == "top_seeds"
    assert not re.search(r"Aggregate \[seed", plan) and len(same_as_sql(spark, name)) > 0


@pytest.mark.parametrize("limit", [None, 1])
def test_candidates_broadcast(spark, limit, monkeypatch):
    from sparkseed.operators import index as IX

    if limit:
        monkeypatch.setattr(IX, "BROADCAST_BYTES", limit)
    sf = SF if limit else "/root/testdata/sf0.01"
    sent = broadcasts(E.queries()["candidates_broadcast"](spark, sf))
    assert limit or any("postings" in x for x in sent)
    assert len(same_as_sql(spark, "candidates_broadcast", sf)) > 0


@pytest.mark.parametrize(("name", "table"), [("reuse_probability", "events"), ("scaling_report", "documents"), ("seed_frequency_model", "documents")])
def test_models_read_a_table(spark, name, table):
    assert f"{table}.parquet" in E.queries()[name](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert len(same_as_sql(spark, name)) > 4


def test_stream_index_holds_the_streamed_seeds(spark, monkeypatch):
    from sparkseed.streaming import streams as ST

    held = []
    monkeypatch.setattr(ST, "candidates", lambda q, i, f=ST.candidates: held.append(i) or f(q, i))
    assert len(same_as_sql(spark, "stream_candidates")) > 0
    assert held[0].postings.count() < 60 * 500 < held[0].targets.selectExpr("sum(length(seq))").first()[0]


#: Queries about resolved reads, whose covering seeds are looked up beside the stretches of the targets.
RESOLVED = ["exact_resolved", "exact_resolved_runs", "exact_remaining", "target_coverage", "overlapping_alignments", "depth_profile", "hits_in_windows"]


@pytest.mark.parametrize("name", RESOLVED)
def test_reads_are_resolved_without_an_index(spark, name):
    plan = E.queries()[name](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "probe(" in plan and "seed_key" not in plan and len(same_as_sql(spark, name)) > 0
