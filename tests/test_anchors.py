"""The index of stretches against the index of seeds."""

import random

import pytest

from sparkseed.operators.align import align
from sparkseed.operators.anchors import AnchorIndex
from sparkseed.operators.index import build_index


@pytest.mark.parametrize("k, letters", [(51, "ab#"), (24, "aé漢#\0"), (7, "abcd")])
def test_reduced_index(spark, tmp_path, k, letters):
    """All places of the queries' seeds, their counts, and the flags that the exact path reads, out of a saved index."""
    r = random.Random(k)
    some = lambda n: "".join(r.choice(letters) for _ in range(n))
    lines = [some(60) for _ in range(4)]
    docs = [(i, "".join(r.choice(lines) for _ in range(r.randrange(3))) + some(r.randrange(500)) + r.choice(lines)) for i in range(40)]
    docs += [(50, docs[3][1]), (51, "a" * 300), (52, ""), (53, some(900))]
    asked = [(f"q{i}", x[i : i + 90]) for i, x in docs] + [("c", some(8) + docs[5][1][:80] + some(9) + docs[6][1][-70:]), ("r", "a" * 200), ("n", some(200)), ("s", "ab")] + [(f"w{i}", docs[-1][1][i : i + 80]) for i in range(0, 800, 60)]
    targets = spark.createDataFrame(docs, "target_id long, seq string").repartition(3)
    queries = spark.createDataFrame(asked, "query_id string, seq string").repartition(2)
    AnchorIndex.build(targets, k, 100).save(f"file://{tmp_path}/i")
    got = AnchorIndex.load(spark, f"file://{tmp_path}/i").reduced(queries)
    want = build_index(targets, k, frag_seeds=100)
    seeds = {x[p : p + k] for _, x in asked for p in range(len(x) - k + 1)}
    places = [(i, p) for i, x in docs for p in range(len(x) - k + 1) if x[p : p + k] in seeds]
    rows = {tuple(x) for x in want.postings.select("target_id", "pos", "seed_key", "n_occ", "frag").collect()}
    assert {tuple(x) for x in got.postings.select("target_id", "pos", "seed_key", "n_occ", "frag").collect()} == {x for x in rows if x[:2] in set(places)} and places
    flags = lambda i: {(x["target_id"], x["frag"]) for x in i.fragments.where("is_singleton").collect()}
    unique = {(x[0], x[4]) for x in rows if x[:2] in set(places) and x[3] == 1}
    assert flags(got) == flags(want) & unique
    for probe in ("first", "first_hit"):
        both = [{tuple(x) for x in align(queries, i, probe=probe).collect()} for i in (got, want)]
        assert both[0] == both[1] and both[0]


def test_saved_stretches_are_few_and_not_shuffled(spark, tmp_path):
    """Fewer rows than a tenth of the symbols are saved, and none is shuffled again: the saved index dealt out every seed."""
    from sparkseed.queries import alignment as Q
    from sparkseed.sources import tables as T

    sf = "/root/testdata/sf0.001"
    docs = T.scanned_documents(spark, sf)
    index = AnchorIndex.build(docs, Q.K)
    assert "Exchange" not in index.anchors._jdf.queryExecution().executedPlan().toString()
    assert 0 < index.anchors.count() < docs.selectExpr("sum(length(seq))").first()[0] / 10


def test_index_reuse(spark, monkeypatch):
    """The query saves stretches, and its rows are those of an index of all seeds."""
    from sparkseed.operators import index as IX
    from sparkseed.queries import alignment as Q
    from sparkseed.sources import tables as T

    sf = "/root/testdata/sf0.001"
    want = align(T.benchmark_queries(spark, sf).unionByName(T.conversation_queries(spark, sf)), Q._index(spark, sf)).transform(Q._rows).collect()
    monkeypatch.setattr(IX.SeedIndex, "save", None)
    got = Q.index_reuse(spark, sf).collect()
    assert {tuple(x) for x in got} == {tuple(x) for x in want} and len(got) == len(want) > 0
