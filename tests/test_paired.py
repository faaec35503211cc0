"""Capped alignments by stretches of both sides: those of the index of all seeds."""

import random

import pytest

from sparkseed.operators.align import ALIGNMENT, align


@pytest.mark.parametrize("k, letters, kernel", [(51, "ab", "ungapped"), (24, "aé漢#\0", "sw")])
def test_by_stretches(spark, k, letters, kernel):
    r = random.Random(k)
    some = lambda n: "".join(r.choice(letters) for _ in range(n))
    lines = [some(60) for _ in range(4)]
    docs = [(i, "".join(r.choice(lines) for _ in range(r.randrange(3))) + some(r.randrange(300)) + "".join(r.choice(lines) for _ in range(r.randrange(3)))) for i in range(30)]
    docs += [(70, docs[3][1]), (71, "a" * 300), (72, ""), (73, some(900)), (74, None), (75, docs[5][1] + docs[5][1])]
    asked = [(f"{i}:{at}", x[at : at + 90]) for i, x in docs for at in range(0, len(x or "") - 89, 40)]
    asked += [(f"e{n}", x[:30] + r.choice(["#", "", "##"]) + x[31:]) for n, (_, x) in enumerate(asked[::3])]
    asked += [("r", "a" * 200), ("n", some(200)), ("s", "ab"), ("z", None), ("m", "".join(lines))]
    targets, queries = spark.createDataFrame(docs, "target_id long, seq string").repartition(3), spark.createDataFrame(asked, "query_id string, seq string")
    o = {"max_hits": 7, "cap_mode": "drop", "kernel": kernel, "cigar": False, "frag_seeds": 200}
    got, want = (align(queries, targets, k, by=by, **o) for by in ("stretches", "seeds"))
    assert got.columns == ALIGNMENT and got.dtypes == want.dtypes
    rows = lambda df: sorted(tuple(x) for x in df.drop("cigar").collect())
    got = rows(got)
    assert got == rows(want) and {x[7] for x in got} == {True, False}
    with pytest.raises(ValueError):
        align(queries, targets, k, by="stretches", **o | {"cap_mode": "truncate"})


@pytest.mark.parametrize("query", ["align_reads_capped_ungapped", "align_reads_capped"])
def test_capped_reads_deal_out_no_seeds(spark, monkeypatch, query):
    """The query cuts no seed into a row of its own: it failed for lack of disk."""
    from sparkseed.operators import index as IX
    from sparkseed.operators import lookup as LK
    from sparkseed.queries import registry

    for module in (IX, LK):
        monkeypatch.setattr(module, "extract_seeds", None)
    rows = registry.queries()[query](spark, "/root/testdata/sf0.001")
    assert rows.count() == rows.select("query_id", "target_id").distinct().count() == 11166
