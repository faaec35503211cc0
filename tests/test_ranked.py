"""Lookups that keep first places, by stretches of both sides, against brute force."""

import random
from collections import defaultdict

import pytest

from sparkseed.operators import ranked as RK


@pytest.mark.parametrize("k, letters", [(51, "ab"), (24, "aé漢#\0")])
def test_capped_lookups(spark, k, letters):
    r = random.Random(k)
    some = lambda n: "".join(r.choice(letters) for _ in range(n))
    lines = [some(60) for _ in range(4)]
    docs = [(i, "".join(r.choice(lines) for _ in range(r.randrange(4))) + some(r.randrange(200)) + r.choice(lines)) for i in range(60)]
    docs += [(70, docs[3][1]), (71, "a" * 300), (72, ""), (73, some(700)), (74, None)]
    asked = [(f"{i}:{at}", x[at : at + 90], i) for i, x in docs for at in range(0, len(x or "") - 89, 40)]
    asked += [(f"e{n}", x[:30] + "#" + x[31:], r.choice([i, None, 5])) for n, (_, x, i) in enumerate(asked[::3])]
    asked += [("r", "a" * 200, 71), ("n", some(200), None), ("s", "ab", 1), ("z", None, 1), ("m", "".join(lines), 2)]
    places = defaultdict(list)
    for i, x in docs:
        for at in range(len(x or "") - k + 1):
            places[x[at : at + k]].append(i)
    want = {}
    for cap in (1, 3, 20, 50):
        got = [([t for at in range(len(x or "") - k + 1) for t in places.get(x[at : at + k], [])[:cap]], origin) for _, x, origin in asked]
        want[cap] = sum(bool(g) for g, _ in got), sum(len(set(g)) for g, _ in got), sum(len(g) for g, _ in got), sum(o in g for g, o in got)
    targets, queries = spark.createDataFrame(docs, "target_id long, seq string").repartition(3), spark.createDataFrame(asked, "query_id string, seq string, origin long")
    for q in (queries, queries.repartition(3)):
        rows = RK.capped_lookups(q, targets, k, tuple(want)).collect()
        assert {x["cap"]: tuple(x)[1:] for x in rows} == want and len(rows) == len(want)
    assert want[1] != want[3] != want[20] != want[50]
    rows = RK.capped_lookups(queries.where("query_id = 's'"), targets, k, (1, 2)).orderBy("cap").collect()
    assert [tuple(x) for x in rows] == [(1, 0, 0, None, 0), (2, 0, 0, None, 0)]


def test_cap_sensitivity_deals_out_no_seeds(spark, monkeypatch):
    """The query cuts no seed into a row of its own: it failed for lack of disk."""
    from sparkseed.operators import index as IX
    from sparkseed.operators import lookup as LK
    from sparkseed.queries import measures as M

    for module in (IX, LK):
        monkeypatch.setattr(module, "extract_seeds", None)
    rows = M.cap_sensitivity(spark, "/root/testdata/sf0.001").orderBy("cap").collect()
    assert [x["cap"] for x in rows] == list(M.CAPS) and all(x["n_aligned"] > 0 for x in rows)


def test_setting_comes_back(spark):
    """Shuffled files go at the end of an execution within, and not in the session's other ones."""
    before = spark.conf.get(RK._CLEANUP, None)
    with RK.shuffles_removed(spark):
        assert spark.conf.get(RK._CLEANUP) == "true"
    assert spark.conf.get(RK._CLEANUP, None) == before
