"""Repeated seeds by anchors against brute force."""

import random
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from sparkseed.operators import repeats as RP


@pytest.fixture(scope="module", params=[(51, "ab"), (51, "aé漢😀x\0"), (6, "abc")], ids=["letters", "symbols", "short"])
def texts(request):
    k, letters = request.param
    r = random.Random(k)
    some = lambda n: "".join(r.choice(letters) for _ in range(n))
    base = some(400)
    docs = {i * 3: base[r.randrange(300) :][: r.randrange(k, 200)] + some(r.randrange(100)) + "a" * r.randrange(90) + base[r.randrange(100) :][:150] for i in range(40)}
    docs |= {1: "", 2: some(k - 1), 4: docs[0]}
    places = defaultdict(list)
    for i in sorted(docs):
        for p in range(len(docs[i]) - k + 1):
            places[docs[i][p : p + k]].append((i, p))
    return k, docs, places


@pytest.mark.parametrize("piece", [RP.PIECE, 100])
def test_repeats(spark, texts, piece, monkeypatch):
    k, docs, places = texts
    monkeypatch.setattr(RP, "PIECE", piece)
    targets = spark.createDataFrame(list(docs.items()), "target_id long, seq string").repartition(3)
    want = Counter()
    for x in places.values():
        key = len(x), len({t for t, _ in x})
        want += Counter({(*key, "n"): 1, (*key, "first"): x[0][0], (*key, "last"): x[-1][1]})
    got = Counter()
    for r in RP.seed_repeats(targets, k, "counts").collect():
        got += Counter({(r[0], r[1], "n"): r[2], (r[0], r[1], "first"): r[3], (r[0], r[1], "last"): r[4]})
    assert got == want
    found = [((r["target_id"], p), r["n_occ"]) for r in RP.seed_repeats(targets, k).collect() for p in range(r["start"], r["start"] + r["n"])]
    assert len(found) == len(dict(found)) and dict(found) == {p: len(x) for x in places.values() if len(x) > 1 for p in x}
    firsts = {(r["target_id"], r["pos"]): r["n_occ"] for r in RP.seed_repeats(targets, k, "firsts").collect()}
    most = sorted((len(x) for x in places.values()), reverse=True)[9]
    assert {p: n for p, n in firsts.items() if n >= most} == {x[0]: len(x) for x in places.values() if len(x) >= most}


def test_unique_matches(spark, texts):
    k, docs, places = texts
    r = random.Random(2)
    asked = {f"q{i}": docs[i % 40 * 3][i % 90 :][: k + r.randrange(2 * k)] for i in range(300)}
    asked |= {"none": "", "short": "a" * (k - 1), "edited": "#".join((docs[6][: k + 3], docs[6][k + 4 : 3 * k])), "whole": docs[9]}
    targets = spark.createDataFrame(list(docs.items()), "target_id long, seq string")
    queries = spark.createDataFrame(list(asked.items()), "query_id string, seq string").repartition(3)
    for frag in (None, 64):
        want = set()
        for q, x in asked.items():
            at = [places.get(x[p : p + k], []) for p in range(len(x) - k + 1)]
            if not at or any(len(a) != 1 for a in at) or any((a[0][0], a[0][1] - p) != at[0][0] for p, a in enumerate(at)):
                continue
            t, s = at[0][0]
            seeds = range(s // 64 * 64, min(s // 64 * 64 + 64, len(docs[t]) - k + 1)) if frag else []
            if not frag or (s + len(x) - k < s // 64 * 64 + 64 and all(len(places[docs[t][p : p + k]]) == 1 for p in seeds)):
                want.add((q, t, s, len(x)))
        assert {tuple(x) for x in RP.unique_matches(queries, targets, k, frag).collect()} == want


def test_reads_are_cut_in_stretches(spark):
    from sparkseed.sources import tables as T

    texts = {str(n): "".join(random.Random(n).choice("abcé") for _ in range(n)) for n in (0, 100, 101, 150, 151, 1051, 1100, 1101, 1151, 5000)}
    rows = T.sample_reads(spark.createDataFrame([(i, None, x) for i, x in texts.items()], "src string, origin long, seq string")).collect()
    assert sorted((r["query_id"], r["start"]) for r in rows) == sorted((f"{i}:{p}", p) for i, x in texts.items() for p in range(0, len(x) - 100, 50))
    assert all(r["seq"] == texts[i][p : p + 101] for r in rows if r["class"] == "clean" for i, p in [(r["query_id"].split(":")[0], r["start"])])
    assert {(r["query_id"], r["class"]) for r in rows} == {(r["query_id"], r["c"]) for r in spark.createDataFrame([(r["query_id"],) for r in rows], "query_id string").select("query_id", T.read_class(F.col("query_id")).alias("c")).collect()}
