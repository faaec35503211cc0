"""The hand-sized example: seeds, flags, candidates, exact path, alignments."""

import random

import pytest
from pyspark.sql import functions as F

from sparkseed.functions import alphabet as A
from sparkseed.operators.align import align, baseline_replicated, brute_force, partition_reads_serial
from sparkseed.operators.exact import exact_match, remaining
from sparkseed.operators.extend import Scoring, align_pairs, align_whole
from sparkseed.operators.index import SeedIndex, build_index, seed_stats, singleton_flags
from sparkseed.operators.lookup import collapse_candidates, locate
from sparkseed.operators.seeds import extract_seeds, fragment_targets

TARGETS = ["ACTGGCA", "TTAGGCC", "CAATCGA", "GTGTG", "AC"]
QUERIES = {"q0": "AATCGA", "q1": "TGGCA", "q2": "AATCTA", "q3": "TTTTTT", "q4": "GC", "q5": "CTG", "q6": "CTGGC"}
S = Scoring()


@pytest.fixture(scope="module")
def targets(spark):
    return spark.createDataFrame(list(enumerate(TARGETS)), "target_id long, seq string")


@pytest.fixture(scope="module")
def queries(spark):
    return spark.createDataFrame(list(QUERIES.items()), "query_id string, seq string")


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_seeds(targets):
    s = rows(extract_seeds(targets, 3))
    assert len(s) == 18 and len({x[2] for x in s}) == 16
    assert s == rows(extract_seeds(targets, 3, chunk=2))
    with pytest.raises(ValueError):
        extract_seeds(targets, 0)


def test_lists_and_counts(targets):
    i = build_index(targets, 3, key="string")
    lists = {r["seed_key"]: [tuple(p) for p in r["places"]] for r in i.as_lists().collect()}
    assert lists["GGC"] == [(0, 3), (1, 3)] and lists["GTG"] == [(3, 0), (3, 2)]
    assert {r["seed_key"]: (r["n_occ"], r["n_targets"]) for r in seed_stats(i.postings).where("n_occ > 1").collect()} == {"GGC": (2, 2), "GTG": (2, 1)}


@pytest.mark.parametrize("hot", [False, True])
def test_flags(targets, hot):
    i = build_index(targets, 3, frag_seeds=100, hot_seeds=hot)
    assert rows(singleton_flags(i.postings).select("target_id", "is_singleton")) == [(0, False), (1, False), (2, True), (3, False)]


def test_fragments(targets):
    two = {(r["target_id"], r["frag"]): r["frag_seq"] for r in fragment_targets(targets, 3, m=2).collect()}
    assert two[0, 0] == "ACTGG" and two[0, 1] == "GGCA" and two[3, 0] == "GTGT" and two[3, 1] == "GTG"
    for m in (1, 2, 3, 9):
        f = fragment_targets(targets, 3, m=m)
        assert rows(extract_seeds(f.select("target_id", F.col("frag_seq").alias("seq")), 3).select("target_id", "seed")) == rows(extract_seeds(targets, 3).select("target_id", "seed"))
    with pytest.raises(ValueError):
        fragment_targets(targets, 3, m=0)


EXPECTED = {("q0", 2): (4, 12), ("q1", 0): (3, 10), ("q1", 1): (1, 6), ("q2", 2): (2, 8), ("q5", 0): (1, 6), ("q6", 0): (3, 10), ("q6", 1): (1, 6)}


@pytest.mark.parametrize("key", ["string", "hash64", "pack2"])
@pytest.mark.parametrize("strategy", ["auto", "broadcast", "shuffle"])
def test_candidates(targets, queries, key, strategy):
    i = build_index(targets, 3, key=key, alphabet="dna")
    got = {(r["query_id"], r["target_id"]): r["n_seed_hits"] for r in collapse_candidates(locate(queries, i, strategy=strategy)).collect()}
    assert got == {k: v[0] for k, v in EXPECTED.items()}


def test_dedupe_and_caps(targets, queries):
    i = build_index(targets, 3)
    full = rows(locate(queries, i))
    assert rows(locate(queries, i, dedupe=True)) == full
    assert set(rows(locate(queries, i, max_hits=1))) <= set(full)
    assert rows(locate(queries, i, max_hits=2)) == full
    assert all(x[2:] != (2, 3) for x in rows(locate(queries, i, max_hits=1, cap_mode="drop")) if x[0] == "q1")
    with pytest.raises(ValueError):
        locate(queries, i, max_hits=0)


def test_exact_path(targets, queries):
    assert rows(exact_match(queries, build_index(targets, 3)).select("query_id", "target_id")) == [("q0", 2)]
    small = build_index(targets, 3, frag_seeds=3)
    # q0 and q6 cross an edge of their fragments, q1 lies in a stretch with a repeated seed
    assert dict(rows(exact_match(queries, small).select("query_id", "target_id"))) == {"q5": 0}
    runs = build_index(targets, 3, uniqueness="seed")
    assert dict(rows(exact_match(queries, runs).select("query_id", "target_id"))) == {"q0": 2, "q5": 0}
    assert {r["query_id"] for r in remaining(queries, exact_match(queries, small)).collect()} == set(QUERIES) - {"q5"}


@pytest.mark.parametrize("options", [{}, {"exact": False}, {"permute": 3}, {"probe": "first_hit"}, {"frag_seeds": 3}, {"uniqueness": "seed"}, {"key": "pack2", "alphabet": "dna"}])
@pytest.mark.parametrize("kernel", ["ungapped", "sw", "sw_linear", "sw_full"])
def test_alignments_do_not_depend_on_the_path(targets, queries, options, kernel):
    got = {(r["query_id"], r["target_id"]): r["score"] for r in align(queries, targets, 3, kernel=kernel, **options).collect()}
    assert got == {k: v[1] for k, v in EXPECTED.items()}


def test_both_strands(targets, spark):
    q = spark.createDataFrame([("r", "TCGATT")], "query_id string, seq string")
    assert rows(align(q, targets, 3, strand="both").select("query_id", "target_id", "score"))[-1] == ("r-", 2, 12)


def test_save_and_load(targets, queries, spark, tmp_path):
    build_index(targets, 3).save(f"file://{tmp_path}/i")
    i = SeedIndex.load(spark, f"file://{tmp_path}/i")
    assert {(r["query_id"], r["target_id"]) for r in align(queries, i).collect()} == set(EXPECTED)


def test_saved_index_is_not_shuffled_again(targets, queries, spark, tmp_path):
    build_index(targets, 3).save(f"file://{tmp_path}/i", buckets=4)
    i = SeedIndex.load(spark, f"file://{tmp_path}/i")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        plan = locate(queries, i, strategy="shuffle", verified=False)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
    assert plan.count("Exchange") == 1 and "SortMergeJoin" in plan  # the queries' seeds only


def test_broadcast_is_checked(targets, queries):
    i = build_index(targets, 3)
    with pytest.raises(ValueError):
        locate(queries, i, strategy="broadcast", limit=1)
    with pytest.raises(ValueError):
        baseline_replicated(queries, targets, 3, limit=1)


def test_capped_index_keeps_its_flags(targets, queries):
    i = build_index(targets, 3, max_hits=1)
    for index in (i, i.stored()):
        assert rows(exact_match(queries, index).select("query_id", "target_id")) == [("q0", 2)]


def test_serial_dealing(queries, spark, tmp_path):
    partition_reads_serial(queries, 3, f"file://{tmp_path}/c")
    got = spark.read.parquet(f"file://{tmp_path}/c")
    assert rows(got.select("query_id")) == rows(queries.select("query_id")) and got.select("chunk").distinct().count() == 3


def test_own_kernel(targets, queries):
    got = align(queries, targets, 3, exact=False, kernel=lambda p: p.select("query_id", "target_id", "n_seed_hits", F.length("t_seq").alias("score")))
    assert {(r["query_id"], r["target_id"]): r["score"] for r in got.collect()} == {k: len(TARGETS[k[1]]) for k in EXPECTED}


def test_reduced_index(targets, queries):
    i = build_index(targets, 3, uniqueness="seed", queries=queries)
    assert {(r["query_id"], r["target_id"]): r["score"] for r in align(queries, i).collect()} == {k: v[1] for k, v in EXPECTED.items()}
    with pytest.raises(ValueError):
        build_index(targets, 3, queries=queries)


def test_nulls_and_short(spark):
    t = spark.createDataFrame([(1, None), (2, ""), (3, "AB"), (4, "ABCD")], "target_id long, seq string")
    q = spark.createDataFrame([("a", None), ("b", ""), ("c", "ABC")], "query_id string, seq string")
    assert rows(align(q, t, 3).select("query_id", "target_id")) == [("c", 4)]
    assert align(q.limit(0), t, 3).count() == 0 and align(q, t.limit(0), 3).count() == 0


def plain(q, t, allowed=None, s=S):
    """(score, q_start, q_end, t_start, t_end) by the scalar recurrence over the cells whose diagonal is ``allowed``."""
    low = (-(10**9), (0, 0))
    h, e, d = ({} for _ in range(3))
    best = (0, 0, 0, 0, 0)
    for i in range(1, len(q) + 1):
        for j in range(1, len(t) + 1):
            if allowed is not None and j - i not in allowed:
                continue
            less = lambda x, n: (x[0] - n, x[1])
            e[i, j] = max(less(e.get((i, j - 1), low), s.gap_extend), less(h.get((i, j - 1), low), s.gap_open))
            d[i, j] = max(less(d.get((i - 1, j), low), s.gap_extend), less(h.get((i - 1, j), low), s.gap_open))
            before = max(h.get((i - 1, j - 1), low), (0, (j - 1, i - 1)))
            h[i, j] = max((before[0] + (s.match if q[i - 1] == t[j - 1] else s.mismatch), before[1]), e[i, j], d[i, j])
            score, (ts, qs) = h[i, j]
            if score > best[0] or (score == best[0] > 0 and (j, i) < (best[4], best[2])):
                best = (score, qs, i, ts, j)
    return best


def level(q, t, d, s=S):
    """The same on one diagonal."""
    return plain(q, t, {d}, Scoring(s.match, s.mismatch, 10**6, 10**6))


def in_reach(q, t, diags, s=S):
    best = min((level(q, t, d, s) for d in diags), key=lambda f: (-f[0], f[4], f[2]))
    g = s.gaps_above(len(q), best[0])
    wide = plain(q, t, {x for d in diags for x in range(d - g, d + g + 1)}, s)
    return wide if wide[0] > best[0] else best


def told(f):
    return f.score, f.q_start, f.q_end, f.t_start, f.t_end


def check_cigar(f, q, t, s=S):
    n, i, j, total = "", f.q_start, f.t_start, 0
    for c in f.cigar:
        if c.isdigit():
            n += c
            continue
        k, n = int(n), ""
        if c in "=X":
            assert all((q[i + x] == t[j + x]) == (c == "=") for x in range(k))
        i, j = i + k * (c in "=XI"), j + k * (c in "=XD")
        total += {"=": s.match * k, "X": s.mismatch * k}.get(c, -s.gap_open - (k - 1) * s.gap_extend)
    assert (i, j, total) == (f.q_end, f.t_end, f.score)


def pairs_of_words(rng, n, q_most, t_most):
    word = lambda n: "".join(rng.choice("ACGT") for _ in range(rng.randint(1, n)))
    return [(word(q_most), word(t_most)) for _ in range(n)]


@pytest.mark.parametrize("s", [S, S.linear(), Scoring(1, -3, 2, 0), Scoring(3, -1, 5, 2)])
def test_whole_matrix(s):
    pairs = pairs_of_words(random.Random(1), 150, 14, 20)
    found = align_whole([q for q, _ in pairs], [t for _, t in pairs], s, cigar=True)
    for f, (q, t) in zip(found, pairs):
        assert told(f) == plain(q, t, None, s) if q not in t else (f.score, f.t_start) == (s.match * len(q), t.find(q))
        check_cigar(f, q, t, s)
    assert [f.score for f in align_whole(["ACGTTGAC", "GGC", "", "A"], ["TTACGTGACA", "ATGGCA", "A", ""], S)] == [11, 6, 0, 0]


@pytest.mark.parametrize("s", [S, S.linear(), Scoring(3, -1, 5, 2)])
def test_bands(s):
    rng = random.Random(2)
    given, want = [], []
    for q, t in pairs_of_words(rng, 200, 16, 24):
        diags = sorted(rng.sample(range(1 - len(q), len(t)), min(rng.randint(1, 3), len(q) + len(t) - 1)))
        diags = [d for d in diags if level(q, t, d, s)[0] > 0]
        if diags:
            given.append((q, len(t), diags, lambda lo, hi, t=t: t[lo:hi]))
            want.append(in_reach(q, t, diags, s))
    for cigar in (False, True):
        found, true = align_pairs(given, s, cigar)
        assert [told(f) for f in found] == want and true == [g[2] for g in given]
    for f, (q, n, _, text) in zip(found, given):
        check_cigar(f, q, text(0, n), s)


def test_reach_misses_nothing_that_touches_a_seed():
    """The band holds every alignment through a seeded diagonal that beats the best stretch without gaps."""
    for q, t in pairs_of_words(random.Random(3), 120, 12, 16):
        for d in range(1 - len(q), len(t)):
            if level(q, t, d)[0] >= 6:
                g = S.gaps_above(len(q), level(q, t, d)[0])
                whole, band = plain(q, t), plain(q, t, set(range(d - g, d + g + 1)))
                through = whole[3] - whole[1] == d or whole[4] - whole[2] == d
                assert not through or band[0] == whole[0]


def test_scoring():
    with pytest.raises(ValueError):
        Scoring(match=0)
    assert S.gaps_above(101, 202) == 0 and S.gaps_above(101, 158) == 41 and S.linear().gaps_above(101, 158) == 14
    with pytest.raises(ValueError):
        align_whole(["AC" * 40000], ["GT" * 40000000], Scoring(1 << 20, -1))


def test_matrix_kernel():
    graded = Scoring(matrix={("A", "B"): 1})
    assert align_whole(["AAA"], ["BBB"], graded)[0].score == 3 and align_whole(["AAA"], ["BBB"], S)[0].score == 0


def test_alphabet(spark):
    df = spark.createDataFrame([("GGC",), ("CTG",), ("AAT",)], "s string")
    assert [tuple(r) for r in df.select(A.djb2(F.col("s"), 3), A.pack_code(F.col("s"), 3)[0]).collect()] == [(193456726, 41), (193452803, 30), (193450011, 3)]
    long = spark.createDataFrame([("ACGT" * 13 + "AC",), ("",), ("T",)], "s string")
    assert all(a == b for a, b in long.select("s", A.unpack_sequence(A.pack_sequence(F.col("s")), F.length("s"))).collect())
    assert long.where("length(s) > 51").select(A.unpack_code(A.pack_code(F.substring("s", 1, 51), 51), 51)).first()[0] == ("ACGT" * 13)[:51]


def test_brute_force(targets, queries):
    got = set(rows(brute_force(queries, targets)))
    assert ("q0", 2) in got and ("q6", 0) in got and ("q3", 0) not in got


def test_alignments_have_gaps_by_default(spark):
    rng = random.Random(7)
    t = "".join(rng.choice("ACGT") for _ in range(300))
    far = t[200:240] + "G" * 9  # shares no seed of 51
    q = {"del": t[50:129] + t[130:151], "ins": t[50:79] + "#" + t[79:151], "two": t[10:62] + "#" + t[200:245] + "#" + t[246:290]}
    queries = spark.createDataFrame([*q.items(), ("far", far)], "query_id string, seq string")
    targets = spark.createDataFrame([(1, t)], "target_id long, seq string")
    want = {i: plain(x, t)[0] for i, x in q.items()}
    assert want["del"] == 197 and want["two"] > 104  # 'two': the best region lies beside no seed
    for options in ({"kernel": "sw_full"}, {"kernel": "sw_full", "exact": False}):
        assert {r["query_id"]: r["score"] for r in align(queries, targets, 51, **options).collect()} == want
    near = {i: in_reach(x, t, sorted({b - a for a in range(len(x) - 50) for b in range(250) if x[a : a + 51] == t[b : b + 51]})) for i, x in q.items()}
    assert near["del"][0] == want["del"] and near["ins"][0] == want["ins"]
    for found in (align(queries, targets, 51), align(queries, targets, 51, exact=False), baseline_replicated(queries, targets, 51)):
        assert {r["query_id"]: (r["score"], r["q_start"], r["q_end"], r["t_start"], r["t_end"]) for r in found.collect()} == near
    assert {r["query_id"]: r["cigar"] for r in align(queries, targets, 51).collect()}["del"] in {f"{k}=1D{100 - k}=" for k in range(60, 80)}
    assert {r["query_id"]: r["score"] for r in align(queries, targets, 51, kernel="ungapped").collect()}["del"] == 158
