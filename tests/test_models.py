"""Invariants of the counting models and formulas."""

import pytest
from pyspark.sql import functions as F

from sparkseed.functions import formulas as FO
from sparkseed.operators.seeds import extract_seeds
from sparkseed.plans import balance as B
from sparkseed.plans import cachemodel as C
from sparkseed.plans import construction as CO
from sparkseed.sources import sequences as SQ


@pytest.fixture(scope="module")
def seeds(spark):
    t = spark.range(40).select(F.col("id").alias("target_id"), F.md5(F.col("id").cast("string")).alias("seq"))
    return extract_seeds(t, 5).select("seed", "target_id").cache()


def test_messages(seeds):
    n = 40 * 28
    fine = CO.construction_cost(seeds, 5, 4, mode="fine").first()
    assert fine["n_entries"] == n and fine["n_messages"] == n - fine["n_local"]
    assert CO.construction_cost(seeds, 5, 4, 1).first()["n_messages"] == fine["n_messages"]
    bulk = CO.construction_cost(seeds, 5, 4, 50).first()
    assert bulk["n_messages"] < fine["n_messages"] / 10 and bulk["buffer_entries"] == 150
    with pytest.raises(ValueError):
        CO.construction_cost(seeds, 5, 4, 0)


def test_stacks_have_no_gap(seeds):
    for dst, g in CO.stack_offsets(seeds, 5, 4, 50).toPandas().sort_values(["dst", "position"]).groupby("dst"):
        assert (g["position"].to_numpy() == g["size"].cumsum().shift(fill_value=0).to_numpy()).all()


def test_caches(spark):
    q = spark.range(200).select(F.col("id").cast("string").alias("query_id"), F.md5((F.col("id") % 20).cast("string")).alias("seq"), F.col("id").alias("ord"))
    look = C.seed_lookups(extract_seeds(q, 5, "query_id", pos="q_pos"), C.chunked(q, 8, 2), 5, 8, 2).cache()
    a = C.infinite_cache(look).first()
    assert a["n_lookups"] == 200 * 28 == a["n_local"] + a["n_remote"] and a["n_misses"] < a["n_remote"]
    d = C.direct_mapped_cache(look, 64).first()
    assert d["n_remote"] == a["n_remote"] and d["n_hits"] <= a["n_remote"] - a["n_misses"]


def test_observed_reuse_follows_prediction(spark):
    rows = spark.range(40000).select((F.col("id") % 4000).alias("key"), F.floor(F.rand(3) * 8).cast("int").alias("node"), F.col("id").alias("ord"))
    r = C.observed_reuse(rows, 8).first()
    assert r["f"] == 10 and abs(r["n_reused"] / r["n_seeds"] - r["predicted"]) < 0.03


def test_formulas(spark):
    one = spark.range(1)
    assert one.select(FO.expected_seed_frequency(F.lit(100.0), F.lit(51), F.lit(100))).first()[0] == 50
    got = [round(one.select(FO.reuse_probability(F.lit(50.0), F.lit(float(p)), F.lit(24.0))).first()[0], 3) for p in (480, 1920, 7680, 15360)]
    assert got == [0.919, 0.46, 0.142, 0.074]


def test_balance(spark):
    q = spark.range(4800).select(F.col("id").cast("string").alias("query_id"), (F.col("id") >= 1200).alias("is_fast"))
    file = B.imbalance(B.chunks(q, 16, [F.col("query_id").cast("long")]), 16).first()
    mixed = B.imbalance(B.chunks(q, 16, B.permutation_key(F.col("query_id"))), 16).first()
    assert file["h"] == mixed["h"] == 1200 and mixed["distance"] <= mixed["bound"] < file["distance"] and mixed["in_range"]
    with pytest.raises(ValueError):
        B.UnitCosts(compare=10, extend=1)


def test_sequence_files(spark, tmp_path):
    reads = spark.createDataFrame([("a", "ACG#T"), ("b", "@@+")], "query_id string, seq string")
    SQ.write_fastq(reads, f"file://{tmp_path}/fq")
    SQ.convert_fastq(spark, f"file://{tmp_path}/fq", f"file://{tmp_path}/pq")
    assert sorted(map(tuple, SQ.read_sequences(spark, f"file://{tmp_path}/pq", "parquet").collect())) == [("a", "ACG#T", "IIIII"), ("b", "@@+", "III")]
    (tmp_path / "x.fa").write_text(">one first\nACG\nT\n>two\nGG\n")
    assert sorted(map(tuple, SQ.read_sequences(spark, f"file://{tmp_path}/x.fa", "fasta").collect())) == [("one", "ACGT"), ("two", "GG")]
    SQ.write_alignments(spark.createDataFrame([("a", 1, 5)], "query_id string, target_id long, score int"), f"file://{tmp_path}/al")
    assert spark.read.parquet(f"file://{tmp_path}/al").count() == 1


def test_text_records_by_ranges(spark, tmp_path):
    import random

    rng = random.Random(1)
    reads = [(f"r{i}", "".join(rng.choice("ACGT#\n\r\\@+é") for _ in range(rng.randint(1, 60)))) for i in range(300)]
    df = spark.createDataFrame(reads, "query_id string, seq string").coalesce(2)
    SQ.write_fastq(df, f"file://{tmp_path}/fq")
    for step in (50, 997, 1 << 20):
        got = SQ.read_fastq(spark, f"file://{tmp_path}/fq", step)
        assert sorted(tuple(r)[:2] for r in got.collect()) == sorted(reads) and (step > 1000 or got.rdd.getNumPartitions() > 10)
    (tmp_path / "q.fq").write_text("".join(f"@s{i}\nACGTACGT\n+\n@{chr(64 + i % 9)}III@I+\n" for i in range(100)))  # qualities that look like headers
    for step in (1, 7, 33, 64, 1000):
        assert sorted(r["query_id"] for r in SQ.read_fastq(spark, f"file://{tmp_path}/q.fq", step).collect()) == sorted(f"s{i}" for i in range(100))


def test_other_files(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"query_id": "a", "seq": "ACGT", "qual": "IIII"}\n')
    (tmp_path / "a.csv").write_text("query_id,seq,qual\na,ACGT,IIII\n")
    for kind in ("json", "csv"):
        assert [tuple(r) for r in SQ.read_sequences(spark, f"file://{tmp_path}/a.{kind}", kind).collect()] == [("a", "ACGT", "IIII")]
    rows = spark.createDataFrame([("a", 1, 5, "3="), ("b", 2, 7, "4=")], "query_id string, target_id long, score int, cigar string")
    for kind, read in (("tsv", lambda p: spark.read.option("sep", "\t").csv(p)), ("csv", lambda p: spark.read.option("header", True).csv(p)), ("json", spark.read.json)):
        SQ.write_alignments(rows, f"file://{tmp_path}/{kind}", kind)
        assert read(f"file://{tmp_path}/{kind}").count() == 2
    with pytest.raises(ValueError):
        SQ.write_alignments(rows, f"file://{tmp_path}/x", "xml")


def test_late_rows_are_counted_and_absent(spark, tmp_path):
    import os

    from sparkseed.streaming import streams as ST

    hours = lambda *hs: "".join(f'{{"ts": "2024-01-01T{h:02d}:00:00", "event_id": {h}}}\n' for h in hs)
    for i, text in enumerate([hours(1, 2, 20), hours(21), hours(23, 3), hours(23)]):  # 3 o'clock comes two batches after 20, when the watermark is beyond it
        (tmp_path / f"{i}.json").write_text(text)
        os.utime(tmp_path / f"{i}.json", (i + 1, i + 1))
    stream = spark.readStream.schema("ts timestamp, event_id long").option("maxFilesPerTrigger", 1).json(f"file://{tmp_path}").withWatermark("ts", "1 hour")
    out, late = ST.run_counted(stream.groupBy(F.window("ts", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(F.hour("window.start").alias("h"), "n"), "late")
    assert late == 1 and 3 not in {r["h"] for r in out.collect()} and {1, 2, 20} <= {r["h"] for r in out.collect()}
    seen = []
    ST.run_batches(stream, "batches", lambda df, n: seen.append(df.count()))
    assert sum(seen) == 7


def test_cache_state(spark, tmp_path):
    from sparkseed.streaming import streams as ST

    (tmp_path / "a.json").write_text("".join(f'{{"node": {i % 2}, "slot_key": {k}}}\n' for i, k in enumerate([1, 5, 1, 5, 9, 7])))
    look = spark.readStream.schema("node int, slot_key long").json(f"file://{tmp_path}")
    got = {r["node"]: (r["n"], r["hits"]) for r in ST.run_available(ST.cache_hits(look, 8), "cache").collect()}
    assert got == {0: (3, 1), 1: (3, 1)}  # 1 and 9 share a slot


def test_approximate_distinct(spark):
    t = spark.range(3000).select(F.col("id").alias("target_id"), F.sha2(F.col("id").cast("string"), 256).alias("seq"))
    s = extract_seeds(t, 12)
    exact, about = s.agg(F.count_distinct("seed"), F.approx_count_distinct("seed")).first()
    assert abs(about - exact) < 0.15 * exact


def test_arrow_functions(spark):
    from sparkseed.operators import udx as U

    df = spark.createDataFrame([("ACGTTGAC", "TTACGTGACA"), (None, "A")], "q string, t string")
    assert sorted(r[0] for r in df.select(U.sw_score("q", "t")).collect()) == [0, 11]
    spark.udtf.register("runs_of", U.CigarRows)
    assert [tuple(r) for r in spark.sql("SELECT * FROM runs_of('79=1D21=')").collect()] == [(0, 79, "="), (1, 1, "D"), (2, 21, "=")]


@pytest.mark.parametrize("n, p", [(1000, 7), (997, 48), (5, 7), (0, 3), (1, 1)])
def test_chunk_sums(spark, n, p):
    """Sums over chunks are those of ntile, wherever the edges of the chunks fall in the ranges."""
    rows = spark.range(n).select(F.concat_ws(":", F.floor(F.pow("id", F.lit(0.7))).cast("string"), "id").alias("query_id"), (F.col("id") * F.col("id") % 91).alias("load")).repartition(3)
    src, at = F.substring_index("query_id", ":", 1), F.substring_index("query_id", ":", -1).cast("long")
    key = B.permutation_key(F.col("query_id"))
    for order, bins in (([src, at], [F.substring(src, 1, 1), src]), (key, [F.substring(key[0], 1, 1)])):
        want = B.chunks(rows, p, order).groupBy("chunk").agg(F.sum("load").alias("load"))
        assert {tuple(x) for x in B.chunk_sums(rows, p, order, bins, "load").collect()} == {tuple(x) for x in want.collect()}


def test_chunk_load_orders_no_reads_in_one_task(spark):
    """Chunks follow from counts of ranges of the order: one task ordered all reads, once for each order."""
    from sparkseed.queries import measures as M
    from tests.test_scale import same_as_sql

    assert "ntile" not in M.chunk_load(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert len(same_as_sql(spark, "chunk_load")) == 2
