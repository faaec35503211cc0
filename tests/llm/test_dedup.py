"""Line dedup, near-duplicates and repeated bytes against brute force, with nulls, ties, empties and odd columns."""

import collections
import hashlib
import itertools
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparkseed.llm import dart_minhash, induced_sort, line_dedup, suffix_dedup
from sparkseed.llm.components import components


def normal(line):
    return re.sub(r"[ \t-\r]+", " ", line).strip(" ")


def brute_lines(docs):
    """doc -> (lines, dropped, kept text): a line goes if an earlier one is equal or one edit away."""
    first = {}
    for k in sorted(docs):
        for p, line in enumerate((docs[k] or "").split("\n")):
            if normal(line):
                first.setdefault(normal(line), (k, p))

    def near(a, b):
        if abs(len(a) - len(b)) > 1:
            return False
        i = next((i for i, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
        return a[i + 1 :] == b[i + 1 :] or a[i:] == b[i + 1 :] or a[i + 1 :] == b[i:]

    beaten = {max(a, b, key=first.get) for a, b in itertools.combinations(first, 2) if near(a, b)}
    out = {}
    for k, text in docs.items():
        lines = (text or "").split("\n")
        keep = [x for p, x in enumerate(lines) if not normal(x) or (first[normal(x)] == (k, p) and normal(x) not in beaten)]
        out[k] = (sum(map(bool, map(normal, lines))), len(lines) - len(keep), None if text is None else "\n".join(keep))
    return out


def test_line_dedup_fuzz(spark):
    rng = random.Random(5)
    base = ["".join(rng.choice("abcdé ") for _ in range(rng.choice([1, 2, 3, 8, 14, 15, 16, 17, 18, 19, 20, 21, 31, 32, 33, 47, 48, 49, 64, 160]))) for _ in range(20)]

    def mutated(s):
        i, c = rng.randrange(len(s) + 1), rng.choice("abcé")
        return rng.choice([s, s[:i] + c + s[i:], s[:i] + s[i + 1 :], s[:i] + c + s[i + 1 :]])

    docs = {k: "\n".join(mutated(mutated(rng.choice(base))) if rng.random() < 0.8 else rng.choice(["", " ", "x", "short line"]) for _ in range(rng.randint(0, 5))) for k in range(160)}
    docs[999] = None
    df = spark.createDataFrame([(k, v, len(v or ""), "a") for k, v in docs.items()], "doc_id long, text string, n_chars long, line string")
    got = {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["text"]) for r in line_dedup.dedup(df, counts=True).collect()}
    expected = brute_lines(docs)
    expected[999] = (0, 0, None)
    assert got == expected and sum(x[1] for x in got.values()) > 50
    assert line_dedup.dedup(df).columns == df.columns
    assert line_dedup.dedup(df.limit(0)).count() == 0


def test_line_dedup_repeated_rows_and_null_ids(spark):
    df = spark.createDataFrame([(1, "same\nother"), (1, "same\nother"), (None, "same"), (2, "same\nthird")], "doc_id long, text string")
    got = sorted(map(tuple, line_dedup.dedup(df).collect()), key=str)
    assert got == sorted([(1, "other"), (1, "other"), (None, "same"), (2, "third")], key=str)


def bag(text):
    w = (text or "").lower().split()
    return collections.Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else None


def brute_classes(docs):
    root = {k: k for k in docs}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    bags = {k: bag(v) for k, v in docs.items()}
    for a, b in itertools.combinations(docs, 2):
        x, y = bags[a], bags[b]
        if (docs[a] or "") == (docs[b] or "") or (x and y and 5 * sum((x & y).values()) >= 4 * sum((x | y).values())):
            root[max(top(a), top(b))] = min(top(a), top(b))
    return {k: top(k) for k in docs}


def test_near_duplicates(spark):
    rng = random.Random(2)
    words = ["".join(rng.choice("abcdefgh") for _ in range(4)) for _ in range(400)]
    docs = {}
    for g in range(12):
        origin = [rng.choice(words) for _ in range(rng.choice([3, 5, 12, 80, 200]))]
        for _ in range(6):
            copy = list(origin)
            for _ in range(rng.choice([0, 0, 1, 2, 4, 8])):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            docs[len(docs)] = " ".join(copy).title() if rng.random() < 0.3 else " ".join(copy)
    for odd in (None, "", " ", "\n", "word", "Word", "word " * 300):
        docs[len(docs)] = odd
    df = spark.createDataFrame([(k, v, "n") for k, v in docs.items()], "doc_id long, text string, node string")
    got = {r["doc_id"]: r["class_id"] for r in dart_minhash.classes(df).collect()}
    assert got == brute_classes(docs)
    kept = sorted(r["doc_id"] for r in dart_minhash.keep_first(df).collect())
    assert kept == sorted(set(got.values())) and dart_minhash.keep_first(df).columns == df.columns
    assert dart_minhash.classes(df.limit(0)).count() == 0


def test_signature_estimates_weighted_similarity():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 1 << 62, 800).astype(np.uint64)
    b = np.concatenate((a[:700], rng.integers(0, 1 << 62, 100).astype(np.uint64)))
    doc = np.repeat([0, 1], 800)
    sig = dart_minhash.signatures(doc, np.concatenate((a, b)), 2, k=2048)
    assert abs((sig[0] == sig[1]).mean() - 700 / 900) < 0.04


def test_blocks_of_a_cluster(spark, monkeypatch):
    """Cut into many blocks, a cluster gives the same classes."""
    rng = random.Random(4)
    origin = [f"w{rng.randrange(500)}" for _ in range(100)]
    docs = {}
    for k in range(40):
        copy = list(origin)
        for _ in range(rng.choice([1, 2, 3, 5])):
            copy[rng.randrange(100)] = f"x{rng.randrange(10**6)}"
        docs[k] = " ".join(copy)
    df = spark.createDataFrame(list(docs.items()), "doc_id long, text string")
    monkeypatch.setattr(dart_minhash, "BLOCK", 500)
    assert {r["doc_id"]: r["class_id"] for r in dart_minhash.classes(df).collect()} == brute_classes(docs)


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(400, 440)] + [(5, 5)]
    root = {}

    def top(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            root[max(top(a), top(b))] = min(top(a), top(b))
    got = {r["node"]: r["label"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: top(x) for e in edges if e[0] != e[1] for x in e}


def brute_repeats(docs, n=400):
    raw = {k: (v or "").encode() for k, v in docs.items()}
    count = collections.Counter(b[i : i + n] for b in raw.values() for i in range(len(b) - n + 1))
    out = {}
    for k, b in raw.items():
        gone = bytearray(len(b))
        for i in range(len(b) - n + 1):
            if count[b[i : i + n]] > 1:
                gone[i : i + n] = b"\1" * n
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out[k] = (len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest())
    return out


def test_repeated_bytes(spark):
    rng = random.Random(6)
    passage = ["".join(rng.choice("abcdefg é") for _ in range(n)) for n in (250, 260, 380, 401, 600, 1500)]
    docs = {1: "ab" * 300, 2: "x" * 399, 3: "x" * 400, 4: "x" * 401, 5: None, 6: "", 7: "é" * 210 + "q" * 100, 8: "zz" + "é" * 210, 9: "0123456789" * 42, 10: "same text" * 60, 11: "same text" * 60}
    for k in range(20, 60):
        docs[k] = "".join("".join(rng.choice("hijklmn\n") for _ in range(rng.randint(0, 700))) + (rng.choice(passage) if rng.random() < 0.5 else "") for _ in range(3))
    df = spark.createDataFrame([(k, v, k) for k, v in docs.items()], "doc_id long, text string, node long")
    q = lambda **o: {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.dedup(df, **o).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256)).collect()}
    assert q() == brute_repeats(docs)
    passages = {r["doc_id"]: (r["n_passage_bytes"], r["n_passages"]) for r in suffix_dedup.dedup(df).collect()}
    assert passages == {k: v[1:3] for k, v in brute_repeats(docs, suffix_dedup.PASSAGE).items()}
    assert q(shard_bytes=2000, memory=4096) == brute_repeats(docs)  # many shards, queues on disk
    everything = suffix_dedup.dedup(df, hot_bytes=600)  # most grams are hot
    assert {r["doc_id"]: tuple(r)[1:] for r in everything.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256)).collect()} == brute_repeats(docs)
    assert {r["doc_id"]: (r["n_passage_bytes"], r["n_passages"]) for r in everything.collect()} == passages
    assert suffix_dedup.dedup(df.limit(0)).count() == 0


@pytest.mark.parametrize("memory", [64, 1 << 24])
def test_suffix_array(memory):
    rng = np.random.default_rng(1)
    for _ in range(150):
        t = rng.integers(0, rng.integers(1, 5) + 1, rng.integers(1, 200)).astype(np.uint8)
        b = t.tobytes()
        assert induced_sort.suffix_array(t, 1000, memory).tolist() == sorted(range(len(b)), key=lambda i: b[i:])
