"""Piece codec, packing, media columns, and the pipeline."""

import collections
import hashlib
import os
import random
import tarfile
import zlib

import numpy as np
import pytest

from sparkseed.llm import media_store, mixture_packing, piece_codec
from sparkseed.llm.common import shared_dir

P = pytest.importorskip("sparkseed._tokenizer_assets")
SMALL = "/root/testdata/sf0.001"


def random_texts(n, seed):
    rng = random.Random(seed)
    parts = [*"aabththeeinrsouQZ.,;12 \n\té日😀ß", "   ", "  ", "the ", "tion"]
    return ["".join(rng.choice(parts) for _ in range(rng.randint(0, 60))) for _ in range(n)]


def test_piece_transitions_need_no_merging():
    """Pairs of pieces are judged from the pieces' own merges, kept once a piece: merging each pair took more CPU seconds than the budget has."""
    import random

    v, r = piece_codec.Vocabulary(mixture_packing.tokenizers_path("piece_bpe_32k.model")), random.Random(4)
    ids = sorted(v.id.values())
    short = [i for i in ids if len(v.piece[i]) < 3]
    pairs = [(r.choice(x), r.choice(y)) for x in (ids, short) for y in (ids, short) for _ in range(2000)]
    want = [v.merge(v.piece[a] + v.piece[b]) == [a, b] for a, b in pairs]
    v.merge = None
    assert [v.allowed(a, b) for a, b in pairs] == want and 0 < sum(want) < len(want)


def test_pieces_are_those_of_the_library():
    import sentencepiece

    path = P.path("piece_bpe_32k.model")
    lib, own = sentencepiece.SentencePieceProcessor(model_file=path), piece_codec.Vocabulary(path)
    texts = random_texts(2000, 3) + [" " * k + "a" for k in range(40)] + ["a" + " " * k for k in range(40)] + ["", " ", "\n", "\n\n a", "x" * 5000, "the" * 900]
    coded = own.encode(texts)
    assert [np.frombuffer(c, "<u4").tolist() for c in coded] == lib.encode(texts)
    assert [own.decode(c) for c in coded] == texts

def test_recurring_words_stay_in_a_full_cache(monkeypatch):
    """The words of a block were all encoded anew after the cache had filled up."""
    monkeypatch.setattr(piece_codec, "CACHE_WORDS", 300)
    v, learned = piece_codec.Vocabulary(mixture_packing.tokenizers_path("piece_bpe_32k.model")), []
    learn = v.learn
    v.learn = lambda words: (learned.append(list(words)), learn(words))
    own, texts = " ".join(f"word{i}" for i in range(200)), []
    for n in range(4):
        texts.append(f"{own} " + " ".join(f"n{n}x{i}" for i in range(150)))
        assert v.decode(v.encode(texts[-1:])[0]) == texts[-1]
    assert [len(x) for x in learned] == [350, 150, 150, 150] and len(v.words) <= 350


def test_bytes_of_pieces_decode_with_their_neighbours():
    v = piece_codec.Vocabulary(mixture_packing.tokenizers_path("piece_bpe_32k.model"))
    for raw in (b"a\nb", "é\n漢😀".encode(), b"\xe6\xbc\n", b"\n\xf0\x9f\x98\x80 x"):
        assert v.decode(v.pack([v.id["▁"], *(v.byte[b] for b in raw)])) == raw.decode("utf-8", "replace")


def test_codec_columns(spark):
    path = P.path("piece_bpe_32k.model")
    df = spark.createDataFrame([(1, None, "a"), (2, "", "b"), (3, "hello  world\n", "c")], "doc_id long, text string, words string")
    out = {r["doc_id"]: r for r in piece_codec.decode(piece_codec.encode(df, path), path).collect()}
    assert out[3]["decoded"] == "hello  world\n" and out[1]["ids"] == b"" and out[2]["decoded"] == ""


def library_ids(texts):
    """Ids as the library gives them for the file as it is."""
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    return [tok.encode(t or "", add_special_tokens=False).ids for t in texts]


def test_ids_are_those_of_the_library():
    fast = mixture_packing.encoder(P.path("byte_bpe_50k.json"))
    texts = [*random_texts(500, 5), "<|endoftext|> it's they've", "a <|endoftext|> b<|endoftext|>", "\r\n\x0b", "x" * 3000, ""]
    assert [fast(t) for t in texts] == library_ids(texts) and 50256 in fast(texts[-5])
    assert mixture_packing._fast(P.path("word_bpe_49k.json")) is None


def verify_pieces(rows, texts, window=2048):
    ids = {k: np.array([*x, 1], np.uint32) for k, x in zip(texts, library_ids(texts.values()))}
    by_doc, by_sequence = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        by_doc[r["doc_id"]].append(r)
        by_sequence[r["sequence_id"]].append(r)
    assert by_doc.keys() == ids.keys()
    for k, pieces in by_doc.items():
        at = 0
        for p in sorted(pieces, key=lambda p: p["start"]):
            assert p["start"] == at and p["length"] > 0 and p["doc_tokens"] == len(ids[k]) and p["ids_crc32"] == zlib.crc32(ids[k][at : at + p["length"]].tobytes())
            at += p["length"]
        assert at == len(ids[k])
    short = 0
    for pieces in by_sequence.values():
        at = 0
        for p in sorted(pieces, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= window
        short += at < window
    return by_sequence, short


def test_packing(spark):
    rng = random.Random(1)
    texts = {k: " ".join(rng.choice(["alpha", "beta", "tion", "été", "<|endoftext|>"]) for _ in range(rng.choice([0, 1, 50, 400, 3000]))) for k in range(120)}
    texts[500], texts[501] = None, ""
    source = {k: rng.choice(["x", "x", "x", "y", "z", None, ""]) for k in texts}
    df = spark.createDataFrame([(k, v, source[k], 1, "p") for k, v in texts.items()], "doc_id long, text string, source string, start int, part string").repartition(3)
    path = P.path("byte_bpe_50k.json")
    for options in ({}, {"broadcast_rows": 0}, {"shares": {"x": 0.5, None: 0.5}}, {"quantum": 7}):
        by_sequence, short = verify_pieces(mixture_packing.pack(df, path, **options).collect(), texts)
        assert short <= 1
    assert mixture_packing.pack(df.limit(0), path).count() == 0
    whole = {r["sequence_id"]: np.frombuffer(r["ids"], "<u4") for r in mixture_packing.sequences(mixture_packing.pack(df, path, ids=True)).collect()}
    assert sorted(map(len, whole.values()))[1:] == [2048] * (len(whole) - 1)
    assert collections.Counter(np.concatenate(list(whole.values())).tolist()) == collections.Counter(i for x in library_ids(texts.values()) for i in [*x, 1])


def test_packing_of_repeated_rows_and_null_ids(spark):
    df = spark.createDataFrame([(1, "one two", "s"), (1, "one two", "s"), (None, "three", "s"), (1 << 60, None, None)], "doc_id long, text string, source string")
    rows = mixture_packing.pack(df, P.path("byte_bpe_50k.json")).collect()
    assert sorted(((r["doc_id"], r["length"]) for r in rows), key=str) == [(1, 3), (1, 3), (1 << 60, 1), (None, 2)]
    assert len({r["offset"] for r in rows}) == 4


@pytest.mark.parametrize("parts", [1, 4, 16])
def test_windows_follow_the_shares(spark, parts):
    """Sources that lie in different partitions, in order: every window still has the target shares, to within a quantum or two."""
    want = {"a": 0.5, "b": 0.3, "c": 0.2}
    rows = [(i, "word " * 2000, s) for i, s in enumerate("a" * 50 + "b" * 30 + "c" * 20)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartitionByRange(parts, "doc_id")
    got = collections.defaultdict(collections.Counter)
    for r in mixture_packing.pack(df, P.path("byte_bpe_50k.json")).collect():
        got[r["sequence_id"]][rows[r["doc_id"]][2]] += r["length"]
    full = [w for w in got.values() if sum(w.values()) == 2048]
    assert len(full) == len(got) - 1 > 90
    assert all(abs(w[s] - 2048 * share) <= 2 * mixture_packing.QUANTUM for w in full for s, share in want.items())
    skewed = mixture_packing.pack(df, P.path("byte_bpe_50k.json"), shares={"c": 3, "a": 1}).collect()  # b has no target, c runs dry first
    early = collections.Counter()
    for r in skewed:
        early[rows[r["doc_id"]][2]] += r["length"] * (r["sequence_id"] < 20)
    assert early["b"] == 0 and abs(early["c"] / sum(early.values()) - 0.75) < 0.02


def test_media(spark, tmp_path):
    texts = {1: "abc", 2: None, 3: "", 4: "é" * 500, 5: "abc", 6: "x" * 192, 7: "y" * 193}
    folder = f"file://{tmp_path}/shards"
    df = spark.createDataFrame([(k, v, "d") for k, v in texts.items()], "doc_id long, text string, digest string").repartition(2)
    index = media_store.store(df, folder).cache()
    refs = media_store.canonical(index)
    heads = {r["digest"]: r for r in media_store.headers(refs, folder).collect()}
    found = {r["digest"]: r for r in media_store.features(media_store.headers(refs, folder), folder).collect()}
    for r in index.collect():
        payload, n = media_store.payload_of(texts[r["doc_id"]])
        f = found[r["digest"]]
        assert r["n_bytes"] == n and f["payload_sha256"] == hashlib.sha256(payload).hexdigest() and f["tail_crc32"] == zlib.crc32(payload[-16:])
        assert (heads[r["digest"]]["width"], heads[r["digest"]]["height"]) == (192, len(payload) // 192)
        media = media_store.ShardReader(folder).read(r["shard"], r["offset"], r["length"])
        assert media_store.decode(media) == payload and hashlib.sha256(media).hexdigest() == r["media_sha256"]
    assert len(found) == 5
    names = [m.name for f in sorted(os.listdir(tmp_path / "shards")) for m in tarfile.open(tmp_path / "shards" / f)]
    assert all(n[3:67] in found for n in names)


@pytest.mark.skipif(not os.path.isdir(SMALL), reason="needs the given tables")
def test_pipeline(spark):
    import corpus_pipeline as cp
    from tests.llm.test_dedup import brute_classes, brute_lines
    from tests.llm.test_text import base

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    seen = {}
    for k, (name, stage) in enumerate(cp.STAGES):
        before = {r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()}
        out = stage(spark, docs, SMALL)
        path = f"{shared_dir(spark)}/test-pipeline/{name}"
        out.write.mode("overwrite").parquet(path)
        docs_out = spark.read.parquet(path)
        if name != "packing":
            assert docs_out.columns == docs.columns
            seen[name] = (before, {r["doc_id"]: r["text"] for r in docs_out.select("doc_id", "text").collect()})
            docs = docs_out
        else:
            verify_pieces(docs_out.collect(), before)
    before, after = seen["quality_rules"]
    assert all(not base(before[k])[5] for k in after) and all(base(v)[5] for k, v in before.items() if k not in after)
    before, after = seen["line_dedup"]
    assert after == {k: v[2] for k, v in brute_lines(before).items()}
    before, after = seen["near_dedup"]
    assert set(after) == set(brute_classes(before).values())
    before, after = seen["pii"]
    assert set(before) == set(after) and any("[email]" in v for v in after.values())
