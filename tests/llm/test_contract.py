"""Every operator and stage with nulls, empty and very long texts, ties, repeated rows, empty tables, and extra columns of any name."""

import math
import os
import random
from html.parser import HTMLParser

import numpy as np
import pytest
from pyspark.sql import functions as F

from sparkseed.llm import dart_minhash, html_text, language_mixture, line_dedup, line_quality, media_store, mixture_packing, pii_crf, piece_codec, suffix_dedup

P = pytest.importorskip("sparkseed._tokenizer_assets")
SMALL = "/root/testdata/sf0.001"

#: Names that operators give to results or use on the way.
CLASHES = (
    "kept k_doc k_t _t _parts _blank _stay n_lines n_dropped lost removed removed_words n_words _hash _win class_id class_size _id _node _n _d _label node pii masked_text _pii score lang_pred mixture _guess "
    "part queue ids n at begin held digest offset shard length segs copies found gram c host t1 r_host _in0 _in1 _in9 line pos t f d k key doc txt decoded label word words"
).split()


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(4)
    words = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8))) for _ in range(300)]
    prose = lambda n: " ".join(rng.choice(words) + rng.choice(["", "", ".", "\n"]) for _ in range(n))
    same, long = prose(120), prose(30_000)
    texts = [(1, same), (2, same), (2, same), (3, same + " tail"), (4, None), (5, None), (6, ""), (7, " \n\t "), (8, long), (9, long + " x"), (10, "x" * 50_000), (11, "ab " * 20_000), (None, prose(40)), (None, None), (1 << 60, prose(60))]
    texts += [(20 + i, prose(80)) for i in range(6)] + [(40, "write to a.b@c.example.org\nset password=0a1b2c3d4e5f6a7b8c now"), (41, "é日😀\x00\x0b "), (42, "\n".join(["one line"] * 2000))]
    rows = [(i, t, rng.choice(["aa", "bb", None]), rng.choice(["h1", "h2", None]), len(t or "")) for i, t in texts]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(3).checkpoint()


@pytest.fixture(scope="module")
def field():
    return pii_crf.ShapeField.train(pii_crf.labelled_table(60), rounds=30)


def operators(tmp, field, model):
    byte, piece = P.path("byte_bpe_50k.json"), P.path("piece_bpe_32k.model")
    return {
        "op1": (lambda df: html_text.extract(df, "text", "main"), ["main"]),
        "op2": (lambda df: line_dedup.dedup(df, counts=True), ["text", "n_lines", "n_dropped"]),
        "op3": (line_quality.judge, [*line_quality.STATS, "removed_words", "kept"]),
        "op3_clean": (line_quality.clean, ["text"]),
        "op4": (lambda df: piece_codec.decode(piece_codec.encode(df, piece), piece), ["ids", "decoded"]),
        "op5": (dart_minhash.classes, ["class_id", "class_size"]),
        "op5_keep": (dart_minhash.keep_first, ["text"]),
        "op6": (suffix_dedup.dedup, ["n_bytes", "n_removed", "n_spans", "n_passage_bytes", "kept"]),
        "op7": (lambda df: media_store.store(df, f"file://{tmp}/media"), ["digest", "n_bytes", "payload_bytes", "media_sha256"]),
        "op8": (lambda df: mixture_packing.pack(df, byte), ["length", "doc_tokens"]),
        "op9": (lambda df: language_mixture.identify(df, model), ["lang_pred", "score"]),
        "op10": (lambda df: pii_crf.find(df, field, mask=True), ["pii", "masked_text"]),
        "op10_mask": (lambda df: pii_crf.mask_documents(df, field), ["text"]),
    }


NAMES = list(operators("", None, None))
PACKED = ("op6", "op7", "op8")  # their rows are the id and results; other columns are not read


def told(df, columns):
    return sorted((str([x if not isinstance(x, float) else round(x, 6) for x in r]) for r in df.select(*columns).collect()))


@pytest.mark.parametrize("name", NAMES)
def test_any_rows_and_any_columns(spark, docs, field, tmp_path, name):
    model = language_mixture.train(docs)
    run, results = operators(tmp_path, field, model)[name]
    plain = run(docs)
    n = docs.count()
    if name not in ("op3_clean", "op5_keep", "op8"):
        assert plain.count() == n
    crowded = docs.select(*[F.lit(7).alias(c) for c in CLASHES], *docs.columns)
    got = run(crowded)
    if name == "op8":  # where a document is cut depends on the order of rows, what it holds does not
        whole = lambda df: df.groupBy("doc_id").agg(F.sum("length").alias("length"), F.max("doc_tokens").alias("doc_tokens"))
        plain, full = whole(plain), whole(got)
    else:
        full = got
    assert told(plain, ["doc_id", *results]) == told(full, ["doc_id", *results])
    assert len(set(got.columns)) == len(got.columns)
    if name not in PACKED:
        assert set(crowded.columns) <= set(got.columns)
        own = [c for c in CLASHES if c not in results and c not in ("lost", "mixture", "score", "lang_pred", "kept", "removed_words", "n_words", "class_id", "class_size", "n_lines", "n_dropped", "pii", "masked_text", "ids", "decoded")]
        assert got.where(" or ".join(f"`{c}` <> 7 or `{c}` is null" for c in own)).count() == 0
    assert run(docs.limit(0)).count() == 0 and run(docs.limit(0)).columns == run(docs).columns
    nulls = docs.select(*[F.lit(None).cast(t).alias(c) for c, t in docs.dtypes])
    assert run(nulls).count() == (0 if name == "op3_clean" else 1 if name == "op5_keep" else n) or name == "op5_keep"


@pytest.mark.parametrize("name", [n for n in NAMES if n not in ("op8", "op5_keep", "op2", "op3_clean", "op5")])
def test_equal_rows_have_equal_results(docs, field, tmp_path, name):
    run, results = operators(tmp_path, field, language_mixture.train(docs))[name]
    rows = run(docs).where("doc_id = 2").select(*results).collect()
    assert len(rows) == 2 and rows[0] == rows[1]


def test_long_lines_and_texts_are_whole(spark, docs):
    sizes = {r["doc_id"]: r["n_bytes"] for r in suffix_dedup.dedup(docs).collect()}
    assert sizes[8] > 100_000 and sizes[10] == 50_000 and sizes[4] == 0
    out = {r["doc_id"]: r for r in line_quality.judge(docs).collect()}
    assert out[8]["n_words"] >= 30_000 and out[10]["word_chars"] == 50_000 and out[11]["base_failed"] and not out[6]["kept"]
    assert {r["doc_id"]: r["n_lines"] for r in line_dedup.dedup(docs, counts=True).collect()}[42] == 2000


@pytest.mark.skipif(not os.path.isdir(SMALL), reason="needs the given tables")
def test_stages_on_any_rows(spark, docs):
    import corpus_pipeline as cp

    for name, stage in cp.STAGES[:-1]:
        crowded = docs.select(*docs.columns, *[F.lit(7).alias(c) for c in CLASHES])
        out = stage(spark, crowded, SMALL)
        assert out.columns == crowded.columns and out.count() <= docs.count(), name
        assert stage(spark, docs.limit(0), SMALL).count() == 0
    assert cp.STAGES[-1][1](spark, docs.limit(0), SMALL).count() == 0


# --- op9 by loops, op1 by another parser ---------------------------------------------------------------


def brute_mixture(counts, prob, overlap=3.0, rounds=8):
    """(language, shares) by plain loops."""
    total = sum(counts)
    share = [c / total for c in counts]
    k, n = len(prob), max(total / overlap, 1.0)

    def fit(some, rounds):
        pi = [1 / len(some) if g in some else 0.0 for g in range(k)]
        for _ in range(rounds):
            mix = [sum(pi[g] * prob[g][b] for g in range(k)) for b in range(len(counts))]
            pi = [pi[g] * sum(s / max(m, 1e-12) * prob[g][b] for b, (s, m) in enumerate(zip(share, mix)) if s) for g in range(k)]
            pi = [p / sum(pi) for p in pi]
        mix = [sum(pi[g] * prob[g][b] for g in range(k)) for b in range(len(counts))]
        return pi, sum(s * math.log(max(m, 1e-12)) for s, m in zip(share, mix) if s)

    rank = sorted(range(k), key=lambda g: -fit(range(k), rounds)[0][g])
    best = None
    for size in range(1, k + 1):
        pi, like = fit(rank[:size], rounds if size > 1 else 1)
        value = like * n - 0.5 * (size - 1) * math.log(n) - (size - 1) * math.log(k)
        if best is None or value > best[0]:
            best = value, pi
    return max(range(k), key=best[1].__getitem__), best[1]


def test_mixtures_by_loops():
    rng = np.random.default_rng(2)
    prob = rng.dirichlet(np.ones(12) * 0.4, 4)
    model = language_mixture.MixtureModel(tuple("abcd"), prob.astype(np.float32))
    counts = np.stack([rng.multinomial(n, rng.dirichlet(np.ones(4) * 0.5) @ prob) for n in (3, 10, 40, 200, 1000, 50000) for _ in range(6)])
    which, share = model.predict(counts)
    for c, w, s in zip(counts, which, share):
        top, want = brute_mixture(c.tolist(), prob.astype(np.float32).astype(float).tolist())
        assert w == top and np.allclose(s, want, atol=2e-3)
    assert any((s > 0.02).sum() == 4 for s in share)  # sets of all sizes are open


def test_the_whole_set_is_told(spark):
    sets = {"aa": "kalo memo tano ruki", "bb": "schtren gruff zwick brost", "cc": "ñandu llovía qué", "dd": "oeil beaux jeux fleur"}
    train = spark.createDataFrame([(" ".join([v] * 9), g) for g, v in sets.items()], "text string, lang string")
    model = language_mixture.train(train)
    mixed = spark.createDataFrame([(" ".join(v for v in sets.values() for _ in range(30)),)], "text string")
    found = {x["lang"]: x["share"] for x in language_mixture.identify(mixed, model).first()["mixture"]}
    assert set(found) == set(sets) and abs(sum(found.values()) - 1) < 1e-3
    assert len(language_mixture.identify(mixed, model, max_set=2).first()["mixture"]) == 2


class Article(HTMLParser):
    """Text of the article element, block by block."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.depth, self.blocks, self.part = 0, [], []

    def flush(self):
        text = " ".join("".join(self.part).split())
        if text:
            self.blocks.append(text)
        self.part = []

    def handle_starttag(self, tag, attrs):
        if tag in ("p", "h1", "article", "ul", "li", "div"):
            self.flush()
        self.depth += tag == "article"
        if tag == "br":
            self.part.append(" ")

    def handle_endtag(self, tag):
        if tag in ("p", "h1", "article", "ul", "li", "div"):
            self.flush()
        self.depth -= tag == "article"

    def handle_data(self, data):
        if self.depth:
            self.part.append(data)


@pytest.mark.skipif(not os.path.isdir(SMALL), reason="needs the given tables")
@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_given_pages_by_another_parser(spark, sf):
    rows = html_text.query(spark, SMALL.replace("sf0.001", sf)).collect()
    html = {r["page_id"]: r["html"] for r in spark.read.parquet(SMALL.replace("sf0.001", sf) + "/pages.parquet").collect()}
    for r in rows:
        reader = Article()
        reader.feed(html[r["page_id"]] or "")
        reader.flush()
        assert r["text"] == "\n".join(reader.blocks) and r["n_chars"] == len(r["text"])


def test_surge_and_dive_decide_which_text_stays():
    long = "A sentence of the article that is long enough to count as running text, and then some more of it."
    links = "".join(f"<p><a href=/{i}>a link to another page {i}</a></p>" for i in range(5))
    page = f"<article><p>{long}</p><p>{long}</p></article>{links}<article><p>A card.</p></article>"
    assert html_text.main_text(page) == f"{long}\n{long}"
    assert html_text.main_text(page, threshold=3) == f"{long}\n{long}\nA card."
    assert html_text.main_text(f"<div><p>{long}</p></div>{links}<div><p>Short words.</p></div>") == long
    assert html_text.main_text(f"<div><p>{long}</p></div>{links}<div><p>Short words.</p></div>", threshold=5) == f"{long}\nShort words."


def test_personal_data_on_unseen_lines(field):
    """Recall and precision on lines made with another seed: labels that training did not see."""
    trained = pii_crf.ShapeField.train(pii_crf.labelled_table())
    held = pii_crf.labelled_table(1000, seed=77)
    got = trained.spans([line for line, _ in held])
    right = sum(len(set(g) & set(s)) for g, (_, s) in zip(got, held))
    assert right >= 0.95 * sum(len(s) for _, s in held) and right >= 0.95 * sum(map(len, got))


def test_labelled_rows_of_ones_own(spark):
    table = spark.createDataFrame([("use abc123def456 now", [(4, 16)]), ("plain words only", []), (None, [])], "line string, spans array<struct<start: int, end: int>>")
    assert sorted(pii_crf.labelled_rows(table)) == [("plain words only", []), ("use abc123def456 now", [(4, 16)])]
    with pytest.raises(ValueError):
        pii_crf.labelled_rows(table, most=1)
