"""Language of a document as a mixture inferred by expectation-maximisation.

Training counts hashed byte trigrams (lower case, everything but letters as one blank) per language over
a bounded sample of labelled rows and keeps smoothed log probabilities, one row per language. A document
is a bag of trigrams drawn from a mixture of languages: EM finds the proportions. Nested language sets
(the strongest one, two, ... up to all, or ``max_set``) are fitted and the one with the best penalised likelihood
is kept. The result is that set with its proportions; the prediction is its strongest language.

``sample_rows`` bounds the training rows (documented parameter): beyond it, rows are thinned by a hash of
their text. Defined results: null text or text without a letter is ``und`` with score 0; rows without a
language don't train; without any training row every text is ``und``; ties go to the language that sorts
first; repeated rows get equal results; extra columns pass through, but one called like a result (lang_pred, score, mixture)
is replaced; an empty table gives an empty result; a very long text is one bag of fixed size.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Shield, bounded_batches, give_back

#: Trigram hash buckets.
BUCKETS = 4096
#: Training rows at most, in expectation.
SAMPLE_ROWS = 20_000
_NON_LETTER = re.compile(r"[^a-zª-\U0010ffff]+")


def _counts(text: str) -> np.ndarray | None:
    """Trigram counts of the whole text; None if it has no letter."""
    low = text.lower()
    if not any(map(str.isalpha, low)):
        return None
    b = np.frombuffer(f" {_NON_LETTER.sub(' ', low).strip()} ".encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    h = (b[:-2] * np.uint32(0x9E3779B1)) ^ (b[1:-1] * np.uint32(0x85EBCA6B)) ^ (b[2:] * np.uint32(0xC2B2AE35))
    return np.bincount((h ^ (h >> np.uint32(15))) % BUCKETS, minlength=BUCKETS)


@dataclass(frozen=True)
class MixtureModel:
    langs: tuple[str, ...]
    prob: np.ndarray  # languages x buckets

    def fit(self, counts: np.ndarray, support: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
        """Proportions and mean log likelihood of each document (row of counts), languages limited to ``support``."""
        pi = support / support.sum(1, keepdims=True)
        share = counts / counts.sum(1, keepdims=True)
        for _ in range(rounds):
            ratio = share / np.maximum(pi @ self.prob, 1e-12)
            pi = pi * (ratio @ self.prob.T)
            pi /= np.maximum(pi.sum(1, keepdims=True), 1e-30)
        return pi, (share * np.log(np.maximum(pi @ self.prob, 1e-12))).sum(1)

    def predict(self, counts: np.ndarray, rounds: int = 8, max_set: int | None = None, overlap: float = 3.0) -> tuple[np.ndarray, np.ndarray]:
        """(language number, proportions of all languages, 0 outside the chosen set). Trigrams overlap, so they count as 1 / overlap observations."""
        counts = counts.astype(np.float32)
        k, n = len(self.langs), np.maximum(counts.sum(1) / overlap, 1.0)
        full, _ = self.fit(counts, np.ones((len(counts), k), np.float32), rounds)
        rank = np.argsort(np.argsort(-full, axis=1, kind="stable"), axis=1, kind="stable")
        best = np.full(len(counts), -np.inf)
        chosen = np.zeros(len(counts), np.int64)
        share = np.zeros((len(counts), k))
        for size in range(1, min(max_set or k, k) + 1):
            pi, like = self.fit(counts, (rank < size).astype(np.float32), rounds if size > 1 else 1)
            value = like * n - 0.5 * (size - 1) * np.log(n) - (size - 1) * np.log(k)
            better = value > best
            best = np.where(better, value, best)
            top = pi.argmax(1)
            chosen = np.where(better, top, chosen)
            share = np.where(better[:, None], pi, share)
        return chosen, np.clip(share, 0.0, 1.0)


def held_out(doc_id: Column) -> Column:
    return F.pmod(F.crc32(doc_id.cast("string")), F.lit(5)) == 0


def train(rows: DataFrame, text: str = "text", lang: str = "lang", sample_rows: int = SAMPLE_ROWS) -> MixtureModel:
    """``rows`` are the labelled rows that may be learnt from."""
    rows = rows.select(F.col(text).alias("t"), F.col(lang).alias("l")).where(F.col("t").isNotNull() & F.col("l").isNotNull())
    place = F.pmod(F.xxhash64("t"), F.lit(1 << 20))
    sizes = rows.groupBy("l").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")).collect()
    if sum(r["n"] for r in sizes) > sample_rows:
        # An equal part for each language: rare ones are kept whole, and none is lost as a group of copies.
        part = max(sample_rows // len(sizes), 1)
        below = {r["l"]: max(int((1 << 20) * part / r["n"]), r["first"]) + 1 for r in sizes if r["n"] > part}
        pairs = [F.lit(x) for pair in below.items() for x in pair]
        rows = rows.where(place < F.coalesce(F.create_map(*pairs)[F.col("l")], F.lit(1 << 20)))

    def partial(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for t, g in zip(b["t"], b["l"]):
                if (c := _counts(t)) is not None:
                    sums[g] = sums[g] + c if g in sums else c
        for g, c in sums.items():
            at = np.flatnonzero(c)
            yield pd.DataFrame({"l": g, "b": at.astype(np.int64), "n": c[at].astype(np.int64)})

    # At most BUCKETS rows per language reach the driver.
    got = rows.mapInPandas(partial, "l string, b long, n long").groupBy("l", "b").agg(F.sum("n").alias("n")).toPandas()
    langs = tuple(sorted(got["l"].unique()))
    table = np.full((len(langs), BUCKETS), 0.5)
    if len(langs):
        np.add.at(table, (got["l"].map({g: i for i, g in enumerate(langs)}).to_numpy(), got["b"].to_numpy()), got["n"].to_numpy())
    return MixtureModel(langs, (table / table.sum(1, keepdims=True)).astype(np.float32))


def identify(docs: DataFrame, model: MixtureModel, text: str = "text", block: int = 512, max_set: int | None = None) -> DataFrame:
    """``docs`` with lang_pred, score, and mixture: the chosen languages with their proportions, the strongest first."""

    @F.pandas_udf("lang_pred string, score double, mixture array<struct<lang: string, share: double>>")
    def guess(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            pred, score, mixed = np.full(len(batch), "und", object), np.zeros(len(batch)), [[] for _ in range(len(batch))]
            values = batch.to_numpy()
            for lo in range(0, len(values) if model.langs else 0, block):
                got = [(lo + i, c) for i, t in enumerate(values[lo : lo + block]) if t is not None and (c := _counts(t)) is not None]
                if got:
                    at = np.array([i for i, _ in got])
                    which, p = model.predict(np.stack([c for _, c in got]), max_set=max_set)
                    pred[at], score[at] = np.array(model.langs, object)[which], p[np.arange(len(p)), which]
                    for i, row in zip(at.tolist(), p.tolist()):
                        mixed[i] = [{"lang": model.langs[g], "share": row[g]} for g in sorted(range(len(row)), key=lambda g: -row[g]) if row[g] > 0]  # noqa: B023
            yield pd.DataFrame({"lang_pred": pred, "score": score, "mixture": mixed})
        give_back()

    held = Shield(bounded_batches(docs))
    out = held.df.withColumn("_guess", guess(F.col(held.of(text))))
    return held.back(out, {c: F.col(f"_guess.{c}") for c in ("lang_pred", "score", "mixture")})


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    docs = documents(spark, sf_dir)
    model = train(docs.where(~held_out(F.col("doc_id"))))
    found = identify(docs.select("doc_id", "text"), model)
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", F.col("score").cast("double").alias("score"), F.array_join(F.transform("mixture", lambda x: F.concat(x["lang"], F.lit("="), F.format_number(x["share"], 3))), ",").alias("mixture"))
