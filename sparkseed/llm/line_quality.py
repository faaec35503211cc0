"""Quality rules (native): word and line statistics of a document, and cross-document line frequency.

A line is normalised (lower case, digit runs to ``0``, white space runs to one space, trimmed) and
hashed. Within a host (column ``source``) the distinct documents (``doc_id``) that hold a line are
counted, copies of a text each. A line in more than ``max_docs`` documents, or in more than ``share`` of
the host's documents and more than ``min_docs``, is template text: it is removed everywhere but in the
earliest document of the host that holds it and its exact copies, so a group of copies never vanishes as
a whole. A document whose
remaining words fall below ``keep_share`` of its words is depleted and rejected.

Defined results: a null or empty text has zero counts and fails the base rule; a null host is a host of
its own; repeated rows get equal verdicts; extra columns pass through untouched whatever their names, but that
one called like a result (the statistics, removed_words, lost, kept) is replaced by it; a very long text costs linear time, and
one sort of its windows if one repeats; an empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE_CLASS, WORD, Shield, fingerprint

#: Words of a repeated window.
WINDOW = 8
STATS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]


@dataclass(frozen=True)
class LineLimits:
    min_docs: int = 20
    share: float = 0.05
    max_docs: int = 200
    keep_share: float = 0.5


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def normal_line(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), "[0-9]+", "0"), SPACE_CLASS + "+", " "))


def _pairs(hashes: Column, n: Column, gap: int) -> Column:
    """Hash of element i with element i + gap, for an array of n elements (n > gap)."""
    return F.zip_with(F.slice(hashes, F.lit(1), n - gap), F.slice(hashes, F.lit(1 + gap), n - gap), lambda a, b: F.xxhash64(a, b))


def base_stats(df: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed to the rows of ``df``.

    Window hashes double from one word to two, four and eight, so each window costs three hashes. The
    sort that finds which windows repeat runs only for texts in which one does.
    """
    names = df.columns
    t = F.coalesce(F.col(text), F.lit(""))
    df = df.withColumn("_hash", F.transform(F.regexp_extract_all(t, F.lit(WORD), F.lit(0)), lambda w: F.xxhash64(w)))
    df = df.withColumn("n_words", F.size("_hash").cast("long"))
    n = F.size("_hash")
    df = df.withColumn("_two", F.when(n >= WINDOW, _pairs(F.col("_hash"), n, 1)))
    df = df.withColumn("_four", F.when(n >= WINDOW, _pairs(F.col("_two"), n - 1, 2)))
    df = df.withColumn("_win", F.when(n >= WINDOW, _pairs(F.col("_four"), n - 3, 4)))
    repeats = F.size(F.array_distinct("_win")) < F.size("_win")
    df = df.withColumn("_sorted", F.when(repeats, F.sort_array(F.transform("_win", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    m = F.size("_sorted")
    hs, at = F.col("_sorted.h"), F.col("_sorted.i")
    df = df.withColumn("_next", F.when(F.col("_sorted").isNotNull(), F.zip_with(F.slice(hs, F.lit(1), m - 1), F.slice(hs, F.lit(2), m - 1), lambda a, b: a == b)))
    twice = F.zip_with(F.concat(F.array(F.lit(False)), F.col("_next")), F.concat(F.col("_next"), F.array(F.lit(False))), lambda a, b: a | b)
    df = df.withColumn("_at", F.when(F.col("_next").isNotNull(), F.sort_array(F.array_compact(F.zip_with(at, twice, lambda i, f: F.when(f, i))))))
    k = F.size("_at")
    steps = F.zip_with(F.slice("_at", F.lit(1), k - 1), F.slice("_at", F.lit(2), k - 1), lambda a, b: F.least(F.lit(WINDOW), b - a))
    df = df.withColumn("n_repeat_words", F.coalesce(F.when(F.col("_at").isNotNull(), F.aggregate(steps, F.lit(WINDOW).cast("long"), lambda s, x: s + x)), F.lit(0).cast("long")))
    df = df.withColumn("word_chars", F.length(F.regexp_replace(t, SPACE_CLASS + "+", "")).cast("long"))
    df = df.withColumn("n_symbols", F.regexp_count(t, F.lit("[#*$%&|<>]")).cast("long"))
    df = df.withColumn("_full", F.filter(F.split(t, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")))
    df = df.withColumn("n_dup_lines", (F.size("_full") - F.size(F.array_distinct("_full"))).cast("long"))
    df = df.withColumn("base_failed", (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words")))
    # A one-row generator: a later filter on a statistic is not copied, expression by expression, below it.
    return df.select(*names, F.inline(F.array(F.struct(*STATS))))


def _held(docs: DataFrame) -> DataFrame:
    """One row per distinct (host, text): its first id, its number of documents and its lines as (hash, words)."""
    words = lambda x: F.regexp_count(x, F.lit(WORD))
    keys = fingerprint(F.col("text"))
    one = docs.select(
        F.col("source").alias("host"), keys[0].alias("t1"), keys[1].alias("t2"), "doc_id",
        F.filter(F.transform(_lines(F.col("text")), lambda x: F.struct(F.xxhash64(normal_line(x)).alias("lh"), words(x).alias("lw"))), lambda s: s.lw > 0).alias("lines"),
    )
    return one.groupBy("host", "t1", "t2").agg(F.min("doc_id").alias("first_doc"), (F.size(F.collect_set("doc_id")) + F.max(F.col("doc_id").isNull().cast("int"))).cast("long").alias("copies"), F.first("lines").alias("lines"))


def frequent_lines(docs: DataFrame, limits: LineLimits = LineLimits(), held: DataFrame | None = None) -> DataFrame:
    """(host, lh, n_docs, holder): the template lines of each host."""
    held = held if held is not None else _held(docs)
    per_doc = held.select("host", "first_doc", "copies", F.explode(F.array_distinct(F.transform("lines", lambda s: s.lh))).alias("lh"))
    counts = per_doc.groupBy("host", "lh").agg(F.sum("copies").alias("n_docs"), F.min("first_doc").alias("holder"))
    hosts = held.groupBy(F.col("host").alias("h")).agg(F.sum("copies").alias("host_docs"))
    many = counts.where(F.col("n_docs") > limits.min_docs)
    return many.join(hosts, many.host.eqNullSafe(hosts.h)).where((F.col("n_docs") > limits.max_docs) | (F.col("n_docs") > limits.share * F.col("host_docs"))).select("host", "lh", "n_docs", "holder")


def _removed(docs: DataFrame, limits: LineLimits) -> DataFrame:
    """(r_host, r_t1, r_t2, removed, hashes): what each distinct text of a host loses."""
    held = _held(docs)
    often = frequent_lines(docs, limits, held).select(F.col("host").alias("o_host"), F.col("lh").alias("o_lh"), "holder")
    rows = held.select("host", "t1", "t2", "first_doc", F.explode("lines").alias("l")).select("host", "t1", "t2", "first_doc", F.col("l.lh").alias("lh"), F.col("l.lw").alias("lw"))
    hit = rows.join(often, rows.host.eqNullSafe(often.o_host) & (rows.lh == often.o_lh)).where(~F.col("first_doc").eqNullSafe(F.col("holder")))
    return hit.groupBy(F.col("host").alias("r_host"), F.col("t1").alias("r_t1"), F.col("t2").alias("r_t2")).agg(F.sum("lw").alias("removed"), F.collect_set("lh").alias("lost"))


def judge(docs: DataFrame, limits: LineLimits = LineLimits(), stats: bool = True) -> DataFrame:
    """``docs`` with the base statistics, ``removed_words``, ``lost`` (hashes of removed lines) and ``kept``."""
    held = Shield(docs)
    ident, text, host = (F.col(held.of(c)) for c in ("doc_id", "text", "source"))
    removed = _removed(held.df.select(ident.alias("doc_id"), text.alias("text"), host.alias("source")), limits)
    keys = fingerprint(text)
    left = base_stats(held.df.withColumns({"_t1": keys[0], "_t2": keys[1]}), held.of("text"))
    out = left.join(removed, host.eqNullSafe(F.col("r_host")) & (F.col("_t1") == F.col("r_t1")) & (F.col("_t2") == F.col("r_t2")), "left")
    rest = F.col("n_words") - F.coalesce(F.col("removed"), F.lit(0))
    kept = F.when(F.col("base_failed"), False).otherwise(rest >= limits.keep_share * F.col("n_words"))
    found = {s: F.col(s) for s in STATS} if stats else {}
    return held.back(out, found | {"removed_words": F.coalesce(F.col("removed"), F.lit(0)).cast("long"), "lost": F.col("lost"), "kept": kept})


def clean(docs: DataFrame, limits: LineLimits = LineLimits()) -> DataFrame:
    """The documents that pass, without their template lines; columns as in ``docs``, n_chars renewed."""
    held = Shield(docs)
    pass_on = held.df.withColumnsRenamed({held.of(c): c for c in ("doc_id", "text", "source")})
    good = judge(pass_on, limits, stats=False).where("kept")
    gone = F.col("lost").isNotNull()
    text = F.when(gone, F.array_join(F.filter(_lines(F.col("text")), lambda x: ~F.array_contains(F.col("lost"), F.xxhash64(normal_line(x)))), "\n")).otherwise(F.col("text"))
    new = {"doc_id": F.col("doc_id"), "text": text, "source": F.col("source")}
    if held.has("n_chars"):
        new["n_chars"] = F.when(gone, F.length(text).cast("long")).otherwise(F.col(held.of("n_chars")))
    return held.back(good, new)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    docs = documents(spark, sf_dir).select("doc_id", "text", "source")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "removed_words", "kept")


#: DuckDB twin: counts windows, lines and documents by their text, without hashes.
SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, source, coalesce(text, '') AS t FROM documents),
w AS (SELECT rid, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d),
win AS (SELECT rid, i, list_slice(ws, i, i + 7) AS g FROM (SELECT rid, ws, unnest(range(1, len(ws) - 6)) AS i FROM w WHERE len(ws) >= 8)),
twice AS (SELECT rid, g FROM win GROUP BY rid, g HAVING count(*) > 1),
cov AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest(range(i, i + 8)) AS p FROM win JOIN twice USING (rid, g)) GROUP BY rid),
raw AS (SELECT rid, unnest(string_split(t, chr(10))) AS line FROM d),
full_lines AS (SELECT rid, line FROM raw WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
dup AS (SELECT rid, count(*) - count(DISTINCT line) AS n FROM full_lines GROUP BY rid),
norm AS (SELECT rid, trim(regexp_replace(regexp_replace(lower(line), '[0-9]+', '0', 'g'), '[\x20\x09-\x0D]+', ' ', 'g'), ' ') AS nl,
  len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS lw FROM full_lines),
text_of AS (SELECT source, t, min(doc_id) AS first_doc, min(rid) AS rid FROM d GROUP BY source, t),
per_host AS (SELECT source, count(*) AS host_docs FROM text_of GROUP BY source),
freq AS (SELECT x.source, n.nl, count(DISTINCT x.rid) AS n_docs, min(x.first_doc) AS holder FROM text_of x JOIN norm n USING (rid) GROUP BY x.source, n.nl),
often AS (SELECT f.* FROM freq f JOIN per_host h ON f.source IS NOT DISTINCT FROM h.source WHERE n_docs > 20 AND n_docs > 0.05 * host_docs),
lost AS (SELECT x.source, x.t, sum(n.lw) AS removed FROM text_of x JOIN norm n USING (rid) JOIN often o ON o.source IS NOT DISTINCT FROM x.source AND o.nl = n.nl
  WHERE x.first_doc IS DISTINCT FROM o.holder GROUP BY x.source, x.t),
s AS (SELECT d.doc_id, CAST(len(w.ws) AS BIGINT) AS n_words, CAST(length(regexp_replace(d.t, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
  CAST(len(regexp_extract_all(d.t, '[#*$%&|<>]')) AS BIGINT) AS n_symbols, CAST(coalesce(dup.n, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words,
  CAST(coalesce(l.removed, 0) AS BIGINT) AS removed_words
  FROM d JOIN w USING (rid) LEFT JOIN cov USING (rid) LEFT JOIN dup USING (rid) LEFT JOIN lost l ON l.source IS NOT DISTINCT FROM d.source AND l.t = d.t)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
  n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed, removed_words,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND n_words - removed_words >= 0.5 * n_words AS kept
FROM s
"""
