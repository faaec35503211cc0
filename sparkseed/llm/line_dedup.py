"""Line dedup (native): drop every line that an earlier line equals within one edit.

Lines are compared trimmed, with white space runs as one space; blank lines are no lines here. Lines are
duplicates if they are equal, or if one substitution, insertion or deletion of a character turns one into the other, whatever
their length. Of duplicates the earliest stays, by (doc_id, line number); a line is
dropped if any earlier line is within the bound, whether or not that one stays.

All variants with one character less are emitted as hashed keys, and equal variants meet. A line of ``WHOLE``
characters or less emits those of itself. The neighbourhood of a longer one has as many variants as characters, so it is taken in two steps:
the line is cut at sixteenths; with one edit, all but a hole of it is unchanged, so lines that agree outside
a hole (first half or second half, then one of eighths) share a hashed key. Only among lines that do, the
hole's variants are emitted. Equal variants of the same place form a
clique of substitutions; a variant that equals another line's hole is an insertion. So groups need minima
only, never pairs, and the earliest partner is verified by edit distance. Which way a line takes has no effect on the result.

Defined results: a null text is returned as it is; blank lines stay; a null doc_id comes first; rows with
equal doc_id and text share their verdict; an empty table gives an empty result; extra columns pass through, whatever their names, but that an
input column called like a result (n_lines, n_dropped) is replaced; very long texts cost linear time.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE_CLASS, Shield, stored

#: Characters of a line whose variants are taken whole: a line that a sixteenth can't cut, or one edit from such a line.
WHOLE = 16


def normal(line: Column) -> Column:
    return F.trim(F.regexp_replace(line, SPACE_CLASS + "+", " "))


def _lines(text: Column) -> Column:
    return F.transform(F.split(F.coalesce(text, F.lit("")), "\n"), normal)


def _hole(line: Column, unit: Column, j: Column, of: int) -> tuple[Column, Column, Column]:
    """(prefix, hole, suffix) for hole ``j`` of ``of``, where prefix and suffix are whole sixteenths of ``unit`` characters."""
    step = 16 // of
    head, tail = (j * step * unit).cast("int"), ((16 - (j + 1) * step) * unit).cast("int")
    n = F.length(line)
    return F.substring(line, F.lit(1), head), F.substring(line, head + 1, n - head - tail), F.substring(line, n - tail + 1, tail)


def _hole_key(line: Column, unit: Column, j: Column, of: int) -> Column:
    head, _, tail = _hole(line, unit, j, of)
    return F.xxhash64(F.lit(of), j, unit, head, tail)


def _units(line: Column) -> Column:
    """Sixteenths of the line's length, none of a shorter one; a line that may be one longer than a partner of a smaller unit also takes that."""
    u = F.floor(F.length(line) / 16).cast("int")
    return F.when(u == 0, F.array().cast("array<int>")).when((F.length(line) % 16 == 0) & (u > 1), F.array(u, u - 1)).otherwise(F.array(u))


def _half_keys(line: Column) -> Column:
    return F.flatten(F.transform(_units(line), lambda u: F.array(*[_hole_key(line, u, F.lit(j), 2) for j in range(2)])))


def _earliest(docs: DataFrame) -> DataFrame:
    """(l1, l2, f, k, s): every distinct line with its first place, its half keys, and itself if it is taken whole."""
    rows = docs.select("doc", "t", F.posexplode(_lines(F.col("txt"))).alias("pos", "line")).where("line <> ''")
    keys = F.when(F.length("line") >= WHOLE, _half_keys(F.col("line")))
    whole = F.when(F.length("line") <= WHOLE, F.col("line"))
    rows = rows.select(F.xxhash64(F.lit(5), "line").alias("l1"), F.xxhash64(F.lit(31), "line").alias("l2"), F.struct("doc", "pos", "t").alias("f"), keys.alias("k"), whole.alias("s"))
    return rows.groupBy("l1", "l2").agg(F.min("f").alias("f"), F.first("k").alias("k"), F.first("s").alias("s"))


def _near(docs: DataFrame, lines: DataFrame) -> DataFrame:
    """(n1, n2, best): for a line with a partner within one edit, the earliest such partner's place."""
    keyed = lines.where(F.col("k").isNotNull()).select("l1", F.explode("k").alias("key"))
    shared = keyed.groupBy(F.col("key").alias("hot")).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("hot")
    chosen = keyed.join(shared, F.col("key") == F.col("hot"), "left_semi").select(F.col("l1").alias("c1")).distinct()
    placed = lines.join(chosen, F.col("l1") == F.col("c1"), "left_semi")
    wanted = placed.groupBy(F.col("f.doc").alias("w_doc"), F.col("f.t").alias("w_t")).agg(F.collect_list(F.struct("f.pos", "l1", "l2")).alias("wanted"))
    texts = docs.join(wanted, docs.doc.eqNullSafe(wanted.w_doc) & (docs.t == wanted.w_t))
    texts = texts.withColumn("parts", F.split("txt", "\n")).select("doc", "t", "parts", F.explode("wanted").alias("w"))
    texts = texts.select(F.col("w.l1").alias("l1"), F.col("w.l2").alias("l2"), F.struct("doc", F.col("w.pos").alias("pos"), "t").alias("f"), normal(F.element_at("parts", F.col("w.pos") + 1)).alias("line"))
    holes = texts.select("l1", "l2", "f", "line", F.explode(_units(F.col("line"))).alias("u")).select("l1", "l2", "f", "line", "u", F.explode(F.array(*[F.lit(j) for j in range(8)])).alias("j"))
    holes = holes.select("l1", "l2", "f", _hole_key(F.col("line"), F.col("u"), F.col("j"), 8).alias("hk"), _hole(F.col("line"), F.col("u"), F.col("j"), 8)[1].alias("hole"))
    crowded = holes.groupBy(F.col("hk").alias("ck")).agg(F.min("l1").alias("lo"), F.max("l1").alias("hi")).where("lo <> hi").select("ck")
    holes = holes.join(crowded, F.col("hk") == F.col("ck"), "left_semi")
    short = lines.where(F.col("s").isNotNull()).select("l1", "l2", "f", F.lit(0).cast("long").alias("hk"), F.col("s").alias("hole"))
    holes = holes.select("l1", "l2", "f", "hk", "hole").unionByName(short)
    # A group of equal variants is bounded: its lines are distinct and differ in one place by one character. So windows do.
    rows = holes.select("l1", "l2", "f", "hole", "hk", F.explode(F.sequence(F.lit(-1), F.length("hole") - 1)).alias("i"))
    shorter = F.concat(F.substring(F.col("hole"), F.lit(1), F.col("i")), F.substring(F.col("hole"), F.col("i") + 2, F.length("hole")))
    rows = rows.select("l1", "l2", "f", "hole", "i", F.xxhash64("hk", F.when(F.col("i") < 0, F.col("hole")).otherwise(shorter)).alias("v"))
    seen = F.struct("f", "hole")
    same, place = Window.partitionBy("v"), Window.partitionBy("v", "i")
    swap = F.min(F.when(F.col("i") >= 0, seen)).over(place)
    other = F.when(F.col("i") < 0, F.min(F.when(F.col("i") >= 0, seen)).over(same)).otherwise(F.min(F.when(F.col("i") < 0, seen)).over(same))
    met = rows.select("l1", "l2", "f", "hole", swap.alias("p1"), other.alias("p2")).select("l1", "l2", "f", "hole", F.explode(F.array("p1", "p2")).alias("p"))
    met = met.where((F.col("p.f") < F.col("f")) & (F.levenshtein(F.col("hole"), F.col("p.hole"), 1) >= 0))
    return met.groupBy(F.col("l1").alias("n1"), F.col("l2").alias("n2")).agg(F.min("p.f").alias("best"))


def kept_lines(docs: DataFrame) -> DataFrame:
    """(k_doc, k_t, kept): line numbers (from 0) that stay in each text, but for blank lines. ``docs``: doc, txt, t."""
    lines = stored(_earliest(docs), "lines")
    near = _near(docs, lines)
    stay = lines.select("l1", "l2", "f").join(near, (F.col("l1") == F.col("n1")) & (F.col("l2") == F.col("n2")), "left_anti")
    return stay.groupBy(F.col("f.doc").alias("k_doc"), F.col("f.t").alias("k_t")).agg(F.collect_list("f.pos").alias("kept"))


def dedup(docs: DataFrame, counts: bool = False) -> DataFrame:
    """``docs`` without dropped lines, n_chars renewed where a text changed; with ``counts`` also n_lines and n_dropped (blank lines not counted)."""
    held = Shield(docs)
    ident, text = F.col(held.of("doc_id")), F.col(held.of("text"))
    slim = held.df.select(ident.alias("doc"), text.alias("txt"), F.xxhash64(text).alias("t"))  # names unlike those of the table: the exchange below is then the same plan
    full = held.df.withColumn("_t", F.xxhash64(text))
    out = full.join(kept_lines(slim), ident.eqNullSafe(F.col("k_doc")) & (F.col("_t") == F.col("k_t")), "left")
    out = out.withColumn("_parts", F.split(text, "\n"))
    out = out.withColumn("_blank", F.array_compact(F.transform("_parts", lambda x, i: F.when(F.length(normal(x)) == 0, i))))
    out = out.withColumn("_stay", F.coalesce("kept", F.array().cast("array<int>")))
    dropped = F.size("_parts") - F.size("_blank") - F.size("_stay")
    left = F.when(dropped > 0, F.array_join(F.transform(F.sort_array(F.concat("_stay", "_blank")), lambda i: F.element_at("_parts", i + 1)), "\n")).otherwise(text)
    new = {"text": left}
    if held.has("n_chars"):
        new["n_chars"] = F.when(dropped > 0, F.length(left).cast("long")).otherwise(F.col(held.of("n_chars")))
    if counts:
        new |= {"n_lines": F.coalesce(F.size("_parts") - F.size("_blank"), F.lit(0)).cast("long"), "n_dropped": F.coalesce(dropped, F.lit(0)).cast("long")}
    return held.back(out, new)


def query(spark, sf_dir: str) -> DataFrame:
    from .common import documents

    out = dedup(documents(spark, sf_dir).select("doc_id", "text"), counts=True)
    return out.select("doc_id", "n_lines", "n_dropped", F.length("text").cast("long").alias("kept_chars"), F.md5(F.coalesce("text", F.lit(""))).alias("kept_md5"))


#: DuckDB twin: one-character-less variants of whole lines, without halves, holes or 64-bit keys.
SQL = r"""
WITH raw AS (SELECT doc_id, text, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS p FROM documents),
l AS (SELECT doc_id, p, line, trim(regexp_replace(line, '[\x20\x09-\x0D]+', ' ', 'g'), ' ') AS n FROM raw),
first_of AS (SELECT n, min((doc_id, p)) AS f FROM l WHERE n <> '' GROUP BY n),
cut AS (SELECT n, f, i, md5(substr(n, 1, i - 1) || substr(n, i + 1)) AS v FROM (SELECT n, f, unnest(range(1, length(n) + 1)) AS i FROM first_of)),
swap AS (SELECT i, v, min(f) AS f FROM cut GROUP BY i, v HAVING count(*) > 1),
beaten AS (
  SELECT c.n FROM cut c JOIN swap s ON c.i = s.i AND c.v = s.v WHERE s.f < c.f
  UNION SELECT c.n FROM cut c JOIN first_of w ON c.v = md5(w.n) WHERE w.f < c.f
  UNION SELECT w.n FROM cut c JOIN first_of w ON c.v = md5(w.n) WHERE c.f < w.f),
k AS (SELECT l.doc_id, l.p, l.line, l.n, l.n = '' OR ((l.doc_id, l.p) = o.f AND b.n IS NULL) AS stays FROM l LEFT JOIN first_of o ON o.n = l.n LEFT JOIN beaten b ON b.n = l.n),
g AS (SELECT doc_id, count(*) FILTER (n <> '') AS n_lines, count(*) FILTER (NOT stays) AS n_dropped, string_agg(line, chr(10) ORDER BY p) FILTER (stays) AS kept FROM k GROUP BY doc_id)
SELECT d.doc_id, coalesce(n_lines, 0) AS n_lines, coalesce(n_dropped, 0) AS n_dropped,
  CASE WHEN d.text IS NULL THEN NULL ELSE CAST(length(coalesce(kept, '')) AS BIGINT) END AS kept_chars, md5(coalesce(kept, '')) AS kept_md5
FROM documents d LEFT JOIN g ON g.doc_id = d.doc_id
"""
