"""The given tables, column-pruned, and the sequence sets made from them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.alphabet import dna_view

PAGE_OFFSET = 1_000_000_000


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def spread(df: DataFrame, key: str) -> DataFrame:
    """Deals raw sequences to as many tasks as the session shuffles to: a single file is a single scan task."""
    return df.repartition(F.col(key))


def scanned_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Targets as they are read: target_id, seq. Null and empty texts have no seed and go."""
    return load(spark, sf_dir, "documents", "doc_id", "text").where("text <> ''").select(F.col("doc_id").alias("target_id"), F.col("text").alias("seq"))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Targets, dealt out."""
    return spread(scanned_documents(spark, sf_dir), "target_id")


def page_plain_text(html: Column) -> Column:
    """Page text for use as targets: scripts, styles, comments and tags out, white space as one space."""
    out = F.regexp_replace(html, "(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    out = F.regexp_replace(F.regexp_replace(out, "(?s)<!--.*?-->", " "), "<[^>]*>", " ")
    return F.trim(F.regexp_replace(out, "[ \\t\\n\\r]+", " "))


def documents_and_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages", "page_id", "html").select((F.col("page_id") + PAGE_OFFSET).alias("target_id"), page_plain_text(F.col("html")).alias("seq")).where("seq <> ''")
    return documents(spark, sf_dir).unionByName(spread(pages, "target_id"))


def dna_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return documents(spark, sf_dir).select("target_id", dna_view(F.col("seq")).alias("seq"))


def event_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per user: first letters of the event types in time order."""
    e = load(spark, sf_dir, "events", "user_id", "ts", "event_id", "event_type")
    rows = e.groupBy("user_id").agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", F.substring("event_type", 1, 1).alias("s")))).alias("a"))
    return rows.select(F.col("user_id").alias("target_id"), F.array_join("a.s", "").alias("seq"))


#: Every column but the key: (l_orderkey, l_linenumber) is not unique, so only all of them give one order.
LINE_ORDER = ["l_shipdate", "l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]


def supplier_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per supplier: return flag and line status of its lines in shipping order."""
    rows = load(spark, sf_dir, "lineitem", "l_suppkey", *LINE_ORDER).groupBy("l_suppkey").agg(F.array_sort(F.collect_list(F.struct(*LINE_ORDER))).alias("a"))
    return rows.select(F.col("l_suppkey").alias("target_id"), F.array_join(F.transform("a", lambda x: F.concat(x["l_returnflag"], x["l_linestatus"])), "").alias("seq"))


def sign_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per vector: 1 where an element is positive, else 0."""
    v = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return v.select(F.col("vec_id").alias("target_id"), F.array_join(F.transform("embedding", lambda x: F.when(x > 0, "1").otherwise("0")), "").alias("seq"))


def benchmark_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "benchmark").select(F.col("item_id").cast("string").alias("query_id"), F.col("text").alias("seq")).where("seq <> ''")


def conversation_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations", "conv_id", "turn", "text")
    return c.select(F.concat_ws("-", "conv_id", "turn").alias("query_id"), F.col("text").alias("seq")).where("seq <> ''")


# --- sampled reads -----------------------------------------------------------------------------------

READ, STRIDE = 101, 50
#: Symbol that a substitution or an insertion puts into a read.
MARK = "#"
#: Windows that are cut from one stretch of a text.
WINDOWS = 20
#: Edit of a read by the first hex digit of the md5 of its id: (digits, edit, place from 1).
EDITS = [("9a", "sub", 20), ("bc", "sub", 80), ("d", "del", 80), ("e", "ins", 30), ("f", "sub", 51)]


def _edited(raw: Column, digit: Column, length: int) -> tuple[Column, Column]:
    seq, name = raw, F.lit("clean")
    for digits, edit, at in EDITS:
        head = F.substring(raw, 1, at - 1)
        tail = F.substring(raw, at if edit == "ins" else at + 1, length)
        mid = F.lit("" if edit == "del" else MARK)
        hit = digit.isin(*digits)
        seq = F.when(hit, F.concat(head, mid, tail)).otherwise(seq)
        name = F.when(hit, f"{edit}{at}").otherwise(name)
    return seq, name


def _digit(query_id: Column) -> Column:
    return F.substring(F.md5(query_id), 1, 1)


def read_class(query_id: Column) -> Column:
    """Class of a sampled read, which its id tells."""
    return _edited(F.lit(""), _digit(query_id), READ)[1]


def sample_reads(sources: DataFrame, length: int = READ, stride: int = STRIDE, raw: bool = False) -> DataFrame:
    """Windows of ``sources`` (src, origin, seq) every ``stride`` symbols, edited by a hash of their id: query_id, origin, start, lib, class, seq; with ``raw`` the window itself too."""
    # First stretches of many windows, then the windows: finding a place in a UTF-8 string walks from its start.
    part, last = stride * WINDOWS, F.length("seq") - length
    rows = sources.where(F.length("seq") >= length).select("src", "origin", "seq", F.explode(F.sequence(F.lit(0), last, F.lit(part))).alias("_c"))
    rows = rows.select("src", "origin", "_c", F.substring("seq", F.col("_c") + 1, F.lit(part + length)).alias("_s"), F.least(F.lit(part - stride), last - F.col("_c")).alias("_last"))
    rows = rows.select("src", "origin", "_c", "_s", F.explode(F.sequence(F.lit(0), F.col("_last"), F.lit(stride))).alias("_i"))
    rows = rows.select("src", "origin", (F.col("_c") + F.col("_i")).alias("start"), F.substring("_s", F.col("_i") + 1, F.lit(length)).alias("raw"))
    rows = rows.select(F.concat_ws(":", "src", "start").alias("query_id"), "origin", "start", "raw")
    seq, name = _edited(F.col("raw"), _digit(F.col("query_id")), length)
    lib = F.pmod(F.floor(F.col("start") / stride), F.lit(5)).cast("int")
    return rows.select("query_id", "origin", "start", lib.alias("lib"), name.alias("class"), seq.alias("seq"), *["raw"] * raw)


def read_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents, which are targets, and conversations, which are not: reads of the latter have no origin. As they are read."""
    docs = load(spark, sf_dir, "documents", "doc_id", "text").select(F.col("doc_id").cast("string").alias("src"), F.col("doc_id").alias("origin"), F.col("text").alias("seq"))
    talk = load(spark, sf_dir, "conversations", "conv_id", "turn", "text").select(F.concat(F.lit("c"), F.concat_ws("-", "conv_id", "turn")).alias("src"), F.lit(None).cast("long").alias("origin"), F.col("text").alias("seq"))
    return docs.unionByName(talk)


def scanned_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_reads(read_sources(spark, sf_dir))


def reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reads of sources that are dealt out first."""
    return sample_reads(spread(read_sources(spark, sf_dir), "src"))


#: Read lengths of the five libraries.
LIBRARIES = (100, 137, 175, 212, 250)


def library_reads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unedited windows of documents of 250 symbols or more; the library of a start sets the length."""
    d = documents(spark, sf_dir).where(F.length("seq") >= max(LIBRARIES))
    rows = d.select("target_id", "seq", F.explode(F.sequence(F.lit(0), F.length("seq") - max(LIBRARIES), F.lit(STRIDE))).alias("start"))
    lib = F.pmod(F.floor(F.col("start") / STRIDE), F.lit(5)).cast("int")
    size = F.element_at(F.array(*[F.lit(x) for x in LIBRARIES]), lib + 1)
    return rows.select(F.concat_ws(":", "target_id", "start").alias("query_id"), F.col("target_id").alias("origin"), "start", lib.alias("lib"), F.lit("clean").alias("class"), F.substring("seq", F.col("start") + 1, size).alias("seq"))


def windows_of(targets: DataFrame, length: int, stride: int) -> DataFrame:
    """Unedited windows of any sequence set, as queries."""
    rows = targets.where(F.length("seq") >= length).select("target_id", "seq", F.explode(F.sequence(F.lit(0), F.length("seq") - length, F.lit(stride))).alias("start"))
    return rows.select(F.concat_ws(":", "target_id", "start").alias("query_id"), F.substring("seq", F.col("start") + 1, F.lit(length)).alias("seq"))


def file_order() -> list[Column]:
    """Order of the read file: by source, then start. Reads of one source stand together."""
    src = F.substring_index("query_id", ":", 1)
    return [src, F.substring_index("query_id", ":", -1).cast("long")]


def numbered(queries: DataFrame, order: list[Column]) -> DataFrame:
    """Adds ``ord`` from 0. One task sorts all queries: for the models only, the engine path never orders globally."""
    return queries.withColumn("ord", F.row_number().over(W.orderBy(*order)) - 1)
