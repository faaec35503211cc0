"""Alphabets as column expressions: the four-letter view of a text, two-bit codes, reverse complement, djb2."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: the seed of djb2; its multiplier is 33, its range 2**32.
DJB2_START = 5381


def dna_view(text: Column) -> Column:
    """A text as four letters, two per byte (lossy: each hex digit keeps its low two bits)."""
    return F.translate(F.hex(text), "0123456789ABCDEF", "ACGT" * 4)


def reverse_complement(seq: Column) -> Column:
    return F.reverse(F.translate(seq, "ACGT", "TGCA"))


def djb2(seed: Column, k: int) -> Column:
    """djb2 of a string of ``k`` symbols as one closed sum, so it stays in generated code."""
    total = F.lit(DJB2_START * pow(33, k, 1 << 32) % (1 << 32))
    for i in range(k):
        total = total + F.ascii(F.substring(seed, i + 1, 1)).cast("long") * F.lit(pow(33, k - 1 - i, 1 << 32))
    return total % F.lit(1 << 32)


def djb2_once(seed: Column, k: int) -> Column:
    """djb2 as a one-row generator: later filters and groupings then use the value, not copies of the long sum, which the JVM would not compile."""
    return F.explode(F.array(djb2(seed, k)))


def djb2_sql(seed: str, k: int) -> str:
    """The same as SQL text, folded symbol by symbol."""
    terms = " + ".join(f"CAST(ascii(substr({seed}, {i + 1}, 1)) AS BIGINT) * {pow(33, k - 1 - i, 1 << 32)}" for i in range(k))
    return f"(({DJB2_START * pow(33, k, 1 << 32) % (1 << 32)} + {terms}) % 4294967296)"


def pack_code(seed: Column, k: int) -> list[Column]:
    """Base-4 codes of a four-letter string, one long per 31 symbols."""
    digits = F.translate(seed, "ACGT", "0123")
    parts = range(0, k, 31)
    return [F.conv(F.substring(digits, at + 1, min(31, k - at)), 4, 10).cast("long") for at in parts]


def unpack_code(codes: list[Column], k: int) -> Column:
    """The string of ``pack_code``."""
    out = []
    for c, at in zip(codes, range(0, k, 31)):
        out.append(F.translate(F.lpad(F.conv(c.cast("string"), 10, 4), min(31, k - at), "0"), "0123", "ACGT"))
    return F.concat(*out)


def pack_sequence(seq: Column) -> Column:
    """A whole four-letter sequence as binary, four symbols a byte, the last byte filled with A; keep the length beside it."""
    n = F.length(seq)
    filled = F.rpad(seq, (F.ceil(n / 4) * 4).cast("int"), F.lit("A"))
    digits = F.translate(filled, "ACGT", "0123")
    fours = F.regexp_extract_all(digits, F.lit("[0-3]{4}"), F.lit(0))  # one pass; taking substrings would scan the string each time
    return F.unhex(F.array_join(F.transform(fours, lambda x: F.lpad(F.conv(x, 4, 16), 2, "0")), ""))


def unpack_sequence(packed: Column, n: Column) -> Column:
    """The string of ``pack_sequence`` of ``n`` symbols."""
    pairs = F.transform(F.regexp_extract_all(F.hex(packed), F.lit("."), F.lit(0)), lambda x: F.lpad(F.conv(x, 16, 4), 2, "0"))
    text = F.translate(F.array_join(pairs, ""), "0123", "ACGT")
    return F.when(n > 0, F.substring(text, F.lit(1), n)).otherwise(F.lit(""))


def register_sql(spark) -> None:
    """The SQL functions seed_djb2, seed_pack (31 symbols at most) and dna."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION seed_djb2(seed STRING) RETURNS BIGINT RETURN aggregate(split(seed, ''), {DJB2_START}L, (h, c) -> (h * 33 + ascii(c)) % 4294967296L)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION seed_pack(seed STRING) RETURNS BIGINT RETURN CAST(conv(translate(seed, 'ACGT', '0123'), 4, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dna(text STRING) RETURNS STRING RETURN translate(hex(text), '0123456789ABCDEF', 'ACGTACGTACGTACGT')")
