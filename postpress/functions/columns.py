"""Column functions of postings: tokens, magnitudes, selectors, sizes. All are built-in expressions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

#: Fixed value: a token is a run of characters other than ASCII controls, blanks and punctuation.
TOKEN = r"([^\x00-\x2f\x3a-\x60\x7b-\x7f]+)"
#: The 16 magnitudes of the experiments, those of the ten 28-bit layouts, and all up to 25.
S16 = (0, 1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 14, 16, 19, 22, 25)
S10 = (0, 1, 2, 3, 4, 5, 7, 9, 14, 28)
S26 = tuple(range(26))


def extended(s: Sequence[int], most: int) -> tuple[int, ...]:
    """s, its last entry raised where `most` lies beyond it."""
    return tuple(s) if most <= s[-1] else (*s[:-1], most)


def tokens(text: Column) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN), F.lit(1))


def strip_tags(html: Column) -> Column:
    return F.regexp_replace(html, "<[^>]*>", " ")


def magnitude(value: Column) -> Column:
    """Bits that hold value - 1: 0 for 1, 1 for 2, 2 for 3 and 4. Exact: no logarithm of floats."""
    return F.when(value <= 1, F.lit(0)).otherwise(F.length(F.bin(value - 1))).cast("int")


def band_size(band: Column) -> Column:
    """Values of a magnitude."""
    return F.when(band == 0, F.lit(1).cast("long")).otherwise(F.call_function("shiftleft", F.lit(1).cast("long"), band - 1))


def select_ctx(mag: Column, s: Sequence[int] = S16) -> Column:
    """Index of the first entry of s that is mag or more; null beyond the last."""
    out = F.when(mag <= s[0], F.lit(0))
    for k in range(1, len(s)):
        out = out.when(mag <= s[k], F.lit(k))
    return out.cast("int")


def width_of(ctx: Column, s: Sequence[int] = S16) -> Column:
    return F.element_at(F.array(*[F.lit(x) for x in s]), ctx + 1)


def bytechain_length(value: Column) -> Column:
    """Bytes of the 7-bit continuation code of value - 1."""
    return F.greatest(F.lit(1), F.ceil(magnitude(value) / F.lit(7))).cast("int")


def bytechain_bytes(value: Column) -> Column:
    """The bytes, low piece first; 128 is set where more follow."""
    n = bytechain_length(value)
    piece = lambda j: F.call_function("shiftright", value - 1, (F.lit(7) * j).cast("int")).bitwiseAND(F.lit(127).cast("long"))
    return F.transform(F.sequence(F.lit(0), n - 1), lambda j: (piece(j) + F.when(j < n - 1, F.lit(128)).otherwise(F.lit(0))).cast("int"))


def register(spark: SparkSession) -> None:
    """SQL names: magnitude(v), select_ctx(mag), bytechain_size(v) as SQL functions, without user code."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION magnitude(v BIGINT) RETURNS INT RETURN CASE WHEN v <= 1 THEN 0 ELSE length(bin(v - 1)) END")
    cases = " ".join(f"WHEN m <= {x} THEN {k}" for k, x in enumerate(S16))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION select_ctx(m INT) RETURNS INT RETURN CASE {cases} END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bytechain_size(v BIGINT) RETURNS INT RETURN CAST(greatest(1, ceil((CASE WHEN v <= 1 THEN 0 ELSE length(bin(v - 1)) END) / 7)) AS INT)")
