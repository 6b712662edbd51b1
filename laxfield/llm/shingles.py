"""Word shingles with built-in functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def with_words(df: DataFrame, text: str, to: str = "_words") -> DataFrame:
    """Lower-cased runs of letters and digits; null text has none."""
    found = F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), r"[^\p{L}\p{N}]+")
    return df.withColumn(to, F.filter(found, lambda w: w != ""))


def _starts(words: str, width: Column | int) -> Column:
    last = F.size(words) - width
    return F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))


def hashes(words: str, width: int) -> Column:
    """64-bit hashes of all shingles, in order."""
    return F.transform(_starts(words, width), lambda i: F.xxhash64(*[F.get(F.col(words), i + k) for k in range(width)]))


def strings(words: str, width: int) -> Column:
    return F.transform(_starts(words, width), lambda i: F.concat_ws(" ", *[F.get(F.col(words), i + k) for k in range(width)]))
