"""Scalar expressions around points, blocks, texts, times and hashes."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def micros(ts: str) -> Column:
    """Microseconds since 1970 of a timestamp without a time zone, free of the session's zone."""
    return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', cast({ts} as timestamp_ntz))")


def block_of_pair(i: Column, j: Column, s: int) -> Column:
    """Lexicographic number of the split pair i < j."""
    return (i * s - F.floor(i * (i + 1) / 2) + j - i - 1).cast("long")


def merged_block(block: Column, k: int) -> Column:
    return F.floor(block / k).cast("long")


def shingles(text: Column, n: int = 3) -> Column:
    """Distinct runs of n characters."""
    last = F.greatest(F.length(text) - n + 1, F.lit(1))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), last), lambda i: F.substring(text, i, F.lit(n))))


def sparse_vector(names: Column, values: Column) -> Column:
    """Map of the entries that are not zero."""
    return F.map_filter(F.map_from_arrays(names, values), lambda _, v: v != 0)


def densify(entries: Column, names: list[str]) -> Column:
    """Vector of a map's values in the order of ``names``, 0 where there is none."""
    return F.array(*(F.coalesce(F.element_at(entries, n), F.lit(0)) for n in names))


def simple_words(text: Column) -> Column:
    """Lower-case words of letters and digits, joined by single spaces."""
    return F.trim(F.regexp_replace(F.lower(text), "[^a-z0-9]+", " "))


def bits_apart(a: Column, b: Column) -> Column:
    return F.bit_count(a.bitwiseXOR(b))


def first_valid(*columns: Column) -> Column:
    """First column that is neither null nor NaN."""
    return F.coalesce(*(F.when(~F.isnan(c), c) for c in columns))
