"""Column expressions over arrays of numbers, text and time."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, e: s + e)


def norm(a: Column) -> Column:
    return F.sqrt(F.aggregate(a, F.lit(0.0), lambda s, e: s + e * e))


def vec_add(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda p, q: p + q)


def vec_scale(a: Column, by: Column | float) -> Column:
    return F.transform(a, lambda e: e * by)


def vec_get(a: Column, at: int) -> Column:
    return F.get(a, at)


def cosine(a: Column, b: Column) -> Column:
    size = norm(a) * norm(b)
    return F.when(size > 0, dot(a, b) / size).otherwise(0.0)


def words(text: Column) -> Column:
    """Lower-case runs of letters and digits."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda w: w != "")


def word_triples(text: Column) -> Column:
    """array<struct<a, b, c>> of each three words in a row.

    Shifted slices are zipped: inside a lambda the words would be split anew for every element.
    """
    w = words(text)
    n = F.greatest(F.size(w) - 2, F.lit(0))
    return F.arrays_zip(F.slice(w, F.lit(1), n).alias("a"), F.slice(w, F.lit(2), n).alias("b"), F.slice(w, F.lit(3), n).alias("c"))


def month_index(ts: Column, first_year: int = 1995) -> Column:
    return ((F.year(ts) - first_year) * 12 + F.month(ts) - 1).cast("bigint")


def hour_index(ts: Column, origin: str = "2024-01-01") -> Column:
    return (F.datediff(F.to_date(ts), F.lit(origin).cast("date")) * 24 + F.hour(ts)).cast("bigint")


def host(url: Column) -> Column:
    return F.regexp_extract(url, "^https?://([^/]+)", 1)


def weight_map(f: Column) -> Column:
    """map<component, weight> of a factor row."""
    return F.map_from_arrays(F.sequence(F.lit(0), F.size(f) - 1), f)
