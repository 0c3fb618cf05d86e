"""Relational operators around tensors: windows, ranges, as-of joins, set operations, weights."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..errors import guard_rows
from ..schema import MODES


def top_k(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    """The first k rows of each group; the limit is applied within tasks before the shuffle."""
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def shares(f_long: DataFrame) -> DataFrame:
    """(r, idx, share, mass): an entry's share of its column's absolute sum, and the running share."""
    size = F.abs("x")
    whole = Window.partitionBy("r")
    ordered = whole.orderBy(size.desc(), "idx").rowsBetween(Window.unboundedPreceding, 0)
    total = F.sum(size).over(whole)
    return f_long.select("r", "idx", (size / total).alias("share"), (F.sum(size).over(ordered) / total).alias("mass"))


def month_change(x: DataFrame, slice_mode: str = "j", time_mode: str = "k") -> DataFrame:
    """Slice totals by time, their change since the step before, and the sum of three steps."""
    totals = x.groupBy(slice_mode, time_mode).agg(F.sum("v").alias("v"))
    w = Window.partitionBy(slice_mode).orderBy(time_mode)
    return totals.select(slice_mode, time_mode, "v", (F.col("v") - F.lag("v").over(w)).alias("change"), F.sum("v").over(w.rangeBetween(-2, 0)).alias("three"))


def first_last(x: DataFrame) -> DataFrame:
    """The first, second and last value of each i along (k, j)."""
    w = Window.partitionBy("i").orderBy("k", "j").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    n = Window.partitionBy("i").orderBy("k", "j")
    rows = x.select("i", F.row_number().over(n).alias("n"), F.first("v").over(w).alias("first"), F.nth_value("v", 2).over(w).alias("second"), F.last("v").over(w).alias("last"))
    return rows.filter("n = 1").drop("n")


def pad(f: DataFrame, ids: DataFrame, rank: int) -> DataFrame:
    """A factor with a row for every id: zeros where it had none."""
    return ids.join(f, "idx", "left").select("idx", F.coalesce("f", F.array(*[F.lit(0.0)] * rank)).alias("f"))


def support_difference(x: DataFrame, k1: int, k2: int) -> DataFrame:
    """Cells (i, j) of two slices of k, and which of them has each."""
    a = x.filter(F.col("k") == k1).select("i", "j", F.lit(1).alias("a"))
    b = x.filter(F.col("k") == k2).select("i", "j", F.lit(1).alias("b"))
    return a.join(b, ["i", "j"], "full").select("i", "j", F.coalesce("a", F.lit(0)).alias("in_first"), F.coalesce("b", F.lit(0)).alias("in_second"))


def range_join(points: DataFrame, intervals: DataFrame, at: str, start: str, end: str, width: int) -> DataFrame:
    """points (at) with intervals [start, end): an equi-join on buckets of ``width``, then the exact test.

    Numbers, not times.  An interval is copied to each bucket it touches; choose the width near
    the usual length, so that copies stay few.
    """
    bucket = "__bucket"
    p = points.withColumn(bucket, F.floor(F.col(at) / width))
    i = intervals.filter(F.col(end) > F.col(start)).withColumn(bucket, F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(end) - 1) / width))))
    return p.join(i, bucket).filter((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop(bucket)


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """The last right value at or before each left time, by key: one shuffle, one sorted window, no pairs."""
    both = left.select(*left.columns, F.lit(None).cast(right.schema[value].dataType).alias("__v"), F.lit(1).alias("__left")).unionByName(
        right.select(key, at, F.col(value).alias("__v"), F.lit(0).alias("__left")), allowMissingColumns=True
    )
    w = Window.partitionBy(key).orderBy(at, "__left").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last("__v", ignorenulls=True).over(w)).filter("__left = 1").select(*left.columns, value)


def weighted(x: DataFrame, how: str) -> DataFrame:
    """Values re-weighted: ``log1p``, ``binary``, ``row`` (shares of i) or ``tfidf`` (k as the document)."""
    if how == "log1p":
        return x.select(*MODES, F.log1p("v").alias("v"))
    if how == "binary":
        return x.select(*MODES, F.lit(1.0).alias("v"))
    if how == "row":
        total = x.groupBy("i").agg(F.sum("v").alias("t"))
        return x.join(total, "i").select(*MODES, (F.col("v") / F.col("t")).alias("v"))
    if how == "tfidf":
        docs = x.select("k").distinct().agg(F.count("*").alias("n"))
        spread = x.groupBy("i").agg(F.count_distinct("k").alias("df")).crossJoin(docs)  # one row
        return x.join(spread.select("i", F.log(F.col("n") / F.col("df")).alias("idf")), "i").select(*MODES, (F.col("v") * F.col("idf")).alias("v"))
    raise ValueError(how)


def cell_hash(seed: int = 1) -> F.Column:
    """A number from 0 to 9999 that follows from the cell and the seed alone."""
    prime = 2147483647
    mixed = (F.col("i") % prime * 48271 + F.col("j") % prime * 69621 + F.col("k") % prime * 16807 + seed * 7919) % prime
    return mixed * 48271 % prime % 10_000


def sample(x: DataFrame, fraction: float, seed: int = 1, by: str | None = None, fractions: dict | None = None) -> DataFrame:
    """Cells whose hash is below the fraction: the same ones on every run and partitioning.

    ``by`` with ``fractions``: another fraction in the named strata; all other strata, however
    many, have ``fraction``.
    """
    share = F.lit(fraction)
    for value, own in (fractions or {}).items():
        share = F.when(F.col(by) == value, F.lit(own)).otherwise(share)
    return x.filter(cell_hash(seed) < share * 10_000)


def unordered_pairs(f: DataFrame, max_rows: int = 20_000_000) -> DataFrame:
    """(a, b, dot) for a < b, of a factor of a few rows; refuses above a row budget."""
    from ..functions.vectors import dot

    n = f.count()
    guard_rows("all pairs of a factor's rows", n * (n - 1) // 2, max_rows)
    other = f.select(F.col("idx").alias("b"), F.col("f").alias("g"))
    return f.select(F.col("idx").alias("a"), "f").join(other, F.col("a") < F.col("b")).select("a", "b", dot(F.col("f"), F.col("g")).alias("dot"))


def salted_sum(x: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """Sum by a key with a hot value: partial sums by salt first, for aggregates that cannot combine early."""
    first = x.withColumn("salt", F.pmod(F.xxhash64("i", "j", "k"), F.lit(salts))).groupBy(key, "salt").agg(F.sum("v").alias("v"))
    return first.groupBy(key).agg(F.sum("v").alias("v"))
