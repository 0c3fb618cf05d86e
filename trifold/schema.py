"""Relations of the engine.

A sparse three-way tensor is one row a nonzero: ``i, j, k`` (0-based) and ``v``.  A factor
matrix is one row an index: ``idx, f`` with the R entries of its row; indices without a row
are rows of zeros.  The long layout is ``idx, r, x``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

COO = "i bigint, j bigint, k bigint, v double"
FACTOR = "idx bigint, f array<double>"
LONG_FACTOR = "idx bigint, r int, x double"
MODES = ("i", "j", "k")


def to_coo(df: DataFrame, i: Column, j: Column, k: Column, v: Column, agg: str = "sum") -> DataFrame:
    """A tensor from any rows: duplicates are combined, nulls and zeros dropped."""
    picked = df.select(i.cast("bigint").alias("i"), j.cast("bigint").alias("j"), k.cast("bigint").alias("k"), v.cast("double").alias("v"))
    return validate_coo(_without_nulls(picked).groupBy(*MODES).agg(F.expr(f"{agg}(v)").alias("v")))


def _without_nulls(x: DataFrame) -> DataFrame:
    """``dropna`` would also drop values that are not a number, which must fail instead."""
    return x.filter("i IS NOT NULL AND j IS NOT NULL AND k IS NOT NULL AND v IS NOT NULL")


def validate_coo(x: DataFrame) -> DataFrame:
    """Drops rows with a null and stored zeros; a value that is not finite fails the job."""
    bad = F.isnan("v") | (F.abs("v") == F.lit(float("inf")))
    checked = F.when(bad, F.raise_error(F.lit("a tensor value is not finite"))).otherwise(F.col("v"))
    return _without_nulls(x).select(*MODES, checked.cast("double").alias("v")).filter("v <> 0")


def dropped_rows(x: DataFrame) -> DataFrame:
    """How many rows ``validate_coo`` leaves out, by reason."""
    null = F.col("i").isNull() | F.col("j").isNull() | F.col("k").isNull() | F.col("v").isNull()
    return x.agg(F.count_if(null).alias("nulls"), F.count_if(~null & (F.col("v") == 0)).alias("zeros"))


def long_rows(f: DataFrame) -> DataFrame:
    return f.select("idx", F.posexplode("f").alias("r", "x"))


def from_long(rows: DataFrame, rank: int) -> DataFrame:
    """Row layout from the long one; absent entries are zeros.  One aggregate, R sums."""
    sums = [F.sum(F.when(F.col("r") == r, F.col("x")).otherwise(0.0)).alias(f"f{r}") for r in range(rank)]
    return narrow(rows.groupBy("idx").agg(*sums), rank)


def wide(f: DataFrame, rank: int, prefix: str = "f") -> DataFrame:
    return f.select("idx", *[F.get("f", r).alias(f"{prefix}{r}") for r in range(rank)])


def narrow(w: DataFrame, rank: int, prefix: str = "f") -> DataFrame:
    return w.select("idx", F.array(*[F.col(f"{prefix}{r}") for r in range(rank)]).alias("f"))


def seed_entry(idx: Column, mode: int, r: int) -> Column:
    """Whole numbers from -6 to 6 that make well conditioned test factors up to rank 12."""
    t = (idx + 11 * mode) % 13
    return (t * t * (r + 1) + t * (r + 2) + 5 * r + 1) % 13 - 6


def seed_factor(indices: DataFrame, mode: int, rank: int) -> DataFrame:
    """``indices`` (idx) to the seeded factor of that mode."""
    return indices.select("idx", F.array(*[seed_entry(F.col("idx"), mode, r).cast("double") for r in range(rank)]).alias("f"))


def touched(x: DataFrame, mode: int) -> DataFrame:
    """Indices of a mode that any nonzero has: all that a factor needs rows for."""
    return x.select(F.col(MODES[mode - 1]).alias("idx")).distinct()


def seed_factors(x: DataFrame, rank: int) -> dict[int, DataFrame]:
    return {m: seed_factor(touched(x, m), m, rank) for m in (1, 2, 3)}


def canonical(x: DataFrame, mode: int) -> tuple[DataFrame, int, int]:
    """The tensor with the target mode as ``i``, and the modes that now are ``j`` and ``k``."""
    first, second = [m for m in (1, 2, 3) if m != mode]
    names = [MODES[mode - 1], MODES[first - 1], MODES[second - 1]]
    return x.select(*[F.col(n).alias(m) for n, m in zip(names, MODES, strict=True)], "v"), first, second


def permute_modes(x: DataFrame, order: tuple[int, int, int]) -> DataFrame:
    return x.select(*[F.col(MODES[o - 1]).alias(m) for o, m in zip(order, MODES, strict=True)], "v")
