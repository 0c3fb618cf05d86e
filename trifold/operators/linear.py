"""Matrix and tensor algebra on relations.  Matrices are (row, col, v); vectors are (idx, x)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..errors import guard_rows
from ..schema import MODES

PRODUCT_ROWS = 50_000_000


def matricize(x: DataFrame, mode: int, dims: tuple[int, int, int]) -> DataFrame:
    """(row, col, v) with the earlier of the two other modes running fastest; fails loudly beyond 64 bits."""
    first, second = [m for m in (1, 2, 3) if m != mode]
    width = dims[first - 1]
    col = F.col(MODES[first - 1]) + F.col(MODES[second - 1]) * F.lit(width).cast("bigint")  # ANSI arithmetic raises on overflow
    return x.select(F.col(MODES[mode - 1]).alias("row"), col.alias("col"), "v")


def fold(m: DataFrame, mode: int, dims: tuple[int, int, int]) -> DataFrame:
    """The inverse of ``matricize``."""
    first, second = [n for n in (1, 2, 3) if n != mode]
    width = F.lit(dims[first - 1]).cast("bigint")
    named = {mode: F.col("row"), first: F.col("col") % width, second: F.expr(f"col div {dims[first - 1]}L")}
    return m.select(*[named[n].alias(MODES[n - 1]) for n in (1, 2, 3)], "v")


def nnz(x: DataFrame) -> int:
    return x.count()


def outer(*vectors: DataFrame, max_rows: int = PRODUCT_ROWS) -> DataFrame:
    """The outer product of two or three vectors (idx, x)."""
    rows = 1
    for v in vectors:
        rows *= v.count()
    guard_rows("the outer product", rows, max_rows)
    out: DataFrame | None = None
    for n, v in enumerate(vectors):
        own = v.select(F.col("idx").alias(MODES[n]), F.col("x").alias(f"x{n}"))
        out = own if out is None else out.crossJoin(own)
    value: Column = F.col("x0")
    for n in range(1, len(vectors)):
        value = value * F.col(f"x{n}")
    return out.select(*MODES[: len(vectors)], value.alias("v"))


def khatri_rao_rows(c: DataFrame, b: DataFrame, j_size: int, max_rows: int = PRODUCT_ROWS) -> DataFrame:
    """Column-wise Kronecker product as a factor: row k * J + j holds the entrywise product of c_k and b_j."""
    guard_rows("the column-wise product", c.count() * b.count(), max_rows)
    left, right = c.select(F.col("idx").alias("k"), F.col("f").alias("c")), b.select(F.col("idx").alias("j"), F.col("f").alias("b"))
    return left.crossJoin(right).select((F.col("k") * j_size + F.col("j")).alias("idx"), F.zip_with("c", "b", lambda p, q: p * q).alias("f"))


def kron(m: DataFrame, n: DataFrame, n_shape: tuple[int, int], max_rows: int = PRODUCT_ROWS) -> DataFrame:
    guard_rows("the Kronecker product", m.count() * n.count(), max_rows)
    right = n.select(F.col("row").alias("r2"), F.col("col").alias("c2"), F.col("v").alias("v2"))
    return m.crossJoin(right).select((F.col("row") * n_shape[0] + F.col("r2")).alias("row"), (F.col("col") * n_shape[1] + F.col("c2")).alias("col"), (F.col("v") * F.col("v2")).alias("v"))


def hadamard(x: DataFrame, y: DataFrame) -> DataFrame:
    """Entrywise product of two tensors: cells that both have."""
    return x.join(y.withColumnRenamed("v", "w"), list(MODES)).select(*MODES, (F.col("v") * F.col("w")).alias("v"))


def matmul(m: DataFrame, n: DataFrame) -> DataFrame:
    """(row, col, v) times (row, col, v): a join on the inner index and a sum."""
    right = n.select(F.col("row").alias("inner"), F.col("col").alias("to"), F.col("v").alias("w"))
    joined = m.join(right, m["col"] == F.col("inner"))
    return joined.groupBy("row", "to").agg(F.sum(F.col("v") * F.col("w")).alias("v")).select("row", F.col("to").alias("col"), "v").filter("v <> 0")


def transpose(m: DataFrame) -> DataFrame:
    return m.select(F.col("col").alias("row"), F.col("row").alias("col"), "v")


def support(x: DataFrame) -> DataFrame:
    """Ones where the tensor is not zero."""
    return x.select(*MODES, F.lit(1.0).alias("v"))


def fro_norm(x: DataFrame) -> DataFrame:
    return x.agg(F.sqrt(F.coalesce(F.sum(F.col("v") * F.col("v")), F.lit(0.0))).alias("norm"))


def inner_product(x: DataFrame, y: DataFrame) -> DataFrame:
    return hadamard(x, y).agg(F.coalesce(F.sum("v"), F.lit(0.0)).alias("product"))


def add(x: DataFrame, y: DataFrame, scale: float = 1.0) -> DataFrame:
    """x + scale * y; cells that cancel disappear."""
    both = x.unionByName(y.select(*MODES, (F.col("v") * scale).alias("v")))
    return both.groupBy(*MODES).agg(F.sum("v").alias("v")).filter("v <> 0")


def scale(x: DataFrame, by: float) -> DataFrame:
    return x.select(*MODES, (F.col("v") * by).alias("v"))


def mode_sum(x: DataFrame, keep: list[str]) -> DataFrame:
    """Contraction of the other modes with vectors of ones."""
    return x.groupBy(*keep).agg(F.sum("v").alias("v"))


def slice_of(x: DataFrame, **ranges: int | tuple[int, int] | list[int]) -> DataFrame:
    """Cells of an index, a closed range or a list of indices a mode; filters reach the scan."""
    for mode, want in ranges.items():
        c = F.col(mode)
        x = x.filter(c.between(*want) if isinstance(want, tuple) else c.isin(want) if isinstance(want, list) else c == want)
    return x


def threshold(x: DataFrame, least: float, strict: bool = False) -> DataFrame:
    return x.filter(F.col("v") > least) if strict else x.filter(F.col("v") >= least)


def reconstruct(cells: DataFrame, factors: dict[int, DataFrame], weights: list[float]) -> DataFrame:
    """The model's value at given cells (i, j, k): three joins and a weighted dot product."""
    out = cells
    for n, m in enumerate(MODES, 1):
        out = out.join(factors[n].select(F.col("idx").alias(m), F.col("f").alias(f"f{n}")), m, "left")
    value = None
    for r, w in enumerate(weights):
        term = F.lit(float(w)) * F.get("f1", r) * F.get("f2", r) * F.get("f3", r)
        value = F.coalesce(term, F.lit(0.0)) if value is None else value + F.coalesce(term, F.lit(0.0))
    return out.select(*[c for c in cells.columns], value.alias("fitted"))


def pinv_2x2(a: Column, b: Column, d: Column) -> tuple[Column, Column, Column]:
    """Inverse of a symmetric regular matrix [[a, b], [b, d]] as column expressions."""
    det = a * d - b * b
    return d / det, -b / det, a / det


def empty_coo(spark: SparkSession) -> DataFrame:
    from ..schema import COO

    return spark.createDataFrame([], COO)
