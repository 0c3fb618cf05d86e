"""The R x R steps: Gram matrices, pseudo-inverses, and tall times small products."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..schema import from_long, long_rows
from ..scratch import Scratch


def gram(f: DataFrame, rank: int, method: str = "row_outer") -> np.ndarray:
    """F'F.  What reaches the driver is R (R + 1) / 2 numbers."""
    out = np.zeros((rank, rank))
    for row in gram_rows(f, rank, method).collect():
        out[row["p"], row["q"]] = out[row["q"], row["p"]] = row["g"]
    return out


def gram_rows(f: DataFrame, rank: int, method: str = "row_outer") -> DataFrame:
    """(p, q, g) for p <= q.

    ``row_outer``: every row's products with itself, summed within tasks first, no join.
    ``row_outer_arrow``: the same with numpy inside tasks, for larger ranks.
    ``row_outer_uncombined``: without the sums within tasks, to measure what they save.
    ``column_join``: baseline; long rows joined with themselves on the index.
    """
    if method == "auto":
        method = "row_outer" if rank <= 16 else "row_outer_arrow"
    if method == "row_outer":
        sums = [F.struct(F.lit(p).alias("p"), F.lit(q).alias("q"), F.coalesce(F.sum(F.get("f", p) * F.get("f", q)), F.lit(0.0)).alias("g")) for p in range(rank) for q in range(p, rank)]
        return f.agg(F.array(*sums).alias("cells")).select(F.inline("cells"))
    if method == "row_outer_arrow":

        def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total = np.zeros((rank, rank))
            for batch in batches:
                rows = batch["f"].flatten().to_numpy(zero_copy_only=False).reshape(-1, rank)
                total += rows.T @ rows
            p, q = np.triu_indices(rank)
            yield pa.RecordBatch.from_arrays([pa.array(p.astype(np.int32)), pa.array(q.astype(np.int32)), pa.array(total[p, q])], names=["p", "q", "g"])

        return f.select("f").mapInArrow(local, "p int, q int, g double").groupBy("p", "q").agg(F.sum("g").alias("g"))
    if method == "row_outer_uncombined":
        pairs = F.array(*[F.struct(F.lit(p).alias("p"), F.lit(q).alias("q"), (F.get("f", p) * F.get("f", q)).alias("x")) for p in range(rank) for q in range(p, rank)])
        return f.select(F.inline(pairs)).repartition("p", "q").groupBy("p", "q").agg(F.sum("x").alias("g"))
    if method == "column_join":
        rows = long_rows(f)
        other = rows.select("idx", F.col("r").alias("q"), F.col("x").alias("y"))
        return rows.withColumnRenamed("r", "p").join(other, "idx").filter("p <= q").groupBy("p", "q").agg(F.sum(F.col("x") * F.col("y")).alias("g"))
    raise ValueError(method)


def filled(f: DataFrame) -> DataFrame:
    """The rows that are not zeros."""
    return f.filter(F.exists("f", lambda e: e != 0))


def gram_and_filled(f: DataFrame, rank: int) -> tuple[np.ndarray, int]:
    """F'F and the number of rows that are not zeros; up to rank 16 in one pass."""
    if rank > 16:
        return gram(f, rank, "auto"), filled(f).count()
    places = [(p, q) for p in range(rank) for q in range(p, rank)]
    some = reduce(lambda a, b: a | b, [F.get("f", r) != 0 for r in range(rank)])
    row = f.agg(F.count_if(some), *[F.coalesce(F.sum(F.get("f", p) * F.get("f", q)), F.lit(0.0)) for p, q in places]).first()
    out = np.zeros((rank, rank))
    for (p, q), g in zip(places, row[1:], strict=True):
        out[p, q] = out[q, p] = g
    return out, row[0]


def gram_hadamard(f: DataFrame, g: DataFrame, rank: int) -> DataFrame:
    """(p, q, g): the entrywise product of two Gram matrices."""
    other = gram_rows(g, rank).withColumnRenamed("g", "h")
    return gram_rows(f, rank).join(other, ["p", "q"]).select("p", "q", (F.col("g") * F.col("h")).alias("g"))


def pinv_psd(g: np.ndarray, rcond: float = 1e-12) -> np.ndarray:
    """Moore-Penrose inverse of a symmetric positive semi-definite matrix."""
    values, vectors = np.linalg.eigh((g + g.T) / 2)
    keep = values > rcond * max(values.max(initial=0.0), 0.0)
    keep &= values > 0
    return (vectors[:, keep] / values[keep]) @ vectors[:, keep].T


def rows_times_small(f: DataFrame, m: np.ndarray, method: str = "literal") -> DataFrame:
    """F times a small matrix.

    ``literal``: the numbers are part of the plan, a projection without any shuffle.
    ``broadcast_join``: the small matrix is a broadcast relation.  ``broadcast_variable``:
    numpy inside tasks.  ``two_stage``: baseline; a join on the inner index, written out,
    then a second job that groups.
    """
    rows, cols = m.shape
    if method == "literal":
        out = []
        for q in range(cols):
            total = F.lit(0.0)
            for p in range(rows):
                total = total + F.get("f", p) * F.lit(float(m[p, q]))
            out.append(total)
        return f.select("idx", F.array(*out).alias("f"))
    spark = f.sparkSession
    if method == "broadcast_variable":
        small = spark.sparkContext.broadcast(m)

        def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                own = batch["f"].flatten().to_numpy(zero_copy_only=False).reshape(-1, rows) @ small.value
                offsets = pa.array(np.arange(len(own) + 1, dtype=np.int32) * cols)
                yield pa.RecordBatch.from_arrays([batch["idx"], pa.ListArray.from_arrays(offsets, pa.array(own.ravel()))], names=["idx", "f"])

        return f.select("idx", "f").mapInArrow(local, "idx bigint, f array<double>")
    cells = spark.createDataFrame([(p, q, float(m[p, q])) for p in range(rows) for q in range(cols)], "r int, q int, g double")
    if method == "broadcast_join":
        products = long_rows(f).join(F.broadcast(cells), "r")
    elif method == "two_stage":
        first = long_rows(f).join(cells.hint("merge"), "r").select("idx", "q", (F.col("x") * F.col("g")).alias("x"))
        first = Scratch(spark, "two-stage").put(first, "products")
        return from_long(first.groupBy("idx", "q").agg(F.sum("x").alias("x")).withColumnRenamed("q", "r"), cols)
    else:
        raise ValueError(method)
    return from_long(products.select("idx", F.col("q").alias("r"), (F.col("x") * F.col("g")).alias("x")), cols)


def column_norms(f: DataFrame, rank: int, norm: str = "l2") -> np.ndarray:
    how = {"l2": lambda c: F.sqrt(F.sum(c * c)), "l1": lambda c: F.sum(F.abs(c)), "max": lambda c: F.max(F.abs(c))}[norm]
    row = f.agg(*[F.coalesce(how(F.get("f", r)), F.lit(0.0)).alias(f"n{r}") for r in range(rank)]).first()
    return np.array(list(row), dtype=float)


def normalize_columns(f: DataFrame, rank: int, norm: str = "l2") -> tuple[DataFrame, np.ndarray]:
    """Unit columns and their norms; a column of zeros stays and has weight 0."""
    norms = column_norms(f, rank, norm)
    scales = np.where(norms > 0, 1 / np.where(norms > 0, norms, 1), 0.0)
    return f.select("idx", F.array(*[F.get("f", r) * F.lit(float(scales[r])) for r in range(rank)]).alias("f")), norms


def numeric_rank(f: DataFrame, rank: int, tolerance: float = 1e-10) -> int:
    values = np.linalg.eigvalsh(gram(f, rank, "auto"))
    return int((values > tolerance * max(values.max(initial=0.0), 1e-300)).sum())


def component_correlation(f: DataFrame, rank: int) -> np.ndarray:
    """Correlation of the columns of a factor over its stored rows."""
    row = f.agg(F.count("*").alias("n"), *[F.sum(F.get("f", r)).alias(f"s{r}") for r in range(rank)]).first()
    n, s = row["n"], np.array([row[f"s{r}"] or 0.0 for r in range(rank)])
    cov = gram(f, rank) / max(n, 1) - np.outer(s, s) / max(n, 1) ** 2
    d = np.sqrt(np.maximum(np.diag(cov), 0))
    return np.divide(cov, np.outer(d, d), out=np.zeros_like(cov), where=np.outer(d, d) > 0)
