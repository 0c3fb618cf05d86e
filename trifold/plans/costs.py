"""Cost formulas of the methods and their baselines: operations, values and bytes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

BYTES = 8


def order_costs(m: int, i: int, j: int, k: int, r: int) -> list[tuple]:
    return [("update", "left", 2.0 * m * r + 2.0 * i * r**2, None, None), ("update", "right", 2.0 * m * r + 2.0 * j * k * r**2, None, None)]


def mttkrp_costs(m: int, j: int, k: int, r: int, width: int = BYTES) -> list[tuple]:
    naive, own = float(j) * k * r + m, float(max(j + m, k + m))
    return [("product", "naive", float(j) * k * r + 2.0 * m * r, naive, naive * width), ("product", "decoupled", 5.0 * m * r, own, own * width)]


def gram_costs(k: int, r: int, tasks: int, width: int = BYTES) -> list[tuple]:
    columns, outer = float(k) * (r**2 + r), float(tasks) * r**2
    return [("gram", "column_join", float(k) * r**2, columns, columns * width), ("gram", "row_outer", float(k) * r**2, outer, outer * width)]


def project_costs(i: int, r: int, width: int = BYTES) -> list[tuple]:
    jobs, shipped = float(i) * (r + r**2) + r**2, float(i) * r**2
    return [("project", "two_stage", float(i) * r**2, jobs, jobs * width), ("project", "broadcast", float(i) * r**2, shipped, shipped * width)]


def all_costs(m: int, i: int, j: int, k: int, r: int, tasks: int) -> list[tuple]:
    return order_costs(m, i, j, k, r) + mttkrp_costs(m, j, k, r) + gram_costs(k, r, tasks) + project_costs(i, r)


def as_rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "step string, method string, flops double, tuples double, bytes double")
