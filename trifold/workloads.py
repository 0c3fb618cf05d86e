"""The experiments: size sweeps, machine scaling, cost tables, discovery, and their measures."""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .errors import IntermediateExplosion, MemoryBudgetExceeded
from .operators.als import cp_als
from .operators.local import LocalTensor, needed_bytes
from .operators.mttkrp import mttkrp
from .plans import costs, measure
from .schema import seed_factors
from .scratch import Scratch
from .sources import tensors

#: Published sizes (i, j, k, nonzeros) of the two knowledge-base tensors and of earlier work.
PRESETS = {
    "kb_full": (26_000_000, 26_000_000, 48_000_000, 144_000_000),
    "kb_filtered": (15_000, 15_000, 29_000, 77_000_000),
    "prior_sparse": (787, 787, 533, 3_583),
    "prior_dense": (3_400, 100, 18, 3_400 * 100 * 18),
}
#: The same, with four modes.
PRIOR_4WAY = (2_000, 2_000, 6_000, 4_000, 281_000)
SIDES = (10**4, 10**5, 10**6, 10**7, 10**8, 10**9)


def one_sweep(x: DataFrame, rank: int = 10, strategy: str = "auto") -> float:
    """Seconds of one iteration over the three factors, start and first Gram matrices apart."""
    return cp_als(x, rank, sweeps=1, init=seed_factors(x, rank), strategy=strategy).seconds[0]


def local_outcome(nnz: int, side: int, rank: int, budget: int) -> str:
    """Whether the single-machine method would fit its budget."""
    return "fits" if needed_bytes(nnz, (side, side, side), rank) <= budget else "out of memory"


def size_sweep(spark: SparkSession, sf_dir: str, sides=SIDES, nnz=lambda side: 10_000, rank: int = 10, replicas=lambda n: 1, budget: int = 32 << 30, timed: bool = True) -> DataFrame:
    """(side, nnz, local, fit, seconds): one iteration on cubes of growing side.

    ``nnz(side)`` nonzeros, or all that the table gives where it is None; ``replicas(n)`` copies of
    the table's rows make n of them.  ``local``: whether the single-machine method fits its budget.
    """
    rows = []
    for side in sides:
        scratch = Scratch(spark, "cube")
        wanted = nnz(side)
        x = scratch.put(tensors.random_cube(spark, sf_dir, side, wanted, replicas(wanted), scratch), f"side{side}")
        n = x.count()
        model = cp_als(x, rank, sweeps=1, init=seed_factors(x, rank), scratch=scratch)
        rows.append((side, n, local_outcome(n, side, rank, budget), float(model.fits[0]), model.seconds[0]))
        scratch.drop_all()
    out = spark.createDataFrame(rows, "side long, nnz long, local string, fit double, seconds double")
    return out if timed else out.drop("seconds", "fit")


def largest_local_side(nnz: int, rank: int, budget: int) -> int:
    """The largest cube side that the single-machine method can hold."""
    low, high = 0, 1 << 62
    while low < high:
        mid = (low + high + 1) // 2
        if needed_bytes(nnz, (mid, mid, mid), rank) <= budget:
            low = mid
        else:
            high = mid - 1
    return low


def local_product(x: DataFrame, rank: int, budget: int) -> float | None:
    """The sum of all entries of the single-machine product for mode 1, or None where its budget refuses."""
    from .operators.local import dense_factor

    try:
        own = LocalTensor.collect(x, budget)
        own.check(rank)
    except MemoryBudgetExceeded:
        return None
    factors = seed_factors(x, rank)
    return float(own.mttkrp(1, [dense_factor(factors[m], own.dims[m - 1], rank) for m in (1, 2, 3)]).sum())


def strategies_compared(x: DataFrame, rank: int, names: list[str], budget: int = 2 << 30, max_rows: int = 5_000_000) -> list[tuple[str, str, float | None, float]]:
    """(strategy, outcome, sum of the product's entries, seconds) for mode 1; guarded ones may refuse.

    ``toolbox`` is the single-machine method under a budget of bytes, ``naive`` is held to ``max_rows``.
    Only ``broadcast`` broadcasts: files of factors are far smaller than their rows, so Spark's own choice
    by size would bring many of them to the driver at once.
    """
    spark = x.sparkSession
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        return _strategies_compared(x, rank, names, budget, max_rows)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def _strategies_compared(x: DataFrame, rank: int, names: list[str], budget: int, max_rows: int) -> list[tuple[str, str, float | None, float]]:
    scratch = Scratch(x.sparkSession, "compare")
    factors = {m: scratch.put(f, f"m{m}") for m, f in seed_factors(x, rank).items()}
    total = sum((F.sum(F.get("f", r)) for r in range(1, rank)), F.sum(F.get("f", 0)))
    out = []
    for name in names:
        began = time.time()
        try:
            if name == "toolbox":
                got = local_product(x, rank, budget)
            else:
                got = mttkrp(x, 1, factors, rank, name, **({"max_rows": max_rows} if name == "naive" else {})).agg(total.alias("s")).first()["s"]
        except IntermediateExplosion:
            got = None
        out.append((name, "refused" if got is None else "ran", got, time.time() - began))
    return out


def measured_traffic(x: DataFrame, rank: int) -> list[tuple[str, str, float, float]]:
    """(step, method, values by the formula, rows that its plan moved) with shuffled joins, for one tensor and mode 1.

    A row that moves holds up to ``rank`` values, so the measured rows times rank stand beside the formula.
    """
    from .operators.small import gram_rows, rows_times_small

    spark = x.sparkSession
    scratch = Scratch(spark, "traffic")
    factors = {m: scratch.put(f, f"m{m}") for m, f in seed_factors(x, rank).items()}
    p = x.agg(F.count("*").alias("m"), *[F.count_distinct(n).alias(n) for n in "ijk"]).first()
    small = np.eye(rank)
    formula = {(s, n): t for s, n, _, t, _ in costs.all_costs(p["m"], p["i"], p["j"], p["k"], rank, spark.sparkContext.defaultParallelism)}
    plans = [
        ("product", "decoupled", lambda: mttkrp(x, 1, factors, rank, "decoupled")),
        ("product", "per_column", lambda: mttkrp(x, 1, factors, rank, "per_column")),
        ("product", "chained", lambda: mttkrp(x, 1, factors, rank, "chained")),
        ("gram", "column_join", lambda: gram_rows(factors[3], rank, "column_join")),
        ("gram", "row_outer", lambda: gram_rows(factors[3], rank, "row_outer")),
        ("project", "two_stage", lambda: rows_times_small(factors[1], small, "two_stage")),
        ("project", "broadcast", lambda: rows_times_small(factors[1], small, "literal")),
    ]
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        return [(step, name, formula.get((step, name)), measure.traffic(make())["shuffle_rows"]) for step, name, make in plans]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def explosion(x: DataFrame, name: str, rank: int) -> DataFrame:
    """Rows and bytes of the product of two factors against those of the tensor and the decoupled form."""
    p = tensors.tensor_profile(x, name)
    j, k, m = F.col("dim_j").cast("double"), F.col("dim_k").cast("double"), F.col("nnz").cast("double")
    return p.select("tensor", (j * k).alias("product_rows"), ((j * k * rank + m) * 8).alias("naive_bytes"), (F.greatest(j + m, k + m) * 8).alias("decoupled_bytes"))


def threshold_sweep(cells: DataFrame, levels=(1, 2, 3, 5, 10)) -> DataFrame:
    """(least, nnz, dim_i, dim_j, dim_k) of what is left; ``cells`` may carry labels or ids in three columns before v."""
    a, b, c = [x for x in cells.columns if x != "v"]
    # the largest value of each index tells at which levels it is still there: one pass by mode
    out = None
    per_mode = {}
    for name, alias in ((a, "dim_i"), (b, "dim_j"), (c, "dim_k")):
        top = cells.groupBy(name).agg(F.max("v").alias("top"))
        per_mode[alias] = top.agg(*[F.count_if(F.col("top") >= t).alias(f"{alias}_{t}") for t in levels])
    counts = cells.agg(*[F.count_if(F.col("v") >= t).alias(f"nnz_{t}") for t in levels])
    for one in per_mode.values():
        counts = counts.crossJoin(one)  # single rows
    rows = F.array(*[F.struct(F.lit(t).alias("least"), F.col(f"nnz_{t}").alias("nnz"), *[F.col(f"{d}_{t}").alias(d) for d in per_mode]) for t in levels])
    out = counts.select(F.inline(rows))
    return out


def recovery(found: list[set], truth: list[set]) -> float:
    """Share of true groups that are found exactly."""
    return float(np.mean([t in found for t in truth])) if truth else 1.0
