"""Alternating least squares and what surrounds it: initialisation, weights, fit, extensions.

Iteration boundaries are tables in the shared folder; the tables of a sweep are dropped as
soon as the next one has replaced them, so that a lost executor costs one sweep at most.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import CELL_BYTES, Profile, blocks_for, choose_for, profile
from ..schema import COO, FACTOR, MODES, canonical, from_long, narrow, touched, wide
from ..scratch import Scratch, release
from .linear import reconstruct
from .mttkrp import BROADCAST_BYTES, UNROLLED, Blocks, broadcast_limit, drop_blocks, factor_bytes, mttkrp, slices, store_blocks
from .small import filled, gram, gram_and_filled, pinv_psd, rows_times_small

#: Strongest cells that one scan gathers for a start; cells from which the shuffle files of an
#: update are worth a collection of garbage.
STRONGEST, RELEASED = 1_000, 1 << 22
#: Of the strongest cells, those whose fibers one scan gathers.
AHEAD = 40


@dataclass
class CpModel:
    """Unit-column factors by mode, the weight of each component, and the fit after each sweep."""

    factors: dict[int, DataFrame]
    weights: np.ndarray
    rank: int
    fits: list[float] = field(default_factory=list)
    seconds: list[float] = field(default_factory=list)

    def weight_rows(self) -> DataFrame:
        spark = self.factors[1].sparkSession
        return spark.createDataFrame([(r, float(w)) for r, w in enumerate(self.weights)], "r int, lambda double")

    def weighted(self, mode: int) -> DataFrame:
        return self.factors[mode].select("idx", F.array(*[F.get("f", r) * F.lit(float(w)) for r, w in enumerate(self.weights)]).alias("f"))


# ---- initialisation


def hashed_factor(indices: DataFrame, mode: int, rank: int, seed: int = 0) -> DataFrame:
    """Uniform numbers in (0, 1) that follow from the index, the column and a seed alone."""
    prime = 2147483647

    def entry(r: int):
        x = (F.col("idx") % prime * 7919 + (r * 104729 + mode * 1299709 + seed * 15485863)) % prime
        for _ in range(2):
            x = x * 48271 % prime
        return x / F.lit(float(prime))

    return indices.select("idx", F.array(*[entry(r) for r in range(rank)]).alias("f"))


def _numbered(columns: list[DataFrame], name: str) -> DataFrame:
    return reduce(DataFrame.unionByName, [c.select("idx", F.lit(n).alias(name), "x") for n, c in enumerate(columns)])


def fiber_factors(x: DataFrame, rank: int, seed: int = 0) -> dict[int, DataFrame]:
    """Columns from the two fibers through the largest entry left; then their cells are masked.

    The tensor stays as it is: picked fibers are small relations.  The next largest entry is looked for
    among the strongest cells, gathered in one scan; only where all of those are masked does a further
    scan gather others.  Needs few dense ones of random starts; where masking uses up the support, hashed columns follow.
    """
    spark = x.sparkSession
    scratch = Scratch(spark, "fiber-init")
    columns: dict[int, list[DataFrame]] = {2: [], 3: []}  # (idx, x) of each picked fiber: rows of fibers, not of the tensor

    def unmasked() -> DataFrame:
        """Without the cells whose two indices lie on the same picked fibers."""
        cells = x
        for mode in (2, 3) if columns[2] else ():
            of = _numbered(columns[mode], "n").groupBy("idx").agg(F.collect_set("n").alias(f"n{mode}"))
            cells = cells.join(of.withColumnRenamed("idx", MODES[mode - 1]), MODES[mode - 1], "left")
        return cells.filter(~F.coalesce(F.arrays_overlap("n2", "n3"), F.lit(False))).select(*MODES, "v") if columns[2] else cells

    def on_fiber(mode: int, n: int) -> set[int]:
        """Of the indices of the strongest cells, those on one picked fiber."""
        asked = sorted({c[mode - 1] for c in strongest})
        return {r["idx"] for r in columns[mode][n].filter(F.col("idx").isin(asked)).select("idx").collect()}

    def fibers_of(cells: list[tuple[int, int, int]]) -> DataFrame:
        """The cells on the two fibers of each of those cells, from one scan."""
        through = [(F.col("i") == i) & ((F.col("k") == k) | (F.col("j") == j)) for i, j, k in cells]
        return scratch.put(x.filter(F.col("i").isin(sorted({c[0] for c in cells})) & reduce(lambda a, b: a | b, through)), "near")

    near, ahead = x, []
    strongest: list[tuple[int, int, int]] = []  # first the largest entry, first in order among equals
    held: dict[int, list[set[int]]] = {2: [], 3: []}
    for n in range(rank):
        masked = lambda c: any(c[1] in a and c[2] in b for a, b in zip(held[2], held[3], strict=True))
        strongest = [c for c in strongest if not masked(c)]
        if not strongest:  # every other cell left comes after those that were gathered
            strongest = [(r["i"], r["j"], r["k"]) for r in unmasked().orderBy(F.abs("v").desc(), *MODES).select(*MODES).limit(STRONGEST).collect()]
            held = {m: [on_fiber(m, p) for p in range(n)] for m in (2, 3)} if strongest else held
        if not strongest:
            break
        i, j, k = strongest[0]
        if strongest[0] not in ahead:
            scratch.drop(near)
            ahead = strongest[:AHEAD]
            near = fibers_of(ahead)
        both = scratch.put(near.filter((F.col("i") == i) & ((F.col("k") == k) | (F.col("j") == j))).select("j", "k", "v"), "fibers")
        for mode, own, fixed, value, other in ((2, "j", "k", k, 3), (3, "k", "j", j, 2)):
            one = both.filter(F.col(fixed) == value).select(F.col(own).alias("idx"), F.col("v").alias("x"))
            # a cell of this fiber is masked where its own index lies on a picked fiber whose partner holds the fixed one
            hiding = [columns[mode][p].select("idx") for p in range(n) if value in held[other][p]]
            if hiding:
                one = scratch.put(one.join(reduce(DataFrame.unionByName, hiding).distinct(), "idx", "left_anti"), "fiber")
            columns[mode].append(one)
        for mode in (2, 3):
            held[mode].append(on_fiber(mode, n))
    scratch.drop(near)
    out = {1: hashed_factor(touched(x, 1), 1, rank, seed)}
    for mode in (2, 3):
        base = touched(x, mode)
        if columns[mode]:
            picked = len(columns[mode])
            base = base.join(wide(from_long(_numbered(columns[mode], "r"), picked), picked), "idx", "left").fillna(0.0)
        for r in range(len(columns[mode]), rank):
            base = base.withColumn(f"f{r}", F.pmod(F.xxhash64("idx", F.lit(r), F.lit(mode), F.lit(seed)), F.lit(1_000_003)) / F.lit(1_000_003.0))
        out[mode] = narrow(base, rank)
    return out


def init_factors(x: DataFrame, rank: int, how: str = "hash", seed: int = 0) -> dict[int, DataFrame]:
    """``hash``, ``random`` (another stream of numbers each seed), ``normal`` or ``fiber``."""
    if how == "fiber":
        return fiber_factors(x, rank, seed)
    if how == "hash":
        return {m: hashed_factor(touched(x, m), m, rank, seed) for m in (1, 2, 3)}
    gen = F.rand if how == "random" else F.randn
    # numbers that depend on row order are fixed by writing them before use
    scratch = Scratch(x.sparkSession, "random-init")
    return {m: scratch.put(touched(x, m).select("idx", F.array(*[gen(seed * 1000 + m * 100 + r) for r in range(rank)]).alias("f")), f"m{m}") for m in (1, 2, 3)}


# ---- one update and the loop


def update_factor(x: DataFrame, mode: int, factors: dict[int, DataFrame], rank: int, strategy: str = "auto", order: str = "left", grams: dict[int, np.ndarray] | None = None, project: str = "literal", max_rows: int = 5_000_000) -> DataFrame:
    """The least-squares factor of one mode with the other two held fixed (columns not normalised)."""
    others = [m for m in (1, 2, 3) if m != mode]
    g = grams or {m: gram(factors[m], rank, "auto") for m in others}
    inverse = pinv_psd(g[others[0]] * g[others[1]])
    if order == "right":
        return _right_first(x, mode, factors, rank, inverse, max_rows)
    return rows_times_small(mttkrp(x, mode, factors, rank, strategy), inverse, project)


def _right_first(x: DataFrame, mode: int, factors: dict[int, DataFrame], rank: int, inverse: np.ndarray, max_rows: int) -> DataFrame:
    """Baseline order: the huge product times the small matrix, then the tensor.  Guarded."""
    from .mttkrp import khatri_rao

    own, first, second = canonical(x, mode)
    product = khatri_rao(factors[first], factors[second], max_rows).select("j", "k", F.col("p").alias("f"))
    # the pair (j, k) rides along as the index of a tall matrix
    scaled = rows_times_small(product.select(F.struct("j", "k").alias("idx"), "f"), inverse).select("idx.j", "idx.k", "f")
    scaled = Scratch(x.sparkSession, "right-first").put(scaled, "product")
    grouped = own.join(scaled, ["j", "k"]).groupBy("i").agg(*[F.sum(F.col("v") * F.get("f", r)).alias(f"f{r}") for r in range(rank)])
    return narrow(grouped.withColumnRenamed("i", "idx"), rank)


def _shrink(f: DataFrame, rank: int, l1: float, nonneg: bool) -> DataFrame:
    if not l1 and not nonneg:
        return f
    out = []
    for r in range(rank):
        c = F.get("f", r)
        if nonneg:
            out.append(F.greatest(c - l1, F.lit(0.0)))
        else:
            out.append(F.signum(c) * F.greatest(F.abs(c) - l1, F.lit(0.0)))
    return f.select("idx", F.array(*out).alias("f"))


def _plans(x: DataFrame, about: Profile, factors: dict[int, DataFrame], rank: int, strategy: str, store: bool = True) -> tuple[dict[int, tuple], Blocks | None]:
    """By mode the strategy and the rows of the two factors it reads, and blocks, stored if any mode uses them.

    Without ``store``, blocks that ``auto`` chose are left to be stored when a product reads them.
    """
    if strategy not in ("auto", "grid"):
        return {m: (strategy, None) for m in (1, 2, 3)}, None
    side = blocks_for(about.nnz)
    if strategy == "grid":
        return {m: ("grid", None) for m in (1, 2, 3)}, store_blocks(x, max(2, side))
    rows, limit = {m: f.count() for m, f in factors.items()}, min(BROADCAST_BYTES, broadcast_limit(x.sparkSession))
    plans = {}
    for mode in (1, 2, 3):
        s = about.sizes(mode, rows)
        plans[mode] = ("arrays" if rank > UNROLLED else choose_for(s, rank, limit, side**3), (s.rows_b, s.rows_c))
    return plans, store_blocks(x, side) if store and any(p == "grid" for p, _ in plans.values()) else None


def _slices_pay(chosen: str, rows: tuple[int, int], own: tuple[int, int], rank: int, limit: int) -> tuple[str, int, bool] | None:
    """The slices in which to broadcast a factor's rows that are not zeros, where those of both don't fit at once.

    The other methods then move products of rows with the tensor; the grid moves none.
    """
    if own == rows or chosen not in ("fiber", "chained") or sum(own) * factor_bytes(1, rank) <= limit:
        return None
    return slices(own, rank, limit)


def _broadcast_pays(chosen: str, rows: tuple[int, int], own: tuple[int, int], nnz: int, rank: int, limit: int) -> bool:
    """Whether to broadcast the rows of two factors that are not zeros, ``own`` of their ``rows``, or the fewer of them.

    Then the tensor moves once at most, with the rest of the other factor.
    """
    width, (few, many) = factor_bytes(1, rank), sorted(own)
    if own == rows or few * width > limit:
        return False
    return sum(own) * width <= limit or chosen != "grid" or nnz * CELL_BYTES + many * width < 2 * sum(rows) * blocks_for(nnz) ** 2 * width


def cp_als(x: DataFrame, rank: int, sweeps: int = 10, tol: float | None = None, init: str | dict[int, DataFrame] = "hash", strategy: str = "auto", seed: int = 0, l1: float = 0.0, nonneg: bool = False, normalise: bool = True, scratch: Scratch | None = None) -> CpModel:
    """Rank-R decomposition.  ``tol`` unset: a fixed number of sweeps; else stop when the fit gains less.

    Extensions: ``l1`` soft-thresholds each updated factor (relative to unit columns),
    ``nonneg`` projects it on the non-negative orthant.
    """
    import time

    scratch = scratch or Scratch(x.sparkSession, "als")
    factors = dict(init) if isinstance(init, dict) else init_factors(x, rank, init, seed)
    if sweeps:  # of the mode that is updated first, only the indices are read
        factors[1] = factors[1].select("idx", F.lit(None).cast("array<double>").alias("f"))
    factors = {m: scratch.put(f, f"init{m}") for m, f in factors.items()}
    grams, own_rows = {}, {}  # of each factor, and how many of its rows are not zeros
    for m in (2, 3):
        grams[m], own_rows[m] = gram_and_filled(factors[m], rank)
    # the tensor is scanned once for all choices; its indices and so the rows of factors stay the same
    about = profile(x)
    norm_x = about.squares
    plans, stored = _plans(x, about, factors, rank, strategy, store=False)
    limit = min(BROADCAST_BYTES, broadcast_limit(x.sparkSession))
    passes = Scratch(x.sparkSession, "passes")

    def product(mode: int) -> DataFrame:
        nonlocal stored
        chosen, rows = plans[mode]
        others = [m for m in (1, 2, 3) if m != mode]
        own = tuple(own_rows[m] for m in others)
        if rows and rank <= UNROLLED and (cut := _slices_pay(chosen, rows, own, rank, limit)):
            return mttkrp(x, mode, {m: filled(factors[m]) for m in others}, rank, "sliced", plan=cut, every=factors[mode], scratch=passes)
        if rows and rank <= UNROLLED and _broadcast_pays(chosen, rows, own, about.nnz, rank, limit):
            return mttkrp(x, mode, {m: filled(factors[m]) for m in others}, rank, "broadcast", rows=own, every=factors[mode])
        if chosen == "grid" and stored is None:
            stored = store_blocks(x, blocks_for(about.nnz))
        options = {"rows": rows} if chosen == "broadcast" and rows else {}
        return mttkrp(x, mode, factors, rank, chosen, blocks=stored, **options)

    model = CpModel(factors, np.ones(rank), rank)
    plain = not l1 and not nonneg
    held = dict(factors)  # the tables that the factors read
    for _ in range(sweeps):
        began = time.time()
        inner = np.zeros(rank)
        for mode in (1, 2, 3):
            others = [m for m in (1, 2, 3) if m != mode]
            square = grams[others[0]] * grams[others[1]]
            # one write and one small aggregate a mode: norms are on the diagonal of the Gram matrix
            raw = scratch.put(_shrink(rows_times_small(product(mode), pinv_psd(square)), rank, 0.0, nonneg), f"raw{mode}")
            passes.drop_all()
            g, own_rows[mode] = gram_and_filled(raw, rank)
            norms = np.sqrt(np.maximum(np.diag(g), 0.0)) if normalise else np.ones(rank)
            scale = np.divide(1.0, norms, out=np.zeros(rank), where=norms > 0)
            new = raw.select("idx", F.array(*[F.get("f", r) * F.lit(float(scale[r])) for r in range(rank)]).alias("f"))
            if plain:
                # the product is the raw factor times the square matrix, so its inner product with the factor is known
                table, inner, g = raw, np.diag(square @ g) * scale, g * np.outer(scale, scale)
            else:
                if mode == 3:
                    last = product(mode)
                table = new = scratch.put(_shrink(new, rank, l1, nonneg), f"factor{mode}")
                g, own_rows[mode] = gram_and_filled(new, rank)
                if mode == 3:
                    inner = _inner(last, new, rank)
                scratch.drop(raw)
            scratch.drop(held[mode])
            if about.nnz >= RELEASED:
                release(x.sparkSession)
            factors[mode], held[mode], grams[mode], model.weights = new, table, g, norms
        model.factors = factors
        model.fits.append(_fit(norm_x, inner, model.weights, grams))
        model.seconds.append(time.time() - began)
        if tol is not None and len(model.fits) > 1 and abs(model.fits[-1] - model.fits[-2]) < tol:
            break
    if stored:  # the factors are tables of their own
        drop_blocks(stored.name, x.sparkSession)
    return model


def _inner(product: DataFrame, factor: DataFrame, rank: int) -> np.ndarray:
    joined = product.withColumnRenamed("f", "m").join(factor, "idx")
    row = joined.agg(*[F.coalesce(F.sum(F.get("m", r) * F.get("f", r)), F.lit(0.0)).alias(f"s{r}") for r in range(rank)]).first()
    return np.array(list(row), dtype=float)


def _fit(norm_x: float, inner: np.ndarray, weights: np.ndarray, grams: dict[int, np.ndarray]) -> float:
    """1 - |X - model| / |X| from numbers at hand, without a dense tensor."""
    model = float(weights @ (grams[1] * grams[2] * grams[3]) @ weights)
    left = max(norm_x - 2 * float(weights @ inner) + model, 0.0)
    return 1.0 - math.sqrt(left) / math.sqrt(norm_x) if norm_x else 1.0


def fit_on_support(x: DataFrame, model: CpModel) -> float:
    """1 - |X - model| / |X| over the stored cells only: direct, exact near a perfect fit."""
    both = reconstruct(x, model.factors, list(model.weights))
    row = both.agg(F.sum((F.col("v") - F.col("fitted")) ** 2).alias("e"), F.sum(F.col("v") ** 2).alias("n")).first()
    return 1.0 - math.sqrt((row["e"] or 0.0) / row["n"]) if row["n"] else 1.0


def fix_signs(model: CpModel) -> CpModel:
    """The largest entry of each column of the first two factors becomes positive; signs move to the third."""
    flip = np.ones(model.rank)
    factors = dict(model.factors)
    for mode in (1, 2):
        tops = [F.max_by(F.get("f", r), F.struct(F.abs(F.get("f", r)), -F.col("idx"))).alias(f"t{r}") for r in range(model.rank)]
        row = factors[mode].agg(*tops).first()
        sign = np.array([-1.0 if (row[f"t{r}"] or 0.0) < 0 else 1.0 for r in range(model.rank)])
        factors[mode] = rows_times_small(factors[mode], np.diag(sign))
        flip *= sign
    factors[3] = rows_times_small(factors[3], np.diag(flip))
    return CpModel(factors, model.weights, model.rank, model.fits, model.seconds)


def multi_start(x: DataFrame, rank: int, seeds: list[int], **options) -> CpModel:
    """The best fit of several starts."""
    return max((cp_als(x, rank, seed=s, **options) for s in seeds), key=lambda m: m.fits[-1])


# ---- matrices: bilinear decomposition and truncated SVD


def bilinear(m: DataFrame, rank: int, sweeps: int = 20, **options) -> CpModel:
    """(i, j, v) as a tensor whose third mode has one index."""
    return cp_als(m.select("i", "j", F.lit(0).cast("bigint").alias("k"), "v"), rank, sweeps, **options)


def truncated_svd(m: DataFrame, rank: int, sweeps: int = 15, seed: int = 0) -> tuple[DataFrame, np.ndarray, DataFrame]:
    """Subspace iteration: sparse products by joins, orthonormal columns by the R x R Gram matrix."""
    scratch = Scratch(m.sparkSession, "svd")
    right = scratch.put(hashed_factor(m.select(F.col("j").alias("idx")).distinct(), 2, rank, seed), "start")

    def times(f: DataFrame, inner: str, to: str) -> DataFrame:
        joined = m.join(f.select(F.col("idx").alias(inner), "f"), inner)
        return narrow(joined.groupBy(F.col(to).alias("idx")).agg(*[F.sum(F.col("v") * F.get("f", r)).alias(f"f{r}") for r in range(rank)]), rank)

    held: list[DataFrame] = []

    def orthonormal(f: DataFrame) -> DataFrame:
        own = scratch.put(f, "raw")
        if len(held) > 1:
            scratch.drop(held.pop(0))  # the new table was made from the one after it
        held.append(own)
        values, vectors = np.linalg.eigh(gram(own, rank, "auto"))
        keep = values > 1e-14 * max(values.max(), 1e-300)
        return rows_times_small(own, vectors * np.where(keep, 1 / np.sqrt(np.where(keep, values, 1)), 0.0))

    right = orthonormal(right)
    for _ in range(sweeps):
        left = orthonormal(times(right, "j", "i"))
        right = orthonormal(times(left, "i", "j"))
    image = scratch.put(times(right, "j", "i"), "image")
    values, vectors = np.linalg.eigh(gram(image, rank, "auto"))
    order = np.argsort(-values)
    values, vectors = np.sqrt(np.maximum(values[order], 0)), vectors[:, order]
    scale = np.divide(1.0, values, out=np.zeros_like(values), where=values > 1e-12)
    return rows_times_small(image, vectors * scale), values, rows_times_small(right, vectors)


# ---- Tucker-3


def tucker_hooi(x: DataFrame, ranks: tuple[int, int, int], sweeps: int = 5, seed: int = 0) -> tuple[dict[int, DataFrame], np.ndarray]:
    """A core that is not diagonal: each factor spans the leading subspace of the tensor contracted with the others.

    The contraction is R2 * R3 numbers a row; its Gram matrix, (R2 R3) square, is all that the driver sees.
    """
    scratch = Scratch(x.sparkSession, "tucker")
    factors = {}
    for mode, rank in zip((1, 2, 3), ranks, strict=True):
        start = scratch.put(hashed_factor(touched(x, mode), mode, rank, seed), "start")
        values, vectors = np.linalg.eigh(gram(start, rank, "auto"))
        factors[mode] = scratch.put(rows_times_small(start, vectors / np.sqrt(values)), "start-q")

    def contracted(mode: int) -> tuple[DataFrame, int]:
        own, first, second = canonical(x, mode)
        p, q = ranks[first - 1], ranks[second - 1]
        with_c = own.join(factors[second].select(F.col("idx").alias("k"), F.col("f").alias("c")), "k")
        fibers = with_c.groupBy("i", "j").agg(*[F.sum(F.col("v") * F.get("c", s)).alias(f"n{s}") for s in range(q)])
        both = fibers.join(factors[first].select(F.col("idx").alias("j"), F.col("f").alias("b")), "j")
        sums = [F.sum(F.get("b", r) * F.col(f"n{s}")).alias(f"f{r * q + s}") for r in range(p) for s in range(q)]
        return narrow(both.groupBy(F.col("i").alias("idx")).agg(*sums), p * q), p * q

    for _ in range(sweeps):
        for mode in (1, 2, 3):
            y, width = contracted(mode)
            y = scratch.put(y, "contracted")
            values, vectors = np.linalg.eigh(gram(y, width, "auto"))
            order = np.argsort(-values)[: ranks[mode - 1]]
            scale = np.divide(1.0, np.sqrt(np.maximum(values[order], 0)), out=np.zeros(len(order)), where=values[order] > 1e-12 * max(values.max(), 1e-300))
            factors[mode] = rows_times_small(y, vectors[:, order] * scale)
    y, width = contracted(1)
    joined = y.withColumnRenamed("f", "y").join(factors[1], "idx")
    cells = [F.sum(F.get("f", r) * F.get("y", c)).alias(f"g{r}_{c}") for r in range(ranks[0]) for c in range(width)]
    row = joined.agg(*cells).first()
    return factors, np.array([v or 0.0 for v in row], dtype=float).reshape(ranks)


# ---- stored models


def save_model(model: CpModel, path: str) -> None:
    import json

    spark = model.factors[1].sparkSession
    for m, f in model.factors.items():
        f.write.mode("overwrite").parquet(f"{path}/factor{m}")
    about = json.dumps({"rank": model.rank, "weights": [float(w) for w in model.weights], "fits": [float(f) for f in model.fits]})
    spark.createDataFrame([(about,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/about")


def load_model(spark, path: str) -> CpModel:
    import json

    about = json.loads(spark.read.text(f"{path}/about").first()[0])
    factors = {m: spark.read.schema(FACTOR).parquet(f"{path}/factor{m}") for m in (1, 2, 3)}
    return CpModel(factors, np.array(about["weights"]), about["rank"], about["fits"])


__all__ = ["COO", "CpModel", "bilinear", "cp_als", "fit_on_support", "fix_signs", "init_factors", "load_model", "multi_start", "save_model", "truncated_svd", "tucker_hooi", "update_factor"]
