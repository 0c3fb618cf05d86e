"""The dominant step: M(i, r) = sum over nonzeros of v * B(j, r) * C(k, r), in several physical forms.

``naive`` materialises the huge product of B and C and is guarded; every other strategy
avoids it.  All give the same rows, one for each index that a nonzero has and whose
neighbours have factor rows; sums differ only in order.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..errors import guard_rows
from ..plans.planner import blocks_for, choose_for, sizes
from ..schema import MODES, canonical, from_long, narrow
from ..scratch import Scratch, driver_heap, release

#: Rows of the product of two factors that the naive method may build.
NAIVE_ROWS = 20_000_000
#: Bytes of factors that may be broadcast, and the share of the driver's heap that they may take: rows
#: pass through the driver, which holds them several times over while it builds the relation.
BROADCAST_BYTES, HEAP_SHARE = 256 << 20, 16
#: Passes over the tensor for which both factors are broadcast, one of them in slices; slices of a broadcast at most.
WHOLE_PASSES, MOST_SLICES = 3, 16
#: Above this rank the unrolled sums give way to array expressions.
UNROLLED = 32
#: Most buckets of a stored grid; more blocks share buckets.
MOST_BUCKETS = 10_000


def _factor(f: DataFrame, key: str, name: str) -> DataFrame:
    return f.select(F.col("idx").alias(key), F.col("f").alias(name))


def _sums(rank: int, term: Callable[[int], Column]) -> list[Column]:
    return [F.sum(term(r)).alias(f"f{r}") for r in range(rank)]


def _rows(grouped: DataFrame, rank: int) -> DataFrame:
    return narrow(grouped.withColumnRenamed("i", "idx"), rank)


def chained(x: DataFrame, b: DataFrame, c: DataFrame, rank: int, hint: str = "") -> DataFrame:
    """X joined with C on k, the result with B on j, then summed: three passes over m rows, nothing larger.

    ``hint``: the join method asked of Spark, such as ``merge`` or ``shuffle_hash``; unset, it decides.
    """
    asked = lambda f: f.hint(hint) if hint else f
    scaled = x.join(asked(_factor(c, "k", "c")), "k").select("i", "j", F.transform("c", lambda e: e * F.col("v")).alias("n"))
    both = scaled.join(asked(_factor(b, "j", "b")), "j")
    return _rows(both.groupBy("i").agg(*_sums(rank, lambda r: F.get("n", r) * F.get("b", r))), rank)


def factor_bytes(rows: int, rank: int) -> int:
    return rows * (8 * rank + 40)


def broadcast_limit(spark: SparkSession) -> int:
    """Bytes of factors that this session's driver can broadcast."""
    return min(BROADCAST_BYTES, driver_heap(spark) // HEAP_SHARE)


def broadcast(x: DataFrame, b: DataFrame, c: DataFrame, rank: int, limit: int | None = None, rows: tuple[int, int] | None = None, every: DataFrame | None = None) -> DataFrame:
    """Both factors go to every task; only partial sums are shuffled.

    ``rows`` of B and C, where they are known.  Factors that together exceed the limit (unset, what the
    driver can hold) are not broadcast; the smaller one still is, if it fits by itself, after the other is joined.
    ``every``: a table of indices (idx) that get a row of zeros where no nonzero meets two factor rows.
    """
    limit = broadcast_limit(x.sparkSession) if limit is None else limit
    sizes_ = dict(zip("bc", rows or (b.count(), c.count()), strict=True))
    sides, left, sent = {"b": _factor(b, "j", "b"), "c": _factor(c, "k", "c")}, limit, set()
    for name in sorted(sides, key=lambda n: sizes_[n]):
        if factor_bytes(sizes_[name], rank) <= left:
            left -= factor_bytes(sizes_[name], rank)
            sides[name] = F.broadcast(sides[name])
            sent.add(name)
    both = x
    for name in sorted(sides, key=lambda n: (n in sent, n == "b")):  # products of a row travel in no exchange
        both = both.join(sides[name], "j" if name == "b" else "k")
    if every is None:
        return _rows(both.groupBy("i").agg(*_sums(rank, lambda r: F.col("v") * F.get("b", r) * F.get("c", r))), rank)
    terms = both.select("i", *[(F.col("v") * F.get("b", r) * F.get("c", r)).alias(f"t{r}") for r in range(rank)])
    none = every.select(F.col("idx").alias("i"), *[F.lit(0.0).alias(f"t{r}") for r in range(rank)])
    return _rows(terms.unionByName(none).groupBy("i").agg(*_sums(rank, lambda r: F.col(f"t{r}"))), rank)


def slices(rows: tuple[int, int], rank: int, limit: int) -> tuple[str, int, bool] | None:
    """Which of B and C is broadcast in how many slices within the limit, and whether the other one is with each.

    None: it would take too many.
    """
    bytes_ = dict(zip("bc", (factor_bytes(n, rank) for n in rows), strict=True))
    few, many = sorted(bytes_, key=bytes_.get)
    left = limit - bytes_[few]
    if left > 0 and bytes_[many] <= WHOLE_PASSES * left:
        return many, max(1, -(-bytes_[many] // left)), True
    counts = {n: -(-size // max(limit, 1)) for n, size in bytes_.items()}
    name = many if counts[many] == counts[few] else few  # the other one moves with the tensor
    return (name, counts[name], False) if counts[name] <= MOST_SLICES else None


def sliced(x: DataFrame, b: DataFrame, c: DataFrame, rank: int, plan: tuple[str, int, bool] | None = None, every: DataFrame | None = None, scratch: Scratch | None = None) -> DataFrame:
    """One factor is broadcast slice by slice, by a hash of its index; a slice meets the cells of its indices alone.

    So each cell is in one pass, and products of a row travel in no exchange.  Passes follow one another: the
    driver builds one slice at a time, and sums so far are a table of ``scratch``, to be dropped when the result
    is written.  ``plan``: as ``slices`` has it; ``every``: as for ``broadcast``.
    """
    name, n, whole = plan or slices((b.count(), c.count()), rank, broadcast_limit(x.sparkSession)) or ("b", MOST_SLICES, False)
    scratch = scratch or Scratch(x.sparkSession, "slices")
    sides, keys = {"b": _factor(b, "j", "b"), "c": _factor(c, "k", "c")}, {"b": "j", "c": "k"}
    other = "c" if name == "b" else "b"
    of = lambda d, s: d.filter(F.pmod(F.xxhash64(keys[name]), F.lit(n)) == s) if n > 1 else d
    before, sums = None, None if every is None else every.select("idx", F.array(*[F.lit(0.0)] * rank).alias("f"))
    for s in range(n):
        if s:  # the table before it has been read
            table = scratch.put(sums, "sums")
            if before is not None:
                scratch.drop(before)
            release(x.sparkSession)
            before = sums = table
        both = of(x, s).join(F.broadcast(sides[other]) if whole else sides[other].hint("shuffle_hash"), keys[other])
        both = both.join(F.broadcast(of(sides[name], s)), keys[name])
        terms = both.select("i", *[(F.col("v") * F.get("b", r) * F.get("c", r)).alias(f"t{r}") for r in range(rank)])
        if sums is not None:
            terms = terms.unionByName(sums.select(F.col("idx").alias("i"), *[F.get("f", r).alias(f"t{r}") for r in range(rank)]))
        sums = _rows(terms.groupBy("i").agg(*_sums(rank, lambda r: F.col(f"t{r}"))), rank)
    return sums


def fiber(x: DataFrame, b: DataFrame, c: DataFrame, rank: int) -> DataFrame:
    """Sums over k within each (i, j) before B is joined: pays where fibers are few against nonzeros."""
    scaled = x.join(_factor(c, "k", "c"), "k")
    fibers = scaled.groupBy("i", "j").agg(*[F.sum(F.col("v") * F.get("c", r)).alias(f"n{r}") for r in range(rank)])
    both = fibers.join(_factor(b, "j", "b"), "j")
    return _rows(both.groupBy("i").agg(*_sums(rank, lambda r: F.col(f"n{r}") * F.get("b", r))), rank)


def decoupled(x: DataFrame, b: DataFrame, c: DataFrame, rank: int, combine_key: str = "ijk") -> DataFrame:
    """Two independent products brought together: values with C, the support with B, matched cell by cell.

    ``combine_key="i"`` deals both sides by the target index, so that the match and the sum
    share one exchange (where the session allows joins on a part of their keys).
    """
    with_c = x.join(_factor(c, "k", "c"), "k").select("i", "j", "k", F.transform("c", lambda e: e * F.col("v")).alias("n1"))
    with_b = x.select("i", "j", "k").join(_factor(b, "j", "b"), "j").select("i", "j", "k", F.col("b").alias("n2"))
    if combine_key == "i":
        with_c, with_b = with_c.repartition("i"), with_b.repartition("i")
    both = with_c.join(with_b, ["i", "j", "k"])
    return _rows(both.groupBy("i").agg(*_sums(rank, lambda r: F.get("n1", r) * F.get("n2", r))), rank)


def per_column(x: DataFrame, b: DataFrame, c: DataFrame, rank: int) -> DataFrame:
    """The decoupled form one column after the other: R passes over the tensor, for comparison."""
    columns = None
    for r in range(rank):
        with_c = x.join(c.select(F.col("idx").alias("k"), F.get("f", r).alias("c")), "k").select("i", "j", "k", (F.col("v") * F.col("c")).alias("n1"))
        with_b = x.select("i", "j", "k").join(b.select(F.col("idx").alias("j"), F.get("f", r).alias("n2")), "j")
        one = with_c.join(with_b, ["i", "j", "k"]).groupBy("i").agg(F.sum(F.col("n1") * F.col("n2")).alias("x")).select(F.col("i").alias("idx"), F.lit(r).alias("r"), "x")
        columns = one if columns is None else columns.unionByName(one)
    return from_long(columns, rank)


def khatri_rao(b: DataFrame, c: DataFrame, max_rows: int = NAIVE_ROWS) -> DataFrame:
    """(j, k, p): entrywise products of every row of B with every row of C."""
    guard_rows("the product of all factor rows", b.count() * c.count(), max_rows)
    return _factor(b, "j", "b").crossJoin(_factor(c, "k", "c")).select("j", "k", F.zip_with("b", "c", lambda p, q: p * q).alias("p"))


def naive(x: DataFrame, b: DataFrame, c: DataFrame, rank: int, max_rows: int = NAIVE_ROWS) -> DataFrame:
    """Baseline.  The product is written out on purpose: as one plan, Spark would factor it away."""
    product = Scratch(x.sparkSession, "khatri-rao").put(khatri_rao(b, c, max_rows), "product")
    return _rows(x.join(product, ["j", "k"]).groupBy("i").agg(*_sums(rank, lambda r: F.col("v") * F.get("p", r))), rank)


# ---- the grid: the tensor lies still in blocks, factor rows are routed to them


@dataclass(frozen=True)
class Blocks:
    """A tensor dealt to side x side x side blocks by hashes of its indices.

    ``cells`` is (block, i, j, k, v).  Stored by ``store_blocks``, it is bucketed by block, so
    that products move factor rows only; it serves all three modes.
    """

    cells: DataFrame
    side: int
    name: str | None = None


def _part(column: str, n: int) -> Column:
    return F.pmod(F.xxhash64(F.col(column)), F.lit(n)).cast("int")


def blocked(x: DataFrame, side: int) -> DataFrame:
    block = (_part("i", side) * side + _part("j", side)) * side + _part("k", side)
    return x.select(block.cast("int").alias("block"), *MODES, "v")


def store_blocks(x: DataFrame, side: int | None = None, name: str | None = None) -> Blocks:
    """Writes the blocks once, bucketed by block (one bucket a block up to ``MOST_BUCKETS``)."""
    spark = x.sparkSession
    side = side or blocks_for(x.count())
    name = name or f"trifold_blocks_{uuid.uuid4().hex}"
    buckets = min(side**3, MOST_BUCKETS)
    dealt = blocked(x, side).repartition(buckets, "block")
    dealt.write.mode("overwrite").format("parquet").bucketBy(buckets, "block").sortBy("block").saveAsTable(name)
    return Blocks(spark.table(name), side, name)


def drop_blocks(name: str, spark) -> None:
    spark.sql(f"DROP TABLE IF EXISTS {name}")


def grid(blocks: Blocks, mode: int, factors: dict[int, DataFrame], rank: int) -> DataFrame:
    """One product over blocks: each factor row goes to the side^2 blocks that may need it, partial rows come out.

    Ids are spread by a hash, so a hot slice is shared by side^2 blocks.
    """
    side = blocks.side
    others = [m for m in (1, 2, 3) if m != mode]
    routed = None
    for number, m in enumerate(others):
        axes = [F.explode(F.sequence(F.lit(0), F.lit(side - 1))) if n != m else _part("idx", side) for n in (1, 2, 3)]
        rows = factors[m].select("idx", "f", F.lit(number).alias("factor"))
        for axis, place in zip("pqs", axes, strict=True):
            rows = rows.withColumn(axis, place)
        rows = rows.select(((F.col("p") * side + F.col("q")) * side + F.col("s")).cast("int").alias("block"), "factor", "idx", "f")
        routed = rows if routed is None else routed.unionByName(rows)
    target, columns = MODES[mode - 1], [MODES[m - 1] for m in others]

    def kernel(key: tuple, own: pa.Table, rows: pa.Table) -> pa.Table:
        del key
        out_schema = pa.schema([("idx", pa.int64()), *[(f"f{r}", pa.float64()) for r in range(rank)]])
        if not own.num_rows or not rows.num_rows:
            return out_schema.empty_table()
        factor, ids = rows["factor"].to_numpy(), rows["idx"].to_numpy()
        f = rows["f"].combine_chunks().flatten().to_numpy().reshape(-1, rank)
        keep = np.ones(own.num_rows, dtype=bool)
        terms = own["v"].to_numpy()[:, None]
        for number, column in enumerate(columns):
            mine = np.flatnonzero(factor == number)
            order = mine[np.argsort(ids[mine], kind="stable")]
            wanted = own[column].to_numpy()
            at = np.minimum(np.searchsorted(ids[order], wanted), max(len(order) - 1, 0))
            hit = ids[order][at] == wanted if len(order) else np.zeros(len(wanted), dtype=bool)
            keep &= hit
            terms = terms * (f[order][at] if len(order) else np.zeros((len(wanted), rank)))
        indices, place = np.unique(own[target].to_numpy()[keep], return_inverse=True)
        sums = np.stack([np.bincount(place, weights=t, minlength=len(indices)) for t in terms[keep].T]) if len(indices) else np.zeros((rank, 0))
        return pa.Table.from_arrays([pa.array(indices, pa.int64()), *[pa.array(x, pa.float64()) for x in sums]], schema=out_schema)

    schema = "idx bigint, " + ", ".join(f"f{r} double" for r in range(rank))
    partial = blocks.cells.groupBy("block").cogroup(routed.groupBy("block")).applyInArrow(kernel, schema)
    return narrow(partial.groupBy("idx").agg(*[F.sum(f"f{r}").alias(f"f{r}") for r in range(rank)]), rank)


def arrays(x: DataFrame, b: DataFrame, c: DataFrame, rank: int) -> DataFrame:
    """The chained form for large ranks: products stay arrays and are summed in Arrow batches."""
    scaled = x.join(_factor(c, "k", "c"), "k").join(_factor(b, "j", "b"), "j").select("i", F.zip_with("b", "c", lambda p, q: p * q * F.col("v")).alias("n"))

    def local(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, place = np.unique(batch["i"].to_numpy(), return_inverse=True)
            sums = np.zeros((len(ids), rank))
            np.add.at(sums, place, batch["n"].flatten().to_numpy().reshape(-1, rank))
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, rank)), pa.array(np.tile(np.arange(rank, dtype=np.int32), len(ids))), pa.array(sums.ravel())], names=["idx", "r", "x"])

    partial = scaled.mapInArrow(local, "idx bigint, r int, x double").groupBy("idx", "r").agg(F.sum("x").alias("x"))
    return partial.groupBy("idx").agg(F.transform(F.array_sort(F.collect_list(F.struct("r", "x"))), lambda s: s["x"]).alias("f"))


STRATEGIES = {"chained": chained, "broadcast": broadcast, "sliced": sliced, "fiber": fiber, "decoupled": decoupled, "per_column": per_column, "naive": naive, "grid": grid, "arrays": arrays}


def mttkrp(x: DataFrame, mode: int, factors: dict[int, DataFrame], rank: int, strategy: str = "auto", blocks: Blocks | None = None, **options) -> DataFrame:
    """The product for one mode; ``factors`` by mode (that of the target mode is not read).

    ``auto`` takes the grid only where ``blocks`` are stored; ``grid`` without them deals them for this call.
    """
    own, first, second = canonical(x, mode)
    b, c = factors[first], factors[second]
    if strategy == "auto":
        strategy = "arrays" if rank > UNROLLED else choose_for(sizes(own, b, c), rank, broadcast_limit(x.sparkSession), blocks.side**3 if blocks else 0)
    if strategy == "grid":
        if blocks is None:
            side = options.get("side") or max(2, blocks_for(x.count()))
            blocks = Blocks(blocked(x, side), side)
        return grid(blocks, mode, factors, rank)
    return STRATEGIES[strategy](own, b, c, rank, **options)


def mttkrp_n(x: DataFrame, modes: list[str], target: str, factors: dict[str, DataFrame], rank: int) -> DataFrame:
    """Any number of modes: one join for each mode but the target."""
    joined = x
    others = [m for m in modes if m != target]
    for m in others:
        joined = joined.join(factors[m].select(F.col("idx").alias(m), F.col("f").alias(f"f_{m}")), m)

    def term(r: int) -> Column:
        out = F.col("v")
        for m in others:
            out = out * F.get(f"f_{m}", r)
        return out

    return _rows(joined.groupBy(F.col(target).alias("i")).agg(*_sums(rank, term)), rank)
