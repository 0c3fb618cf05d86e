"""Choices made before Catalyst sees a plan: it knows no algebra."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of the stored cells of one grid block, and of a cell.
BLOCK_BYTES, CELL_BYTES = 64 << 20, 32


@dataclass(frozen=True)
class Sizes:
    nnz: int
    fibers: int
    rows_b: int
    rows_c: int


@dataclass(frozen=True)
class Profile:
    """What every choice about one tensor needs, from one scan of it; pairs of modes are estimated."""

    nnz: int
    squares: float
    fibers: dict[tuple[int, int], int]

    def sizes(self, mode: int, rows: dict[int, int]) -> Sizes:
        """``rows`` of the factors by mode."""
        first, second = [m for m in (1, 2, 3) if m != mode]
        return Sizes(self.nnz, min(self.nnz, self.fibers[tuple(sorted((mode, first)))]), rows[first], rows[second])


def profile(x: DataFrame) -> Profile:
    pairs = {(1, 2): ("i", "j"), (1, 3): ("i", "k"), (2, 3): ("j", "k")}
    row = x.agg(F.count("*").alias("m"), F.coalesce(F.sum(F.col("v") * F.col("v")), F.lit(0.0)).alias("s"), *[F.approx_count_distinct(F.struct(*p)).alias(f"p{a}{b}") for (a, b), p in pairs.items()]).first()
    return Profile(row["m"], row["s"], {(a, b): row[f"p{a}{b}"] for a, b in pairs})


def sizes(x: DataFrame, b: DataFrame, c: DataFrame) -> Sizes:
    """Estimates good enough for a choice; exact distinct counts would cost a shuffle of the tensor."""
    row = x.agg(F.count("*").alias("m"), F.approx_count_distinct(F.struct("i", "j")).alias("f")).first()
    return Sizes(row["m"], min(row["f"], row["m"]), b.count(), c.count())


def blocks_for(nnz: int) -> int:
    """Side of the grid: blocks of about ``BLOCK_BYTES``, as many along each mode."""
    side = 1
    while side**3 * BLOCK_BYTES < nnz * CELL_BYTES:
        side += 1
    return side


def choose_for(s: Sizes, rank: int, broadcast_bytes: int, grid_blocks: int = 0) -> str:
    """Broadcast while both factors together fit; else the grid (of so many blocks, 0 if there is
    none) where its traffic is least; else fibers if few; else chained."""
    width = 8 * rank + 40
    side = round(grid_blocks ** (1 / 3)) if grid_blocks else 0
    if (s.rows_b + s.rows_c) * width <= broadcast_bytes:
        return "broadcast"
    if side > 1 and 2 * (s.rows_b + s.rows_c) * side * side * width < s.nnz * (CELL_BYTES + width):
        return "grid"
    return "fiber" if s.fibers < 0.5 * s.nnz else "chained"


def choose_order(nnz: int, i: int, j: int, k: int, rank: int) -> str:
    """Left: tensor product first, small matrix last.  Right: the small matrix into the huge product first."""
    left = 2 * nnz * rank + 2 * i * rank**2
    right = 2 * nnz * rank + 2 * j * k * rank**2
    return "left" if left <= right else "right"
