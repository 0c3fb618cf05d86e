"""Connected components of a graph held as a table of links.

Alternating large-star and small-star steps: every vertex points its larger
neighbours (then its smaller ones) at the least vertex it knows.  Each step is an
aggregate that combines before its shuffle and a join that may be split where one
vertex has very many links; the number of steps grows with the logarithm of the
longest path.  Only links travel; vertices without links never enter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch

MOST_STEPS = 60


def _stars(links: DataFrame, both_ways: bool) -> DataFrame:
    """links (u > v).  Points neighbours at the least of them: larger ones, or smaller ones and u."""
    if both_ways:
        around = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = around.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        moved = around.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    else:
        least = links.groupBy("u").agg(F.min("v").alias("m"))
        moved = links.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(least.select("u", F.col("m").alias("v")))
    return moved.filter("u <> v").groupBy("u", "v").agg(F.lit(0).alias("_")).select("u", "v")


def connected_components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """``links`` (u long, v long) to (node, component): the least node reachable, of linked nodes only."""
    tidy = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).filter("u <> v").groupBy("u", "v").agg(F.lit(0).alias("_")).select("u", "v")
    now = scratch.put(tidy, "links")
    mark = _mark(now)
    for _ in range(MOST_STEPS):
        if not mark[0]:
            break
        after = scratch.put(_stars(_stars(now, True), False), "stars")
        scratch.drop(now)
        now, before, mark = after, mark, _mark(after)
        if mark == before:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())


def _mark(links: DataFrame) -> tuple:
    row = links.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v")), F.sum((F.xxhash64("v", "u") % 1_000_003).cast("long"))).first()
    return tuple(row)
