"""Uses of a decomposition: concepts, synonyms, clusters, trends, anomalies, templates."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.nearest import nearest
from ..functions.vectors import dot, norm
from ..schema import long_rows
from ..scratch import Scratch
from .linear import reconstruct
from .mttkrp import MOST_BUCKETS

#: Classes of queries and of rows that one task compares.
MOST_QUERIES, TILE_ROWS = 10_000, 32_768
HOWS = ("dot", "cosine", "euclidean", "pearson")


def concepts(factors: dict[int, DataFrame], k: int = 3, by: str = "value", least: float | None = None) -> DataFrame:
    """(r, mode, rank, id, weight): the strongest members of each component; ties by index.

    ``by``: value or absolute value.  ``least``: all entries of at least that size instead of k.
    """
    rows = None
    for mode, f in factors.items():
        own = long_rows(f).select("r", F.lit(mode).alias("mode"), F.col("idx").alias("id"), F.col("x").alias("weight"))
        rows = own if rows is None else rows.unionByName(own)
    size = F.abs("weight") if by == "abs" else F.col("weight")
    if least is not None:
        rows = rows.filter(size >= least)
    order = Window.partitionBy("r", "mode").orderBy(size.desc(), "id")
    ranked = rows.withColumn("rank", F.row_number().over(order))
    if least is None:
        ranked = ranked.filter(F.col("rank") <= k)  # a limit within each task comes before the shuffle
    return ranked.select("r", "mode", "rank", "id", "weight")


def similarity(a: Column, b: Column, rank: int, how: str) -> Column:
    if how == "dot":
        return dot(a, b)
    if how == "euclidean":
        return -F.sqrt(F.aggregate(F.zip_with(a, b, lambda p, q: (p - q) * (p - q)), F.lit(0.0), lambda s, e: s + e))
    if how == "pearson":
        centre = lambda c: F.transform(c, lambda e: e - F.aggregate(c, F.lit(0.0), lambda s, y: s + y) / rank)
        return similarity(centre(a), centre(b), rank, "cosine")
    size = norm(a) * norm(b)
    return F.when(size > 0, dot(a, b) / size).otherwise(0.0)


def _vectors(column: pa.ChunkedArray) -> np.ndarray:
    """One row each; rows of unequal length fail."""
    f = column.combine_chunks()
    width = len(f.flatten()) // len(f)
    if pc.any(pc.not_equal(pc.list_value_length(f), width)).as_py():
        raise ValueError("factor rows of unequal length")
    return f.flatten().to_numpy(zero_copy_only=False).reshape(len(f), width)


def synonyms(f: DataFrame, queries: list[int] | DataFrame, k: int, rank: int, how: str = "cosine", digits: int | None = None, block: int = MOST_QUERIES) -> DataFrame:
    """(query, rank, neighbour, sim) for stated rows against all rows; itself excluded, rows of zeros dropped.

    ``f`` is usually a weighted factor.  ``queries``: a few ids, or a table (idx) of any size.
    ``digits``: similarities are rounded before they are ranked, so that equal ones order by index.

    Equal rows are one class, of which only the least ids can be wanted; classes that are asked meet all
    classes in tiles of ``block`` by ``TILE_ROWS``, and only the first few of a tile leave it.
    """
    if how not in HOWS:
        raise ValueError(f"no such measure: {how}")
    if not isinstance(queries, DataFrame) and len(queries) > block:
        raise ValueError(f"at most {block} listed queries at once; pass a table of ids")
    scratch = Scratch(f.sparkSession, "synonyms")
    rows = f.filter((norm(F.col("f")) > 0) & F.col("idx").isNotNull()).select(F.col("idx").cast("bigint").alias("idx"), "f")
    wanted = rows.join(queries.select("idx").distinct(), "idx", "left_semi") if isinstance(queries, DataFrame) else rows.filter(F.col("idx").isin(queries))
    # an id is its own first neighbour, as often as there are rows of it
    own = wanted.groupBy("idx").count().agg(F.max("count")).first()[0]
    if own is None:
        return f.sparkSession.createDataFrame([], "query bigint, rank int, neighbour bigint, sim double")
    most = k + own
    of_class = rows.withColumn("n", F.row_number().over(Window.partitionBy("f").orderBy("idx"))).filter(F.col("n") <= most)
    classes = of_class.groupBy("f").agg(F.sort_array(F.collect_list("idx")).alias("members"))
    classes = scratch.put(classes.withColumn("class", F.monotonically_increasing_id()), "classes")  # written, so that the ids stay
    asked = scratch.put(wanted.join(classes.select("class", "f"), "f").select(F.col("idx").alias("query"), F.col("class").alias("of")), "asked")
    sought = classes.join(asked.select(F.col("of").alias("class")).distinct(), "class", "left_semi").select("class", "f")
    down, across = max(1, -(-classes.count() // TILE_ROWS)), max(1, -(-sought.count() // block))
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    dealt = lambda n: F.pmod(F.xxhash64("class"), F.lit(n))
    tiles = lambda d, p, q: d.withColumn("p", p).withColumn("q", q).withColumn("tile", (F.col("p") * across + F.col("q")).cast("bigint")).drop("p", "q").repartition(min(down * across, MOST_BUCKETS), "tile")
    left = tiles(classes.select("class", F.get("members", 0).alias("least"), "f"), dealt(down), every(across))
    right = tiles(sought, every(down), dealt(across)).select("tile", F.col("class").alias("of"), F.col("f").alias("g"))

    def kernel(key: tuple, own: pa.Table, asked: pa.Table) -> pa.Table:
        del key
        schema = pa.schema([("of", pa.int64()), ("class", pa.int64()), ("least", pa.int64()), ("sim", pa.float64())])
        if not own.num_rows or not asked.num_rows:
            return schema.empty_table()
        own = own.sort_by("least")
        query, row, sim = nearest(_vectors(asked["g"]), _vectors(own["f"]), most, how, digits)
        return pa.Table.from_arrays([asked["of"].combine_chunks().take(pa.array(query)), *[own[c].combine_chunks().take(pa.array(row)) for c in ("class", "least")], pa.array(sim)], schema=schema)

    def first(d: DataFrame, by: str, tie: str, n: int) -> DataFrame:
        order = Window.partitionBy(by).orderBy(F.col("sim").desc(), tie)
        return d.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= n)

    near = left.groupBy("tile").cogroup(right.groupBy("tile")).applyInArrow(kernel, "of bigint, class bigint, least bigint, sim double")
    members = first(near, "of", "least", most).join(classes.select("class", "members"), "class").select("of", F.explode("members").alias("neighbour"), "sim")
    pairs = first(members, "of", "neighbour", most).drop("rank").join(asked, "of").filter(F.col("neighbour") != F.col("query"))
    return first(pairs, "query", "neighbour", k).select("query", "rank", "neighbour", "sim")


def synonym_links(f: DataFrame, rank: int, least: float) -> DataFrame:
    """(a, b, sim) of all pairs with cosine >= least, exactly; rows of zeros dropped.

    Equal rows are one class and only classes are compared.  A cosine of ``least`` or more holds unit
    vectors within sqrt(2 - 2 * least), so in the same or a neighbouring cell of a grid that wide over
    the first coordinates.  Members are put in at the end: as many rows as there are such pairs.
    """
    from functools import reduce
    from itertools import product
    from math import sqrt

    rows = f.filter(norm(F.col("f")) > 0)
    classes = rows.groupBy("f").agg(F.min("idx").alias("class"))
    width = sqrt(max(0.0, 2 - 2 * least)) + 1e-6
    dims = min(rank, 3)
    cells = [F.floor(F.get("f", r) / norm(F.col("f")) / width) for r in range(dims)]
    dealt = classes.select("class", "f", *[c.alias(f"c{r}") for r, c in enumerate(cells)])
    steps = F.array(*[F.struct(*[F.lit(o).alias(f"o{r}") for r, o in enumerate(around)]) for around in product((-1, 0, 1), repeat=dims)])
    other = dealt.select(F.col("class").alias("q"), F.col("f").alias("g"), *[F.col(f"c{r}").alias(f"d{r}") for r in range(dims)], F.inline(steps))
    near = reduce(lambda x, y: x & y, [F.col(f"c{r}") == F.col(f"d{r}") + F.col(f"o{r}") for r in range(dims)])
    pairs = dealt.withColumnRenamed("class", "p").join(other, near & (F.col("p") <= F.col("q")))
    pairs = pairs.select("p", "q", similarity(F.col("f"), F.col("g"), rank, "cosine").alias("sim")).filter((F.col("sim") >= least) | (F.col("p") == F.col("q")))
    members = rows.join(classes, "f").select("idx", "class")
    left, right = (members.select(F.col("idx").alias(i), F.col("class").alias(c)) for i, c in (("i", "p"), ("j", "q")))
    found = pairs.join(left, "p").join(right, "q").filter((F.col("p") != F.col("q")) | (F.col("i") < F.col("j")))
    return found.select(F.least("i", "j").alias("a"), F.greatest("i", "j").alias("b"), "sim")


def assign_clusters(f: DataFrame) -> DataFrame:
    """(idx, r): the component in which a row is strongest; the first of equal ones."""
    largest = F.array_max(F.transform("f", lambda e: F.abs(e)))
    return f.select("idx", (F.array_position(F.transform("f", lambda e: F.abs(e)), largest) - 1).cast("int").alias("r"))


def trend(f: DataFrame, stretch: int = 100_000) -> DataFrame:
    """(r, idx, x, change): each component along an ordered mode, with the change since the index before.

    The mode is cut into stretches of so many indices; only the last row of each stretch is
    carried to the next one, so no task holds a whole component.
    """
    rows = long_rows(f).withColumn("part", F.floor(F.col("idx") / stretch))
    last = rows.groupBy("r", "part").agg(F.max_by("x", "idx").alias("x"))
    carried = last.withColumn("before", F.lag("x").over(Window.partitionBy("r").orderBy("part"))).select("r", "part", "before")
    order = Window.partitionBy("r", "part").orderBy("idx")
    own = rows.withColumn("own", F.lag("x").over(order)).join(carried, ["r", "part"])
    return own.select("r", "idx", "x", (F.col("x") - F.coalesce("own", "before")).alias("change"))


def anomalies(x: DataFrame, factors: dict[int, DataFrame], weights: list[float], k: int) -> DataFrame:
    """The k stored cells that the model misses most."""
    scored = reconstruct(x, factors, weights).withColumn("residual", F.col("v") - F.col("fitted"))
    return scored.orderBy(F.abs("residual").desc(), "i", "j", "k").limit(k)


def slice_errors(x: DataFrame, factors: dict[int, DataFrame], weights: list[float], mode: str) -> DataFrame:
    """(mode, error): the share of each slice's squares that the model leaves, over stored cells."""
    scored = reconstruct(x, factors, weights)
    return scored.groupBy(mode).agg((F.sum((F.col("v") - F.col("fitted")) ** 2) / F.sum(F.col("v") ** 2)).alias("error"))


def decode(rows: DataFrame, dictionary: DataFrame, mode: int | Column, column: str, label: str = "label") -> DataFrame:
    """Adds the label of an id; ``dictionary`` is (mode, id, label)."""
    own = dictionary.select(F.col("mode").alias("__mode"), F.col("id").alias("__id"), F.col("label").alias(label))
    want = F.lit(mode) if isinstance(mode, int) else mode
    return rows.join(own, (F.col("__mode") == want) & (F.col("__id") == F.col(column)), "left").drop("__mode", "__id")


def render_triple(first: Column, context: Column, second: Column) -> Column:
    return F.concat_ws(" ", first, context, second)


def precision_at_k(found: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(query, precision) of found (query, neighbour) against true (query, neighbour)."""
    hits = found.join(truth.select("query", "neighbour", F.lit(1).alias("hit")), ["query", "neighbour"], "left")
    return hits.groupBy("query").agg((F.count("hit") / k).alias("precision"))


def congruence(a: DataFrame, b: DataFrame, rank: int) -> DataFrame:
    """(p, q, cosine) of the columns of two factors, sign ignored."""
    left = long_rows(a).select("idx", F.col("r").alias("p"), F.col("x").alias("y"))
    sizes = lambda f, name: long_rows(f).groupBy(F.col("r").alias(name)).agg(F.sqrt(F.sum(F.col("x") ** 2)).alias(f"n{name}"))
    products = left.join(long_rows(b).withColumnRenamed("r", "q"), "idx").groupBy("p", "q").agg(F.sum(F.col("x") * F.col("y")).alias("s"))
    return products.join(F.broadcast(sizes(a, "p")), "p").join(F.broadcast(sizes(b, "q")), "q").select("p", "q", F.abs(F.col("s") / (F.col("np") * F.col("nq"))).alias("cosine"))
