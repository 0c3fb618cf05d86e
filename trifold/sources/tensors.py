"""Tensors from ordinary tables, dictionaries of their labels, synthetic and planted ones."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.vectors import host, hour_index, month_index, word_triples, words
from ..schema import MODES, to_coo, validate_coo
from ..scratch import Scratch, driver_heap

PRIME = 2147483647  # 2^31 - 1
#: Values of the order by which ``random_cube`` keeps cells.
MIXED = 1_000_003
#: Bits of an id of a word where three of them are one number; bytes of a word in a broadcast dictionary, and
#: the share of the driver's heap that it may take.
BITS, WORD_BYTES, WORDS_SHARE = 21, 48, 8


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sales_psm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """part x supplier x ship month: quantity."""
    li = table(spark, sf_dir, "lineitem")
    return to_coo(li, F.col("l_partkey"), F.col("l_suppkey"), month_index(F.col("l_shipdate")), F.col("l_quantity"))


def sales_cps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer x part x supplier: quantity."""
    both = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return to_coo(both, F.col("o_custkey"), F.col("l_partkey"), F.col("l_suppkey"), F.col("l_quantity"))


def _trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    both = both.join(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    return both.join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))


def trade_nnm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer nation x supplier nation x order month: quantity."""
    return to_coo(_trade(spark, sf_dir), F.col("c_nationkey"), F.col("s_nationkey"), month_index(F.col("o_orderdate")), F.col("l_quantity"))


def trade_4way(spark: SparkSession, sf_dir: str) -> DataFrame:
    """customer nation x supplier nation x brand x order year: quantity, as (i, j, k, l, v)."""
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    brands = encode(parts.select("p_brand"), "p_brand")
    rows = _trade(spark, sf_dir).join(parts, F.col("l_partkey") == F.col("p_partkey")).join(brands, F.col("p_brand") == F.col("label"))
    return rows.groupBy(F.col("c_nationkey").cast("bigint").alias("i"), F.col("s_nationkey").cast("bigint").alias("j"), F.col("id").alias("k"), (F.year("o_orderdate") - 1995).cast("bigint").alias("l")).agg(F.sum("l_quantity").alias("v"))


def _types(events: DataFrame) -> DataFrame:
    return encode(events.select("event_type"), "event_type")


def events_uth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user x event type x hour: count."""
    e = table(spark, sf_dir, "events")
    rows = e.join(_types(e), F.col("event_type") == F.col("label"))
    return to_coo(rows, F.col("user_id"), F.col("id"), hour_index(F.col("ts")), F.lit(1.0))


def events_utp(spark: SparkSession, sf_dir: str) -> DataFrame:
    """user x event type x the number in the event's JSON: count."""
    e = table(spark, sf_dir, "events")
    rows = e.join(_types(e), F.col("event_type") == F.col("label"))
    return to_coo(rows, F.col("user_id"), F.col("id"), F.get_json_object("props", "$.k").cast("bigint"), F.lit(1.0))


# ---- labels to ids


def encode_columns(df: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """(mode, id, label) of several columns: dense ids in binary order of each column's labels."""
    every = F.array(*[F.struct(F.lit(n).alias("mode"), F.col(c).alias("label")) for n, c in enumerate(columns, 1)])
    return encode_labels(df.select(F.inline(every)))


def encode_labels(labels: DataFrame, once: bool = False, scratch: Scratch | None = None) -> DataFrame:
    """(mode, id, label) of the labels of several modes, (mode, label) as often as they occur.

    ``once``: no label comes twice in a mode.  ``scratch``: holds the table that the result reads.

    Distinct labels of all modes are range-partitioned and sorted together, in one job; ids are
    offsets of partitions plus places in them, so no single task orders all labels of a mode.
    """
    spark = labels.sparkSession
    labels = labels.filter("label IS NOT NULL")
    labels = labels if once else labels.distinct()
    ranged = labels.repartitionByRange("mode", "label").sortWithinPartitions("mode", "label")
    # the place within a partition is the low part of this id, the partition its high part
    marked = (scratch or Scratch(spark, "labels")).put(ranged.withColumn("m", F.monotonically_increasing_id()), "ranged")
    part, place = F.shiftrightunsigned("m", 33), F.col("m").bitwiseAND(F.lit((1 << 33) - 1))
    counts = marked.groupBy("mode", part.alias("p")).agg(F.count("*").alias("n"), F.min(place).alias("first")).collect()  # a row or two a partition
    offsets, at, mode = [], 0, None
    for r in sorted(counts, key=lambda r: (r["mode"], r["p"])):
        at = at if r["mode"] == mode else 0
        mode = r["mode"]
        offsets.append((mode, r["p"], at - r["first"]))
        at += r["n"]
    table_ = spark.createDataFrame(offsets or [(0, 0, 0)], "mode int, p bigint, offset bigint")
    return marked.withColumn("p", part).join(F.broadcast(table_), ["mode", "p"]).select("mode", (F.col("offset") + place).alias("id"), "label")


def encode(df: DataFrame, column: str) -> DataFrame:
    """(id, label) of one column."""
    return encode_columns(df, (column,)).select("id", "label")


def encode_small(df: DataFrame, column: str) -> DataFrame:
    """The same ids by a window, for label sets of a few rows."""
    labels = df.select(F.col(column).alias("label")).filter("label IS NOT NULL").distinct()
    return labels.selectExpr("dense_rank() OVER (ORDER BY label) - 1L AS id", "label")


def merge_dictionaries(a: DataFrame, b: DataFrame) -> DataFrame:
    """Labels of either; ids are dealt anew."""
    return encode(a.select("label").unionByName(b.select("label")), "label")


def dictionary(modes: dict[int, DataFrame]) -> DataFrame:
    """(mode, id, label) of several encodings."""
    out = None
    for m, d in modes.items():
        own = d.select(F.lit(m).alias("mode"), "id", "label")
        out = own if out is None else out.unionByName(own)
    return out


def encoded_triples(rows: DataFrame, columns: tuple[str, str, str], value: Column) -> tuple[DataFrame, DataFrame]:
    """Labels to ids for three columns, counts or sums first so that joins see each cell once."""
    cells = rows.groupBy(*columns).agg(F.sum(value).cast("double").alias("v"))
    cells = Scratch(rows.sparkSession, "triples").put(cells, "cells")
    ids = encode_columns(cells, columns)
    out = cells
    for n, c in enumerate(columns, 1):
        out = out.join(ids.filter(F.col("mode") == n).select(F.col("id").alias(MODES[n - 1]), F.col("label").alias(c)), c)
    return validate_coo(out.select(*MODES, "v")), ids


def _hashed(label: Column) -> Column:
    return F.xxhash64(label)


def _words_of_modes(w: Column) -> Column:
    """array<struct<label, modes>> of a text's words: each inner word once, the two at either end by themselves.

    ``modes`` has a bit for each mode that a word is in: the first of three (1), the third (2), the middle one (4).
    """
    n = F.size(w)
    of = lambda label, modes: F.struct(label.alias("label"), modes.alias("modes"))
    inner = F.transform(F.array_distinct(F.slice(w, F.lit(3), F.greatest(n - 4, F.lit(0)))), lambda e: of(e, F.lit(7)))
    second, last_but_one = (F.when(n > 3, m).otherwise(4) for m in (5, 6))
    ends = F.array(of(F.get(w, F.lit(0)), F.lit(1)), of(F.get(w, F.lit(1)), second), of(F.get(w, n - 2), last_but_one), of(F.get(w, n - 1), F.lit(2)))
    return F.concat(inner, ends)


def text_triples(spark: SparkSession, sf_dir: str, scratch: Scratch | None = None) -> tuple[DataFrame, DataFrame]:
    """first word x third word x middle word of three words in a row: count; with its dictionary.

    Words are numbered before triples are counted.  They meet their ids by a hash; where two words
    share one, by the words themselves.  A dictionary that the driver can hold is broadcast, and triples of
    ids are counted as one number; else triples of hashes are counted and then joined.  ``scratch``: holds
    the tables that both results read.
    """
    scratch = scratch or Scratch(spark, "triples")
    split = table(spark, sf_dir, "documents").select(words(F.col("text")).alias("w"))
    shifted = lambda w, by: F.slice(w, F.lit(1 + by), F.greatest(F.size(w) - 2, F.lit(0)))
    shifts = {1: 0, 2: 2, 3: 1}  # by mode
    labels = split.filter(F.size("w") > 2).select(F.inline(_words_of_modes(F.col("w")))).groupBy("label").agg(F.bit_or("modes").alias("modes"))
    every = F.explode(F.array(*[F.lit(m) for m in shifts])).alias("mode")
    labels = labels.select("label", "modes", every).filter(F.getbit("modes", F.col("mode") - 1) == 1)
    ids = encode_labels(labels.select("mode", "label"), once=True, scratch=scratch)
    of = [F.max(F.when(F.col("mode") == m, F.col("id"))).alias(MODES[m - 1]) for m in shifts]
    by_hash = ids.groupBy(_hashed(F.col("label")).alias("h")).agg(*of, (F.min("label") != F.max("label")).alias("shared"))
    by_hash = scratch.put(by_hash, "by-hash")
    size = by_hash.agg(F.count("*").alias("n"), F.coalesce(F.bool_or("shared"), F.lit(False)).alias("shared")).first()
    if size["shared"]:
        rows = table(spark, sf_dir, "documents").select(F.explode(word_triples(F.col("text"))).alias("t")).select("t.a", "t.c", "t.b")
        return encoded_triples(rows, ("a", "c", "b"), F.lit(1.0))
    hashes = split.select(F.transform("w", _hashed).alias("w"))
    rows = hashes.select(F.explode(F.arrays_zip(*[shifted(F.col("w"), by).alias(f"h{m}") for m, by in shifts.items()])).alias("t")).select("t.*")
    if size["n"] < 1 << BITS and size["n"] * WORD_BYTES <= driver_heap(spark) // WORDS_SHARE:
        places = {m: F.coalesce(MODES[m - 1], F.lit(0)) for m in shifts}
        packed = lambda c: reduce(lambda a, b: F.shiftleft(a, BITS).bitwiseOR(b), c)
        taken = lambda c, m: F.shiftright(c, BITS * (3 - m)).bitwiseAND(F.lit((1 << BITS) - 1))
        of_hash = by_hash.select("h", packed([places[m] for m in (1, 2, 3)]).alias("ids"))
        for m in shifts:
            rows = rows.join(F.broadcast(of_hash.select(F.col("h").alias(f"h{m}"), F.col("ids").alias(f"ids{m}"))), f"h{m}")
        cells = rows.select(packed([taken(F.col(f"ids{m}"), m) for m in (1, 2, 3)]).alias("cell")).groupBy("cell").count()
        return cells.select(*[taken(F.col("cell"), m).alias(MODES[m - 1]) for m in (1, 2, 3)], F.col("count").cast("double").alias("v")), ids
    cells = scratch.put(rows.groupBy("h1", "h2", "h3").agg(F.count("*").cast("double").alias("v")), "cells")
    for m in shifts:
        cells = cells.join(by_hash.select(F.col("h").alias(f"h{m}"), MODES[m - 1]), f"h{m}")
    return cells.select(*MODES, "v"), ids


def text_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(a, c, b, v): the same tensor by its words."""
    rows = table(spark, sf_dir, "documents").select(F.explode(word_triples(F.col("text"))).alias("t")).select("t.a", "t.c", "t.b")
    return rows.groupBy("a", "c", "b").agg(F.count("*").cast("double").alias("v"))


def web_anchor(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """host x link target x lower-case anchor text: count."""
    pattern = '<a [^>]*href="([^"]*)"[^>]*>([^<]*)</a>'
    pages = table(spark, sf_dir, "pages")
    links = pages.select(host(F.col("url")).alias("host"), F.explode(F.arrays_zip(F.regexp_extract_all("html", F.lit(pattern), F.lit(1)).alias("href"), F.regexp_extract_all("html", F.lit(pattern), F.lit(2)).alias("anchor"))).alias("l"))
    return encoded_triples(links.select("host", "l.href", F.lower("l.anchor").alias("anchor")), ("host", "href", "anchor"), F.lit(1.0))


def src_lang_word(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """source x language x word: count."""
    rows = table(spark, sf_dir, "documents").select("source", "lang", F.explode(words(F.col("text"))).alias("word"))
    return encoded_triples(rows, ("source", "lang", "word"), F.lit(1.0))


def conv_role_word(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """conversation x role x word: count."""
    rows = table(spark, sf_dir, "conversations").select(F.format_string("%019d", F.col("conv_id")).alias("conv"), "role", F.explode(words(F.col("text"))).alias("word"))
    return encoded_triples(rows, ("conv", "role", "word"), F.lit(1.0))


# ---- synthetic


def random_cube(spark: SparkSession, sf_dir: str, side: int, nnz: int | None = None, replicas: int = 1, scratch: Scratch | None = None) -> DataFrame:
    """Hashed cells of a cube; ``nnz`` keeps the least cells of a hash order, an exact number.

    Of all rows and copies only those below a bound of that order are summed; where fewer cells
    than ``nnz`` lie below it, it is raised, in the end to all cells.
    """
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.col("l_linenumber").cast("bigint").alias("n"), "l_quantity")
    if replicas > 1:
        li = li.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(replicas - 1)))).withColumn("n", F.col("n") + 8 * F.col("copy").cast("bigint"))
    o, p, s, n = (F.col(c) for c in ("l_orderkey", "l_partkey", "l_suppkey", "n"))
    i = ((o * 7919 + p * 104729 + s * 31 + n * 17 + 13) % PRIME) * 48271 % PRIME % side
    j = ((o * 15485863 + p * 7919 + s * 1299709 + n * 101 + 17) % PRIME) * 69621 % PRIME % side
    k = ((o * 179424673 % PRIME + p * 32452843 + s * 49979687 + n * 103 + 19) % PRIME) * 16807 % PRIME % side
    if nnz is None:
        return to_coo(li, i, j, k, F.col("l_quantity"))
    scratch = scratch or Scratch(spark, "cube")
    mixed = lambda i, j, k: (i * 31 + j * 17 + k) % MIXED
    never = F.isnan("l_quantity") | (F.abs("l_quantity") == F.lit(float("inf")))  # must fail wherever it is
    rows = table(spark, sf_dir, "lineitem").count() * replicas
    bound = min(MIXED, 2 * nnz * MIXED // rows + 1) if rows else MIXED
    while True:
        cells = scratch.put(to_coo(li.filter((mixed(i, j, k) < bound) | never), i, j, k, F.col("l_quantity")), "least")
        if bound == MIXED or cells.count() >= nnz:
            return cells.orderBy(mixed(F.col("i"), F.col("j"), F.col("k")), *MODES).limit(nnz)
        scratch.drop(cells)
        bound = min(MIXED, 8 * bound)


def planted_lowrank(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A tensor over nations that is a sum of three products exactly."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("n"))
    steps = {1: ((2, 0), (3, 1), (1, 2)), 2: ((3, 1), (1, 0), (5, 4)), 3: ((1, 2), (5, 3), (2, 0))}

    def g(mode: int, c: Column, r: int) -> Column:
        m, start = steps[mode][r]
        return (c * m + start + c * c * (r + 1)) % 7 - 3

    value = None
    for r in range(3):
        term = g(1, F.col("i"), r) * g(2, F.col("j"), r) * g(3, F.col("k"), r)
        value = term if value is None else value + term
    cells = n.toDF("i").crossJoin(n.toDF("j")).crossJoin(n.toDF("k"))  # 25 rows each
    return validate_coo(cells.select(*MODES, value.cast("double").alias("v")))


def planted_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells whose three nations share a region; the value is the region's number plus one."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("bigint").alias("n"), "n_regionkey")
    cells = n.toDF("i", "region").join(n.toDF("j", "region"), "region").join(n.toDF("k", "region"), "region")
    return cells.select(*MODES, (F.col("region") + 1).cast("double").alias("v"))


def embeddings_coo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A dense matrix as (i, j, v)."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("i"), F.posexplode("embedding").alias("j", "v")).select("i", F.col("j").cast("bigint").alias("j"), F.col("v").cast("double").alias("v"))


# ---- what a tensor looks like


def tensor_profile(x: DataFrame, name: str) -> DataFrame:
    """One row: nonzeros, used indices by mode, density, largest slices."""
    degree = lambda m: x.groupBy(m).agg(F.count("*").alias("d")).agg(F.count("*").alias(f"dim_{m}"), F.max("d").alias(f"max_deg_{m}"))
    total = x.agg(F.count("*").alias("nnz"))
    joined = total.crossJoin(degree("i")).crossJoin(degree("j")).crossJoin(degree("k"))  # single rows
    cells = F.col("dim_i").cast("double") * F.col("dim_j") * F.col("dim_k")
    return joined.select(F.lit(name).alias("tensor"), "nnz", "dim_i", "dim_j", "dim_k", (F.col("nnz") / cells).alias("density"), "max_deg_i", "max_deg_j", "max_deg_k")


def degree_sketch(x: DataFrame, mode: str) -> DataFrame:
    """Approximate figures: distinct indices and the quantiles of slice sizes."""
    d = x.groupBy(mode).agg(F.count("*").alias("d"))
    near = x.agg(F.approx_count_distinct(mode).alias("distinct"))
    return d.agg(F.percentile_approx("d", [0.5, 0.9, 0.99, 1.0]).alias("quantiles"), (F.max("d") / F.avg("d")).alias("skew")).crossJoin(near)


def fibers(x: DataFrame) -> DataFrame:
    """Nonempty (i, j) fibers against nonzeros."""
    return x.groupBy("i", "j").agg(F.count("*").alias("d")).agg(F.count("*").alias("fibers"), F.sum("d").alias("nnz"))
