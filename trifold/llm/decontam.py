"""Benchmark decontamination by spaced-seed hashing, in DataFrame operations only.

Words (letters and digits, lower case) are hashed once.  Fixed masks slide over the
hashes; a seed is the hash of the words at a mask's chosen positions, the others are
ignored, so a substituted word only spoils the seeds that look at it.  Seeds of texts are
joined with seeds of benchmark items; a hit proposes that the item lies at a diagonal
(text position less item position).  Each distinct proposal is verified on the words
themselves: some window of ``WINDOW`` words (the whole item if shorter) must agree in at
least ``SHARE`` of its places.  ``MASKS`` alone miss some substitutions that the verifier
accepts; ``MORE_MASKS`` by item length complete them, down to items of one word, so that
every alignment the verifier accepts has a hit.

Two passes.  The first carries only (text key, seed) and joins; equal texts propose the
same.  The second reads the texts that have proposals and cuts out the few words needed.
The benchmark's seeds are broadcast only when their counted number is within a bound,
else both sides are shuffled.

Defined results: null and empty texts, and items without words, have no hit; items of up to
four words must occur whole; repeated rows and ties each give their rows (ties in a pair: most equal words,
then the longest window, then the first place); empty tables give no rows; a null doc_id
stays in the result as null; very long texts leave only the words around each proposal.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch

# The masks.  1 is read, 0 is ignored.
MASKS = ("11101011", "1101100011")
#: (mask, fewest, most words of the items that need it); texts are only searched for masks that some item needs.
MORE_MASKS = (("1101000000111", 15, None), ("11011", 5, 14), ("1111", 4, 14), ("111", 3, 5), ("11", 2, 2), ("1", 1, 1))
WINDOW = 15
SHARE = 0.8
#: Proposals of a text that one row holds.
PROPOSALS = 1_024
#: Seeds of the benchmark that may be broadcast (16 bytes each and their item).
BROADCAST_SEEDS = 1_000_000


def word_hashes(text: Column) -> Column:
    words = F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+"), lambda w: w != "")
    return F.transform(words, lambda w: F.xxhash64(w))


def _slide(h: Column, n: Column, number: int, mask: str) -> Column:
    offsets = [k for k, c in enumerate(mask) if c == "1"]
    places = F.when(n >= len(mask), F.sequence(F.lit(0), n - len(mask))).otherwise(F.array().cast("array<int>"))
    return F.transform(places, lambda i: F.struct(i.alias("at"), F.xxhash64(F.lit(number), *[F.get(h, i + k) for k in offsets]).alias("seed")))


def masks_for(lengths: set[int]) -> list[tuple[int, str, int, int | None]]:
    """(number, mask, fewest, most words) of the masks that items of these lengths need."""
    every = [(m, len(m), None) for m in MASKS] + list(MORE_MASKS)
    return [(k, *m) for k, m in enumerate(every) if any(m[1] <= n <= (m[2] or n) for n in lengths)]


def seeds(h: Column, n: Column, masks: list[tuple[int, str, int, int | None]], items: bool = False) -> Column:
    """array<struct<at, seed>> of every place where a mask fits; of ``items`` by the masks of their length."""
    parts = []
    for k, mask, fewest, most in masks:
        part = _slide(h, n, k, mask)
        if items:
            part = F.when(n.between(fewest, most) if most else n >= fewest, part).otherwise(F.slice(part, 1, 0))
        parts.append(part)
    return F.concat(*parts) if parts else _slide(h, F.lit(0), 0, "1")


def _hashed(df: DataFrame, key: Column, name: str, text: str) -> DataFrame:
    return df.select(key.alias(name), word_hashes(F.col(text)).alias("h")).withColumn("n", F.size("h"))


def best_window(equal: Column, length: Column, window: int) -> Column:
    """struct<equal, size, at>: the window with most equal places, the first of them."""
    size = F.least(length, F.lit(window))
    # linear in the item's length: the window is a constant
    count = lambda k: F.aggregate(F.slice(equal, k + 1, size), F.lit(0), lambda n, e: n + e)
    each = F.transform(F.sequence(F.lit(0), length - size), lambda k: F.struct(count(k).alias("equal"), size.alias("size"), (-k).alias("minus_at")))
    return F.array_max(each)


def proposals(docs: DataFrame, items: DataFrame, scratch: Scratch) -> DataFrame:
    """(rid, at_item: array of (item_id, diagonal, length)) of texts with any hit; rid addresses the text.

    An array holds at most ``PROPOSALS`` or so; texts with more have several rows.  Where both
    sides are shuffled, a seed that many texts share is a skewed key, which Spark splits.
    """
    hashed = _hashed(items, F.col("item_id"), "item_id", "text")
    masks = masks_for({r["n"] for r in hashed.select(F.least("n", F.lit(WINDOW)).alias("n")).distinct().collect()})
    item_seeds = hashed.select("item_id", "n", F.explode(seeds(F.col("h"), F.col("n"), masks, items=True)).alias("s")).select("item_id", F.col("n").alias("length"), F.col("s.at").alias("item_at"), F.col("s.seed").alias("seed"))
    item_seeds = scratch.put(item_seeds, "item-seeds")
    if item_seeds.count() <= BROADCAST_SEEDS:
        item_seeds = F.broadcast(item_seeds)
    rid = F.xxhash64(F.coalesce("text", F.lit("")))
    text_seeds = _hashed(docs, rid, "rid", "text").select("rid", F.explode(seeds(F.col("h"), F.col("n"), masks)).alias("s")).select("rid", F.col("s.at").alias("at"), F.col("s.seed").alias("seed"))
    hits = text_seeds.join(item_seeds, "seed").select("rid", "item_id", (F.col("at") - F.col("item_at")).alias("diagonal"), "length").distinct()
    hits = scratch.put(hits, "hits").withColumn("part", F.lit(0))
    many = hits.groupBy("rid").agg(F.count("*").alias("n")).filter(F.col("n") > PROPOSALS)
    if not many.isEmpty():
        dealt = F.pmod(F.xxhash64("item_id", "diagonal"), F.ceil(F.col("n") / PROPOSALS)).cast("int")
        hits = hits.join(many, "rid", "left").withColumn("part", F.coalesce(dealt, F.lit(0)))
    return scratch.put(hits.groupBy("rid", "part").agg(F.collect_list(F.struct("item_id", "diagonal", "length")).alias("at_item")).drop("part"), "proposals")


def overlaps(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id, doc_at, item_at, size, equal): the best verified window of each pair."""
    scratch = Scratch(docs.sparkSession, "decontam")
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    bench = items.select(F.col("item_id").cast("long").alias("item_id"), "text").filter("item_id IS NOT NULL")
    proposed = proposals(own, bench, scratch)
    with_hits = own.withColumn("rid", F.xxhash64(F.coalesce("text", F.lit("")))).join(proposed, "rid")
    item_words = _hashed(bench, F.col("item_id"), "item_id", "text").select("item_id", F.col("h").alias("ih"), F.col("n").alias("length"))
    lengths = scratch.put(item_words, "items")
    cut = with_hits.select("doc_id", word_hashes(F.col("text")).alias("h"), "at_item")
    # the words around each diagonal leave the row, not the whole text
    near = cut.select(
        "doc_id",
        F.explode(
            F.transform(
                "at_item",
                lambda p: F.struct(
                    p["item_id"].alias("item_id"),
                    p["diagonal"].alias("diagonal"),
                    F.slice(F.col("h"), F.greatest(p["diagonal"], F.lit(0)) + 1, p["length"]).alias("dh"),
                ),
            )
        ).alias("p"),
    ).select("doc_id", "p.item_id", "p.diagonal", "p.dh")
    aligned = near.join(lengths, "item_id").withColumn(
        "equal_at", F.transform(F.sequence(F.lit(0), F.col("length") - 1), lambda k: F.when(F.get(F.col("dh"), F.col("diagonal") - F.greatest("diagonal", F.lit(0)) + k) == F.get(F.col("ih"), k), 1).otherwise(0))
    )
    best = aligned.select("doc_id", "item_id", "diagonal", best_window(F.col("equal_at"), F.col("length"), WINDOW).alias("w"))
    kept = best.filter(F.col("w.equal") >= F.col("w.size") * SHARE)
    top = kept.groupBy("doc_id", "item_id").agg(F.max(F.struct("w.equal", "w.size", (F.col("w.minus_at") - F.col("diagonal")).alias("minus_doc_at"), "w.minus_at")).alias("t"))
    found = top.select("doc_id", "item_id", (-F.col("t.minus_doc_at")).cast("long").alias("doc_at"), (-F.col("t.minus_at")).cast("long").alias("item_at"), F.col("t.size").cast("long").alias("size"), F.col("t.equal").cast("long").alias("equal"))
    found = scratch.put(found, "found")
    scratch.drop_all(but=found)
    return found


def clean(docs: DataFrame, items: DataFrame) -> DataFrame:
    """Documents without a verified overlap; null ids are judged by their own text too."""
    scratch = Scratch(docs.sparkSession, "decontam")
    rid = F.xxhash64(F.coalesce("text", F.lit("")))
    addressed = docs.select(rid.alias("doc_id"), "text")
    dirty = scratch.put(overlaps(addressed, items).select("doc_id").distinct(), "dirty")
    return docs.withColumn("__rid", rid).join(dirty.withColumnRenamed("doc_id", "__rid"), "__rid", "left_anti").drop("__rid").select(*docs.columns)
