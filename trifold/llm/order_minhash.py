"""Order MinHash fingerprints, which follow the edit distance and not the set alone.

A text is its k-mers of code points.  The second and later occurrences of a k-mer are
different items (k-mer, occurrence number).  For each of ``tuples`` random orders the
``size`` least items are selected, put back into their order in the text, and the row of
their k-mers is hashed: two texts agree on a hash if they share the least items *and*
have them in the same order.  The likeness of two fingerprints is the share of equal hashes.

Defined results: null is empty; the fingerprint of an empty text is a fixed one; a text
shorter than k is one item; equal texts have equal fingerprints; very long texts are
hashed order by order, so that memory stays a small multiple of the text.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

K = 8
SIZE = 2
TUPLES = 24
#: Longest matrix of items by orders at once.
CELLS = 1 << 18
MIX_A, MIX_B = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)  # fixed odd multipliers


def _mix(x: np.ndarray) -> np.ndarray:
    x = x * MIX_A
    x ^= x >> np.uint64(31)
    x *= MIX_B
    return x ^ (x >> np.uint64(29))


def _orders(tuples: int) -> np.ndarray:
    return _mix(np.arange(1, tuples + 1, dtype=np.uint64)) | np.uint64(1)


def kmer_hashes(text: str, k: int) -> np.ndarray:
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.uint64)
    k = min(k, len(points))
    if not k:
        return points
    h = np.zeros(len(points) - k + 1, dtype=np.uint64)
    for j in range(k):
        h = h * MIX_A + points[j : j + len(h)]
    return _mix(h)


def occurrences(hashes: np.ndarray) -> np.ndarray:
    """How many equal ones stand before each."""
    order = np.argsort(hashes, kind="stable")
    s = hashes[order]
    fresh = np.concatenate([[True], s[1:] != s[:-1]])
    at = np.arange(len(s))
    number = at - np.maximum.accumulate(np.where(fresh, at, 0))
    out = np.empty(len(s), dtype=np.uint64)
    out[order] = number
    return out


def sketch(text: str | None, k: int = K, size: int = SIZE, tuples: int = TUPLES) -> np.ndarray:
    kmers = kmer_hashes(text or "", k)
    n = len(kmers)
    if not n:
        return np.zeros(tuples, dtype=np.uint32)
    number = occurrences(kmers)
    items = _mix(kmers + number * MIX_B) if number.any() else _mix(kmers)
    orders = _orders(tuples)
    picked = np.empty((tuples, min(size, n)), dtype=np.int64)
    step = max(1, CELLS // n)
    for at in range(0, tuples, step):
        ranks = items[None, :] * orders[at : at + step, None]
        ranks ^= ranks >> np.uint64(32)
        rows = np.arange(len(ranks))
        for j in range(picked.shape[1]):
            least = ranks.argmin(axis=1)
            picked[at : at + step, j] = least
            ranks[rows, least] = np.uint64(0xFFFFFFFFFFFFFFFF)
    picked.sort(axis=1)  # back into the order of the text
    row = np.zeros(tuples, dtype=np.uint64)
    for j in range(picked.shape[1]):
        row = _mix(row * MIX_A + kmers[picked[:, j]] + np.uint64(j + 1))
    return (row >> np.uint64(32)).astype(np.uint32) | np.uint32(1)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    return float((a == b).mean())


def to_text(s: np.ndarray) -> str:
    return s.astype(">u4").tobytes().hex()


def fingerprint_column(docs: DataFrame, text: str = "text", k: int = K, size: int = SIZE, tuples: int = TUPLES, out: str = "fingerprint") -> DataFrame:
    """The general operator: ``docs`` with the fingerprint of a text column as a hex string."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [to_text(sketch(x.as_py(), k, size, tuples)) for x in b[text]]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(got, pa.string())], names=[*b.schema.names, out])

    kept = docs.drop(out)
    return kept.mapInArrow(add, kept.schema.add(out, "string"))


def edited(text: str, following: str) -> str:
    """The last third replaced by as much of the start of the following text."""
    third = len(text) // 3
    return text[: len(text) - third] + following[:third]


def neighbour_likeness(docs: DataFrame) -> DataFrame:
    """Each document against its edited text and against the next one by descending doc_id.

    Texts are shuffled once, to ranges of doc_id.  The first document of each range also
    goes to the range above as a guest, to be the last one's next; so ranges are processed
    as sorted streams that hold two texts.  Ties of doc_id go by a hash of the text, the
    larger first, then by the text; null ids are last.  A doc_id (or null) that holds more
    rows than a range should is split over ranges by that hash.
    """
    spark = docs.sparkSession
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    null_id = F.lit(-(1 << 63)).cast("long")
    mark = F.xxhash64("text").bitwiseAND(F.lit((1 << 32) - 1).cast("long"))
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    keyed = keyed.select("doc_id", "text", F.coalesce("doc_id", null_id).alias("d"), mark.alias("mark"))
    bounds = sorted(docs.select(F.coalesce(F.col("doc_id").cast("long"), null_id).alias("d")).select(F.percentile_approx("d", [k / parts for k in range(1, parts)] or [0.5], F.lit(max(10_000, 4 * parts))).alias("b")).first()["b"] or [])
    longs = lambda values: F.array(*[F.lit(x).cast("long") for x in values]) if values else F.array().cast("array<long>")
    # the number of bounds below; a bound that stands several times splits its doc_id; rows go by the largest ids first
    below = F.size(F.filter(longs(bounds), lambda e: e < F.col("d")))
    twice = [b for b in sorted(set(bounds)) if bounds.count(b) > 1]
    share = F.coalesce(*[F.when(F.col("d") == b, F.shiftright(F.col("mark") * bounds.count(b), 32)) for b in twice], F.lit(0)) if twice else F.lit(0)
    dealt = keyed.withColumn("part", (F.lit(len(bounds)) - below - share).cast("int"))
    # the first row of each range (a row a range); ranges without rows are passed over
    tops = sorted((r["part"], r["top"]["d"], r["top"]["mark"]) for r in dealt.groupBy("part").agg(F.max(F.struct("d", "mark")).alias("top")).collect())
    at = [[0, 0, -1] for _ in range(len(bounds) + 1)]
    for n, (p, _, _) in enumerate(tops):
        q, d, m = tops[(n + 1) % len(tops)]
        at[q] = [d, m, p]
    first = [F.element_at(longs([x[k] for x in at]), F.col("part") + 1) for k in range(3)]
    host = F.when((F.col("d") == first[0]) & (F.col("mark") == first[1]), first[2]).otherwise(-1).cast("int")
    places = F.array(F.struct(F.col("part").alias("part"), F.lit(0).alias("guest")), F.struct(host.alias("part"), F.lit(1).alias("guest")))
    rows = dealt.withColumn("at", F.explode(F.filter(places, lambda s: s["part"] >= 0))).select("doc_id", "mark", "text", "at.part", "at.guest")

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple | None = None  # (part, doc_id, text, sketch) without its next so far
        out: list[tuple] = []

        def pair(a: tuple, text: str, own: np.ndarray) -> None:
            new = edited(a[2], text)
            changed = sketch(new)
            out.append((a[1], len(a[2]), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), to_text(a[3]), to_text(changed), likeness(a[3], changed), likeness(a[3], own)))

        def flush() -> pa.RecordBatch:
            types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
            columns = [pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)]
            out.clear()
            return pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"])

        last = None
        for batch in batches:
            for part, guest, doc, text in zip(batch["part"].to_pylist(), batch["guest"].to_pylist(), batch["doc_id"].to_pylist(), batch["text"].to_pylist(), strict=True):
                if guest and held is None:
                    continue  # one guest is enough, where a doc_id is repeated
                if last is not None and text == last[0]:
                    own = last[1]
                else:
                    own = sketch(text)
                last = (text, own)
                if held is not None:
                    pair(held, text, own)
                held = None if guest else (part, doc, text, own)
            if out:
                yield flush()
        if held is not None:
            raise RuntimeError("a range has no guest")

    dealt = rows.repartition(parts, "part").sortWithinPartitions("part", "guest", F.col("doc_id").desc_nulls_last(), F.col("mark").desc(), "text").drop("mark")
    return dealt.mapInArrow(walk, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
