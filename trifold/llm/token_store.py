"""A binary store of token ids with Elias-Fano encoded document boundaries.

Format.  The store is a folder of segments.  A segment is one binary value that
stands on its own: a header of fixed little-endian fields, the Elias-Fano structure
of its document ids, that of the ends of its documents, and the ids of those
documents one after the other in 16 or 32 bits.  Segments are rows of Parquet files
(``part, seq, first_doc, n_docs, n_tokens, inside, blob``), because executors can write
those to any store Spark knows; ``part`` and ``seq`` give their order.  A segment holds whole
documents, about ``SEGMENT_TOKENS`` ids.  Ends within a segment are small numbers, and
the place of a segment is the sum of ``n_tokens`` before it, so no table of 64-bit
offsets exists anywhere.  A segment's row also holds the ids before it in its range
(``inside``), so that a reader needs one number a range and never moves a blob.

Elias-Fano over n ascending values up to u takes n * (2 + log2(u / n)) bits: the low
bits of each value packed side by side, the high parts as a unary bit vector in which
the i-th one is at (high_i + i).  ``select`` finds that one through a stored sample of
every ``SAMPLE``-th one's place, so a look-up reads a few bytes of the structure only.

Defined results: null or empty texts are documents that hold the end id only; rows that
repeat a doc_id are documents of their own, next to each other, in the order of their
ids' CRC-32, then of the ids' bytes; a doc_id (or null) that holds more rows than a range
should is split over ranges by that CRC-32; an empty table is a store without segments;
rows with a null doc_id come first (stored as the least 64-bit number, read back as null);
a very long text is one document in a segment of its own; other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import END_ID, encoder
from ..scratch import new_path

SEGMENT_TOKENS = 1 << 20
SAMPLE = 256
MAGIC = b"EFTS"
NULL_ID = -(1 << 63)
TEXTS_AT_ONCE = 128
#: Most ranges of doc_id; a reader holds one number for each.
MOST_PARTS = 100_000
SEGMENTS = "part int, seq long, first_doc long, n_docs long, n_tokens long, inside long"
HEADER = struct.Struct("<4sBBHqQQQ")  # magic, version, id width, reserved, base doc id, documents, tokens, bytes of the first structure


class EliasFano:
    """An ascending sequence of whole numbers with random access."""

    HEAD = struct.Struct("<QQB7xQQQ")  # values, universe, low bits, bytes of low and high parts, samples

    def __init__(self, n: int, universe: int, low_bits: int, low: np.ndarray, high: np.ndarray, sample: np.ndarray):
        self.n, self.universe, self.low_bits, self.low, self.high, self.sample = n, universe, low_bits, low, high, sample

    @classmethod
    def encode(cls, values: np.ndarray) -> EliasFano:
        v = np.ascontiguousarray(values, dtype=np.uint64)
        n = len(v)
        top = int(v[-1]) if n else 0
        low_bits = max(0, ((top + 1) // max(n, 1)).bit_length() - 1)
        high = (v >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        ones = np.zeros((int(high[-1]) + 1) if n else 0, dtype=np.uint8)
        ones[high] = 1
        shifts = np.arange(low_bits, dtype=np.uint64)
        low = ((v[:, None] >> shifts) & np.uint64(1)).astype(np.uint8).ravel()
        return cls(n, top, low_bits, np.packbits(low, bitorder="little"), np.packbits(ones, bitorder="little"), high[::SAMPLE].astype("<u8"))

    def _low_of(self, i: np.ndarray) -> np.ndarray:
        out = np.zeros(len(i), dtype=np.int64)
        for b in range(self.low_bits):
            bit = i * self.low_bits + b
            out |= ((self.low[bit >> 3] >> (bit & 7)) & 1).astype(np.int64) << b
        return out

    def select(self, i: int) -> int:
        """The i-th value: from the nearest sampled one, count ones byte by byte."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        place = int(self.sample[i // SAMPLE])
        need, byte = i % SAMPLE, place >> 3
        word = int(self.high[byte]) & (0xFF << (place & 7)) & 0xFF
        while need >= (ones := word.bit_count()):
            need -= ones
            byte += 1
            word = int(self.high[byte])
        for _ in range(need):
            word &= word - 1
        at = (byte << 3) + (word & -word).bit_length() - 1
        return ((at - i) << self.low_bits) | int(self._low_of(np.array([i]))[0])

    def decode(self) -> np.ndarray:
        at = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))[: self.n]
        i = np.arange(self.n)
        return ((at - i) << self.low_bits) | self._low_of(i)

    def rank(self, x: int) -> int:
        """How many values are smaller than x, by bisection over ``select``."""
        low, high = 0, self.n
        while low < high:
            mid = (low + high) // 2
            if self.select(mid) < x:
                low = mid + 1
            else:
                high = mid
        return low

    def to_bytes(self) -> bytes:
        head = self.HEAD.pack(self.n, self.universe, self.low_bits, len(self.low), len(self.high), len(self.sample))
        return b"".join([head, self.sample.tobytes(), self.low.tobytes(), self.high.tobytes()])

    @classmethod
    def from_bytes(cls, raw: bytes | memoryview) -> EliasFano:
        n, universe, low_bits, lows, highs, samples = cls.HEAD.unpack_from(raw)
        at = cls.HEAD.size
        sample = np.frombuffer(raw, dtype="<u8", count=samples, offset=at)
        at += 8 * samples
        low = np.frombuffer(raw, dtype=np.uint8, count=lows, offset=at)
        return cls(n, universe, low_bits, low, np.frombuffer(raw, dtype=np.uint8, count=highs, offset=at + lows), sample)


class Segment:
    """Read access to one segment; ``ids(k)`` is the k-th document's array."""

    def __init__(self, blob: bytes):
        magic, version, self.width, _, self.base, self.n_docs, self.n_tokens, first = HEADER.unpack_from(blob)
        if magic != MAGIC or version != 2:
            raise ValueError("not a token segment")
        view = memoryview(blob)
        self.docs = EliasFano.from_bytes(view[HEADER.size : HEADER.size + first])
        size = struct.unpack_from("<Q", blob, HEADER.size + first)[0]
        at = HEADER.size + first + 8
        self.ends = EliasFano.from_bytes(view[at : at + size])
        self.raw = np.frombuffer(blob, dtype=f"<u{self.width}", count=self.n_tokens, offset=at + size)

    def doc_ids(self) -> list[int | None]:
        return [None if d == NULL_ID else d for d in (self.base + x for x in map(int, self.docs.decode()))]

    def start(self, k: int) -> int:
        return self.ends.select(k - 1) if k else 0

    def ids(self, k: int) -> np.ndarray:
        return self.raw[self.start(k) : self.ends.select(k)]


def segment_bytes(doc_ids: list[int], payloads: list[bytes], width: int) -> bytes:
    base = doc_ids[0]
    docs = EliasFano.encode(np.array([d - base for d in doc_ids], dtype=np.uint64)).to_bytes()
    lengths = np.array([len(p) // width for p in payloads], dtype=np.uint64)
    ends = EliasFano.encode(np.cumsum(lengths)).to_bytes()
    head = HEADER.pack(MAGIC, 2, width, 0, base, len(doc_ids), int(lengths.sum()), len(docs))
    return b"".join([head, docs, struct.pack("<Q", len(ends)), ends, *payloads])


def range_of(doc_ids: np.ndarray, marks: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """The range of each row; a bound that stands m times splits its doc_id over m ranges by the 32-bit mark."""
    first, past = np.searchsorted(bounds, doc_ids, "left"), np.searchsorted(bounds, doc_ids, "right")
    return (first + ((marks * np.maximum(past - first, 1)) >> 32)).astype(np.int32)


def write_store(docs: DataFrame, path: str, vocabulary: str, segment_tokens: int = SEGMENT_TOKENS, parts: int | None = None) -> None:
    """Tokenise whole texts and write them in ascending doc_id order.

    Ids, not texts, are shuffled once: to ranges of doc_id whose bounds come from a scan of
    that column alone, then sorted and cut into segments as they stream by.
    """
    spark = docs.sparkSession
    keyed = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), "text")
    parts = min(MOST_PARTS, parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    bounds = keyed.select(F.percentile_approx("doc_id", [k / parts for k in range(1, parts)] or [0.5], F.lit(max(10_000, 4 * parts))).alias("b")).first()["b"] or []
    bounds = sorted(bounds)

    def tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(vocabulary)
        end = np.array([END_ID], dtype=bpe.dtype).tobytes()
        edges = np.array(bounds, dtype=np.int64)
        for batch in batches:
            for at in range(0, batch.num_rows, TEXTS_AT_ONCE):
                part = batch.slice(at, TEXTS_AT_ONCE)
                ids = [x + end for x in bpe.encode(part["text"].to_pylist())]
                marks = np.fromiter(map(zlib.crc32, ids), dtype=np.int64, count=len(ids))
                own = range_of(part["doc_id"].to_numpy(), marks, edges)
                yield pa.RecordBatch.from_arrays([pa.array(own), part["doc_id"], pa.array(marks), pa.array(ids, pa.binary())], names=["part", "doc_id", "mark", "ids"])

    def segments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        width = encoder(vocabulary).width
        part, seq, inside, own, payloads, held = None, 0, 0, [], [], 0

        def close() -> pa.RecordBatch:
            row = (part, seq, own[0], len(own), held, inside, segment_bytes(own, payloads, width))
            types = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, types, strict=True)], names=["part", "seq", "first_doc", "n_docs", "n_tokens", "inside", "blob"])

        for batch in batches:
            for p, doc, ids in zip(batch["part"].to_pylist(), batch["doc_id"].to_pylist(), batch["ids"].to_pylist(), strict=True):
                # document ids of a segment span less than 2^62, so that differences fit
                if own and (p != part or held + len(ids) // width > segment_tokens or doc - own[0] >= 1 << 62):
                    yield close()
                    seq, inside = (seq + 1, inside + held) if p == part else (0, 0)
                    own, payloads, held = [], [], 0
                part = p
                own.append(doc)
                payloads.append(ids)
                held += len(ids) // width
        if own:
            yield close()

    ranged = keyed.mapInArrow(tokens, "part int, doc_id long, mark long, ids binary").repartition(parts, "part").sortWithinPartitions("part", "doc_id", "mark", "ids").drop("mark")
    ranged.mapInArrow(segments, f"{SEGMENTS}, blob binary").write.mode("error").option("compression", "zstd").parquet(path)


def range_starts(store: DataFrame) -> dict[int, int]:
    """Ids before each range: one number for each of at most ``MOST_PARTS`` ranges, from the segments' heads."""
    totals = store.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()
    out, before = {}, 0
    for r in sorted(totals, key=lambda r: r["part"]):
        out[r["part"]] = before
        before += r["n"]
    return out


def read_store(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32, ids) of every document, read back from the files."""
    store = spark.read.schema(f"{SEGMENTS}, blob binary").parquet(path)
    starts = range_starts(store)

    def documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, inside, blob in zip(batch["part"].to_pylist(), batch["inside"].to_pylist(), batch["blob"], strict=True):
                s = Segment(blob.as_py())
                ends = s.ends.decode()
                first = np.concatenate([[0], ends[:-1]])
                wide = s.raw.astype("<u4")
                cuts = list(zip(first.tolist(), ends.tolist(), strict=True))
                marks = np.fromiter((zlib.crc32(wide[a:b]) for a, b in cuts), dtype=np.int64, count=len(cuts))
                own = pa.array([wide[a:b].tobytes() for a, b in cuts], pa.binary()) if with_ids else pa.nulls(len(cuts), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(s.doc_ids(), pa.int64()), pa.array(first + (starts[part] + inside)), pa.array(ends - first), pa.array(marks), own], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    return store.select("part", "inside", "blob").mapInArrow(documents, "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def fetch(spark: SparkSession, path: str, doc_ids: list[int]) -> dict[int, np.ndarray]:
    """Ids of a few documents: segments are pruned by their bounds, places come from ``select``."""
    store = spark.read.schema(f"{SEGMENTS}, blob binary").parquet(path)
    want = F.array(*[F.lit(d).cast("long") for d in doc_ids])
    last = store.selectExpr("part", "seq", "first_doc", "lead(first_doc) OVER (PARTITION BY part ORDER BY seq) AS following")
    near = last.filter(F.exists(want, lambda d: (d >= F.col("first_doc")) & (F.col("following").isNull() | (d <= F.col("following")))))
    out: dict[int, np.ndarray] = {}
    for row in store.join(near.select("part", "seq"), ["part", "seq"]).select("blob").toLocalIterator():
        s = Segment(row["blob"])
        for d in doc_ids:
            k = s.docs.rank(d - s.base) if d >= s.base else s.n_docs
            if k < s.n_docs and s.docs.select(k) == d - s.base:
                out.setdefault(d, s.ids(k).copy())
    return out


def store_and_read(docs: DataFrame, vocabulary: str, path: str | None = None, with_ids: bool = False) -> DataFrame:
    spark = docs.sparkSession
    path = path or new_path(spark, "token-store")
    write_store(docs, path, vocabulary)
    return read_store(spark, path, with_ids)
