"""Best-fit packing of tokenised documents into sequences of a fixed length.

Hierarchical residual packing.  Every document becomes pieces: full ones of the
sequence length and at most one shorter piece, which comes first.  Full pieces are
sequences of their own.  The shorter ones are packed in rounds: each group packs
its items best-fit, longest first, emits bins that cannot gain any more, and hands
its underfull bins as single items to the next round, whose groups are fewer (a
tree).  A group holds a bounded number of items at every round, so no task grows
with the data; rounds end when one group is left, or when two rounds of differently
dealt groups in a row each merged less than 3 % of the bins: what is left then are bins
too full to be merged with one another, but for a loss of that order.

Only (piece, length) travels through the rounds.  Token ids are made where the
text is and are carried only if the caller wants them.

Defined results: a null or empty text is one piece that holds the end id; repeated
rows are packed as separate documents; ties in length go by piece key, a number by the
row's place in its input partition, so which of equally long pieces go together follows
the order of the rows read; an empty table gives no pieces; a null doc_id is kept as
null; a very long text is as many pieces as it takes; other columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import END_ID, encoder
from ..scratch import Scratch

CAPACITY = 2048
#: Items of a group in one packing round.
GROUP_ITEMS = 20_000
#: A bin with fewer free places than this is emitted before the last round.
NEARLY_FULL = 8
TEXTS_AT_ONCE = 128

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, ids binary"


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of ``n`` ids; only the first may be shorter than the others."""
    first = n % capacity or capacity
    return [(0, first)] + [(at, capacity) for at in range(first, n, capacity)]


def tokenised_pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row a piece; ``ids`` (little-endian 32-bit) is null unless asked for."""

    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = encoder(vocabulary)
        end = np.array([END_ID], dtype="<u4").tobytes()
        for batch in batches:
            for at in range(0, batch.num_rows, TEXTS_AT_ONCE):
                part = batch.slice(at, TEXTS_AT_ONCE)
                rows: list[tuple] = []
                for doc, ids in zip(part["doc_id"].to_pylist(), bpe.encode(part["text"].to_pylist()), strict=True):
                    wide = np.frombuffer(ids, dtype=bpe.dtype).astype("<u4").tobytes() + end
                    for k, (start, length) in enumerate(cut(len(wide) // 4, capacity)):
                        own = wide[4 * start : 4 * (start + length)]
                        rows.append((doc, k, start, length, zlib.crc32(own), own if with_ids else None))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)],
                    names=["doc_id", "piece", "start", "length", "ids_crc32", "ids"],
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(pieces, PIECES)


def best_fit(lengths: np.ndarray, capacity: int) -> np.ndarray:
    """The bin of each item: longest first, each into the fullest open bin that still takes it."""
    bins = np.empty(len(lengths), dtype=np.int64)
    free: list[int] = []  # distinct free lengths of open bins, ascending
    open_bins: dict[int, list[int]] = {}
    made = 0
    for i in np.argsort(-lengths, kind="stable"):
        size = int(lengths[i])
        at = bisect_left(free, size)
        if at == len(free):
            bin_, room = made, capacity
            made += 1
        else:
            room = free[at]
            bin_ = open_bins[room].pop()
            if not open_bins[room]:
                del open_bins[room]
                free.pop(at)
        bins[i] = bin_
        if left := room - size:
            if left not in open_bins:
                open_bins[left] = []
                insort(free, left)
            open_bins[left].append(bin_)
    return bins


def _round(items: DataFrame, groups: int, capacity: int, last: bool, number: int) -> DataFrame:
    """Pack each group; ``members`` of an item are merged into those of its bin."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches))
        if not table.num_rows:
            return
        order = pc.sort_indices(table, sort_keys=[("length", "descending"), ("key", "ascending")])
        table = table.take(order)
        lengths = table["length"].to_numpy()
        bins = best_fit(lengths, capacity)
        filled = np.bincount(bins, weights=lengths).astype(np.int64)
        lead = np.full(len(filled), -1, dtype=np.int64)
        first = np.unique(bins, return_index=True)
        lead[first[0]] = first[1]
        keys = table["key"].to_numpy()
        yield pa.RecordBatch.from_arrays(
            [pa.array(keys), pa.array(keys[lead[bins]]), pa.array(lengths), pa.array(filled[bins]), pa.array(last | (capacity - filled[bins] < NEARLY_FULL))],
            names=["key", "bin", "length", "filled", "done"],
        )

    def by_group(group: pa.Table) -> pa.Table:
        return pa.Table.from_batches(list(pack(iter(group.to_batches()))))

    return items.withColumn("g", F.pmod(F.xxhash64("key", F.lit(number)), F.lit(groups)).cast("int")).groupBy("g").applyInArrow(by_group, "key long, bin long, length long, filled long, done boolean")


def place(pieces: DataFrame, capacity: int = CAPACITY, group_items: int = GROUP_ITEMS, scratch: Scratch | None = None) -> DataFrame:
    """``pieces`` (key long unique, length long) to (key, sequence_id, offset).

    Items of a round are bins of the former round, named by the smallest-sorted
    member's key.  ``up`` tables (key to bin) of the rounds are composed at the end.
    """
    scratch = scratch or Scratch(pieces.sparkSession, "packing")
    single = pieces.filter(F.col("length") >= capacity).select("key", F.col("key").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    items = pieces.filter(F.col("length") < capacity).select("key", "length")
    count = items.count()
    rounds: list[DataFrame] = []
    dull = 0
    while True:
        groups = max(1, -(-count // group_items))
        packed = scratch.put(_round(items, groups, capacity, groups == 1, len(rounds)), f"round{len(rounds)}")
        rounds.append(packed)
        if groups == 1:
            break
        still = packed.filter("NOT done AND key = bin").select("key", F.col("filled").alias("length"))
        left = still.count()
        dull = dull + 1 if left > 0.97 * count else 0
        if dull == 2 or not left:  # merging saves nothing more
            break
        items, count = still, left
    # offsets inside a bin, from the last round back to the first
    out = None
    for packed in reversed(rounds):
        w = "PARTITION BY bin ORDER BY length DESC, key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING"
        local = packed.select("key", "bin", F.expr(f"coalesce(sum(length) OVER ({w}), 0L)").alias("inner"))
        if out is None:
            out = local.select("key", F.col("bin").alias("sequence_id"), F.col("inner").alias("offset"))
            continue
        above = out.select(F.col("key").alias("bin"), "sequence_id", F.col("offset").alias("base"))
        out = local.join(above, "bin", "left").select("key", F.coalesce("sequence_id", "bin").alias("sequence_id"), (F.coalesce("base", F.lit(0).cast("long")) + F.col("inner")).alias("offset"))
    return single.unionByName(out)


def pack_documents(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, with_ids: bool = False, group_items: int = GROUP_ITEMS) -> DataFrame:
    """Pieces with their sequence and place: (doc_id, piece, start, length, ids_crc32, ids, sequence_id, offset)."""
    scratch = Scratch(docs.sparkSession, "packing")
    pieces = tokenised_pieces(docs, vocabulary, capacity, with_ids).withColumn("key", F.monotonically_increasing_id())
    pieces = scratch.put(pieces, "pieces")
    placed = place(pieces.select("key", "length"), capacity, group_items, scratch)
    return pieces.join(placed, "key").drop("key")


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, length, ids): the packed token ids, for pieces made with ids.

    A sequence holds at most the capacity, so what a group gathers is bounded.
    """
    gathered = packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return gathered.select("sequence_id", "length", F.expr("aggregate(transform(parts, p -> p.ids), cast('' as binary), (a, b) -> concat(a, b))").alias("ids"))
