"""SimHash near-duplicates by tiled exact comparison.

1. Fingerprints where the text is: XXH64 of every word shingle, then a majority vote a
   bit.  ``lanes`` > 1 appends further 64-bit lanes that are mixed from the same hashes.
2. Equal fingerprints collapse to one node (the least doc_id); copies are never paired.
3. Nodes are dealt into buckets.  ``exact_keys``: the bits are cut into radius + 1
   blocks; two fingerprints within the radius agree on a block, so comparing the
   buckets of equal blocks loses no link.  ``sampled_keys``: for wide radii, bits drawn
   by a fixed seed, as many keys as make a pair at the radius's similarity meet with a
   stated probability.
4. Buckets are cut into tiles of bounded size and equal population count.  Tile pairs
   whose counts differ beyond the radius are skipped: so many bits must differ at least.
   The others are compared exactly, with numpy's exclusive-or and bit counts, and give a
   spanning star a tile component, never all its pairs.
5. Stars are joined up by distributed connected components.

Defined results: null and empty texts have fingerprint zero and are linked with whatever
lies within the radius of it, each other included; fewer words than the shingle: the whole
sequence is the only shingle; repeated rows are copies; an empty table gives no rows; rows
with a null doc_id keep their fingerprint but belong to no component (null).
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from ..scratch import Scratch

SEED = 42
#: Fingerprints of a tile.
TILE = 4096
#: Shingles of a tile whose sets are compared.
TILE_SHINGLES = 2_000_000
#: Nodes, about, that each tile of a large bucket holds besides its own.
PIVOTS = 32
#: Row addresses (24 bytes) that may be broadcast.
BROADCAST_ROWS = 1_000_000
#: Odd multipliers that make further lanes of one hash; fixed values.
LANE_MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)


def shingle_hashes(text: str | None, words: int) -> np.ndarray:
    """XXH64 of the shingles of A-Z lower-cased words; ``bytes`` methods know ASCII only, as wanted."""
    import xxhash

    own = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not own:
        return np.zeros(0, dtype=np.uint64)
    h = xxhash.xxh64_intdigest
    if len(own) <= words:
        return np.array([h(b" ".join(own), SEED)], dtype=np.uint64)
    return np.array([h(b" ".join(s), SEED) for s in zip(*[own[k:] for k in range(words)], strict=False)], dtype=np.uint64)


def majority(hashes: np.ndarray) -> int:
    """Each bit that is set in over half of the hashes."""
    if not len(hashes):
        return 0
    ones = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8)
        # rows in groups of 255 are added in eight bits, which is much the fastest
        bits = np.unpackbits(part, axis=1)
        full = len(bits) // 255 * 255
        if full:
            ones += np.add.reduce(bits[:full].reshape(-1, 255, 64), axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
        ones += np.add.reduce(bits[full:], axis=0, dtype=np.uint8)
    return int.from_bytes(np.packbits(ones * 2 > len(hashes)).tobytes(), "big")


def _lane(hashes: np.ndarray, lane: int) -> np.ndarray:
    if not lane:
        return hashes
    x = hashes * np.uint64(LANE_MIX[lane % 4])
    x ^= x >> np.uint64(29 + lane)
    x *= np.uint64(LANE_MIX[(lane + 1) % 4])
    return x ^ (x >> np.uint64(32))


def fingerprints(docs: DataFrame, words: int, lanes: int = 1) -> DataFrame:
    """(doc_id, f0 .. f{lanes-1} long) of whole texts."""

    def batches_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = np.zeros((lanes, batch.num_rows), dtype=np.uint64)
            for n, text in enumerate(batch["text"]):
                hashes = shingle_hashes(text.as_py(), words)
                for lane in range(lanes):
                    out[lane, n] = majority(_lane(hashes, lane))
            yield pa.RecordBatch.from_arrays([batch["doc_id"], *[pa.array(x.view(np.int64)) for x in out]], names=["doc_id", *[f"f{k}" for k in range(lanes)]])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(batches_of, "doc_id long, " + ", ".join(f"f{k} long" for k in range(lanes)))


def exact_keys(radius: int) -> list[list[int]]:
    """Bits of radius + 1 disjoint blocks of a 64-bit fingerprint."""
    cuts = [round(64 * k / (radius + 1)) for k in range(radius + 2)]
    return [list(range(a, b)) for a, b in zip(cuts, cuts[1:], strict=False)]


def sampled_keys(bits: int, agree: float, nodes: int, miss: float = 1e-3, bucket: int = 64) -> list[list[int]]:
    """Random bit sets: as long as buckets of unrelated nodes stay small, as many as keep ``miss``.

    ``agree``: the chance that a bit is equal in a pair that must be found.
    """
    length = max(6, min(30, math.ceil(math.log2(max(2, nodes / bucket)))))
    count = math.ceil(math.log(miss) / math.log1p(-(agree**length)))
    rng = np.random.default_rng(SEED)
    return [sorted(rng.choice(bits, length, replace=False).tolist()) for _ in range(count)]


def _key_column(bits: list[int]) -> Column:
    """The chosen bits of the lanes packed into one long; contiguous runs move together."""
    out, at = F.lit(0).cast("long"), 0
    runs: list[list[int]] = []
    for b in bits:
        if runs and b == runs[-1][-1] + 1 and b % 64:
            runs[-1].append(b)
        else:
            runs.append([b])
    for run in runs:
        part = F.shiftrightunsigned(F.col(f"f{run[0] // 64}"), run[0] % 64).bitwiseAND(F.lit((1 << len(run)) - 1 if len(run) < 64 else -1).cast("long"))
        out = out.bitwiseOR(F.shiftleft(part, at))
        at += len(run)
    return out


def star_links(ids: np.ndarray, prints: np.ndarray, radius: int, across: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Spanning stars of the links within the radius among one tile pair.

    ``prints`` is (n, lanes).  A breadth-first walk compares each node once with all nodes
    not yet reached whose population counts are near enough.  ``across``: side of each node;
    nodes of one side are compared elsewhere.
    """
    n = len(ids)
    counts = np.bitwise_count(prints).sum(axis=1).astype(np.int64)
    order = np.argsort(counts, kind="stable")
    ids, prints, counts = ids[order], prints[order], counts[order]
    sides = across[order] if across is not None else None
    columns = [np.ascontiguousarray(c) for c in prints.T]
    low, high = np.searchsorted(counts, counts - radius, "left"), np.searchsorted(counts, counts + radius, "right")
    open_ = np.ones(n, dtype=bool)
    u, v = [], []
    for root in range(n):
        if not open_[root]:
            continue
        open_[root] = False
        front = [root]
        while front:
            k = front.pop()
            a, b = int(low[k]), int(high[k])
            near = (distances(columns, k, a, b) <= radius) & open_[a:b]
            if sides is not None:
                near &= sides[a:b] != sides[k]
            if near.any():
                found = np.flatnonzero(near) + a
                open_[found] = False
                front.extend(found.tolist())
                u.append(ids[found])
                v.append(np.full(len(found), ids[root]))
    if not u:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    return np.concatenate(u), np.concatenate(v)


def distances(columns: list[np.ndarray], k: int, a: int, b: int) -> np.ndarray:
    """Bits in which fingerprint k differs from those of a to b; a column a lane."""
    apart = np.bitwise_count(columns[0][a:b] ^ columns[0][k]).astype(np.uint16)
    for c in columns[1:]:
        apart += np.bitwise_count(c[a:b] ^ c[k])
    return apart


def links(nodes: DataFrame, radius: int, keys: list[list[int]], scratch: Scratch, tile: int = TILE) -> DataFrame:
    """Links (u, v) that join all nodes within the radius that share a key; nodes: (doc_id, f0..)."""
    lanes = [c for c in nodes.columns if c != "doc_id"]
    total = " + ".join(f"bit_count({c})" for c in lanes)
    keyed = nodes.select("doc_id", *lanes, F.expr(f"cast({total} as int)").alias("pop"), F.posexplode(F.array(*[_key_column(k) for k in keys])).alias("block", "value"))
    sizes = keyed.groupBy("block", "value", "pop").agg(F.count("*").alias("n"))
    buckets = sizes.groupBy("block", "value").agg(F.sum("n").alias("rows"))
    buckets = scratch.put(buckets.filter("rows > 1"), "buckets")
    small = keyed.join(buckets.filter(F.col("rows") <= tile), ["block", "value"]).select("block", "value", F.lit("").alias("pair"), F.lit(0).alias("side"), "doc_id", *lanes)
    dealt = small
    if not buckets.filter(F.col("rows") > tile).isEmpty():
        # tiles: one population count and one salt each; how many salts follows from the counts
        large = buckets.filter(F.col("rows") > tile).select("block", "value")
        tiles = scratch.put(sizes.join(large, ["block", "value"]).select("block", "value", "pop", F.ceil(F.col("n") / tile).cast("int").alias("salts")), "tiles")
        own = keyed.join(tiles, ["block", "value", "pop"]).withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.col("salts")).cast("int"))
        other = tiles.select("block", "value", F.col("pop").alias("pop2"), F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt2"))
        # a tile meets those whose population count is within the radius; the others are skipped here
        wide = own.withColumn("pop2", F.explode(F.sequence(F.col("pop") - radius, F.col("pop") + radius))).join(other, ["block", "value", "pop2"])
        mine, theirs = F.format_string("%d.%d", "pop", "salt"), F.format_string("%d.%d", "pop2", "salt2")
        dealt = dealt.unionByName(wide.select("block", "value", F.concat_ws("-", F.least(mine, theirs), F.greatest(mine, theirs)).alias("pair"), F.when(mine == theirs, 0).when(mine < theirs, 1).otherwise(2).alias("side"), "doc_id", *lanes))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, edges in whole_tiles(batches, ["block", "value", "pair"]):
            ids = table["doc_id"].to_numpy()
            prints = np.stack([table[c].to_numpy().view(np.uint64) for c in lanes], axis=1)
            sides = table["side"].to_numpy()
            lengths = np.diff(edges)
            us, vs = [], []
            # pairs of two, the most common bucket, all at once
            two = edges[: len(lengths)][lengths == 2]
            if len(two):
                apart = np.bitwise_count(prints[two] ^ prints[two + 1]).sum(axis=1)
                hit = two[(apart <= radius) & ((sides[two] != sides[two + 1]) | (sides[two] == 0))]
                us.append(ids[hit])
                vs.append(ids[hit + 1])
            for k in np.flatnonzero(lengths > 2):
                a, b = edges[k], edges[k + 1]
                u, v = star_links(ids[a:b], prints[a:b], radius, sides[a:b] if sides[a] else None)
                us.append(u)
                vs.append(v)
            yield _edges(us, vs)

    return dealt.repartition("block", "value", "pair").sortWithinPartitions("block", "value", "pair").mapInArrow(compare, "u long, v long")


def _edges(us: list[np.ndarray], vs: list[np.ndarray]) -> pa.RecordBatch:
    u, v = (np.concatenate(x) if x else np.zeros(0, dtype=np.int64) for x in (us, vs))
    return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])


def whole_tiles(batches: Iterator[pa.RecordBatch], by: list[str]) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Sorted rows as tables of whole tiles, each with the edges of its tiles; a tile has a bounded number of rows."""

    def codes(table: pa.Table) -> list[np.ndarray]:
        out = []
        for c in by:
            x = table[c].combine_chunks()
            if pa.types.is_string(x.type):
                x = x.dictionary_encode()
                x = (x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x).indices
            out.append(x.to_numpy())
        return out

    held: list[pa.RecordBatch] = []
    last = None

    def done() -> tuple[pa.Table, np.ndarray]:
        table = pa.Table.from_batches(held)
        fresh = np.zeros(table.num_rows - 1, dtype=bool)
        for c in codes(table):
            fresh |= c[1:] != c[:-1]
        return table, np.concatenate([[0], np.flatnonzero(fresh) + 1, [table.num_rows]])

    for batch in batches:
        at = 0
        if not batch.num_rows:
            continue
        first, final = ([batch[c][k].as_py() for c in by] for k in (0, batch.num_rows - 1))
        own = None
        for c, x in zip(by, final, strict=True):
            same = pc.equal(batch[c], x)
            own = same if own is None else pc.and_(own, same)
        cut = batch.num_rows - pc.sum(own).as_py()  # the last tile may go on in the next batch
        if held and first != last:
            yield done()
            held = []
        if cut:
            held.append(batch.slice(0, cut))
            yield done()
            held, at = [], cut
        held.append(batch.slice(at))
        last = final
    if held:
        yield done()


def near_duplicates(docs: DataFrame, words: int = 5, radius: int = 2, lanes: int = 1, agree: float | None = None, tile: int = TILE) -> DataFrame:
    """(doc_id, f0.., component_id): one row a document, least doc_id of its group.

    ``agree`` unset: exact search, every link within the radius is found.  Set: keys are
    sampled so that a pair whose bits agree with that chance is met with 99.9 %.
    """
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.put(fingerprints(docs, words, lanes), "prints")
    lane = [f"f{k}" for k in range(lanes)]
    nodes = scratch.put(prints.filter("doc_id IS NOT NULL").groupBy(*lane).agg(F.min("doc_id").alias("doc_id")), "nodes")
    keys = exact_keys(radius) if agree is None else sampled_keys(64 * lanes, agree, nodes.count())
    found = connected_components(links(nodes, radius, keys, scratch, tile), scratch)
    labels = nodes.join(found.withColumnRenamed("node", "doc_id"), "doc_id", "left").select(*lane, F.coalesce("component", "doc_id").alias("component_id"))
    out = scratch.put(prints.join(labels, lane, "left").select("doc_id", *lane, F.when(F.col("doc_id").isNotNull(), F.col("component_id")).alias("component_id")), "found")
    scratch.drop_all(but=out)
    return out


def text_key(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


# ---- texts alike, verified


def band_keys(own: np.ndarray, multipliers: np.ndarray, rows: int) -> np.ndarray:
    """One key a band: the least ranks of a set of hashes under ``rows`` orders, mixed."""
    least = np.full(len(multipliers), np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(own), 1024):
        ranks = own[at : at + 1024, None] * multipliers
        ranks ^= ranks >> np.uint64(32)
        np.minimum(least, ranks.min(axis=0), out=least)
    keys = np.arange(1, len(multipliers) // rows + 1, dtype=np.uint64)
    for j in range(rows):
        keys = (keys ^ least[j::rows]) * np.uint64(LANE_MIX[0])
        keys ^= keys >> np.uint64(31)
    return keys


def _orders(count: int) -> np.ndarray:
    return np.random.default_rng(SEED).integers(1, 1 << 63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(docs: DataFrame, words: int, lanes: int, bands: int, rows: int) -> DataFrame:
    """(doc_id, t, shingles, size, f0.., keys): the keys of a row's text and of its set of shingles, its fingerprint and band keys."""
    orders = _orders(bands * rows)

    def batches_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in batches:
            out = np.zeros((lanes + 2, batch.num_rows), dtype=np.uint64)
            keys: list[np.ndarray] = []
            for n, text in enumerate(batch["text"]):
                own = np.unique(shingle_hashes(text.as_py(), words))  # the fingerprint is one of the set too
                for lane in range(lanes):
                    out[lane, n] = majority(_lane(own, lane))
                out[lanes, n] = xxhash.xxh64_intdigest(own.tobytes(), SEED)
                out[lanes + 1, n] = len(own)
                keys.append(band_keys(own, orders, rows) if len(own) else np.zeros(0, dtype=np.uint64))
            ends = np.cumsum([0, *map(len, keys)]).astype(np.int32)
            flat = np.concatenate(keys).view(np.int64) if keys else np.zeros(0, dtype=np.int64)
            listed = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))
            yield pa.RecordBatch.from_arrays([batch["doc_id"], batch["t"], *[pa.array(x.view(np.int64)) for x in out], listed], names=["doc_id", "t", *[f"f{k}" for k in range(lanes)], "shingles", "size", "keys"])

    schema = "doc_id long, t long, " + ", ".join(f"f{k} long" for k in range(lanes)) + ", shingles long, size long, keys array<long>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_key(F.col("text")).alias("t"), "text").mapInArrow(batches_of, schema)


def sets_of(docs: DataFrame, wanted: DataFrame, words: int) -> DataFrame:
    """(node, own): the ascending hashes of the shingles of some rows' texts; wanted: (doc_id, t, node)."""

    def batches_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = [np.unique(shingle_hashes(text.as_py(), words)).tobytes() for text in batch["text"]]
            yield pa.RecordBatch.from_arrays([batch["node"], pa.array(own, pa.binary())], names=["node", "own"])

    if wanted.count() <= BROADCAST_ROWS:
        wanted = F.broadcast(wanted)
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), text_key(F.col("text")).alias("key"), "text")
    return rows.join(wanted, F.col("id").eqNullSafe(F.col("doc_id")) & (F.col("key") == F.col("t"))).select("node", "text").mapInArrow(batches_of, "node long, own binary").dropDuplicates(["node"])


def similar_links(ids: np.ndarray, prints: np.ndarray, own: list[np.ndarray], radius: int, least: float, group: np.ndarray, sides: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Links of one tile that join all nodes of a verified similarity of ``least`` or more.

    Fingerprints within the radius, by population counts first, propose a pair; the sets of
    shingles decide.  Nodes of one ``group`` are joined already; groups that a link joins
    become one, so there are fewer links than nodes.  ``sides``: only pairs across them count.
    """
    n = len(ids)
    counts = np.bitwise_count(prints).sum(axis=1).astype(np.int64)
    order = np.argsort(counts, kind="stable")
    ids, prints, counts, group = ids[order], prints[order], counts[order], group[order].copy()
    sides = sides[order] if sides is not None else None
    own = [own[k] for k in order]
    columns = [np.ascontiguousarray(c) for c in prints.T]
    sizes = np.array([len(x) for x in own], dtype=np.int64)
    _, flat = np.unique(np.concatenate(own), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes)])
    mark = np.zeros(int(flat.max()) + 1 if len(flat) else 1, dtype=bool)
    low, high = np.searchsorted(counts, counts - radius, "left"), np.searchsorted(counts, counts + radius, "right")
    u, v = [], []
    reached = np.zeros(n, dtype=bool)
    for root in range(n):
        front = [root] if not reached[root] else []
        reached[root] = True
        while front:  # nodes just joined come next: the hub of a family soon joins the rest of it
            k = front.pop()
            a, b = int(low[k]), int(high[k])
            fit = (group[a:b] != group[k]) & (sizes[a:b] >= least * sizes[k]) & (least * sizes[a:b] <= sizes[k])
            if sides is not None:
                fit &= sides[a:b] != sides[k]
            if not fit.any():
                continue
            some = np.flatnonzero(fit & (distances(columns, k, a, b) <= radius)) + a
            if not len(some):
                continue
            mine = flat[starts[k] : starts[k + 1]]
            mark[mine] = True
            if len(some) > 8 and 4 * int(sizes[some].sum()) > starts[b] - starts[a]:
                # sets are not empty, so each has a place of its own
                shared = np.add.reduceat(mark[flat[starts[a] : starts[b]]], starts[a:b] - starts[a], dtype=np.int64)[some - a]
            else:
                shared = np.array([np.count_nonzero(mark[flat[starts[c] : starts[c + 1]]]) for c in some.tolist()], dtype=np.int64)
            mark[mine] = False
            found = some[shared >= least * (sizes[some] + sizes[k] - shared)]
            # one link a group that is joined
            _, once = np.unique(group[found], return_index=True)
            found = found[once]
            if len(found):
                u.append(ids[found])
                v.append(np.full(len(found), ids[k]))
                group[np.isin(group, group[found])] = group[k]
                fresh = found[~reached[found]]
                reached[fresh] = True
                front.extend(fresh.tolist())
    if not u:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    return np.concatenate(u), np.concatenate(v)


def verified_links(tiles: DataFrame, lanes: list[str], radius: int, least: float) -> DataFrame:
    """Links (u, v) of tiles (bucket, tile, side, node, group, f0.., own)."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table, edges in whole_tiles(batches, ["bucket", "tile"]):
            ids, group, side = (table[c].to_numpy() for c in ("node", "group", "side"))
            prints = np.stack([table[c].to_numpy().view(np.uint64) for c in lanes], axis=1)
            own = table["own"]
            us, vs = [], []
            for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
                if b - a > 1:
                    sets = [np.frombuffer(x.as_buffer(), dtype=np.uint64) for x in own.slice(a, b - a)]
                    u, v = similar_links(ids[a:b], prints[a:b], sets, radius, least, group[a:b], side[a:b] if side[a:b].any() else None)
                    us.append(u)
                    vs.append(v)
            yield _edges(us, vs)

    return tiles.repartition("bucket", "tile").sortWithinPartitions("bucket", "tile").mapInArrow(compare, "u long, v long")


def similar_texts(docs: DataFrame, words: int, least: float, radius: int, lanes: int, bands: int = 20, rows: int = 5, tile: int = TILE, tile_shingles: int = TILE_SHINGLES) -> DataFrame:
    """(doc_id, t, best_id, best_t) of every row: its text's key, and the row that stays of its group.

    Groups are joined by links whose texts have a verified similarity of ``least`` or more.
    Texts with the same set of shingles are one node.  Nodes meet in buckets: ``bands`` keys
    of ``rows`` least hashes each, a number that does not depend on the table; a pair of
    similarity s shares a bucket with a chance of 1 - (1 - s^rows)^bands.  Buckets with the
    same members count once.  Within a bucket, tiles of fingerprints are compared exactly
    and what is within the radius is verified on the sets of shingles, in the tile itself:
    links leave it, pairs never do.

    A bucket of more than a tile is dealt into tiles, each with some nodes of the whole bucket
    as pivots, which join up a family of near copies.  Nodes outside of the bucket's largest
    group after that are compared with all of its tiles, so that no pair is left out; this
    costs their number times the bucket's.  The row that stays has the least doc_id (null
    last), then the least text key.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    lane = [f"f{k}" for k in range(lanes)]
    prints = scratch.put(shingle_sets(docs, words, lanes, bands, rows), "prints")
    best = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "t"))
    firsts = prints.groupBy("shingles").agg(best.alias("best"), F.min("t").alias("node"), F.min("size").alias("size"), *[F.min(c).alias(c) for c in lane], F.min("keys").alias("keys"))
    nodes = scratch.put(firsts, "nodes")
    keyed = nodes.filter("size > 0").select("node", "size", F.explode("keys").alias("bucket"))
    # buckets with the same members are one
    marks = [F.bit_xor(F.xxhash64("node", F.lit(k))).alias(f"m{k}") for k in (1, 2)]
    buckets = keyed.groupBy("bucket").agg(F.count("*").alias("n"), F.sum("size").alias("weight"), *marks).filter("n > 1")
    buckets = scratch.put(buckets.groupBy("n", "weight", "m1", "m2").agg(F.min("bucket").alias("bucket")).select("bucket", "n", F.ceil(F.greatest(F.col("n") / tile, F.col("weight") / tile_shingles)).cast("int").alias("tiles")), "buckets")
    members = scratch.put(keyed.join(buckets, "bucket").select("bucket", "node", "size", "n", "tiles"), "members")
    met = members.select("node").distinct().join(nodes, "node")
    own = scratch.put(sets_of(docs, met.select("best.doc_id", "best.t", "node"), words), "sets")
    full = scratch.put(own.join(nodes.select("node", *lane), "node"), "full")
    hot = not buckets.filter("tiles > 1").isEmpty()
    salt = F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int")
    first = members.withColumn("tile", salt)
    if hot:
        pivot = (F.col("tiles") > 1) & (F.pmod(F.xxhash64("node", F.lit(3)), F.col("n")) < PIVOTS)
        pivots = members.filter(pivot).withColumn("mine", salt).withColumn("tile", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).filter("tile <> mine").drop("mine")
        first = first.unionByName(pivots)
    dealt = first.join(full, "node").select("bucket", "tile", F.lit(0).alias("side"), "node", F.col("node").alias("group"), *lane, "own")
    sure = scratch.put(verified_links(dealt, lane, radius, least), "links")
    if hot:
        sure = scratch.put(sure.unionByName(_rest_links(members.filter("tiles > 1"), full, connected_components(sure, scratch), lane, radius, least, tile, tile_shingles, scratch)), "all-links")
    found = connected_components(sure, scratch)
    labels = scratch.put(nodes.join(found, "node", "left").select("shingles", "best", F.coalesce("component", "node").alias("component")), "labels")
    top = labels.groupBy("component").agg(F.min("best").alias("top"))
    labels = labels.join(top, "component").select("shingles", F.col("top.doc_id").alias("best_id"), F.col("top.t").alias("best_t"))
    out = scratch.put(prints.select("doc_id", "t", "shingles").join(labels, "shingles").select("doc_id", "t", "best_id", "best_t"), "rows")
    scratch.drop_all(but=out)
    return out


def _rest_links(hot: DataFrame, full: DataFrame, found: DataFrame, lane: list[str], radius: int, least: float, tile: int, tile_shingles: int, scratch: Scratch) -> DataFrame:
    """Links of a large bucket's nodes outside of its largest group with all of its nodes."""
    grouped = scratch.put(hot.join(found, "node", "left").select("bucket", "node", "size", "tiles", F.coalesce("component", "node").alias("group")), "grouped")
    sizes = grouped.groupBy("bucket", "group").agg(F.count("*").alias("rows"), F.sum("size").alias("weight"))
    most = sizes.groupBy("bucket").agg(F.max(F.struct("rows", "weight", "group")).alias("most"), F.sum("rows").alias("rows"), F.sum("weight").alias("weight"))
    left = [(F.col(c) - F.col(f"most.{c}")).alias(c) for c in ("rows", "weight")]
    main = most.select("bucket", F.col("most.group").alias("main"), *left).filter(F.col("rows") > 0)
    main = scratch.put(main.select("bucket", "main", F.ceil(F.greatest(F.col("rows") / tile, F.col("weight") / tile_shingles)).cast("int").alias("strips")), "main")
    of = grouped.join(main, "bucket")
    salt = F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int")
    strip = F.pmod(F.xxhash64("node", F.lit(5)), F.col("strips")).cast("int")
    rest = of.filter("group <> main").withColumn("strip", strip).withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).withColumn("side", F.lit(1))
    every = of.withColumn("salt", salt).withColumn("strip", F.explode(F.sequence(F.lit(0), F.col("strips") - 1))).withColumn("side", F.lit(2))
    cells = rest.unionByName(every).withColumn("tile", F.col("strip") * F.col("tiles") + F.col("salt"))
    return verified_links(cells.join(full, "node").select("bucket", "tile", "side", "node", "group", *lane, "own"), lane, radius, least)
