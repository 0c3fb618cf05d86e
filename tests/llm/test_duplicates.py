import hashlib

import numpy as np
import xxhash

from trifold.llm import decontam, order_minhash, simhash
from trifold.llm.components import connected_components
from trifold.scratch import Scratch


def plain_fingerprint(text, words):
    own = [w for w in (text or "").encode().lower().split()]
    shingles = [b" ".join(own[k : k + words]) for k in range(max(1, len(own) - words + 1))] if own else []
    hs = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def least_reachable(n, near):
    label = list(range(n))
    change = True
    while change:
        change = False
        for i, j in near:
            m = min(label[i], label[j])
            if label[i] != m or label[j] != m:
                label[i] = label[j] = m
                change = True
    return label


def test_near_duplicates_against_brute_force(spark, sf, texts):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    prints = {d: plain_fingerprint(t, 3) for d, t in texts}
    for radius in (2, 20):  # the wide one gives many links
        got = {r["doc_id"]: r for r in simhash.near_duplicates(docs, words=3, radius=radius, tile=16).collect()}
        ids = sorted(prints)
        near = [(i, j) for i in range(len(ids)) for j in range(i) if (prints[ids[i]] ^ prints[ids[j]]).bit_count() <= radius]
        label = least_reachable(len(ids), near)
        assert {d: r["f0"] & (1 << 64) - 1 for d, r in got.items()} == prints
        assert {d: r["component_id"] for d, r in got.items()} == {ids[k]: ids[v] for k, v in enumerate(label)}


def test_hot_bucket_is_split_without_losing_links(spark):
    rng = np.random.default_rng(3)
    base = int(rng.integers(0, 1 << 62))
    prints = sorted({base ^ sum(1 << int(b) for b in rng.choice(40, k, replace=False)) for k in rng.integers(0, 6, 300)})
    nodes = spark.createDataFrame([(k, p) for k, p in enumerate(prints)], "doc_id long, f0 long")
    scratch = Scratch(spark, "test")
    found = simhash.links(nodes, 2, simhash.exact_keys(2), scratch, tile=20)
    got = {r["node"]: r["component"] for r in connected_components(found, scratch).collect()}
    near = [(i, j) for i in range(len(prints)) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= 2]
    label = least_reachable(len(prints), near)
    assert [got.get(k, k) for k in range(len(prints))] == label


def test_components_of_a_long_path_and_a_star(spark):
    path = [(k, k + 1) for k in range(0, 60)]
    star = [(100, k) for k in range(101, 200)]
    links = spark.createDataFrame(path + star, "u long, v long")
    got = {r["node"]: r["component"] for r in connected_components(links, Scratch(spark, "test")).collect()}
    assert got == {k: 0 for k in range(61)} | {k: 100 for k in range(100, 200)}
    assert connected_components(links.limit(0), Scratch(spark, "test")).count() == 0


def test_simhash_odd_rows(spark, odd, nothing):
    got = simhash.near_duplicates(odd, words=3, radius=2).collect()
    assert len(got) == 10
    by = {r["doc_id"]: r["component_id"] for r in got}
    assert by[1] == by[2] == by[7] == 1 and by[3] == by[4] == 3 and by[None] is None
    assert simhash.near_duplicates(nothing).count() == 0


def test_sampled_keys_find_similar_pairs(spark):
    rng = np.random.default_rng(5)
    words = [f"w{k}" for k in range(5000)]
    rows, pairs = [], 40
    for k in range(pairs):
        a = list(rng.choice(words, 400))
        b = list(a)
        for at in rng.choice(400, 6, replace=False):  # six changed words: similarity about 0.86
            b[at] = "changed"
        rows += [(2 * k, " ".join(a)), (2 * k + 1, " ".join(b))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(docs, 5, 48, 4, 0.8485).collect()}
    assert sum(got[2 * k + 1] == 2 * k for k in range(pairs)) >= pairs - 1
    assert all(got[2 * k] == 2 * k for k in range(pairs))


def test_order_minhash_follows_order_and_edits():
    rng = np.random.default_rng(1)
    words = [f"{w:03x}" for w in rng.integers(0, 4096, 600)]
    a = " ".join(words)
    swapped = " ".join(words[300:] + words[:300])
    slight = " ".join(words[:290] + ["new"] * 10 + words[300:])
    far = " ".join(f"{w:03x}" for w in rng.integers(0, 4096, 600))
    s = order_minhash.sketch
    assert order_minhash.likeness(s(a), s(a)) == 1
    assert order_minhash.likeness(s(a), s(slight)) > 0.8 > order_minhash.likeness(s(a), s(swapped)) > order_minhash.likeness(s(a), s(far)) == 0
    # slicing by memory gives the same
    before, order_minhash.CELLS = order_minhash.CELLS, 100
    assert (s(a) == order_minhash.sketch(a)).all()
    order_minhash.CELLS = before


def test_occurrence_numbers():
    h = np.array([5, 3, 5, 5, 3], dtype=np.uint64)
    assert order_minhash.occurrences(h).tolist() == [0, 0, 1, 2, 1]


def test_neighbours_against_brute_force(spark, sf, texts):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: r for r in order_minhash.neighbour_likeness(docs).collect()}
    down = sorted(texts, reverse=True)
    assert len(got) == len(down)
    for k, (d, text) in enumerate(down):
        following = down[(k + 1) % len(down)][1]
        third = len(text) // 3
        new = text[: len(text) - third] + following[:third]
        r = got[d]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == hashlib.sha256(new.encode()).hexdigest()
        s = order_minhash.sketch
        assert r["fingerprint"] == order_minhash.to_text(s(text)) and r["edited_fingerprint"] == order_minhash.to_text(s(new))
        assert r["near_edited"] == order_minhash.likeness(s(text), s(new)) and r["near_next"] == order_minhash.likeness(s(text), s(following))


def test_neighbours_odd_rows(spark, odd, nothing):
    got = order_minhash.neighbour_likeness(odd).collect()
    assert len(got) == 10
    by = {r["doc_id"]: r["fingerprint"] for r in got}
    assert by[1] == by[2] and by[3] == by[4]
    assert order_minhash.neighbour_likeness(nothing).count() == 0
    one = order_minhash.neighbour_likeness(odd.filter("doc_id = 8")).collect()
    assert len(one) == 1 and one[0]["near_next"] == 1.0


def plain_overlaps(docs, items):
    """Every alignment of every pair, by the seeds' words themselves."""
    import re

    split = lambda t: [w for w in re.split(r"[\W_]+", (t or "").lower()) if w]
    out = {}
    for i, it in items:
        b = split(it)
        for d, t in docs:
            a = split(t)
            diagonals = set()
            for mask in decontam.MASKS:
                keep = [k for k, c in enumerate(mask) if c == "1"]
                at = {}
                for p in range(len(b) - len(mask) + 1):
                    at.setdefault(tuple(b[p + k] for k in keep), []).append(p)
                for q in range(len(a) - len(mask) + 1):
                    for p in at.get(tuple(a[q + k] for k in keep), ()):
                        diagonals.add(q - p)
            for g in diagonals:
                equal = [0 <= g + k < len(a) and a[g + k] == b[k] for k in range(len(b))]
                w = min(decontam.WINDOW, len(b))
                most = max(sum(equal[k : k + w]) for k in range(len(b) - w + 1))
                if most >= decontam.SHARE * w:
                    out[d, i] = max(most, out.get((d, i), 0))
    return out


def test_decontamination_against_brute_force(spark, sf, texts):
    import pyarrow.parquet as pq

    bench = pq.read_table(f"{sf}/benchmark.parquet")
    items = list(zip(bench["item_id"].to_pylist(), bench["text"].to_pylist(), strict=True))
    # substitutions: every fifth word of a passage replaced, and every second one
    extra = []
    for n, (every, item) in enumerate([(5, items[0][1]), (2, items[1][1])]):
        words = item.split()
        for k in range(every - 1, len(words), every):
            words[k] = f"other{k}"
        extra.append((10_000 + n, "start of it " + " ".join(words) + " and the end"))
    docs = spark.createDataFrame([*texts, *extra], "doc_id long, text string")
    found = decontam.overlaps(docs, spark.createDataFrame(items, "item_id long, text string")).collect()
    want = plain_overlaps([*texts, *extra], items)
    assert {(r["doc_id"], r["item_id"]): r["equal"] for r in found} == want
    assert any(d == 10_000 for d, _ in want) and not any(d == 10_001 for d, _ in want)
    clean = decontam.clean(docs, spark.createDataFrame(items, "item_id long, text string"))
    assert {r["doc_id"] for r in clean.collect()} == {d for d, _ in [*texts, *extra]} - {d for d, _ in want}


def test_every_accepted_substitution_has_a_seed():
    from itertools import combinations

    for n in range(1, decontam.WINDOW + 1):
        masks = [m for _, m, _, _ in decontam.masks_for({n})]
        free = max(k for k in range(n + 1) if n - k >= decontam.SHARE * n)
        for other in combinations(range(n), free):
            assert any(all(c == "0" or p + k not in other for k, c in enumerate(m)) for m in masks for p in range(n - len(m) + 1))


def test_decontamination_against_all_diagonals(spark):
    rng = np.random.default_rng(3)
    items = [(n, [f"i{n}w{k}" for k in range(n)]) for n in (1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 11, 12, 15, 20)]
    docs = []
    for n, words in items:
        for _ in range(12):
            own = list(words)
            for at in rng.choice(n, min(n, int(rng.integers(0, n // 4 + 2))), replace=False):
                own[at] = "other"
            docs.append((len(docs), ["start"] * int(rng.integers(0, 3)) + own + ["end"]))
    want = {}
    for d, a in docs:
        for i, b in items:
            w = min(decontam.WINDOW, len(b))
            for g in range(-len(b), len(a) + 1):
                equal = [0 <= g + k < len(a) and a[g + k] == b[k] for k in range(len(b))]
                most = max(sum(equal[k : k + w]) for k in range(len(b) - w + 1))
                if most >= decontam.SHARE * w:
                    want[d, i] = max(most, want.get((d, i), 0))
    join = lambda rows: [(k, " ".join(x)) for k, x in rows]
    found = decontam.overlaps(spark.createDataFrame(join(docs), "doc_id long, text string"), spark.createDataFrame(join(items), "item_id long, text string")).collect()
    assert {(r["doc_id"], r["item_id"]): r["equal"] for r in found} == want and {i for _, i in want} == {i for i, _ in items}


def test_decontamination_odd_rows(spark, odd, nothing, sf):
    items = spark.createDataFrame([(1, "same text here for all of us and of them"), (2, None), (None, "x"), (3, "short")], "item_id long, text string")
    assert decontam.overlaps(odd, items).count() == 0
    long = spark.createDataFrame([(9, "long " * 30)], "item_id long, text string")
    assert [r["doc_id"] for r in decontam.overlaps(odd, long).collect()] == [6]
    assert decontam.overlaps(nothing, items).count() == 0 and decontam.overlaps(odd, items.limit(0)).count() == 0
    assert decontam.clean(odd, items).count() == 10


def test_neighbours_of_one_hot_id(spark):
    """A doc_id that fills several ranges, and many null ids: still one row each, in one cycle."""
    rows = [(5, f"hot text {k} " * 3) for k in range(200)] + [(k, f"other {k} " * 4) for k in range(10)] + [(None, f"none {k}") for k in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(6)
    got = order_minhash.neighbour_likeness(docs).collect()
    assert len(got) == len(rows)
    by = {}
    for d, t in rows:
        by.setdefault(d, []).append(t)
    # each document of an id in the middle is followed by one of its own id but for the last one
    prints = {order_minhash.to_text(order_minhash.sketch(t)): (d, t) for d, t in rows}
    edited = {}
    for _, a in rows:
        for _, b in rows:
            edited.setdefault(hashlib.sha256(order_minhash.edited(a, b).encode()).hexdigest(), set()).add((a, b))
    inside = sum(r["doc_id"] == 5 and any(b in by[5] for a, b in edited[r["edited_sha256"]] if a == prints[r["fingerprint"]][1]) for r in got)
    assert inside >= 199


def test_many_proposals_of_one_text(spark, monkeypatch):
    monkeypatch.setattr(decontam, "PROPOSALS", 7)
    docs = spark.createDataFrame([(1, "again " * 90), (2, "nothing of it")], "doc_id long, text string")
    items = spark.createDataFrame([(1, "again " * 20), (2, "again " * 9), (3, "not here at all")], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"], r["equal"], r["doc_at"]) for r in decontam.overlaps(docs, items).collect()} == {(1, 1, 15, 0), (1, 2, 9, 0)}


def test_tiles_in_a_new_interpreter():
    """Workers that replace lost ones have imported nothing but the operator, and read their rows from a stream."""
    import subprocess
    import sys

    import pyarrow as pa

    rows = pa.RecordBatch.from_pydict({"bucket": [1, 1, 1, 2], "tile": [0, 0, 1, 0], "x": [5, 6, 7, 8]})
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, rows.schema) as to:
        to.write_batch(rows.slice(0, 2))
        to.write_batch(rows.slice(2))
    code = """
import sys
import pyarrow as pa
from trifold.llm import simhash
for t, e in simhash.whole_tiles(pa.ipc.open_stream(sys.stdin.buffer), ["bucket", "tile"]):
    print([t["x"].to_pylist()[a:b] for a, b in zip(e, e[1:])])
"""
    out = subprocess.run([sys.executable, "-c", code], input=sink.getvalue().to_pybytes(), capture_output=True, check=True).stdout
    assert [tile for line in out.decode().splitlines() for tile in eval(line)] == [[5, 6], [7], [8]]
