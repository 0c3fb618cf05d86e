import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from trifold import scratch
from trifold.llm import bpe, simhash


def test_stages_on_planted_documents(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    base = docs.filter("doc_id = 3")
    copy = base.withColumn("doc_id", F.lit(90_001).cast("long"))
    near = base.withColumn("doc_id", F.lit(90_002).cast("long")).withColumn("text", F.concat("text", F.lit(" and one more end")))
    leak = docs.filter("doc_id = 5").withColumn("doc_id", F.lit(90_003).cast("long")).withColumn("text", F.lit("Fresh words of its own stand here. ")).withColumn("text", F.concat("text", F.lit(bench.first()["text"])))
    secret = docs.filter("doc_id = 7").withColumn("doc_id", F.lit(90_004).cast("long")).withColumn("text", F.concat(F.lit("password=abcdefgh1 "), F.reverse("text")))
    all_docs = docs.unionByName(copy).unionByName(near).unionByName(leak).unionByName(secret)
    seen, now = {}, all_docs
    for name, stage in corpus_pipeline.STAGES:
        path = scratch.new_path(spark, "test-pipeline")
        stage(spark, now, sf).write.parquet(path)
        now = spark.read.parquet(path)
        seen[name] = {r["doc_id"] for r in now.select("doc_id").distinct().collect()}
        if name != "best-fit packing":
            assert now.columns == all_docs.columns
        if name == "secret scans":
            text = now.filter("doc_id = 90004").first()
            assert text is None or ("abcdefgh1" not in text["text"] and "[SECRET]" in text["text"] and text["n_chars"] == len(text["text"]))
    assert {90_001, 90_002} & seen["quality classifier"] and not {90_001, 90_002} & seen["SimHash near-dedup"]
    assert 90_003 not in seen["benchmark decontamination"]
    assert seen["best-fit packing"] == seen["secret scans"]
    good = {r["doc_id"] for r in spark.read.parquet(f"{sf}/labels.parquet").filter("quality = 1").collect()} & {r["doc_id"] for r in docs.collect()}
    assert len(good - seen["quality classifier"]) <= 0.02 * len(good)
    assert bpe.END_ID == 0


def _texts_with_changes(rng, words, changes):
    a = list(rng.choice([f"w{k}" for k in range(5000)], words))
    b = list(a)
    for at in changes:
        b[at] = f"changed{at}"
    return " ".join(a), " ".join(b)


def test_band_keys_meet_at_the_chance_they_state():
    rng = np.random.default_rng(2)
    orders = simhash._orders(100)
    met = 0
    for _ in range(200):
        both = rng.integers(0, 1 << 63, 900, dtype=np.uint64)
        a, b = np.unique(both[:800]), np.unique(np.concatenate([both[100:800], both[800:]]))  # 700 of 900 are shared: 0.78
        met += bool((simhash.band_keys(a, orders, 5) == simhash.band_keys(b, orders, 5)).any())
    assert 1 - (1 - 0.8**5) ** 20 > 0.9995 and met >= 198


def _family(rng, members, words=300):
    """A hub and members with changes of their own: near the hub (0.82), not near one another."""
    vocabulary = [f"w{k}" for k in range(9000)]
    hub = list(rng.choice(vocabulary, words))
    out = [" ".join(hub)]
    for k in range(members):
        own = list(hub)
        for n, at in enumerate(sorted(rng.choice(words // 6, 6, replace=False))):
            own[6 * int(at) + 2] = f"changed{k}x{n}"
        out.append(" ".join(own))
    return out


def test_large_buckets_are_joined_without_losing_a_link(spark):
    rng = np.random.default_rng(4)
    texts = [t for n in (40, 25, 3, 1) for t in _family(rng, n)]
    texts += _family(rng, 30)[1:]  # without its hub: some pairs are near, most are not
    sets = [set(zip(*[t.split()[j:] for j in range(5)], strict=False)) for t in texts]
    label = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) and label[i] != label[j]:
                a, b = label[i], label[j]
                label = [min(a, b) if x in (a, b) else x for x in label]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    before, simhash.PIVOTS = simhash.PIVOTS, 2
    for tile, shingles in ((4096, 2_000_000), (6, 2_000_000), (4096, 1_500)):
        got = simhash.similar_texts(docs, 5, 0.8, 58, 4, tile=tile, tile_shingles=shingles).collect()
        assert {r["doc_id"]: r["best_id"] for r in got} == dict(enumerate(label)), (tile, shingles)
    simhash.PIVOTS = before


def test_tiles_stay_whole_over_batches():
    import pyarrow as pa

    rows = [(0, "a")] * 3 + [(0, "b")] * 5 + [(1, "b")] * 1 + [(2, "")] * 9
    table = pa.table({"k": [r[0] for r in rows], "p": [r[1] for r in rows], "x": list(range(len(rows)))})
    for size in (1, 2, 4, 100):
        found = [table.slice(0, 0)]
        for t, edges in simhash.whole_tiles(iter(table.to_batches(max_chunksize=size)), ["k", "p"]):
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                found.append(t.slice(a, b - a))
        assert [len(f) for f in found[1:]] == [3, 5, 1, 9] and pa.concat_tables(found) == table


def test_near_copies_need_a_verified_similarity(spark):
    rng = np.random.default_rng(11)
    rows, want = [], set()
    for k in range(60):
        # 8 changes: (396 - 40) / (396 + 40) = 0.82, kept below 0.8 with 10 changes: 0.78
        a, b = _texts_with_changes(rng, 400, range(20, 340, 40) if k % 2 else range(10, 400, 39))
        rows += [(2 * k, a), (2 * k + 1, b)]
        x, y = (set(zip(*[t.split()[j:] for j in range(5)], strict=False)) for t in (a, b))
        want |= {2 * k} if len(x & y) >= 0.8 * len(x | y) else {2 * k, 2 * k + 1}
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    left = {r["doc_id"] for r in corpus_pipeline.simhash_near_dedup(spark, docs, "").collect()}
    assert left == want and 60 < len(want) < 120


def test_one_row_of_a_group_stays_whatever_its_id(spark):
    rng = np.random.default_rng(12)
    a, b, c = (" ".join(rng.choice([f"w{k}" for k in range(5000)], 100)) for _ in range(3))
    # 1 and 1: copies with one id; 2: once a copy of 1 and once unique; null: copies of each other
    rows = [(1, a), (1, a), (2, a), (2, b), (None, c), (None, c), (None, a)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    left = [(r["doc_id"], r["text"]) for r in corpus_pipeline.simhash_near_dedup(spark, docs, "").collect()]
    assert sorted(left, key=str) == sorted([(1, a), (2, b), (None, c)], key=str)


def test_stages_on_odd_and_empty_rows(spark, sf, odd, nothing):
    plain = odd.select("doc_id", "text", "lang", "source", "n_chars", "score", "part", "spans")
    for start, least in ((plain, 1), (plain.limit(0), 0)):
        now = start
        for _, stage in corpus_pipeline.STAGES:
            path = scratch.new_path(spark, "test-pipeline")
            stage(spark, now, sf).write.parquet(path)
            now = spark.read.parquet(path)
        assert now.count() >= least
