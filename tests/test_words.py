"""The steps before the searches of words: ids, fiber starts and products of factors with many rows of zeros."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from trifold.functions.vectors import word_triples
from trifold.operators import als
from trifold.scratch import Scratch
from trifold.sources import tensors


def rows_of(x, ids):
    x = Scratch(x.sparkSession, "test").put(x, "x")
    return sorted(map(tuple, x.select("i", "j", "k", "v").collect())), sorted(map(tuple, ids.collect()))


@pytest.fixture(scope="module")
def by_words(spark, sf):
    rows = tensors.table(spark, sf, "documents").select(F.explode(word_triples(F.col("text"))).alias("t")).select("t.a", "t.c", "t.b")
    return rows_of(*tensors.encoded_triples(rows, ("a", "c", "b"), F.lit(1.0)))


@pytest.mark.parametrize("how", ["broadcast", "joined", "shared hashes"])
def test_triples_of_ids_are_those_of_words(spark, sf, by_words, monkeypatch, how):
    """words are joined by hashes, and by themselves where two share one."""
    if how == "joined":
        monkeypatch.setattr(tensors, "WORDS_SHARE", 1 << 40)
    if how == "shared hashes":
        monkeypatch.setattr(tensors, "_hashed", lambda c: F.pmod(F.xxhash64(c), F.lit(100)))
    x, ids = tensors.text_triples(spark, sf)
    if how != "shared hashes":
        plan = x._jdf.queryExecution().optimizedPlan().toString()
        assert "label" not in plan.split("Relation")[0] and plan.count("strategy=broadcast") == (3 if how == "broadcast" else 0)
    assert rows_of(x, ids) == by_words


def test_fiber_starts_from_few_strongest_cells(spark, monkeypatch):
    rng = np.random.default_rng(8)
    cells = {tuple(int(n) for n in rng.integers(0, 9, size=3)): float(rng.integers(1, 6)) for _ in range(300)}
    x = Scratch(spark, "test").put(spark.createDataFrame([(*c, v) for c, v in cells.items()], als.COO), "x")
    left, want = dict(cells), {2: [], 3: []}
    for _ in range(8):
        i, j, k = min(left, key=lambda c: (-left[c], c))
        want[2].append({c[1]: v for c, v in left.items() if (c[0], c[2]) == (i, k)})
        want[3].append({c[2]: v for c, v in left.items() if (c[0], c[1]) == (i, j)})
        left = {c: v for c, v in left.items() if not (c[1] in want[2][-1] and c[2] in want[3][-1])}
    monkeypatch.setattr(als, "STRONGEST", 3)
    found = als.fiber_factors(x, 8)
    for mode in (2, 3):
        got = {r["idx"]: r["f"] for r in found[mode].collect()}
        assert [{n: f[r] for n, f in got.items() if f[r]} for r in range(8)] == want[mode]


def test_rows_of_zeros_are_not_broadcast(spark, monkeypatch):
    """Factors that would not fit are broadcast by their other rows; every index keeps a row."""
    rng = np.random.default_rng(9)
    cells = {tuple(int(n) for n in rng.integers(0, 60, size=3)): 1.0 for _ in range(900)}
    x = Scratch(spark, "test").put(spark.createDataFrame([(*c, v) for c, v in cells.items()], als.COO), "x")
    start = {m: spark.createDataFrame([(n, [1.0 + n, 0.5] if n % 15 == m else [0.0, 0.0]) for n in range(60)], als.FACTOR) for m in (1, 2, 3)}
    monkeypatch.setattr(als, "broadcast_limit", lambda s: 60 * 56)
    used, plain = [], als.mttkrp
    monkeypatch.setattr(als, "mttkrp", lambda x, mode, f, rank, strategy, **o: used.append(strategy) or plain(x, mode, f, rank, strategy, **o))
    got = als.cp_als(x, 2, sweeps=2, init=start)
    assert used[0] == "broadcast"
    want = als.cp_als(x, 2, sweeps=2, init=start, strategy="chained")
    assert np.allclose(got.weights, want.weights) and np.allclose(got.fits, want.fits)
    for m in (1, 2, 3):
        a, b = ({r["idx"]: r["f"] for r in f.factors[m].collect()} for f in (got, want))
        assert a.keys() == b.keys() and all(np.allclose(a[n], b[n], atol=1e-12) for n in a)


@pytest.mark.parametrize("whole", [True, False])
def test_factors_beyond_the_drivers_share_are_broadcast_in_slices(spark, monkeypatch, whole):
    """each cell meets one slice; no products of rows move with the tensor, and no table of sums stays."""
    rng = np.random.default_rng(10)
    cells = {tuple(int(n) for n in rng.integers(0, 60, size=3)): float(rng.integers(1, 4)) for _ in range(900)}
    x = Scratch(spark, "test").put(spark.createDataFrame([(*c, v) for c, v in cells.items()], als.COO), "x")
    start = {m: spark.createDataFrame([(n, [1.0 + n, 0.5 * m] if n % 3 == 0 else [0.0, 0.0]) for n in range(60)], als.FACTOR) for m in (1, 2, 3)}
    monkeypatch.setattr(als, "broadcast_limit", lambda s: 20 * 56 * 3 // 2 if whole else 20 * 56 - 1)
    assert als.slices((20, 20), 2, als.broadcast_limit(spark)) == ("c", 2, whole)
    used, plain, plans, put = [], als.mttkrp, [], Scratch.put
    monkeypatch.setattr(als, "mttkrp", lambda x, mode, f, rank, strategy, **o: used.append(strategy) or plain(x, mode, f, rank, strategy, **o))
    monkeypatch.setattr(Scratch, "put", lambda self, df, step, *a: plans.append((self, step, df._jdf.queryExecution().optimizedPlan().toString())) or put(self, df, step, *a))
    got = als.cp_als(x, 2, sweeps=1, init=start, seed=1)
    assert used[0] == "sliced"
    sums = [(s, p) for s, step, p in plans if step == "sums"]
    assert sums and all(p.count("strategy=broadcast") == 1 + whole for _, p in sums[:1]) and not any(s.paths for s, _ in sums)
    monkeypatch.undo()
    want = als.cp_als(x, 2, sweeps=1, init=start, strategy="chained")
    assert np.allclose(got.weights, want.weights) and np.allclose(got.fits, want.fits)
    for m in (1, 2, 3):
        a, b = ({r["idx"]: r["f"] for r in f.factors[m].collect()} for f in (got, want))
        assert a.keys() == b.keys() and all(np.allclose(a[n], b[n], atol=1e-12) for n in a)


def test_words_at_the_ends_of_texts(spark):
    """each distinct word of a text leaves it once, with the modes that it is in."""
    texts = ["", "a", "a b", "a b c", "a a a", "a b c d", "b a a b", "a b c d e", "c c a c c", "a b c a b c a", None]
    rows = spark.createDataFrame([(t,) for t in texts], "t string").select(F.filter(F.split("t", " "), lambda e: e != "").alias("w"))
    got = rows.filter(F.size("w") > 2).select(F.concat_ws(" ", "w").alias("t"), F.inline(tensors._words_of_modes(F.col("w")))).collect()
    for t in texts:
        w = (t or "").split()
        want = {1: set(w[:-2]), 2: set(w[2:]), 3: set(w[1:-1])} if len(w) > 2 else {1: set(), 2: set(), 3: set()}
        assert {m: {r["label"] for r in got if r["t"] == t and r["modes"] >> (m - 1) & 1} for m in want} == want


def test_one_scan_gathers_fibers_of_many_cells(spark, monkeypatch):
    """the tensor is scanned for the strongest cells, for their fibers and for the indices of each mode."""
    x = Scratch(spark, "test").put(spark.createDataFrame([(n % 7, n % 11, n % 13, 1.0 + n % 5) for n in range(300)], als.COO).groupBy("i", "j", "k").agg(F.sum("v").alias("v")), "x")
    path, scans, put = x.inputFiles()[0].rsplit("/", 1)[0].rsplit("/", 1)[1], [], Scratch.put
    monkeypatch.setattr(Scratch, "put", lambda self, df, step, *a: scans.append(sum(path in f for f in df.inputFiles()[:1])) or put(self, df, step, *a))
    als.fiber_factors(x, 6)
    assert sum(scans) == 1
