"""The factorisation engine against worked examples, a single-machine oracle and planted truth."""

import numpy as np
import pytest

from trifold.errors import IntermediateExplosion, MemoryBudgetExceeded
from trifold.operators import als, discovery, linear, small, surrounding
from trifold.operators.local import LocalTensor, cp_als_local, dense_factor
from trifold.operators.mttkrp import STRATEGIES, mttkrp, mttkrp_n
from trifold.plans import costs, measure, planner
from trifold.schema import COO, FACTOR, dropped_rows, seed_factors, to_coo, validate_coo
from trifold.scratch import Scratch
from trifold.sources import io, tensors

CELLS = [(0, 0, 0, 2.0), (0, 1, 0, 1.0), (0, 1, 3, 4.0), (1, 0, 2, 3.0), (1, 1, 2, -1.0), (2, 0, 1, 5.0), (2, 0, 3, 1.0)]
A = [[1, 0], [2, 1], [0, 3]]
B = [[1, 2], [3, -1]]
C = [[1, 1], [0, 2], [2, -1], [1, 0]]
PRODUCTS = {1: [[17, 3], [0, -7], [1, 20]], 2: [[14, 27], [1, 1]], 3: [[5, 0], [0, 30], [0, 7], [12, 6]]}


@pytest.fixture(scope="module")
def worked(spark):
    x = spark.createDataFrame(CELLS, COO)
    factors = {m: spark.createDataFrame([(n, [float(v) for v in row]) for n, row in enumerate(f)], FACTOR) for m, f in ((1, A), (2, B), (3, C))}
    return x, factors


@pytest.mark.parametrize("strategy", sorted(STRATEGIES) + ["auto"])
def test_worked_example_in_every_strategy(worked, strategy):
    x, factors = worked
    modes = (1, 2, 3) if strategy in ("chained", "grid", "decoupled") else (1,)
    for mode in modes:
        got = {r["idx"]: list(r["f"]) for r in mttkrp(x, mode, factors, 2, strategy).collect()}
        assert got == {n: row for n, row in enumerate(PRODUCTS[mode])}


def test_gram_inverse_and_update(worked):
    x, factors = worked
    for how in ("row_outer", "row_outer_arrow", "row_outer_uncombined", "column_join"):
        assert small.gram(factors[3], 2, how).tolist() == [[6, -1], [-1, 6]]
    inverse = small.pinv_psd(np.array([[60.0, 1], [1, 30]]))
    assert np.allclose(inverse, [[0.0166759311, -0.0005558644], [-0.0005558644, 0.0333518621]], atol=1e-9)
    want = [[0.2818232351, 0.0906058922], [0.0038910506, -0.2334630350], [0.0055586437, 0.6664813785]]
    for how in ("literal", "broadcast_variable", "broadcast_join", "two_stage"):
        new = als.update_factor(x, 1, factors, 2, "chained", project=how)
        assert np.allclose(dense_factor(new, 3, 2), want, atol=1e-9)
    right = als.update_factor(x, 1, factors, 2, order="right")
    assert np.allclose(dense_factor(right, 3, 2), want, atol=1e-9)


def test_guards(worked):
    x, factors = worked
    with pytest.raises(IntermediateExplosion):
        mttkrp(x, 1, factors, 2, "naive", max_rows=7)
    with pytest.raises(IntermediateExplosion):
        als.update_factor(x, 1, factors, 2, order="right", max_rows=7)
    with pytest.raises(MemoryBudgetExceeded):
        LocalTensor.collect(x, 100)
    with pytest.raises(MemoryBudgetExceeded):
        LocalTensor.collect(x, 10**6).check(10**6)
    with pytest.raises(IntermediateExplosion):
        linear.kron(x.selectExpr("i AS row", "j AS col", "v"), x.selectExpr("i AS row", "j AS col", "v"), (3, 2), max_rows=10)


def test_pseudo_inverse_of_singular_matrices():
    f = np.array([[(i * (2 * r + 3) + 5 * r + 1) % 7 - 3 for r in range(10)] for i in range(40)], dtype=float)
    g = f.T @ f
    p = small.pinv_psd(g)
    assert np.linalg.matrix_rank(g) == 7
    assert np.allclose(g @ p @ g, g) and np.allclose(p @ g @ p, p) and np.allclose(p, p.T)
    assert (small.pinv_psd(np.zeros((2, 2))) == 0).all()


def test_edges_of_the_product(spark, worked):
    _, factors = worked
    none = linear.empty_coo(spark)
    one = spark.createDataFrame([(0, 0, 0, 3.0)], COO)
    for s in ("chained", "fiber", "decoupled", "grid", "broadcast"):
        assert mttkrp(none, 1, factors, 2, s).count() == 0
        assert [list(r["f"]) for r in mttkrp(one, 1, factors, 2, s).collect()] == [[3.0, 6.0]]
    big = spark.createDataFrame([(10**9, 1, 3, 1.0), (5, 0, 7, 1.0)], COO)  # no factor row for k = 7
    assert [(r["idx"], list(r["f"])) for r in mttkrp(big, 1, factors, 2, "grid").collect()] == [(10**9, [3.0, 0.0])]


def test_coo_rules(spark):
    raw = spark.createDataFrame([(1, 1, 1, 2.0), (1, 1, 1, 3.0), (1, None, 1, 2.0), (2, 2, 2, 0.0), (3, 3, 3, None)], COO)
    row = dropped_rows(raw).first()
    assert (row["nulls"], row["zeros"]) == (2, 1)
    assert [tuple(r) for r in to_coo(raw, raw.i, raw.j, raw.k, raw.v).collect()] == [(1, 1, 1, 5.0)]
    with pytest.raises(Exception, match="not finite"):
        validate_coo(spark.createDataFrame([(1, 1, 1, float("nan"))], COO)).collect()
    cells = spark.createDataFrame([(0, 1, 10**12, 1.0)], COO)
    with pytest.raises(Exception, match="(?i)overflow"):
        linear.matricize(cells, 1, (1, 10**12, 10**13)).collect()


def test_strategies_agree_with_the_local_oracle(spark, sf):
    x = Scratch(spark, "test").put(tensors.sales_psm(spark, sf), "x")
    rank = 4
    factors = seed_factors(x, rank)
    local = LocalTensor.collect(x)
    dense = [dense_factor(factors[m], local.dims[m - 1], rank) for m in (1, 2, 3)]
    for mode, strategy in ((1, "chained"), (2, "fiber"), (3, "grid"), (1, "arrays"), (2, "per_column"), (3, "decoupled")):
        got = dense_factor(mttkrp(x, mode, factors, rank, strategy), local.dims[mode - 1], rank)
        assert (got == local.mttkrp(mode, dense)).all(), strategy  # whole numbers: exactly


def test_als_follows_the_local_oracle(spark, sf):
    x = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf), "x")
    start = seed_factors(x, 3)
    local = LocalTensor.collect(x)
    dense = [dense_factor(start[m], local.dims[m - 1], 3) for m in (1, 2, 3)]
    got = als.cp_als(x, 3, sweeps=3, init=start, strategy="chained")
    _, weights, fits = cp_als_local(local, dense, 3)
    assert np.allclose(got.fits, fits, atol=1e-9) and np.allclose(got.weights, weights, rtol=1e-9)
    assert all(b >= a - 1e-9 for a, b in zip(got.fits, got.fits[1:], strict=False))


def test_planted_low_rank(spark, sf, tmp_path):
    x = Scratch(spark, "test").put(tensors.planted_lowrank(spark, sf), "x")
    model = als.cp_als(x, 3, sweeps=25, tol=1e-9)
    assert model.fits[-1] > 0.999
    assert np.allclose(sorted(model.weights), [820.6248, 1059.6641, 1378.8887], rtol=0.02)
    als.save_model(model, f"file://{tmp_path}/model")
    back = als.load_model(spark, f"file://{tmp_path}/model")
    assert abs(als.fit_on_support(x, back) - model.fits[-1]) < 1e-3


def test_planted_blocks_and_discovery(spark, sf):
    x = Scratch(spark, "test").put(tensors.planted_blocks(spark, sf), "x")
    model = als.fix_signs(als.cp_als(x, 5, sweeps=3, init="fiber"))
    assert np.allclose(sorted(model.weights), np.sqrt(125) * np.arange(1, 6), atol=1e-4) and model.fits[-1] > 0.999999
    found = discovery.concepts(model.factors, 5).collect()
    groups = {(r["r"], r["mode"]): {y["id"] % 5 for y in found if (y["r"], y["mode"]) == (r["r"], r["mode"])} for r in found}
    assert len(groups) == 15 and all(len(g) == 1 for g in groups.values())
    near = discovery.synonyms(model.weighted(2), [7], 4, 5).collect()
    assert {r["neighbour"] for r in near} == {2, 12, 17, 22} and all(abs(r["sim"] - 1) < 1e-6 for r in near)


def test_svd_and_tucker(spark, sf):
    m = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf).groupBy("i", "j").sum("v").withColumnRenamed("sum(v)", "v"), "m")
    rows = m.collect()
    dense = np.zeros((25, 25))
    for r in rows:
        dense[r["i"], r["j"]] = r["v"]
    _, values, _ = als.truncated_svd(m, 2, sweeps=12)
    assert np.allclose(values[0], np.linalg.svd(dense)[1][0], rtol=1e-6)
    x = Scratch(spark, "test").put(tensors.planted_lowrank(spark, sf), "x")
    _, core = als.tucker_hooi(x, (3, 3, 3), sweeps=1)
    assert np.isclose((core**2).sum(), 3_754_335, rtol=1e-6)


def test_cost_formulas():
    by = {(s, m): (f, t, b) for s, m, f, t, b in costs.all_costs(144_000_000, 26_000_000, 26_000_000, 48_000_000, 10, 50)}
    assert by["update", "left"][0] == 8.08e9 and by["update", "right"][0] == pytest.approx(2.496e17, rel=1e-3)
    assert by["product", "naive"][0] == pytest.approx(1.248e16, rel=1e-3) and by["product", "naive"][2] == pytest.approx(99.84e15, rel=1e-3)
    assert by["product", "decoupled"][0] == 7.2e9 and by["product", "decoupled"][2] == 1.536e9
    assert by["gram", "column_join"][2] == 42.24e9 and by["gram", "row_outer"][2] == 40e3
    assert by["project", "two_stage"][2] == pytest.approx(22.88e9, rel=1e-3) and by["project", "broadcast"][2] == pytest.approx(20.8e9)
    assert planner.choose_order(144_000_000, 26_000_000, 26_000_000, 48_000_000, 10) == "left"


def test_planner():
    size = planner.Sizes
    assert planner.choose_for(size(10**6, 10**5, 10, 10), 10, 1 << 20) == "broadcast"
    assert planner.choose_for(size(10**9, 10**8, 10**8, 10**8), 10, 1 << 20) == "fiber"
    assert planner.choose_for(size(10**9, 9 * 10**8, 10**8, 10**8), 10, 1 << 20) == "chained"
    assert planner.choose_for(size(3 * 10**12, 3 * 10**12, 10**7, 10**7), 10, 1 << 20, 58**3) == "grid"


def test_plans(spark, worked):
    x, factors = worked
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        counts = {s: measure.count_exchanges(mttkrp(x, 1, factors, 2, s)) for s in ("chained", "decoupled", "fiber")}
        assert counts["chained"] == 5 and counts["decoupled"] == 7 and counts["fiber"] == 6
        plan = mttkrp(x, 1, factors, 2, "broadcast")
        assert measure.count_exchanges(plan) == 1 and measure.has_operator(plan, "BroadcastHashJoin")
        assert measure.count_exchanges(small.gram_rows(factors[1], 2)) == 0
        assert measure.count_exchanges(small.rows_times_small(factors[1], np.eye(2))) == 0
        for s in ("chained", "fiber", "decoupled", "grid"):
            assert not measure.has_operator(mttkrp(x, 1, factors, 2, s), "CartesianProduct")
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_four_modes(spark):
    cells = spark.createDataFrame([(0, 1, 0, 1, 2.0), (1, 0, 1, 0, 3.0)], "i long, j long, k long, l long, v double")
    f = spark.createDataFrame([(0, [1.0, 2.0]), (1, [3.0, -1.0])], FACTOR)
    got = {r["idx"]: list(r["f"]) for r in mttkrp_n(cells, list("ijkl"), "i", {"j": f, "k": f, "l": f}, 2).collect()}
    assert got == {0: [18.0, 4.0], 1: [9.0, -12.0]}


def test_round_trips(spark, sf, tmp_path):
    x = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf), "x")
    want = sorted(map(tuple, x.collect()))
    io.write_coo(x, f"file://{tmp_path}/a")
    io.write_coo_text(x, f"file://{tmp_path}/b")
    x.write.json(f"file://{tmp_path}/c")
    for back in (io.read_coo(spark, f"file://{tmp_path}/a"), io.read_coo_text(spark, f"file://{tmp_path}/b"), io.read_coo_json(spark, f"file://{tmp_path}/c")):
        assert sorted(map(tuple, back.collect())) == want
    assert io.read_cube(spark, 50, 1000).agg({"v": "sum"}).first()[0] == sum(n % 9 + 1 for n in range(1000))
    for mode in (1, 2, 3):
        dims = (25, 25, 80)
        assert sorted(map(tuple, linear.fold(linear.matricize(x, mode, dims), mode, dims).collect())) == want


def test_encode_is_dense_and_ordered(spark):
    df = spark.createDataFrame([(x,) for x in ["b", "a", "é", "B", None, "a", "z" * 9]], "w string")
    want = {w: n for n, w in enumerate(sorted({"b", "a", "é", "B", "z" * 9}, key=lambda s: s.encode()))}
    assert {r["label"]: r["id"] for r in tensors.encode(df, "w").collect()} == want
    assert {r["label"]: r["id"] for r in tensors.encode_small(df, "w").collect()} == want


def test_as_of_and_range(spark):
    left = spark.createDataFrame([(1, 5), (1, 9), (2, 1)], "key long, at long")
    right = spark.createDataFrame([(1, 5, "a"), (1, 7, "b"), (2, 2, "c")], "key long, at long, w string")
    got = {(r["key"], r["at"]): r["w"] for r in surrounding.as_of(left, right, "key", "at", "w").collect()}
    assert got == {(1, 5): "a", (1, 9): "b", (2, 1): None}
    spans = spark.createDataFrame([("x", 4, 9), ("y", 9, 30), ("z", 3, 3)], "n string, s long, e long")
    got = sorted((r["at"], r["n"]) for r in surrounding.range_join(left, spans, "at", "s", "e", 4).collect())
    assert got == [(5, "x"), (9, "y")]


def test_synonym_links_against_brute_force(spark):
    import numpy as np

    from trifold.operators import discovery

    rng = np.random.default_rng(9)
    rows = [(k, [float(x) for x in rng.normal(size=4)]) for k in range(150)]
    rows += [(200 + k, [1.0, 2.0, -1.0, 0.5]) for k in range(4)] + [(300, [0.0] * 4)]
    for k in range(60):  # pairs just above the threshold
        u, w = (np.array(x) for x in (rows[k][1], rng.normal(size=4)))
        w -= u * (u @ w) / (u @ u)
        rows.append((400 + k, [float(x) for x in u / np.linalg.norm(u) * 0.951 + w / np.linalg.norm(w) * np.sqrt(1 - 0.951**2)]))
    want = set()
    for i, x in rows:
        for j, y in rows:
            size = np.linalg.norm(x) * np.linalg.norm(y)
            if i < j and size and np.dot(x, y) / size >= 0.95:
                want.add((i, j))
    got = [(r["a"], r["b"]) for r in discovery.synonym_links(spark.createDataFrame(rows, "idx long, f array<double>"), 4, 0.95).collect()]
    assert len(got) == len(set(got)) and set(got) == want and len(want) >= 66


def test_synonyms_in_blocks(spark):
    from trifold.operators import discovery

    f = spark.createDataFrame([(k, [float(k % 7), float(k % 5), 1.0]) for k in range(60)], "idx long, f array<double>")
    asked = list(range(0, 60, 3))
    want = {tuple(r) for r in discovery.synonyms(f, asked, 4, 3, digits=9).collect()}
    got = [tuple(r) for r in discovery.synonyms(f, f.filter("idx % 3 = 0").select("idx"), 4, 3, digits=9, block=6).collect()]
    assert len(got) == 80 and set(got) == want


def test_stored_grid_serves_all_modes_and_stays_where_it_is(spark, worked):
    from trifold.operators.mttkrp import drop_blocks, store_blocks

    x, factors = worked
    blocks = store_blocks(x, 2, "trifold_test_blocks")
    for mode in (1, 2, 3):
        plan = mttkrp(x, mode, factors, 2, "grid", blocks=blocks)
        assert {r["idx"]: list(r["f"]) for r in plan.collect()} == {n: row for n, row in enumerate(PRODUCTS[mode])}
        # factor rows and partial sums are exchanged, the stored cells are not
        text = measure.plan_text(plan)
        scan = text[text.index("FileScan parquet spark_catalog.default.trifold_test_blocks") :]
        above = text[: text.index("FileScan parquet spark_catalog.default.trifold_test_blocks")].splitlines()[-4:]
        assert "Bucketed: true" in scan.split("\n")[0] and not any("Exchange" in line for line in above)
    drop_blocks("trifold_test_blocks", spark)


def test_planner_offers_the_grid_for_large_tensors(spark, sf, monkeypatch):
    assert planner.blocks_for(1000) == 1 and planner.blocks_for(3 * 10**12) ** 3 >= 3 * 10**12 * planner.CELL_BYTES // planner.BLOCK_BYTES
    x = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf), "x")
    start = seed_factors(x, 3)
    want = als.cp_als(x, 3, sweeps=1, init=start, strategy="chained")
    monkeypatch.setattr(planner, "BLOCK_BYTES", 20_000)
    monkeypatch.setattr(als, "BROADCAST_BYTES", 0)
    about = planner.profile(x)
    plans, stored = als._plans(x, about, start, 3, "auto")
    assert {p for p, _ in plans.values()} == {"grid"} and stored.side == planner.blocks_for(about.nnz) > 1
    got = als.cp_als(x, 3, sweeps=1, init=start)
    assert np.allclose(got.fits, want.fits, atol=1e-9) and np.allclose(got.weights, want.weights)


def test_a_sweep_scans_the_tensor_once_a_mode(spark, sf):
    """Jobs of two sweeps less those of one: a write and a small aggregate a mode."""
    x = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf), "x")
    start = {m: Scratch(spark, "test").put(f, "f") for m, f in seed_factors(x, 3).items()}
    jobs = []
    for sweeps in (1, 2):
        spark.sparkContext.setJobGroup(f"sweeps{sweeps}", "")
        als.cp_als(x, 3, sweeps=sweeps, init=start)
        jobs.append(len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"sweeps{sweeps}")))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert jobs[1] - jobs[0] <= 21, jobs  # broadcasts of factors and adaptive stages are jobs of their own


def test_rank_ten_on_words_follows_the_local_oracle(spark, sf):
    x = Scratch(spark, "test").put(linear.threshold(tensors.text_triples(spark, sf)[0], 3), "x")
    start = seed_factors(x, 10)
    local = LocalTensor.collect(x)
    dense = [dense_factor(start[m], local.dims[m - 1], 10) for m in (1, 2, 3)]
    got = als.cp_als(x, 10, sweeps=2, init=start)
    _, weights, fits = cp_als_local(local, dense, 2)
    assert np.allclose(got.fits, fits, atol=1e-7) and np.allclose(got.weights, weights, rtol=1e-5)


def test_fiber_starts_follow_a_plain_version(spark, sf):
    x = Scratch(spark, "test").put(tensors.planted_blocks(spark, sf), "x")
    cells = {(r["i"], r["j"], r["k"]): r["v"] for r in x.collect()}
    found = als.fiber_factors(x, 6)
    left, want = dict(cells), {2: [], 3: []}
    for _ in range(5):
        i, j, k = min(left, key=lambda c: (-abs(left[c]), c))
        js = {c[1]: v for c, v in left.items() if (c[0], c[2]) == (i, k)}
        ks = {c[2]: v for c, v in left.items() if (c[0], c[1]) == (i, j)}
        want[2].append(js)
        want[3].append(ks)
        left = {c: v for c, v in left.items() if not (c[1] in js and c[2] in ks)}
    assert not left  # the sixth column is hashed
    for mode in (2, 3):
        got = dense_factor(found[mode], 25, 6)
        for r in range(5):
            assert {n: v for n, v in enumerate(got[:, r]) if v} == want[mode][r]
        assert (got[:, 5] > 0).all()


def test_samples_keep_every_stratum(spark):
    x = spark.range(30_000).selectExpr("id % 3000 AS i", "id % 7 AS j", "id AS k", "1.0D AS v")
    own = surrounding.sample(x, 0.5, by="i")
    assert own.select("i").distinct().count() > 2_900 and 14_000 < own.count() < 16_000
    some = surrounding.sample(x, 0.0, by="j", fractions={3: 1.0})
    assert some.select("j").distinct().collect()[0][0] == 3 and some.count() == x.filter("j = 3").count()
    with pytest.raises(IntermediateExplosion):
        surrounding.unordered_pairs(spark.range(100).selectExpr("id AS idx", "array(1.0D) AS f"), max_rows=1000)


def test_trend_over_several_stretches(spark):
    f = spark.createDataFrame([(k, [float(k * k), 1.0]) for k in range(0, 60) if k % 10 != 3], FACTOR)
    whole = {(r["r"], r["idx"]): r["change"] for r in discovery.trend(f).collect()}
    assert {(r["r"], r["idx"]): r["change"] for r in discovery.trend(f, stretch=7).collect()} == whole
    assert whole[0, 4] == 16.0 - 4.0 and whole[0, 0] is None


def test_a_bucketed_copy_needs_no_exchange_of_the_tensor(spark, worked):
    x, _ = worked
    io.save_bucketed(x, "trifold_test_bucketed", "i", 4)
    own = spark.table("trifold_test_bucketed")
    assert measure.count_exchanges(own.groupBy("i").count()) == 0
    spark.sql("DROP TABLE trifold_test_bucketed")


def test_local_toolbox_runs_out_of_its_budget(spark, sf):
    from trifold import workloads

    x = Scratch(spark, "test").put(tensors.trade_nnm(spark, sf), "x")
    rows = {n: (o, t) for n, o, t, _ in workloads.strategies_compared(x, 3, ["toolbox", "naive", "chained"], budget=1 << 30)}
    assert {o for o, _ in rows.values()} == {"ran"} and len({t for _, t in rows.values()}) == 1
    rows = {n: o for n, o, _, _ in workloads.strategies_compared(x, 3, ["toolbox", "naive", "chained"], budget=1000, max_rows=10)}
    assert rows == {"toolbox": "refused", "naive": "refused", "chained": "ran"}


def test_merged_dictionaries_and_inverses_by_group(spark):
    from trifold.functions import udfs

    a, b = (spark.createDataFrame([(n, w) for n, w in enumerate(ws)], "id long, label string") for ws in (["a", "c"], ["b", "c"]))
    assert {r["label"]: r["id"] for r in tensors.merge_dictionaries(a, b).collect()} == {"a": 0, "b": 1, "c": 2}
    cells = spark.createDataFrame([("g", 0, 0, 2.0), ("g", 1, 1, 4.0), ("h", 0, 0, 5.0)], "name string, p int, q int, g double")
    got = {(r["name"], r["p"], r["q"]): r["g"] for r in udfs.pinv_by_group(cells, "name", 2).collect()}
    assert got["g", 0, 0] == pytest.approx(0.5) and got["g", 1, 1] == pytest.approx(0.25) and got["h", 0, 0] == pytest.approx(0.2)


def _plain_constrained(x, factors, sweeps, l1, nonneg):
    """Dense alternating updates with the constraint put on each factor, and the fit over all cells."""
    dense = np.zeros(x.dims)
    dense[tuple(x.ijk.T)] = x.v
    factors, fits = [f.copy() for f in factors], []
    letters = "ijk"
    for _ in range(sweeps):
        for mode in range(3):
            others = [m for m in range(3) if m != mode]
            small_ = np.prod([factors[m].T @ factors[m] for m in others], axis=0)
            terms = ",".join(letters[m] + "r" for m in others)
            raw = np.einsum(f"ijk,{terms}->{letters[mode]}r", dense, *[factors[m] for m in others]) @ np.linalg.pinv(small_)
            raw = np.maximum(raw, 0) if nonneg else raw
            weights = np.linalg.norm(raw, axis=0)
            unit = raw / np.where(weights > 0, weights, 1)
            factors[mode] = np.maximum(unit - l1, 0) if nonneg else np.sign(unit) * np.maximum(np.abs(unit) - l1, 0)
        model = np.einsum("ir,jr,kr,r->ijk", *factors, weights)
        fits.append(1 - np.linalg.norm(dense - model) / np.linalg.norm(dense))
    return factors, weights, fits


@pytest.mark.parametrize(("l1", "nonneg"), [(0.0, True), (0.05, False), (0.05, True)])
def test_constrained_factors_follow_a_dense_version(spark, sf, l1, nonneg):
    x = Scratch(spark, "test-constrained").put(tensors.trade_nnm(spark, sf), "x")
    start = seed_factors(x, 3)
    own = LocalTensor.collect(x, 1 << 30)
    factors, weights, fits = _plain_constrained(own, [dense_factor(start[m], own.dims[m - 1], 3) for m in (1, 2, 3)], 3, l1, nonneg)
    got = als.cp_als(x, 3, sweeps=3, init=start, l1=l1, nonneg=nonneg)
    np.testing.assert_allclose(got.fits, fits, atol=1e-7)
    np.testing.assert_allclose(got.weights, weights, rtol=1e-7)
    for m in (1, 2, 3):
        f = dense_factor(got.factors[m], own.dims[m - 1], 3)
        np.testing.assert_allclose(f, factors[m - 1], atol=1e-7)
        assert not nonneg or (f >= 0).all()
        assert not l1 or (f == 0).any()


def test_bilinear_reaches_the_best_fit_of_its_rank(spark, sf):
    m = Scratch(spark, "test-bilinear").put(tensors.trade_nnm(spark, sf).groupBy("i", "j").agg({"v": "sum"}).withColumnRenamed("sum(v)", "v"), "m")
    dense = np.zeros((25, 25))
    for row in m.collect():
        dense[row["i"], row["j"]] = row["v"]
    values = np.linalg.svd(dense, compute_uv=False)
    best = 1 - np.sqrt((values[2:] ** 2).sum() / (values**2).sum())
    fits = als.bilinear(m, 2, sweeps=12).fits
    assert all(b >= a - 1e-9 for a, b in zip(fits, fits[1:]))
    assert fits[-1] <= best + 1e-9
    assert fits[-1] > best - 0.02
    left, found, right = als.truncated_svd(m, 3, sweeps=15)
    np.testing.assert_allclose(found, values[:3], rtol=1e-2)
    u, v = dense_factor(left, 25, 3), dense_factor(right, 25, 3)
    np.testing.assert_allclose(u.T @ u, np.eye(3), atol=1e-8)
    np.testing.assert_allclose(u * found, dense @ v, atol=1e-6 * found[0])


@pytest.mark.parametrize("how", ["random", "normal"])
def test_random_starts_differ_by_seed_and_only_by_it(spark, sf, how):
    x = Scratch(spark, "test-starts").put(tensors.planted_lowrank(spark, sf), "x")
    first, again, other = (dense_factor(als.init_factors(x, 3, how, seed)[1], 25, 3) for seed in (3, 3, 4))
    assert (first == again).all()
    assert (first != other).any()
    fits = als.multi_start(x, 3, [3, 4], init=how, sweeps=2).fits
    assert fits[-1] == max(als.cp_als(x, 3, sweeps=2, init=how, seed=s).fits[-1] for s in (3, 4))
