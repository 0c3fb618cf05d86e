import pytest

import __spark_entry__
from trifold.operators import discovery

QUERIES = ["synonyms_dot", "synonyms_euclidean_every_50", "synonyms_cosine", "synonyms_dot_every_50", "synonyms_pearson", "synonyms_cosine_every_50", "synonyms_euclidean", "synonyms_pearson_every_50"]


def by_hand(rows, asked, k, how, digits):
    """Every pair, one after the other; the rounding is Python's decimal one."""
    from decimal import ROUND_HALF_UP, Decimal
    from math import sqrt

    def inner(a, b):
        s = 0.0
        for x, y in zip(a, b, strict=True):
            s += x * y
        return s

    def centred(a):
        s = 0.0
        for x in a:
            s += x
        return [x - s / len(a) for x in a]

    def like(a, b):
        if how == "dot":
            return inner(a, b)
        if how == "euclidean":
            gaps = [x - y for x, y in zip(a, b, strict=True)]
            return -sqrt(inner(gaps, gaps))
        if how == "pearson":
            a, b = centred(a), centred(b)
        size = sqrt(inner(a, a)) * sqrt(inner(b, b))
        return inner(a, b) / size if size > 0 else 0.0

    out = []
    rows = [r for r in rows if any(r[1])]
    for q, g in rows:
        if q not in asked:
            continue
        found = [(like(f, g), i) for i, f in rows if i != q]
        if digits is not None:
            found = [(float(Decimal(repr(s)).quantize(Decimal(1).scaleb(-digits), ROUND_HALF_UP)) + 0.0, i) for s, i in found]
        out += [(q, n, i, s) for n, (s, i) in enumerate(sorted(found, key=lambda t: (-t[0], t[1]))[:k], 1)]
    return out


@pytest.mark.parametrize("how, digits", [("dot", None), ("cosine", None), ("cosine", 9), ("euclidean", 1), ("pearson", 9)])
def test_synonyms_by_hand(spark, monkeypatch, how, digits):
    """Equal rows, multiples of one another, rows of zeros, and more tiles and steps than one."""
    import numpy as np

    from trifold.functions import nearest

    rng = np.random.default_rng(4)
    rows = [(int(k), [float(x) for x in rng.normal(size=5)]) for k in rng.permutation(150)]
    rows += [(200 + k, [(k % 3 + 1.0) * x for x in (1.0, -2.0, 0.5, 0.25, 3.0)]) for k in range(60)]
    rows += [(300 + k, [float(x) for x in rng.integers(-1, 2, size=5)]) for k in range(90)] + [(400, [0.0] * 5), (401, [1.0] * 5)]
    rows = [rows[n] for n in rng.permutation(len(rows))]
    asked = {i for i, _ in rows if i % 5 == 0}
    monkeypatch.setattr(nearest, "STEP_QUERIES", 7)
    monkeypatch.setattr(nearest, "STEP_ROWS", 16)
    monkeypatch.setattr(discovery, "TILE_ROWS", 80)
    f = spark.createDataFrame(rows, "idx long, f array<double>")
    got = discovery.synonyms(f, f.filter("idx % 5 = 0").select("idx"), 4, 5, how, digits=digits, block=20).collect()
    assert sorted(map(tuple, got)) == sorted(by_hand(rows, asked, 4, how, digits))


def test_nearest_in_steps_and_rounding():
    import numpy as np

    from trifold.functions import nearest

    rng = np.random.default_rng(5)
    f, g = rng.integers(-3, 4, size=(9_000, 3)).astype(float), rng.integers(-3, 4, size=(130, 3)).astype(float)
    q, c, s = nearest.nearest(g, f, 5, "dot")
    for n in (0, 64, 129):
        sims = f @ g[n]
        want = np.lexsort((np.arange(len(f)), -sims))[:5]
        assert list(c[q == n]) == list(want) and list(s[q == n]) == list(sims[want])
    x = np.array([0.5, 1.5, -0.5, 0.125, 0.135, 1.005, -1.005, 2.675, 1e300, np.inf, -0.001])
    assert list(nearest.rounded(x, 2)) == [0.5, 1.5, -0.5, 0.13, 0.14, 1.01, -1.01, 2.68, 1e300, np.inf, 0.0]
    assert np.isnan(nearest.rounded(np.array([np.nan]), 2)[0])


@pytest.mark.parametrize("name", QUERIES)
def test_query_joins_no_row_with_every_query(spark, sf, name):
    """As its SQL has it, and without a join of all pairs."""
    import duckdb

    got = __spark_entry__.queries()[name](spark, sf)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    con = duckdb.connect()
    con.execute(f"CREATE VIEW part AS SELECT * FROM '{sf}/part.parquet'")
    want = con.execute(__spark_entry__.oracle_sql()[name]).fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want) and want


TEXT_QUERIES = ["synonyms_text_np2", "synonyms_text_np1", "synonyms_text_context"]


@pytest.mark.parametrize("name", TEXT_QUERIES)
def test_words_by_hand(spark, sf, monkeypatch, name):
    from trifold import queries

    seen, plain = [], discovery.synonyms
    monkeypatch.setattr(queries.discovery, "synonyms", lambda f, *a: seen.append(f) or plain(f, *a))
    got = __spark_entry__.queries()[name](spark, sf)
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    import numpy as np

    rows = sorted((r["idx"], r["f"]) for r in seen[0].collect() if any(r["f"]))
    ids, f = np.array([i for i, _ in rows]), np.array([x for _, x in rows])
    total = lambda terms: sum(terms.T, np.zeros(len(terms)))  # noqa: E731  (in the order of the components)
    size, want = np.sqrt(total(f * f)), []
    for n in np.flatnonzero(ids % 50 == 0):
        sims = total(f * f[n]) / (size * size[n])
        best = [m for m in np.lexsort((ids, -sims)) if m != n][:3]
        want += [(int(ids[n]), rank, int(ids[m])) for rank, m in enumerate(best, 1)]
    assert sorted((r["query"], r["rank"], r["neighbour"]) for r in got.collect()) == sorted(want) and want
