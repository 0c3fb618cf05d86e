import pytest

from trifold import workloads
from trifold.operators import als, mttkrp
from trifold.plans.planner import profile
from trifold.schema import seed_factors


@pytest.fixture()
def small_heap(monkeypatch):
    """A driver that can hold no factor of 10,000 rows."""
    monkeypatch.setattr(mttkrp, "HEAP_SHARE", 100_000)


@pytest.fixture(scope="module")
def long_modes(spark):
    return spark.range(10_000).selectExpr("id % 7 AS i", "id AS j", "9999 - id AS k", "1.0D + id % 3 AS v")


def test_factors_beyond_the_drivers_share_are_not_broadcast(spark, small_heap, long_modes):
    factors = seed_factors(long_modes, 3)
    plan = mttkrp.mttkrp(long_modes, 1, factors, 3, "broadcast")._jdf.queryExecution().optimizedPlan().toString()
    assert "strategy=broadcast" not in plan
    plans, _ = als._plans(long_modes, profile(long_modes), factors, 3, "auto")
    assert plans[1][0] != "broadcast"


def test_factors_within_it_are(spark, long_modes):
    plan = mttkrp.mttkrp(long_modes, 1, seed_factors(long_modes, 3), 3, "broadcast")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("strategy=broadcast") == 2


def test_strategies_are_compared_without_broadcasts_of_sparks_own(spark, small_heap, long_modes, monkeypatch):
    seen, plain = [], workloads.mttkrp

    def watched(*args, **options):
        out = plain(*args, **options)
        seen.append(out._jdf.queryExecution().executedPlan().toString())
        return out

    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    monkeypatch.setattr(workloads, "mttkrp", watched)
    got = workloads.strategies_compared(long_modes, 3, ["decoupled", "per_column", "chained", "broadcast", "fiber"])
    assert {round(r[2], 6) for r in got} == {round(got[0][2], 6)}
    assert len(seen) == 5 and not any("BroadcastExchange" in p for p in seen)
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == before
