import pytest

from trifold.sources import tensors


@pytest.mark.parametrize("side, nnz, replicas", [(10_000, 200, 1), (1_000_000, 5_000, 4), (10_000_000, 300, 34), (50, 100_000, 1)])
def test_least_cells_without_summing_all_copies(spark, sf, monkeypatch, side, nnz, replicas):
    every = tensors.random_cube(spark, sf, side, None, replicas)
    total, summed = tensors.table(spark, sf, "lineitem").count() * replicas, []
    plain = tensors.to_coo

    def watched(rows, *columns):
        summed.append(rows.count())
        return plain(rows, *columns)

    monkeypatch.setattr(tensors, "to_coo", watched)
    got = sorted(map(tuple, tensors.random_cube(spark, sf, side, nnz, replicas).collect()))
    order = lambda c: ((c[0] * 31 + c[1] * 17 + c[2]) % 1_000_003, *c[:3])
    want = sorted(sorted(map(tuple, every.collect()), key=order)[:nnz])
    assert got == want
    # rows below the last bound, which is raised by steps of 8
    assert summed[-1] == total if nnz > total else summed[-1] < max(total / 2, 16 * nnz)
    assert nnz > total or replicas == 1 or summed[-1] < total / 2


def test_a_value_that_is_not_finite_fails_wherever_it_is(spark, sf, tmp_path):
    from pyspark.sql import functions as F

    li = tensors.table(spark, sf, "lineitem")
    last = li.agg(F.max("l_orderkey")).first()[0]
    li.withColumn("l_quantity", F.when(F.col("l_orderkey") == last, F.lit(float("nan"))).otherwise(F.col("l_quantity"))).write.parquet(f"{tmp_path}/lineitem.parquet")
    with pytest.raises(Exception, match="not finite"):
        tensors.random_cube(spark, str(tmp_path), 10**6, 20).collect()
