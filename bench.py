"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH", "")) if x)


def main() -> None:
    from pyspark.sql import SparkSession

    from trifold.operators.als import cp_als
    from trifold.operators.mttkrp import mttkrp
    from trifold.plans import measure
    from trifold.schema import seed_factors
    from trifold.scratch import Scratch
    from trifold.sources import tensors

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}

    def timed(name, run) -> None:
        began = time.time()
        run()
        times[name] = round(time.time() - began, 3)

    scratch = Scratch(spark, "bench")
    x = {}
    for name, make in (("sales_psm", tensors.sales_psm), ("trade_nnm", tensors.trade_nnm), ("text_triples", lambda s, d: tensors.text_triples(s, d)[0])):
        timed(f"build_{name}", lambda name=name, make=make: x.update({name: scratch.put(make(spark, sf_dir), name)}))
    rank = 10
    for name in x:
        factors = {m: scratch.put(f, f"seed{m}") for m, f in seed_factors(x[name], rank).items()}
        for strategy in ("broadcast", "chained", "fiber", "decoupled"):
            timed(f"mttkrp_{strategy}_{name}", lambda s=strategy, n=name, f=factors: measure.run(mttkrp(x[n], 1, f, rank, s)))
    from trifold.operators.mttkrp import store_blocks
    from trifold.workloads import local_product

    blocks = store_blocks(x["text_triples"], 2)
    factors = seed_factors(x["text_triples"], rank)
    timed("mttkrp_stored_grid_text_triples", lambda: measure.run(mttkrp(x["text_triples"], 1, factors, rank, "grid", blocks=blocks)))
    for strategy in ("naive", "per_column"):
        timed(f"mttkrp_{strategy}_trade_nnm", lambda s=strategy: measure.run(mttkrp(x["trade_nnm"], 1, seed_factors(x["trade_nnm"], rank), rank, s)))
    timed("toolbox_trade_nnm", lambda: local_product(x["trade_nnm"], rank, 2 << 30))
    for name in x:
        timed(f"als_one_sweep_{name}", lambda n=name: cp_als(x[n], rank, sweeps=1, init=seed_factors(x[n], rank)))
    for side in (10**4, 10**9):
        cube = scratch.put(tensors.random_cube(spark, sf_dir, side, 10_000), f"cube{side}")
        timed(f"als_one_sweep_cube_{side:.0e}", lambda c=cube: cp_als(c, rank, sweeps=1, init=seed_factors(c, rank)))
    print(json.dumps({"metric": "trifold_total", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf_dir.rstrip("/").split("sf")[-1]}))


if __name__ == "__main__":
    main()
