"""Seconds of one sweep on 1, 2, 4 and 8 cores, and the speed-up over one; prints one JSON line.

The tensor is built once; each number of cores gets a session of its own, in its own process.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import tempfile

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (ROOT, os.environ.get("PYTHONPATH", "")) if x)
CORES = (1, 2, 4, 8)


def session(cores: int):
    from pyspark.sql import SparkSession

    spark = (
        SparkSession.builder.master(f"local[{cores}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def child(cores: int, folder: str) -> None:
    """Stores the tensor, or times the second of two sweeps on it (the first warms the JVM up)."""
    from trifold.sources import tensors
    from trifold.workloads import one_sweep

    spark = session(cores or max(CORES))
    if not cores:
        tensors.text_triples(spark, os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"))[0].repartition(max(CORES)).write.parquet(folder)
        return
    x = spark.read.parquet(folder)
    print(json.dumps([one_sweep(x) for _ in range(2)][-1]))


def main() -> None:
    from trifold.plans.measure import speedup

    with tempfile.TemporaryDirectory() as top:
        run = lambda cores: subprocess.run([sys.executable, __file__, str(cores), f"{top}/x"], check=True, capture_output=True, text=True).stdout
        run(0)
        seconds = {n: json.loads(run(n).strip().splitlines()[-1]) for n in CORES}
    print(json.dumps({"metric": "one_sweep_text_triples", "seconds": {n: round(s, 2) for n, s in seconds.items()}, "speedup": {n: round(s, 2) for n, s in speedup(seconds).items()}}))


if __name__ == "__main__":
    child(int(sys.argv[1]), sys.argv[2]) if len(sys.argv) > 1 else main()
