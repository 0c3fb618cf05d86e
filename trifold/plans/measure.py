"""What a plan does: operators, exchanges, and the traffic of a finished run."""

from __future__ import annotations

import re
import time

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def count_exchanges(df: DataFrame, kind: str = "hashpartitioning") -> int:
    text = plan_text(df).split("== Initial Plan ==")[-1]
    return len(re.findall(rf"(?<!Broadcast)Exchange {kind}", text))


def has_operator(df: DataFrame, name: str) -> bool:
    return name in plan_text(df)


def run(df: DataFrame) -> float:
    """Seconds to compute every row without keeping any."""
    began = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began


def traffic(df: DataFrame) -> dict[str, float]:
    """Runs the plan; rows and bytes at its shuffles, from the metrics of the plan that ran."""
    df.foreachPartition(lambda rows: None)
    out = {"shuffle_rows": 0.0, "shuffle_bytes": 0.0, "exchanges": 0.0}

    def walk(node) -> None:
        name = node.nodeName()
        if name == "AdaptiveSparkPlan":
            return walk(node.executedPlan())
        if name.endswith("QueryStage"):
            return walk(node.plan())
        if name == "Exchange":
            m = node.metrics()
            out["exchanges"] += 1
            for key, metric in (("shuffle_rows", "shuffleRecordsWritten"), ("shuffle_bytes", "shuffleBytesWritten")):
                got = m.get(metric)
                if got.isDefined():
                    out[key] += got.get().value()
        kids = node.children()
        for k in range(kids.size()):
            walk(kids.apply(k))

    walk(df._jdf.queryExecution().executedPlan())
    return out


def speedup(seconds: dict[int, float], base: int = 1) -> dict[int, float]:
    """Time on the base number of cores (or machines) over the time on each number."""
    return {n: seconds[base] / s for n, s in sorted(seconds.items())}
