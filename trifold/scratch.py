"""Intermediate tables in the folder that the whole cluster shares."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``; one of our own only if it is unset.

    The setting is read from the session.  Unset happens in tests and on a single
    machine, where a local temporary folder is shared by everything there is.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = tempfile.mkdtemp(prefix="trifold-")
        atexit.register(shutil.rmtree, _own[app], ignore_errors=True)
    return "file://" + _own[app]


def driver_heap(spark: SparkSession) -> int:
    """Bytes that the driver's heap may grow to."""
    return spark.sparkContext._jvm.java.lang.Runtime.getRuntime().maxMemory()


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def release(spark: SparkSession) -> None:
    """Lets Spark delete shuffle files that no table needs: it does so when the driver's garbage is collected."""
    for _ in range(2):  # what Python held is let go by the first round
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.3)


class Scratch:
    """Tables of one operator call; ``drop`` those that no result reads any more."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.name, self.paths = spark, name, {}

    def put(self, df: DataFrame, step: str, codec: str | None = None) -> DataFrame:
        """Write once, read back: a lineage cut that outlives lost executors.  ``codec``: unset, the session's."""
        path = new_path(self.spark, f"{self.name}-{step}")
        df.write.parquet(path, compression=codec)
        back = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(back)] = (path, back)
        return back

    def drop(self, df: DataFrame) -> None:
        path, _ = self.paths.pop(id(df), (None, None))
        if path:
            delete(self.spark, path)

    def drop_all(self, but: DataFrame | None = None) -> None:
        """Every table of this call but one, when all results that read them are written."""
        for path, back in list(self.paths.values()):
            if back is not but:
                self.drop(back)
