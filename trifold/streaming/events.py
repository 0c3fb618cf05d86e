"""Streams of events as growing tensors.

Sinks write through Spark into a folder, so that nothing is gathered on the driver: results of
complete mode overwrite the table of the batch before, appended ones carry their batch number.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.mttkrp import mttkrp
from ..schema import narrow, to_coo, wide
from ..scratch import delete, new_path
from ..sources.io import read_stream_events


def run_to_table(stream: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Processes what is there and returns the result as a table."""
    spark = stream.sparkSession
    out, state = new_path(spark, f"{name}-out"), new_path(spark, f"{name}-state")

    def put(batch: DataFrame, number: int) -> None:
        where = out if mode == "complete" else f"{out}/batch={number}"
        batch.write.mode("overwrite").parquet(where)  # the same batch again replaces itself

    query = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start()
    query.awaitTermination()
    back = spark.read.schema(stream.schema).parquet(out)
    return back.select(*stream.columns)


def events(spark: SparkSession, sf_dir: str, delay: str = "1 day") -> DataFrame:
    return read_stream_events(spark, f"{sf_dir}/events.parquet*").withWatermark("ts", delay)


def tumbling(e: DataFrame, size: str = "1 hour") -> DataFrame:
    """(hour, event_type, n)."""
    grouped = e.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n"))
    return grouped.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sliding(e: DataFrame, size: str = "6 hours", step: str = "1 hour") -> DataFrame:
    grouped = e.groupBy(F.window("ts", size, step).alias("w")).agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return grouped.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n", F.round("total", 4).alias("total"))


def sessions(e: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, n) of runs of events without a gap of that length."""
    grouped = e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return grouped.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def without_repeats(e: DataFrame) -> DataFrame:
    """Each event_id once, as long as its repetition is within the watermark's delay."""
    return e.dropDuplicatesWithinWatermark(["event_id"])


def in_batches(spark: SparkSession, sf_dir: str, files: int = 4, held_back: int = 97, repeated: int = 50) -> str:
    """A folder with the events table as ``files`` files in order of time, one micro-batch each.

    Every ``held_back``-th event comes in the last file whatever its time, and every
    ``repeated``-th one comes twice, in its file and again in the next one.
    """
    own = spark.read.parquet(f"{sf_dir}/events.parquet")
    low, high = own.agg(F.min("ts").cast("timestamp").cast("long"), F.max("ts").cast("timestamp").cast("long")).first() or (0, 0)
    step = max(1, -(-((high or 0) - (low or 0) + 1) // files))
    number = F.floor((F.col("ts").cast("timestamp").cast("long") - (low or 0)) / step).cast("int")
    dealt = own.withColumn("n", F.when(F.col("event_id") % held_back == 0, files - 1).otherwise(number))
    again = dealt.filter((F.col("event_id") % repeated == 0) & (F.col("n") < files - 1)).withColumn("n", F.col("n") + 1)
    path = new_path(spark, "event-files")
    for n in range(files):  # the source takes files in the order in which they were written
        dealt.unionByName(again).filter(F.col("n") == n).drop("n").coalesce(1).write.mode("append").parquet(path)
        time.sleep(0.05)
    return path


def batch_events(spark: SparkSession, sf_dir: str, delay: str = "1 day", **options) -> DataFrame:
    return read_stream_events(spark, in_batches(spark, sf_dir, **options)).withWatermark("ts", delay)


def late_rows(e: DataFrame, delay_seconds: int, name: str = "late") -> DataFrame:
    """(batch, rows, late): events of each micro-batch older than the watermark that held when it came.

    The watermark of a batch is the latest time of the batches before it less the delay, so it
    is kept as one number from batch to batch, next to the counts.
    """
    spark = e.sparkSession
    out, state = new_path(spark, f"{name}-counts"), new_path(spark, f"{name}-state")
    schema = "batch long, rows long, late long, latest double"

    def put(batch: DataFrame, number: int) -> None:
        latest = None
        if number:
            latest = spark.read.schema(schema).parquet(*[f"{out}/n={k}" for k in range(number)]).agg(F.max("latest")).first()[0]
        at = F.col("ts").cast("double")
        late = F.lit(0) if latest is None else F.count_if(at < latest - delay_seconds)
        row = batch.agg(F.lit(number).cast("long").alias("batch"), F.count("*").alias("rows"), late.cast("long").alias("late"), F.max(at).alias("latest"))
        row.write.mode("overwrite").parquet(f"{out}/n={number}")  # the same batch again replaces itself

    e.writeStream.foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).parquet(f"{out}/n=*").select("batch", "rows", "late")


def with_names(e: DataFrame, names: DataFrame) -> DataFrame:
    """Stream with a static dictionary (id, label) of event types."""
    return e.join(names.withColumnRenamed("label", "event_type"), "event_type")


def followed_by(clicks: DataFrame, buys: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of two event streams of a user, the second at most so much later."""
    a = clicks.select(F.col("user_id").alias("u"), F.col("ts").alias("t1"), F.col("event_id").alias("first"))
    b = buys.select("user_id", F.col("ts").alias("t2"), F.col("event_id").alias("second"))
    near = (F.col("u") == F.col("user_id")) & (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select("first", "second")


def running_counts(e: DataFrame) -> DataFrame:
    """(user_id, event_type, n): running totals held as state, given out as they change."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = state.get[0] if state.exists else 0
        n += sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "n": [n]})

    return e.groupBy("user_id", "event_type").applyInPandasWithState(update, "user_id long, event_type string, n long", "n long", "update", GroupStateTimeout.NoTimeout)


def run_running_counts(e: DataFrame, name: str) -> DataFrame:
    """The last total of each key (totals only grow)."""
    given = run_to_table(running_counts(e), name, "update")
    return given.groupBy("user_id", "event_type").agg(F.max("n").alias("n"))


def incremental_mttkrp(stream: DataFrame, to_tensor: Callable[[DataFrame], DataFrame], factors: dict[int, DataFrame], mode: int, rank: int, name: str, compact_every: int = 16) -> DataFrame:
    """The product of all events so far: legal because it is linear in the tensor.

    Each micro-batch adds its own product as a numbered part; every ``compact_every`` batches the
    parts so far become one, so there are never more than that many.  Reading sums the parts.
    """
    spark = stream.sparkSession
    out, state = new_path(spark, f"{name}-parts"), new_path(spark, f"{name}-state")
    schema = "idx bigint, " + ", ".join(f"f{r} double" for r in range(rank))
    summed = lambda paths: narrow(spark.read.schema(schema).parquet(*paths).groupBy("idx").agg(*[F.sum(f"f{r}").alias(f"f{r}") for r in range(rank)]), rank)

    def parts(number: int) -> list[str]:
        """The parts of batches before ``number``: those compacted last, and single ones since."""
        whole = number // compact_every * compact_every
        return ([f"{out}/upto={whole}"] if whole else []) + [f"{out}/batch={k}" for k in range(whole, number)]

    def put(batch: DataFrame, number: int) -> None:
        part = mttkrp(to_tensor(batch), mode, factors, rank, "chained")
        wide(part, rank).write.mode("overwrite").parquet(f"{out}/batch={number}")
        if (number + 1) % compact_every == 0:
            gone = parts(number) + [f"{out}/batch={number}"]
            wide(summed(gone), rank).write.mode("overwrite").parquet(f"{out}/upto={number + 1}")
            for path in gone[1:] if gone[0].rpartition("/")[2].startswith("upto") else gone:
                delete(spark, path)
        last.append(number + 1)

    last: list[int] = []
    stream.writeStream.foreachBatch(put).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return summed(parts(max(last))) if last else spark.createDataFrame([], "idx bigint, f array<double>")


def events_tensor(batch: DataFrame, types: DataFrame) -> DataFrame:
    """user x event type x hour of a batch of events."""
    from ..functions.vectors import hour_index

    rows = batch.join(types, F.col("event_type") == F.col("label"))
    return to_coo(rows, F.col("user_id"), F.col("id"), hour_index(F.col("ts")), F.lit(1.0))
