"""Readers and writers of tensors, including a data source of our own."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import COO, MODES, validate_coo


def read_coo(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(COO).parquet(path)


def read_coo_text(spark: SparkSession, path: str, sep: str = "\t", base: int = 1) -> DataFrame:
    """Lines of i, j, k, v; ``base`` is the first index of the file."""
    rows = spark.read.schema(COO).option("sep", sep).csv(path)
    return validate_coo(rows.select(*[(F.col(m) - base).alias(m) for m in MODES], "v"))


def write_coo_text(x: DataFrame, path: str, sep: str = "\t", base: int = 1) -> None:
    x.select(*[(F.col(m) + base).alias(m) for m in MODES], "v").write.mode("overwrite").option("sep", sep).csv(path)


def read_coo_json(spark: SparkSession, path: str) -> DataFrame:
    return validate_coo(spark.read.schema(COO).json(path))


def write_coo(x: DataFrame, path: str, sort_by: str = "k") -> None:
    """Ranges of one mode, sorted inside: filters on that mode skip files and row groups."""
    others = [m for m in MODES if m != sort_by]
    x.repartitionByRange(sort_by).sortWithinPartitions(sort_by, *others).write.mode("overwrite").parquet(path)


def save_bucketed(x: DataFrame, table: str, mode: str, buckets: int) -> None:
    """A copy of the tensor in buckets of a mode: joins and sums on that mode need no exchange of it."""
    x.write.mode("overwrite").bucketBy(buckets, mode).sortBy(mode).saveAsTable(table)


def read_stream_events(spark: SparkSession, path: str, files_a_trigger: int = 1) -> DataFrame:
    """The events table as a stream; its times become instants, as watermarks need."""
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class CooReader(DataSourceReader):
    def __init__(self, options: dict):
        self.side, self.nnz, self.parts = int(options.get("side", 1000)), int(options.get("nnz", 10_000)), int(options.get("partitions", 8))

    def partitions(self) -> list[InputPartition]:
        cuts = [self.nnz * k // self.parts for k in range(self.parts + 1)]
        return [_Range(a, b) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        q, side = 2147483647, self.side
        for n in range(partition.start, partition.end):
            a = (n * 48271 + 11) % q
            b, c = a * 69621 % q, a * 16807 % q
            yield a % side, b % side, c % side, float(n % 9 + 1)


class CooDataSource(DataSource):
    """``spark.read.format("coo_cube")``: hashed cells of a cube, the same every time; cells may repeat."""

    @classmethod
    def name(cls) -> str:
        return "coo_cube"

    def schema(self) -> str:
        return COO

    def reader(self, schema) -> DataSourceReader:
        del schema
        return CooReader(self.options)


def read_cube(spark: SparkSession, side: int, nnz: int, partitions: int = 8) -> DataFrame:
    spark.dataSource.register(CooDataSource)
    rows = spark.read.format("coo_cube").option("side", side).option("nnz", nnz).option("partitions", partitions).load()
    return rows.groupBy(*MODES).agg(F.sum("v").alias("v"))
