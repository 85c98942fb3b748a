"""Sources and sinks: tables, files with declared schema, summaries and ranked tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

VECTORS = T.StructType([T.StructField("device", T.LongType()), T.StructField("key", T.StringType()), T.StructField("v", T.DoubleType())])
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_tables(spark: SparkSession, sf_dir: str) -> None:
    for name in TABLES:
        load_table(spark, sf_dir, name).createOrReplaceTempView(name)


def load_file(spark: SparkSession, path: str, fmt: str, schema: str | T.StructType, **options: str) -> DataFrame:
    """csv, json, orc, text, parquet or jdbc; nothing is inferred from the data."""
    return spark.read.format(fmt).options(**options).schema(schema).load(path)


def vector_from_list(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, VECTORS)


def stream_table(spark: SparkSession, path: str, schema: str, files_per_trigger: int = 1, **options: str) -> DataFrame:
    return spark.readStream.schema(schema).options(maxFilesPerTrigger=files_per_trigger, **options).parquet(path)


def stream_rate(spark: SparkSession, rows_per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()


def write_summary(entries: DataFrame, headers: DataFrame, path: str, buckets: int = 16) -> None:
    """Entries by bucket of device, headers beside them; reread with read_summary."""
    entries.withColumn("bucket", F.pmod(F.xxhash64("device"), F.lit(buckets))).write.mode("overwrite").partitionBy("bucket").parquet(f"{path}/entries")
    headers.write.mode("overwrite").parquet(f"{path}/headers")


def read_summary(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/entries").drop("bucket"), spark.read.parquet(f"{path}/headers")


def write_ranked(ranked: DataFrame, path: str, files: int = 16) -> None:
    """Sorted by device and rank, so that a prefix skips row groups."""
    ranked.repartitionByRange(files, "device", "rank").sortWithinPartitions("device", "rank").write.mode("overwrite").parquet(path)


def device_trace_source(spark: SparkSession) -> str:
    """Registers a data source of synthetic heavy-tailed device traces; options devices, keys, seed."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):  # noqa: ANN001
            self.devices, self.keys, self.seed = (int(options.get(k, d)) for k, d in (("devices", 4), ("keys", 100), ("seed", 7)))

        def partitions(self):  # noqa: ANN201
            return [InputPartition(d) for d in range(self.devices)]

        def read(self, partition):  # noqa: ANN001, ANN201
            import random

            rng = random.Random(self.seed * 1_000_003 + partition.value)
            for k in range(self.keys):
                yield partition.value, str(k), float(int(rng.paretovariate(1.2)))

    class DeviceTraceSource(DataSource):
        @classmethod
        def name(cls) -> str:
            return "device_trace"

        def schema(self) -> str:
            return "device long, key string, v double"

        def reader(self, schema):  # noqa: ANN001, ANN201, ARG002
            return Reader(self.options)

    spark.dataSource.register(DeviceTraceSource)
    return "device_trace"
