"""Readers, sinks and stream sources."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; timestamps without zone are read as UTC instants."""
    df = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")
    return df.withColumns({f.name: F.col(f.name).cast("timestamp") for f in df.schema if f.dataType.typeName() == "timestamp_ntz"})


def read_series(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """CSV, JSON lines, ORC or Parquet with a given schema; nothing is inferred."""
    return spark.read.format(fmt).schema(schema).options(**options).load(path)


def write_series(df: DataFrame, path: str, buckets: int = 16, mode: str = "overwrite") -> None:
    """Parquet by hash bucket of the series, sorted by time inside, so that later reads of a
    series prune to one folder."""
    bucketed = df.withColumn("bucket", F.pmod(F.xxhash64("series_id"), F.lit(buckets)).cast("int"))
    bucketed.repartition("bucket").sortWithinPartitions("bucket", "series_id", "t").write.mode(mode).partitionBy("bucket").parquet(path)


def upsert_sink(path: str):
    """A foreachBatch writer: one folder per batch id, overwritten on replay (idempotent)."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return write


def stream_table(spark: SparkSession, path: str, schema: str, time_col: str = "t", max_files: int = 1) -> DataFrame:
    """A folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path).withColumn(time_col, F.col(time_col).cast("timestamp"))
