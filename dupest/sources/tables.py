"""Tables and streams as inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv", "text", "binaryFile")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table of a folder; times without a zone become instants, which watermarks need."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    zoneless = [c for c, kind in df.dtypes if kind == "timestamp_ntz"]
    return df.withColumns({c: F.col(c).cast("timestamp") for c in zoneless}) if zoneless else df


def load_any(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Any source that Spark reads; ``binaryFile`` gives real volumes as (path, content)."""
    if kind not in FORMATS:
        raise ValueError(f"kind is one of {FORMATS}")
    return spark.read.format(kind).options(**options).load(path)


def volume_of_files(spark: SparkSession, path: str) -> DataFrame:
    """file_id, content of the files below a path, for the byte chunkers; a file of over 2 GB has to come as several rows."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select(F.xxhash64("path").alias("file_id"), "content")


def stream_table(spark: SparkSession, path: str, like: DataFrame, files_at_once: int | None = None) -> DataFrame:
    """A folder of Parquet files as a stream, so many files a micro-batch at most."""
    reader = spark.readStream.schema(like.schema)
    return (reader.option("maxFilesPerTrigger", files_at_once) if files_at_once else reader).parquet(path)
