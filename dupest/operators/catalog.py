"""A fingerprint catalog partitioned by residue, read with the partitions that a filter implies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.operators.content_sample import Filter, content_filter


def write_catalog(blocks: DataFrame, path: str, buckets: int = 64) -> None:
    """Fingerprints and sizes once per volume, in one folder per residue."""
    blocks.select("fp", "size", F.pmod("fp", F.lit(buckets)).cast("int").alias("bucket")).repartition("bucket").write.partitionBy("bucket").parquet(path)


def read_catalog(spark: SparkSession, path: str, flt: Filter, buckets: int = 64) -> DataFrame:
    """The catalog's rows that pass; only folders that can hold them are read."""
    df = spark.read.schema("fp long, size long, bucket int").parquet(path)
    if flt.divisor % buckets == 0:
        df = df.where(F.col("bucket") == flt.remainder % buckets)
    elif buckets % flt.divisor == 0:
        df = df.where(F.col("bucket").isin(list(range(flt.remainder, buckets, flt.divisor))))
    return content_filter(df, flt)
