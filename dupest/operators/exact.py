"""The exact ratio: what a full deduplication would leave."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def distinct_blocks(blocks: DataFrame, *by: str) -> DataFrame:
    """One row per content (and group): size, copies.  Partial sums before the shuffle fold hot contents."""
    return blocks.groupBy(*by, "fp").agg(F.first("size").alias("size"), F.count("*").alias("copies"))


def exact_ratio(blocks: DataFrame, *by: str) -> DataFrame:
    """n_blocks, n_distinct, distinct_bytes, total_bytes, ratio (kept share) and savings, from one pass."""
    d = distinct_blocks(blocks, *by)
    d = (d.groupBy(*by) if by else d).agg(
        F.coalesce(F.sum("copies"), F.lit(0)).cast("long").alias("n_blocks"),
        F.count("*").alias("n_distinct"),
        F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("distinct_bytes"),
        F.coalesce(F.sum(F.col("size") * F.col("copies")), F.lit(0)).cast("long").alias("total_bytes"),
    )
    return with_ratio(d)


def with_ratio(d: DataFrame, kept: str = "distinct_bytes", total: str = "total_bytes") -> DataFrame:
    ratio = F.try_divide(F.col(kept).cast("double"), F.col(total))
    return d.withColumn("ratio", F.round(ratio, 6)).withColumn("savings", F.round(1 - ratio, 6))
