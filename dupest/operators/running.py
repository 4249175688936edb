"""Running measures over ordered rows, without one task that sees them all."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def even_steps(df: DataFrame, place: str, steps: int) -> Column:
    """The number of the step, out of ``steps`` even ones over the range of an integer column."""
    low, high = df.agg(F.min(place), F.max(place)).first()
    return F.lit(0).cast("long") if high is None else F.floor((F.col(place) - low) * steps / (high - low + 1)).cast("long")


def cumulative_share(df: DataFrame, group: str, value: str, cells: int = 64) -> DataFrame:
    """group, value, cdf: the share of the group's rows at each value or below.

    Rows are first counted by value; values are dealt to cells between approximate quantiles of
    their group.  A cell's sums are ordered by themselves, and the cells' totals, ``cells`` a group
    at most, give where each begins.
    """
    rows = df.select(F.col(group).alias("g"), F.col(value).alias("v"))
    counts = rows.where("v is not null").groupBy("g", "v").agg(F.count("*").alias("c"))
    cuts = rows.groupBy("g").agg(F.percentile_approx("v", F.array(*[F.lit(i / cells) for i in range(1, cells)])).alias("cuts"), F.count("v").alias("total")).withColumnRenamed("g", "gc")
    dealt = counts.join(cuts, F.col("g").eqNullSafe(F.col("gc"))).select("g", "v", "c", "total", F.size(F.filter("cuts", lambda x: x < F.col("v"))).alias("cell"))
    sums = dealt.groupBy("g", "cell").agg(F.sum("c").alias("own"))
    before = sums.select(F.col("g").alias("gb"), F.col("cell").alias("k"), (F.sum("own").over(Window.partitionBy("g").orderBy("cell")) - F.col("own")).alias("before"))
    inside = dealt.withColumn("inside", F.sum("c").over(Window.partitionBy("g", "cell").orderBy("v")))
    both = inside.join(before, F.col("g").eqNullSafe(F.col("gb")) & (F.col("cell") == F.col("k")))
    return both.select(F.col("g").alias(group), F.col("v").alias(value), ((F.col("before") + F.col("inside")) / F.col("total")).alias("cdf"))
