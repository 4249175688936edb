"""Accuracy experiments: estimates of all residues against the error law."""

from __future__ import annotations

from statistics import NormalDist

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupest.functions.accuracy import relative_error
from dupest.operators.content_sample import residue_classes, sweep_of
from dupest.sources.storage import kept


def with_errors(blocks: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """The sweep with the truth, its sum of squared sizes and each estimate's relative error, from one pass."""
    classes = kept(residue_classes(blocks, divisors), "classes")
    truth = classes.agg(F.sum("s").alias("s"), F.sum("ss").alias("ss"))
    return sweep_of(classes, divisors, most).crossJoin(truth).withColumn("err", relative_error(F.col("s"), F.col("est_distinct_bytes")))


def error_vs_theory(blocks: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """Per divisor: mean and deviation of the errors over the residues, and the deviation that theory gives."""
    e = with_errors(blocks, divisors, most).groupBy("divisor").agg(F.count("*").alias("n_remainders"), F.avg("err").alias("bias"), F.stddev_pop("err").alias("sd"), F.first("s").alias("s"), F.first("ss").alias("ss"))
    theory = F.sqrt((F.col("divisor") - 1) * (F.col("ss").cast("double") / F.col("s")) / F.col("s"))
    return e.select("divisor", "n_remainders", (F.round("bias", 6) + 0.0).alias("bias"), F.round("sd", 6).alias("sigma_empirical"), F.round(theory, 6).alias("sigma_theory"), F.round(F.try_divide(F.col("sd"), theory), 4).alias("sigma_ratio"))


def coverage(blocks: DataFrame, divisors: list[int], goals: list[tuple[float, float]], z: dict[float, float], most: int = 1000) -> DataFrame:
    """Per divisor and goal: the share of errors of alpha or more, and whether goal and bound are kept."""
    spark = blocks.sparkSession
    e = with_errors(blocks, divisors, most)
    goal = spark.createDataFrame([(a, b, z[b]) for a, b in goals], "alpha double, beta double, z double")
    j = e.crossJoin(F.broadcast(goal)).groupBy("divisor", "alpha", "beta", "z").agg(F.count("*").alias("n"), F.sum((F.abs("err") >= F.col("alpha")).cast("long")).alias("n_beyond"), F.first("s").alias("s"), F.first("ss").alias("ss"))
    bound = F.col("alpha") * F.col("alpha") * F.col("s") / (F.col("z") * F.col("z") * (F.col("ss").cast("double") / F.col("s"))) + 1
    return j.select("divisor", "alpha", "beta", "n", "n_beyond", (F.col("n_beyond") <= (1 - F.col("beta")) * F.col("n")).alias("holds"), (F.col("divisor") <= bound).alias("within_bound"))


def normality_profile(blocks: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """Per divisor: shares of errors within one and 1.96 deviations, skewness and kurtosis by moments."""
    e = with_errors(blocks, divisors, most)
    m = e.groupBy("divisor").agg(F.avg("err").alias("mu"), F.stddev_pop("err").alias("sd"))
    j = e.select("divisor", "err").join(F.broadcast(m), "divisor").withColumn("z", (F.col("err") - F.col("mu")) / F.col("sd"))
    return j.groupBy("divisor").agg(
        F.count("*").alias("n"),
        F.sum((F.abs("z") <= 1).cast("long")).alias("within_1"),
        F.sum((F.abs("z") <= 1.96).cast("long")).alias("within_196"),
        F.round(F.avg(F.col("z") * F.col("z") * F.col("z")), 4).alias("skewness"),
        F.round(F.avg(F.col("z") * F.col("z") * F.col("z") * F.col("z")), 4).alias("kurtosis"),
    )


def normality_deciles(blocks: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """Per divisor: the errors' deciles in deviations beside the normal law's."""
    e = with_errors(blocks, divisors, most)
    m = e.groupBy("divisor").agg(F.avg("err").alias("mu"), F.stddev_pop("err").alias("sd"), F.percentile("err", [k / 10 for k in range(1, 10)]).alias("q"))
    each = m.select("divisor", "mu", "sd", F.posexplode("q").alias("k", "q"))
    normal = F.array(*[F.lit(round(NormalDist().inv_cdf(k / 10), 6) + 0.0) for k in range(1, 10)])
    return each.select("divisor", (F.col("k") + 1).cast("long").alias("decile"), (F.round((F.col("q") - F.col("mu")) / F.col("sd"), 4) + 0.0).alias("z_errors"), F.get(normal, F.col("k")).alias("z_normal"))
