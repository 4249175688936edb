"""Content-based sampling: a block is in the sample iff its fingerprint has a given residue."""

from __future__ import annotations

import math
from dataclasses import dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from dupest.functions.accuracy import z_of
from dupest.operators.exact import with_ratio
from dupest.sources.storage import kept


@dataclass(frozen=True)
class Filter:
    """Divisor and remainder.  A divisor of one keeps everything: the estimate is then exact."""

    divisor: int
    remainder: int

    def __post_init__(self) -> None:
        if not (1 <= self.divisor <= 1 << 60 and 0 <= self.remainder < self.divisor):
            raise ValueError("0 <= remainder < divisor is needed")


def content_filter(blocks: DataFrame, flt: Filter, fp: str = "fp") -> DataFrame:
    """The blocks that pass; a plain predicate, so it is pushed below joins and aggregates."""
    return blocks.where(F.pmod(F.col(fp), F.lit(flt.divisor)) == flt.remainder)


def distinct_sample(blocks: DataFrame, flt: Filter) -> DataFrame:
    """fp, size of the distinct blocks that pass."""
    return content_filter(blocks, flt).groupBy("fp").agg(F.first("size").alias("size"))


def estimate_of(sample: DataFrame, flt: Filter, total_bytes: int | None, beta: float = 0.95, unit: str = "bytes", sbar: float | None = None) -> DataFrame:
    """The estimate from a distinct sample (fp, size)."""
    size = F.col("size") if unit == "bytes" else F.lit(1)
    d = sample.agg(
        F.count("*").alias("n_distinct"),
        F.coalesce(F.sum(size), F.lit(0)).cast("long").alias("sample_bytes"),
        F.coalesce(F.sum(size.cast("decimal(38,0)") * size), F.lit(0)).alias("ss"),
    )
    d = d.select(F.lit(flt.divisor).cast("long").alias("divisor"), F.lit(flt.remainder).cast("long").alias("remainder"), "n_distinct", "sample_bytes", (F.col("sample_bytes") * flt.divisor).cast("long").alias("est_distinct_bytes"), F.lit(total_bytes).cast("long").alias("total_bytes"), "ss")
    mean = F.lit(float(sbar)) if sbar else F.try_divide(F.col("ss").cast("double"), F.col("sample_bytes"))
    d = with_ratio(d.withColumn("_sbar", mean), "est_distinct_bytes")
    std = F.sqrt(F.try_divide((flt.divisor - 1) * F.col("_sbar"), F.col("est_distinct_bytes")))
    z = z_of(beta)
    d = d.withColumn("sbar", F.round("_sbar", 6)).withColumn("std_error", F.round(std, 6))
    d = d.withColumn("ci_low", F.round(F.try_divide(F.col("est_distinct_bytes"), 1 + z * std), 3)).withColumn("ci_high", F.when(z * std < 1, F.round(F.try_divide(F.col("est_distinct_bytes"), 1 - z * std), 3)))
    return d.withColumn("achieved_alpha", F.round(z * F.sqrt(F.try_divide(F.col("_sbar"), F.col("sample_bytes"))), 6)).drop("ss", "_sbar")


def estimate(blocks: DataFrame, flt: Filter, total_bytes: int | None = None, **options) -> DataFrame:
    """One scan: the sample's distinct bytes times the divisor, with its error law and interval.

    The total is given, or observed on the way to the filter in the same job.
    """
    if total_bytes is None:
        seen = Observation()
        unit = F.col("size") if options.get("unit", "bytes") == "bytes" else F.lit(1)
        sample = kept(distinct_sample(blocks.observe(seen, F.sum(unit).alias("total")), flt), "sample")
        try:
            total_bytes = seen.get["total"] or 0
        except Py4JJavaError:  # an input known to be empty is folded away, and the observation with it
            total_bytes = blocks.agg(F.sum(unit)).first()[0] or 0
    else:
        sample = distinct_sample(blocks, flt)
    return estimate_of(sample, flt, total_bytes, **options)


def estimate_by_size(blocks: DataFrame, flt: Filter) -> DataFrame:
    """Per block size: distinct blocks in the sample and what they add to the estimate."""
    return distinct_sample(blocks, flt).groupBy("size").agg(F.count("*").alias("n_i")).withColumn("contribution", (F.col("n_i") * F.col("size") * flt.divisor).cast("long"))


def residue_classes(blocks: DataFrame, divisors: list[int]) -> DataFrame:
    """class, n, s, ss: distinct blocks, their bytes and squared bytes by residue of the divisors' least common multiple.

    The residue by each divisor, and the whole volume's truth, follow from these few rows.
    """
    d = blocks.groupBy("fp").agg(F.first("size").alias("size"))
    squared = F.sum(F.col("size").cast("decimal(38,0)") * F.col("size"))
    return d.groupBy(F.pmod("fp", F.lit(math.lcm(*divisors))).alias("class")).agg(F.count("*").alias("n"), F.sum("size").alias("s"), squared.alias("ss"))


def sweep_of(classes: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """Estimates of all residues below ``most`` of several divisors from residue classes; empty residues stay with zero."""
    each = classes.select("class", "n", "s", F.explode(F.array(*[F.lit(m).cast("long") for m in divisors])).alias("divisor"))
    sums = each.select("divisor", F.pmod("class", "divisor").alias("remainder"), "n", "s").where(F.col("remainder") < most).groupBy("divisor", "remainder").agg(F.sum("n").alias("n_distinct"), F.sum("s").alias("sample_bytes"))
    every = classes.sparkSession.createDataFrame([(m,) for m in divisors], "divisor long").select("divisor", F.explode(F.sequence(F.lit(0).cast("long"), F.least("divisor", F.lit(most).cast("long")) - 1)).alias("remainder"))
    out = every.join(sums, ["divisor", "remainder"], "left").na.fill(0, ["n_distinct", "sample_bytes"])
    return out.withColumn("est_distinct_bytes", F.col("sample_bytes") * F.col("divisor"))


def residue_sweep(blocks: DataFrame, divisors: list[int], most: int = 1000) -> DataFrame:
    """Estimates of all residues below ``most`` of several divisors from one distinct pass."""
    return sweep_of(residue_classes(blocks, divisors), divisors, most)
