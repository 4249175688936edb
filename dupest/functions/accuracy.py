"""Error law, divisor and sample-size bounds, intervals and accuracy measures."""

from __future__ import annotations

import math
from collections.abc import Sequence
from statistics import NormalDist

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def z_of(beta: float) -> float:
    """Two-sided normal quantile; its square is twice the squared inverse error function of beta."""
    if not 0 < beta < 1:
        raise ValueError("beta lies between 0 and 1")
    return NormalDist().inv_cdf((1 + beta) / 2)


def _alpha(alpha: float) -> float:
    if not 0 < alpha < 1:
        raise ValueError("alpha lies between 0 and 1")
    return alpha


def error_std(divisor, sbar, distinct_bytes):
    """Standard deviation of the relative error; numbers or columns."""
    if isinstance(distinct_bytes, Column):
        return F.sqrt(F.try_divide((divisor - 1) * sbar, distinct_bytes))
    return math.sqrt((divisor - 1) * sbar / distinct_bytes)


def max_divisor(alpha: float, beta: float, distinct_bytes: float, sbar: float, power_of_two: bool = False) -> int:
    """Largest divisor that keeps the relative error within alpha with probability beta."""
    m = int(_alpha(alpha) ** 2 * distinct_bytes / (z_of(beta) ** 2 * sbar)) + 1
    return 1 << (m.bit_length() - 1) if power_of_two else m


def target_sample_size(alpha: float, beta: float, sbar: float = 1.0, rounding: str = "ceil") -> int:
    """Distinct blocks (or bytes, with the weighted mean size) a sample needs."""
    need = z_of(beta) ** 2 * sbar / _alpha(alpha) ** 2
    return math.ceil(need) if rounding == "ceil" else math.floor(need)


def achieved_alpha(sample_bytes, beta: float, sbar=1.0):
    """Relative error that a sample of this size keeps to with probability beta; numbers or columns."""
    if isinstance(sample_bytes, Column):
        return F.lit(z_of(beta)) * F.sqrt(F.try_divide(sbar, sample_bytes))
    return z_of(beta) * math.sqrt(sbar / sample_bytes)


def mean_block_size(blocks: DataFrame) -> DataFrame:
    """Plain and size-weighted mean over distinct blocks."""
    d = blocks.groupBy("fp").agg(F.first("size").alias("size")).agg(F.count("*").alias("n"), F.sum("size").alias("s"), F.sum(F.col("size").cast("decimal(38,0)") * F.col("size")).alias("ss"))
    return d.select("n", F.col("s").alias("distinct_bytes"), F.round(F.try_divide(F.col("s").cast("double"), F.col("n")), 6).alias("plain_mean"), F.round(F.try_divide(F.col("ss").cast("double"), F.col("s")), 6).alias("sbar"))


def relative_error(truth: Column, estimate: Column) -> Column:
    """Positive where the estimate is too low."""
    return F.try_divide((truth - estimate).cast("double"), truth)


def alpha_beta_holds(errors: Sequence[float], alpha: float, beta: float) -> bool:
    """Whether at most a share 1 - beta of the errors reaches alpha."""
    return sum(abs(e) >= alpha for e in errors) <= (1 - beta) * len(errors) * (1 + 1e-12)


def correct_collisions(distinct: Column, slots: int) -> Column:
    """Contents behind so many distinct fingerprints out of ``slots`` possible ones."""
    return F.log(1 - distinct / F.lit(float(slots))) / F.log(F.lit(1 - 1.0 / slots))
