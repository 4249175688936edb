"""What the content sample is compared with: random block samples, guesses, sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.functions.fingerprints import fingerprint

#: Estimators of the number of distinct blocks from a random sample's frequency profile.
ESTIMATORS = ("naive", "scale_up", "guaranteed_error", "chao", "jackknife", "shlosser", "good_turing")


def random_sample(blocks: DataFrame, per_million: int, seed: int = 1) -> DataFrame:
    """A Bernoulli sample by a hash of the location, so that it can be drawn again."""
    place = F.concat_ws(":", F.lit(seed), "file_id", "block_no")
    return blocks.where(F.pmod(fingerprint(place), F.lit(1_000_000)) < per_million)


def frequency_profile(sample: DataFrame) -> DataFrame:
    """i, f: how many contents occur i times in the sample."""
    return sample.groupBy("fp").agg(F.count("*").alias("i")).groupBy("i").agg(F.count("*").alias("f"))


def random_sample_ratio(blocks: DataFrame, per_million: int, estimator: str = "naive", seed: int = 1) -> DataFrame:
    """n_sample, d_sample, est_distinct, n_blocks, ratio from a random sample of blocks."""
    q = per_million / 1e6
    i, f = F.col("i").cast("double"), F.col("f").cast("double")
    profile = frequency_profile(random_sample(blocks, per_million, seed))
    d = profile.agg(
        F.coalesce(F.sum(F.col("i") * F.col("f")), F.lit(0)).alias("n_sample"),
        F.coalesce(F.sum("f"), F.lit(0)).alias("d_sample"),
        F.coalesce(F.sum(F.when(F.col("i") == 1, F.col("f"))), F.lit(0)).alias("f1"),
        F.coalesce(F.sum(F.when(F.col("i") == 2, F.col("f"))), F.lit(0)).alias("f2"),
        F.sum(F.pow(F.lit(1 - q), i) * f).alias("unseen"),
        F.sum(i * q * F.pow(F.lit(1 - q), i - 1) * f).alias("weight"),
    ).crossJoin(blocks.agg(F.count("*").alias("n_blocks")))
    n, dist, f1, f2 = (F.col(c).cast("double") for c in ("n_sample", "d_sample", "f1", "f2"))
    est = {
        "naive": F.try_divide(dist * F.col("n_blocks"), n),
        "scale_up": dist / q,
        "guaranteed_error": f1 * (1 / q) ** 0.5 + dist - f1,
        "chao": dist + F.try_divide(f1 * f1, 2 * f2),
        "jackknife": dist + F.try_divide((n - 1) * f1, n),
        "shlosser": dist + F.try_divide(f1 * F.col("unseen"), F.col("weight")),
        "good_turing": F.try_divide(dist, 1 - F.try_divide(f1, n)),
    }[estimator]
    d = d.withColumn("e", est)
    return d.select("n_sample", "d_sample", F.round("e", 3).alias("est_distinct"), "n_blocks", F.round(F.try_divide(F.col("e"), F.col("n_blocks")), 6).alias("ratio"))


def workload_guess(blocks: DataFrame, kind: str, learn: Column) -> DataFrame:
    """Per kind: the ratio learned on one part, and the true ratio of the other to which it is applied."""
    d = blocks.withColumn("part", F.when(learn, "learn").otherwise("apply")).groupBy(kind, "part", "fp").agg(F.first("size").alias("size"), F.count("*").alias("c"))
    d = d.groupBy(kind).agg(
        *[F.sum(F.when(F.col("part") == p, F.col("size") * x)).alias(n) for n, p, x in (("learn_kept", "learn", 1), ("learn_total", "learn", F.col("c")), ("kept", "apply", 1), ("total", "apply", F.col("c")))]
    )
    return d.select(kind, F.round(F.try_divide(F.col("learn_kept").cast("double"), F.col("learn_total")), 6).alias("guess"), F.round(F.try_divide(F.col("kept").cast("double"), F.col("total")), 6).alias("truth"))


def adversarial_pair(keys: DataFrame, key: str) -> DataFrame:
    """Two volumes of one size: all contents distinct, and every content twice."""
    one = keys.select(F.lit("distinct").alias("volume"), F.col(key).alias("file_id"), F.col(key).alias("content"))
    two = keys.select(F.lit("doubled").alias("volume"), F.col(key).alias("file_id"), F.floor(F.col(key) / 2).cast("long").alias("content"))
    return one.unionAll(two).select("volume", "file_id", F.lit(0).cast("long").alias("block_no"), F.lit(1).cast("long").alias("size"), fingerprint(F.col("content").cast("string")).alias("fp"))


def sketch_ratio(blocks: DataFrame, kind: str) -> DataFrame:
    """Distinct blocks by Spark's own sketches; they weigh no sizes and forget no deletions."""
    n = {
        "hll": lambda: F.hll_sketch_estimate(F.hll_sketch_agg("fp")).cast("double"),
        "theta": lambda: F.theta_sketch_estimate(F.theta_sketch_agg("fp")).cast("double"),
        "approx_count": lambda: F.approx_count_distinct("fp").cast("double"),
    }[kind]()
    return blocks.agg(n.alias("est_distinct"), F.count("*").alias("n_blocks")).select(F.lit(kind).alias("kind"), "est_distinct", "n_blocks", F.round(F.try_divide(F.col("est_distinct"), F.col("n_blocks")), 6).alias("ratio"))
