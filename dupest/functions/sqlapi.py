"""Functions for SQL users: SQL functions that Catalyst inlines, and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from dupest.functions.accuracy import target_sample_size
from dupest.functions.blocks import DIGESTS, cut_points


@udtf(returnType="block_no int, size int")
class SplitFixed:
    """Blocks of so many characters: number and size in bytes."""

    def eval(self, text: str, size: int):
        for k in range(0, len(text or ""), size):
            yield k // size, len(text[k : k + size].encode())


@udtf(returnType="block_no int, size int, fp long")
class SplitVariable:
    """Content-defined blocks: number, size in bytes, fingerprint."""

    def eval(self, text: str, least: int, average: int, most: int):
        data = (text or "").encode()
        ends = cut_points(data, least, average, most).tolist()
        for k, (a, b) in enumerate(zip([0, *ends], ends)):
            yield k, b - a, DIGESTS["md5"](data[a:b])


@udtf(returnType="alpha double, beta double, target long")
class TargetSizes:
    """Target sample sizes for pairs of alpha and beta."""

    def eval(self, alphas: list, betas: list):
        for a, b in zip(alphas, betas, strict=True):
            yield a, b, target_sample_size(a, b)


def register(spark: SparkSession) -> None:
    """passes_filter, fp60, fixed_block_count, dup_estimate, dup_error_std; split_fixed, split_variable and target_sizes."""
    for text in (
        "passes_filter(fp BIGINT, m BIGINT, x BIGINT) RETURNS BOOLEAN RETURN pmod(fp, m) = x",
        "fp60(content STRING) RETURNS BIGINT RETURN cast(conv(substring(md5(content), 1, 15), 16, 10) AS BIGINT)",
        "fixed_block_count(bytes BIGINT, size BIGINT) RETURNS BIGINT RETURN (bytes + size - 1) div size",
        "dup_estimate(sample_bytes BIGINT, m BIGINT) RETURNS BIGINT RETURN coalesce(sample_bytes, 0) * m",
        "dup_error_std(m BIGINT, sbar DOUBLE, s DOUBLE) RETURNS DOUBLE RETURN sqrt((m - 1) * sbar / s)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    spark.udtf.register("split_fixed", SplitFixed)
    spark.udtf.register("split_variable", SplitVariable)
    spark.udtf.register("target_sizes", TargetSizes)
