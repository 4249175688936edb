"""The one-call surface: an estimate of a table's duplication for a requested accuracy."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.functions.accuracy import target_sample_size
from dupest.functions.blocks import fixed_blocks, row_blocks, variable_blocks
from dupest.operators.adaptive import adaptive_sample, initial_filter, single_scan
from dupest.operators.content_sample import estimate_of
from dupest.sources.tables import load_any, volume_of_files


def estimate_blocks(blocks: DataFrame, alpha: float = 0.06, beta: float = 0.99, seed: int = 1, m0: int | None = None, method: str = "partition", sbar: float | None = None) -> DataFrame:
    """Adaptive estimate within alpha with probability beta; the target follows from the two.

    ``partition`` reads the volume once, whatever its size; ``depth`` (SQL alone) reads it for its
    totals, for the level, and for the sample.  ``sbar``: a known weighted mean block size, which
    turns the target into bytes.
    """
    target, unit = (target_sample_size(alpha, beta), "blocks") if sbar is None else (target_sample_size(alpha, beta, sbar), "bytes")
    if method == "partition":
        run = single_scan(blocks, target, initial_filter(seed, m0 or 1), unit)
        sample, flt, total_bytes = run.sample, run.filter, run.total_bytes
    else:
        total = blocks.agg(F.sum("size").alias("s"), F.count("*").alias("n")).first()
        total_bytes = total["s"] or 0
        sample, flt = adaptive_sample(blocks, target, initial_filter(seed, m0, total["n"] if unit == "blocks" else total_bytes, target), method, unit)
    out = estimate_of(sample, flt, total_bytes, beta=beta)
    return out.withColumn("needs_rescan", F.coalesce(F.col("achieved_alpha") > alpha, F.lit(True)))


def estimate_table(spark: SparkSession, path: str, columns: Sequence[str], alpha: float = 0.06, beta: float = 0.99, kind: str = "parquet", **options) -> DataFrame:
    """How many distinct rows a stored table has in these columns, as a share of all rows."""
    df = load_any(spark, path, kind, **options)
    return estimate_blocks(row_blocks(df, [F.col(c) for c in columns]), alpha, beta)


def estimate_files(spark: SparkSession, path: str, alpha: float = 0.06, beta: float = 0.99, chunk: int = 4096, variable: bool = False) -> DataFrame:
    """The duplication of all files below a path, in fixed blocks of ``chunk`` bytes or content-defined ones of ``chunk / 2`` to ``2 * chunk``."""
    files = volume_of_files(spark, path)
    blocks = variable_blocks(files, "file_id", "content", chunk // 2, chunk // 2, 2 * chunk) if variable else fixed_blocks(files, "file_id", "content", chunk, unit="bytes")
    return estimate_blocks(blocks, alpha, beta)
