"""Adaptive sampling: the filter is tightened so that the sample stays near its target.

All tightenings follow one random residue path fixed by a seed: level k has the divisor
``m0 * 2**k`` and the remainder ``x0 + m0 * (word mod 2**k)``.  Drawing a fresh random part at
each step and reading the next bits of one random word are the same in distribution, and with
the word every partition of a scan agrees on the path.
"""

from __future__ import annotations

import itertools
import random
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.operators.content_sample import Filter, content_filter, distinct_sample
from dupest.sources.storage import kept


#: Levels of a path.
MOST_LEVEL = 58


@dataclass(frozen=True)
class ResiduePath:
    m0: int
    x0: int
    seed: int

    @property
    def word(self) -> int:
        return random.Random(self.seed).getrandbits(40)

    @property
    def levels(self) -> int:
        """How far the divisor may grow within 60 bits."""
        return min(MOST_LEVEL, 60 - (self.m0 - 1).bit_length())

    def at(self, level: int) -> Filter:
        return Filter(self.m0 << level, self.x0 + self.m0 * (self.word % (1 << level)))

    def depth(self, fp: Column) -> Column:
        """The deepest level whose filter a fingerprint passes (60 if all); it has to pass level 0."""
        v = F.call_function("div", fp - self.x0, F.lit(self.m0).cast("long"))
        v = v.bitwiseXOR(F.lit(self.word))
        return F.when(v == 0, 60).otherwise(F.bit_count(v.bitwiseAND(-v) - 1))


def steps_up(n: int, target: int) -> int:
    """Levels to climb with n in the sample: the largest power of two within n / target, if that is over 2."""
    return (n // target).bit_length() - 1 if n > 2 * target else 0


def tighten(flt: Filter, n: int, target: int, rng: random.Random) -> Filter:
    """One step with a fresh random part: the remainder moves by the old divisor, then the divisor grows."""
    f = 1 << steps_up(n, target)
    return flt if f == 1 else Filter(flt.divisor * f, flt.remainder + flt.divisor * rng.randrange(f))


def settle(counts: dict[int, int], target: int, level: int = 0) -> int:
    """The level at which tightening stops when it is checked only now, from the numbers of distinct blocks by depth."""
    while up := steps_up(sum(n for d, n in counts.items() if d >= level), target):
        level += up
    return level


def first_within(counts: dict[int, int], target: int, level: int = 0, most: int = MOST_LEVEL) -> int:
    """The first level with at most twice the target.

    A scan that is checked after each block never meets a ratio much over two, so it climbs one
    level at a time and stops here, in whatever order and parts the blocks come.
    """
    while level < most and sum(n for d, n in counts.items() if d >= level) > 2 * target:
        level += 1
    return level


def initial_filter(seed: int, m0: int | None = None, blocks_hint: int | None = None, target: int = 1, floor_ratio: float = 0.1) -> ResiduePath:
    """User's divisor or one under which a kept share of ``floor_ratio`` still fills the target; random remainder."""
    if m0 is None:
        m0 = 1 << max(0, int((blocks_hint or 1) * floor_ratio / target).bit_length() - 1)
    return ResiduePath(m0, random.Random(seed + 1).randrange(m0), seed)


def depth_histogram(blocks: DataFrame, path: ResiduePath, unit: str = "blocks") -> DataFrame:
    """depth, n: distinct blocks (or their bytes) by the deepest level they pass (at most 61 rows)."""
    amount = F.count("*") if unit == "blocks" else F.sum("size")
    return distinct_sample(blocks, path.at(0)).groupBy(path.depth(F.col("fp")).cast("int").alias("depth")).agg(amount.alias("n"))


@dataclass(frozen=True)
class Adaptive:
    """What an adaptive scan leaves: the distinct sample (fp, size), its filter, what was seen of the volume, and the most a task held."""

    sample: DataFrame
    filter: Filter
    total_bytes: int
    n_blocks: int
    peak: int


def by_depth(sample: DataFrame, path: ResiduePath, unit: str) -> dict[int, int]:
    amount = F.count("*") if unit == "blocks" else F.sum("size")
    return {r["depth"]: r["n"] for r in sample.groupBy(path.depth(F.col("fp")).cast("int").alias("depth")).agg(amount.alias("n")).collect()}


def adaptive_sample(blocks: DataFrame, target: int, path: ResiduePath, method: str = "depth", unit: str = "blocks") -> tuple[DataFrame, Filter]:
    """The distinct sample at the level where tightening stops, and its filter.

    The target counts distinct blocks or, for blocks of different sizes, their bytes.

    ``depth`` is pure SQL with one check at the end: distinct blocks are counted by depth and the
    level follows from 61 numbers.  ``partition`` checks all along, in a single scan of bounded
    memory (see ``single_scan``).
    """
    if method == "depth":
        counts = {r["depth"]: r["n"] for r in depth_histogram(blocks, path, unit).collect()}
        flt = path.at(settle(counts, target))
        return distinct_sample(blocks, flt), flt
    run = single_scan(blocks, target, path, unit)
    return run.sample, run.filter


def single_scan(blocks: DataFrame, target: int, path: ResiduePath, unit: str = "blocks") -> Adaptive:
    """One scan: each task keeps about twice the target, at a level of its own on the common path.

    A task climbs to the first level at which its own distinct blocks are within twice the
    target, which is never above the volume's; so the merged samples, cut to the highest level of
    any task (a task knows nothing below its own) and climbed on, end at the volume's first
    such level, however the volume is parted.  Every task reports its level and what it saw of
    the volume, with or without a sample.  What tasks leave is written to the shared folder, so
    the volume is read once.
    """
    parts = kept(partition_samples(blocks, target, path, unit), "samples")
    told = parts.where("fp is null").agg(F.max("level").alias("level"), F.sum("size").alias("size"), F.sum("n").alias("n"), F.max("peak").alias("peak")).first()
    level = told["level"] or 0
    merged = content_filter(parts.where("fp is not null"), path.at(level)).groupBy("fp").agg(F.first("size").alias("size"))
    flt = path.at(first_within(by_depth(merged, path, unit), target, level, path.levels))
    return Adaptive(content_filter(merged, flt), flt, told["size"] or 0, told["n"] or 0, told["peak"] or 0)


def partition_samples(blocks: DataFrame, target: int, path: ResiduePath, unit: str = "blocks") -> DataFrame:
    """fp, size, level, peak, n: what each task's sampler holds at its end, and one row with a null ``fp`` that every task reports:
    its level, the most it ever held, and the number and bytes of the blocks it saw."""
    step = max(1, min(target, 8192)) if unit == "blocks" else 8192

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        level, flt, peak, n, total = 0, path.at(0), 0, 0, 0
        fps, sizes = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            f, s = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            n, total = n + len(f), total + int(s.sum())
            for a in range(0, len(f), step):
                some = f[a : a + step]
                ok = some % flt.divisor == flt.remainder
                fps, first = np.unique(np.r_[fps, some[ok]], return_index=True)
                sizes = np.r_[sizes, s[a : a + step][ok]][first]
                peak = max(peak, len(fps))
                while level < path.levels and (len(fps) if unit == "blocks" else sizes.sum()) > 2 * target:
                    level += 1
                    flt = path.at(level)
                    ok = fps % flt.divisor == flt.remainder
                    fps, sizes = fps[ok], sizes[ok]
        none = np.zeros(len(fps), bool)
        cols = [(np.r_[0, fps], np.int64), (np.r_[total, sizes], np.int64), (np.full(len(fps) + 1, level), np.int32), (np.full(len(fps) + 1, peak), np.int64), (np.r_[n, none], np.int64)]
        cols = [pa.array(c.astype(kind), mask=np.r_[True, none] if i == 0 else None) for i, (c, kind) in enumerate(cols)]
        yield pa.RecordBatch.from_arrays(cols, ["fp", "size", "level", "peak", "n"])

    return blocks.select("fp", "size").mapInArrow(run, "fp long, size long, level int, peak long, n long")


def shrink(sample: DataFrame, flt: Filter) -> DataFrame:
    """A sample cut to a tighter filter."""
    return content_filter(sample, flt)


def adaptive_trace(blocks: DataFrame, place: str, checks: int, target: int, path: ResiduePath) -> DataFrame:
    """The run of a sequential scan in the order of the column ``place``, checked ``checks`` times at even steps of it.

    A content counts from the check of its first block on.  Distinct blocks are counted by that
    check and their depth in one job: ``checks`` times 62 numbers at most, whatever the volume's
    size; the climb of the filter is followed on running sums of these, so that neither the
    scan nor the numbers are gone through again at a check.
    """
    spark = blocks.sparkSession
    low, high = blocks.agg(F.min(place), F.max(place)).first()
    check = F.lit(0) if high is None else F.floor((F.col(place) - low) * checks / (high - low + 1))
    first = blocks.select("fp", "size", check.cast("long").alias("c")).groupBy("fp").agg(F.first("size").alias("size"), F.min("c").alias("c"))
    passes = F.pmod("fp", F.lit(path.m0)) == path.x0
    cells = first.groupBy("c", F.when(passes, path.depth(F.col("fp"))).otherwise(-1).cast("int").alias("depth")).agg(F.count("*").alias("n"), F.sum("size").alias("s")).orderBy("c").collect()
    level, rows, truth = 0, [], 0
    n_at, s_at = Counter(), Counter()
    for c, group in itertools.groupby(cells, lambda r: r["c"]):
        for r in group:
            truth += r["s"]
            n_at[r["depth"]] += r["n"]
            s_at[r["depth"]] += r["s"]
        n_before = sum(n for depth, n in n_at.items() if depth >= level)
        level += steps_up(n_before, target)
        flt = path.at(level)
        n_after, s_after = (sum(x for depth, x in at.items() if depth >= level) for at in (n_at, s_at))
        rows.append((c, flt.divisor, flt.remainder, n_before, n_after, flt.divisor * s_after, truth))
    out = spark.createDataFrame(rows, "check_no long, divisor long, remainder long, n_before long, n_after long, est long, truth long")
    return out.withColumn("err", F.round((F.col("truth") - F.col("est")).cast("double") / F.col("truth"), 6))


def adaptive_scan(blocks: DataFrame, place: str, checks: int, target: int, path: ResiduePath) -> tuple[DataFrame, Filter, DataFrame]:
    """A sequential adaptive scan: its final distinct sample, its final filter, and its trace."""
    trace = adaptive_trace(blocks, place, checks, target, path)
    last = trace.orderBy(F.desc("check_no")).first()
    flt = Filter(last["divisor"], last["remainder"]) if last else path.at(0)
    return distinct_sample(blocks, flt), flt, trace
