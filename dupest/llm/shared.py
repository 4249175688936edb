"""What several operators need: joins that know hot keys and small sides, words, helper names."""

from __future__ import annotations

import contextlib
import ctypes
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.sources.storage import kept

#: Ids up to this many are sent to every executor (8 MB); beyond it the join shuffles.
SMALL_IDS = 1_000_000
#: Rows of one key that one task may get in a join; a key with more is dealt to several.
MOST_OF_KEY = 1024


def small(ids: DataFrame) -> DataFrame:
    """A stored table of a few long columns, to be broadcast if it is counted and small."""
    return F.broadcast(ids) if ids.count() <= SMALL_IDS else ids


def without_ids(rows: DataFrame, key: str, ids: DataFrame) -> DataFrame:
    """The rows whose key is not among ``ids`` (one column of that name); rows with a null key stay.

    Few ids go to every executor, so that wide rows are not shuffled.
    """
    return rows.join(small(kept(ids.distinct(), "ids")), key, "left_anti").select(rows.columns)


def spread_join(many: DataFrame, one: DataFrame, key: str, by: str, counts: DataFrame) -> DataFrame:
    """Inner join of ``many`` (any number of rows a key) with ``one`` (one row a key).

    Keys of over ``MOST_OF_KEY`` rows are dealt by a hash of the column ``by`` to tasks of about
    that many rows each, and their row of ``one`` goes to each of these tasks.  ``counts`` is a
    stored table of keys and their numbers of rows (``c``).
    """
    part, parts = fresh(many.join(one, key), "_part", "_parts")
    heavy = counts.where(F.col("c") > MOST_OF_KEY).select(key, F.ceil(F.col("c") / MOST_OF_KEY).cast("int").alias(parts))
    if heavy.isEmpty():
        return many.join(one, key)
    heavy = small(heavy)
    dealt = many.join(heavy, key, "left").withColumn(part, F.coalesce(F.pmod(F.xxhash64(by), F.col(parts)), F.lit(0)).cast("int")).drop(parts)
    copied = one.join(heavy, key, "left").withColumn(part, F.explode(F.sequence(F.lit(0), F.coalesce(F.col(parts), F.lit(1)) - 1))).drop(parts)
    return dealt.join(copied, [key, part]).drop(part)


class KnownWords:
    """Row numbers of words, for tables beside it that hold something of each word.

    Words are one Arrow array (a few bytes each), looked up by Arrow; those in most use are kept
    the longest.
    """

    def __init__(self, most: int) -> None:
        self.most, self.words, self.uses = most, pa.array([], pa.string()), np.zeros(0, np.int64)

    def __len__(self) -> int:
        return len(self.words)

    def rows(self, names: pa.Array) -> tuple[np.ndarray, pa.Array]:
        """Row of each of the distinct ``names``, and those that are new: their rows follow the known ones in order."""
        names = names.cast(pa.string())
        rows = pc.fill_null(pc.index_in(names, value_set=self.words), -1).to_numpy(zero_copy_only=False).astype(np.int64)
        unknown = rows < 0
        new = names.filter(pa.array(unknown))
        rows[unknown] = np.arange(len(self), len(self) + len(new))
        if len(new):
            self.words = pa.concat_arrays([self.words, new])
            self.uses = np.r_[self.uses, np.zeros(len(new), np.int64)]
        self.uses[rows] += 1
        return rows, new

    def trim(self, sizes: np.ndarray | None = None, most_size: int = 0) -> np.ndarray:
        """Keep words met in several batches, those in most use first: half of the bound at most, and half of ``most_size`` in the sum of ``sizes``; returns their former rows."""
        order = np.argsort(-self.uses, kind="stable")
        fits = True if sizes is None else np.cumsum(sizes[order]) <= most_size // 2
        order = np.sort(order[(np.arange(len(order)) < self.most // 2) & (self.uses[order] > 1) & fits])
        self.words, self.uses = self.words.take(pa.array(order)), self.uses[order] // 2
        return order


def tidy(batches: Iterator) -> Iterator:
    """Batches of a Python task; at its end, freed memory goes back to the machine, since workers live on beside later stages."""
    yield from batches
    pa.default_memory_pool().release_unused()
    if sys.platform == "linux":
        with contextlib.suppress(OSError, AttributeError):  # another C library has no such call
            ctypes.CDLL(None).malloc_trim(0)


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Names for helper columns that no column of ``df`` has, whatever the case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out


#: White space between words, as a Java class.
SPACE = r"[\x20\x09-\x0D]"


def words(text: Column) -> Column:
    """Runs of anything but ASCII white space; null and empty texts have none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), f"{SPACE}+"), "")


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once a row, though lambdas in it use it many times.

    A plain column that an optimizer rule moves into a lambda would be computed once an element.
    """
    return F.transform(F.array(value), body)[0]
