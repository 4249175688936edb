"""The on-line estimate as a stream, per-volume samples in stream state, and replay-safe logs."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from dupest.operators.adaptive import ResiduePath
from dupest.operators.content_sample import Filter, content_filter
from dupest.operators.maintenance import SampleStore
from dupest.sources.storage import scratch


def maintain_stream(log: DataFrame, store: SampleStore, checkpoint: str, volume=None, every: str | None = None):
    """Log each micro-batch of changes into the store, and estimate when a trigger fires; returns the running query.

    ``volume``: a function of the batch number that gives the live blocks and their bytes; if
    there is one, the trigger policy decides after each batch.  Logs wait in the store until
    then.  ``every``: the time between checks ("4 minutes"); without it, what is there is worked
    off and the query ends.
    """

    def each(batch: DataFrame, number: int) -> None:
        store.log_batch(batch, number)
        if volume is not None:
            blocks, now = volume(number)
            if store.due(now):
                store.estimate_now(blocks, now)

    writer = log.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint)
    return (writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)).start()


def per_volume(blocks: DataFrame, key: str, target: int, path: ResiduePath) -> DataFrame:
    """A set sample of every volume kept as stream state of twice the target at most, updated per batch.

    State holds the level, the blocks seen, and the sampled fingerprints; the filter climbs a level whenever the
    sample is over twice the target, so that it ends at the first level within it.
    """

    def update(name, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        level, n, held = state.get if state.exists else (0, 0, [])
        held, flt = np.array(held, np.int64), path.at(level)
        for part in parts:
            f = part["fp"].to_numpy(np.int64)
            n += len(f)
            held = np.union1d(held, f[f % flt.divisor == flt.remainder])
            while len(held) > 2 * target and level < path.levels:
                level += 1
                flt = path.at(level)
                held = held[held % flt.divisor == flt.remainder]
        state.update((level, n, held.tolist()))
        yield pd.DataFrame({key: [name[0]], "n_blocks": [n], "divisor": [flt.divisor], "n_distinct": [len(held)], "est_distinct": [flt.divisor * len(held)]})

    kind = dict(blocks.dtypes)[key]
    return blocks.groupBy(key).applyInPandasWithState(update, f"{key} {kind}, n_blocks long, divisor long, n_distinct long, est_distinct long", "level int, n long, held array<long>", "update", GroupStateTimeout.NoTimeout)


def ratio_by_window(stream: DataFrame, flt: Filter, width: str, slide: str | None = None, late: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """Blocks and estimated distinct blocks per event-time window (tumbling, or sliding with ``slide``), of a stream with a watermark.

    The exact number of distinct sampled blocks of a window is kept as a set, about the window's distinct blocks over the divisor.
    """
    passes = F.pmod(F.col("fp"), F.lit(flt.divisor)) == flt.remainder
    rows = stream.withWatermark(ts, late).groupBy(F.window(ts, width, slide or width).alias("w"))
    return rows.agg(F.count("*").alias("n"), (flt.divisor * F.size(F.collect_set(F.when(passes, F.col("fp"))))).cast("long").alias("est_distinct"))


def ratio_by_session(stream: DataFrame, key: str, flt: Filter, gap: str, late: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """The same per session of a key: sessions end after a gap without rows, also one of exactly that length.

    Spark joins a session to a row right at its end, so that windows are given a microsecond less.
    """
    passes = F.pmod(F.col("fp"), F.lit(flt.divisor)) == flt.remainder
    rows = stream.withWatermark(ts, late).groupBy(key, F.session_window(ts, f"{gap} -1 microseconds").alias("w"))
    return rows.agg(F.count("*").alias("n"), (flt.divisor * F.size(F.collect_set(F.when(passes, F.col("fp"))))).cast("long").alias("est_distinct"))


def once_per_event(stream: DataFrame, key: str, ts: str = "ts", late: str = "10 minutes") -> DataFrame:
    """A log without its replays."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark([key])


def windowed(stream: DataFrame, flt: Filter, width: str = "1 day", late: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """Sampled rows per event-time window; rows later than the watermark are left out, those within it count."""
    return content_filter(stream, flt).withWatermark(ts, late).groupBy(F.window(ts, width).alias("w")).agg(F.count("*").alias("n"))


def drained(stream: DataFrame, name: str, mode: str, checkpoint: str) -> DataFrame:
    """Run a stream over what is there into a table in the shared folder, whatever the result's size.

    Each micro-batch has a folder of its own there, which a replay writes over.  Read are all of
    them, or with ``complete`` the last.
    """
    spark: SparkSession = stream.sparkSession
    path, done = scratch(spark, "drained"), []

    def each(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{number}")
        done.append(f"{path}/{number}")

    stream.writeStream.foreachBatch(each).queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    found = done[-1:] if mode == "complete" else sorted(set(done))
    return spark.read.schema(stream.schema).parquet(*found) if found else spark.createDataFrame([], stream.schema)
