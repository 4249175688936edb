"""The on-line estimate as a stream."""

import os

import duckdb
from conftest import TABLES, same
from pyspark.sql import functions as F

from dupest.operators.adaptive import ResiduePath
from dupest.operators.content_sample import Filter, content_filter
from dupest.operators.maintenance import SampleStore
from dupest.plans import workloads as W
from dupest.plans.queries import QUERIES, SQL
from dupest.sources import storage
from dupest.sources.storage import scratch
from dupest.sources.tables import stream_table
from dupest.streaming import maintain


def test_stream_estimates_when_triggered(spark, sf):
    before, log, live = W.log_parts(spark, sf)
    store = SampleStore(spark, scratch(spark, "store"))
    store.initial_scan(before, 40, ResiduePath(4, 1, 2))
    path = scratch(spark, "log")
    log.write.parquet(path)
    total = live.agg(F.sum("size")).first()[0]
    maintain.maintain_stream(stream_table(spark, path, log), store, scratch(spark, "check"), volume=lambda _: (live, total)).awaitTermination()
    h = store.header
    assert h.last_batch == 0 and h.total_bytes == total and h.level > 0 and h.estimates == 1 and h.pending == 0
    fresh = content_filter(live, h.filter)
    assert store.sample.select("fp").distinct().count() == fresh.select("fp").distinct().count()


def test_small_batches_wait_until_there_are_enough(spark, sf):
    before, log, live = W.log_parts(spark, sf)
    store = SampleStore(spark, scratch(spark, "store"))
    store.initial_scan(before, 2000, ResiduePath(1, 0, 2))
    rows = log.where("is_data and op = 'write'").limit(300).collect()
    path, seen = scratch(spark, "log"), []

    def volume(k):
        seen.append((k, store.header.pending, store.header.estimates))
        return live, 1 << 40

    for k in range(6):
        spark.createDataFrame(rows[50 * k : 50 * k + 50], log.schema).coalesce(1).write.mode("append").parquet(path)
    maintain.maintain_stream(stream_table(spark, path, log, 1), store, scratch(spark, "check"), volume=volume).awaitTermination()
    # 50 rows a batch and 200 needed: the estimate comes with the fourth, and the count begins anew
    assert seen == [(0, 50, 0), (1, 100, 0), (2, 150, 0), (3, 200, 0), (4, 50, 1), (5, 100, 1)]


def test_state_climbs_and_matches_its_filter(spark, sf):
    path = ResiduePath(1, 0, 3)
    b = W.rows(spark, sf, "events").withColumn("volume", F.lit("one"))
    place = scratch(spark, "blocks")
    b.write.parquet(place)
    out = maintain.drained(maintain.per_volume(stream_table(spark, place, b), "volume", 30, path), "climbing", "update", scratch(spark, "check"))
    row = out.orderBy(F.desc("divisor")).first()
    level = row["divisor"].bit_length() - 1
    assert level > 0 and row["n_distinct"] == content_filter(b, path.at(level)).select("fp").distinct().count()


def test_results_of_streams_do_not_pass_through_the_driver(spark, sf):
    """Every mode leaves its rows in the shared folder; the last batch counts where a batch holds all rows."""
    rows = spark.range(200).select((F.col("id") % 7).alias("k"), "id").withColumn("ts", F.timestamp_seconds(F.col("id") + 1_000_000))
    place = scratch(spark, "rows")
    for part in (rows.where("id < 120"), rows.where("id >= 120"), rows.where("id < 50")):
        part.coalesce(1).write.mode("append").parquet(place)
    stream, own = stream_table(spark, place, rows, 1), storage.shared_dir(spark).removeprefix("file://")
    once = maintain.drained(maintain.once_per_event(stream, "id", late="60 days"), "once", "append", scratch(spark, "check"))
    assert sorted(r.id for r in once.collect()) == list(range(200))
    counts = stream.groupBy("k").agg(F.count("*").alias("n"))
    want = {k: len([i for i in [*range(200), *range(50)] if i % 7 == k]) for k in range(7)}
    last = maintain.drained(counts, "last", "complete", scratch(spark, "check"))
    assert {r.k: r.n for r in last.collect()} == want and last.count() == 7
    every = maintain.drained(counts, "every", "update", scratch(spark, "check"))
    assert every.count() == 21 and {r.k: r.n for r in every.groupBy("k").agg(F.max("n").alias("n")).collect()} == want
    for name, out in (("once", once), ("last", last), ("every", every)):
        assert out.inputFiles() and all(own in f for f in out.inputFiles()), name


def test_a_stream_without_rows_gives_none(spark):
    place = scratch(spark, "rows")
    none = spark.createDataFrame([], "k long, ts timestamp")
    none.write.parquet(place)
    for mode in ("append", "update"):
        assert maintain.drained(stream_table(spark, place, none).select("k"), f"none_{mode}", mode, scratch(spark, "check")).collect() == []


def test_the_log_is_counted_from_files(spark, sf):
    assert QUERIES["stream_dedup_log"](spark, sf).inputFiles()


def test_sessions_are_read_from_files_of_the_last_batch(spark, sf):
    """One row a session, in files; sessions that a later batch joins are told once."""
    assert QUERIES["stream_ratio_session"](spark, sf).inputFiles()
    hours, place = (0, 5, 20, 10, 14), scratch(spark, "rows")
    rows = spark.createDataFrame([(1, h, 4 * h + 3) for h in hours], "user_id long, h long, fp long").withColumn("ts", F.timestamp_seconds(F.col("h") * 3600 + 1_000_000))
    for part in (rows.where("h in (0, 5, 20)"), rows.where("h = 10"), rows.where("h = 14")):
        part.coalesce(1).write.mode("append").parquet(place)
    s = maintain.ratio_by_session(stream_table(spark, place, rows, 1), "user_id", Filter(4, 3), "6 hours", late="2 days")
    out = maintain.drained(s, "sessions", "complete", scratch(spark, "check"))
    assert out.inputFiles() and [(r.n, r.est_distinct) for r in out.orderBy("w").collect()] == [(4, 16), (1, 4)]


def test_maintained_sample_keeps_its_filter_on_larger_volumes(spark, sf, tmp_path):
    """Twelve times the documents, each time shifted by a character: more than twice the target passes the filter."""
    for t in TABLES:
        os.symlink(f"{sf}/{t}.parquet", tmp_path / f"{t}.parquet")
    (tmp_path / "documents.parquet").unlink()
    duckdb.sql(f"COPY (SELECT d.* REPLACE (doc_id + k * 1000 AS doc_id, repeat('-', k::INTEGER) || text AS text) FROM '{sf}/documents.parquet' d, (SELECT unnest(range(12)) AS k)) TO '{tmp_path}/documents.parquet' (FORMAT parquet)")
    same("stream_maintain", spark, str(tmp_path), QUERIES, SQL)
    assert QUERIES["stream_maintain"](spark, str(tmp_path)).first().n_distinct > 2000
