"""Invariants of the content sample, adaptive sampling and maintenance."""

import random

import pytest
from pyspark.sql import functions as F

from dupest.operators import adaptive, catalog, maintenance
from dupest.operators.adaptive import ResiduePath
from dupest.operators.content_sample import Filter, content_filter, distinct_sample, estimate
from dupest.operators.exact import exact_ratio
from dupest.plans import workloads as W
from dupest.sources.storage import scratch

BLOCKS = "file_id long, block_no long, size long, fp long"


def some(spark, n=2000, kinds=700, seed=0):
    rng = random.Random(seed)
    fps = [rng.getrandbits(60) for _ in range(kinds)]
    return spark.createDataFrame([(i // 10, i % 10, 10 + x % 5, fps[x]) for i in range(n) for x in [rng.randrange(kinds)]], BLOCKS)


def test_filter_arguments():
    for m, x in ((0, 0), (4, 4), (4, -1), (1 << 61, 0)):
        with pytest.raises(ValueError):
            Filter(m, x)


def test_a_divisor_of_one_is_exact(spark):
    b = some(spark)
    e, t = estimate(b, Filter(1, 0)).first(), exact_ratio(b).first()
    assert (e.est_distinct_bytes, e.ratio, e.std_error) == (t.distinct_bytes, t.ratio, 0.0)


def test_empty_volume_and_empty_sample(spark):
    none = spark.createDataFrame([], BLOCKS)
    assert exact_ratio(none).first().ratio is None
    e = estimate(none, Filter(4, 1)).first()
    assert (e.n_distinct, e.ratio, e.ci_low) == (0, None, None)
    e = estimate(spark.createDataFrame([(1, 0, 5, 4)], BLOCKS), Filter(4, 1)).first()
    assert (e.est_distinct_bytes, e.ratio, e.achieved_alpha) == (0, 0.0, None)


def test_copies_change_the_ratio_only(spark):
    b = some(spark)
    one, two = estimate(b, Filter(4, 1)).first(), estimate(b.unionAll(b), Filter(4, 1)).first()
    assert one.est_distinct_bytes == two.est_distinct_bytes and abs(one.ratio - 2 * two.ratio) < 1e-5


def test_steps():
    assert [adaptive.steps_up(n, 100) for n in (100, 200, 201, 399, 400, 1600)] == [0, 0, 1, 1, 2, 4]
    flt = adaptive.tighten(Filter(4, 3), 900, 100, random.Random(1))
    assert flt.divisor == 32 and flt.remainder % 4 == 3


@pytest.mark.parametrize("m0,x0", [(1, 0), (2, 1), (6, 5)])
@pytest.mark.parametrize("method", ["depth", "partition"])
def test_adaptive_is_the_one_shot_sample_of_its_filter(spark, m0, x0, method):
    b = some(spark).repartition(3)
    sample, flt = adaptive.adaptive_sample(b, 20, ResiduePath(m0, x0, 5), method)
    once = distinct_sample(b, flt)
    assert sample.exceptAll(once).isEmpty() and once.exceptAll(sample).isEmpty()
    assert method == "partition" or sample.count() <= 40


@pytest.mark.parametrize("parts", [1, 2, 3, 7])
@pytest.mark.parametrize("target", [1, 2, 3, 5, 20])
@pytest.mark.parametrize("unit", ["blocks", "bytes"])
def test_single_scan_is_the_first_level_within_the_target(spark, parts, target, unit):
    """However the volume is parted, also where samplers of some parts lose all they had."""
    path = ResiduePath(1, 0, target)
    b = some(spark, n=60, kinds=30, seed=parts).repartition(parts, "fp")
    goal = target if unit == "blocks" else 12 * target
    run = adaptive.single_scan(b, goal, path, unit)
    fps = {r.fp: r["size"] for r in b.collect()}
    passing = lambda level: {f: s for f, s in fps.items() if f % path.at(level).divisor == path.at(level).remainder}
    amount = lambda kept: len(kept) if unit == "blocks" else sum(kept.values())
    level = next(k for k in range(59) if amount(passing(k)) <= 2 * goal)
    assert run.filter == path.at(level) and {r.fp: r["size"] for r in run.sample.collect()} == passing(level)
    assert (run.n_blocks, run.total_bytes) == (60, sum(r["size"] for r in b.collect()))


def test_a_task_that_lost_its_sample_still_tells_its_level(spark):
    """Twelve contents that all fail the first level in one part, two in the other."""
    path = ResiduePath(1, 0, 3)
    fails = [2 * i + 1 - path.at(1).remainder for i in range(12)]
    b = spark.createDataFrame([(0, 0, 1, f) for f in fails], BLOCKS).coalesce(1).unionAll(spark.createDataFrame([(1, 0, 1, f + (1 << 20)) for f in fails[:2]], BLOCKS).coalesce(1))
    run = adaptive.single_scan(b, 5, path)
    assert run.filter != path.at(0) and run.sample.count() == distinct_sample(b, run.filter).count()


def test_single_scan_of_nothing(spark):
    run = adaptive.single_scan(spark.createDataFrame([], BLOCKS), 5, ResiduePath(2, 1, 3))
    assert (run.sample.count(), run.filter, run.total_bytes, run.n_blocks) == (0, Filter(2, 1), 0, 0)


def test_a_sequential_scan_ends_with_the_sample_of_its_trace(spark, sf):
    sample, flt, trace = adaptive.adaptive_scan(W.documents(spark, sf), "file_id", 10, 100, ResiduePath(2, 1, 3))
    assert trace.count() == 10 and sample.count() == trace.orderBy(F.desc("check_no")).first().n_after and flt.divisor > 2


def test_depth_is_the_deepest_level(spark):
    path = ResiduePath(6, 5, 9)
    rows = content_filter(some(spark), path.at(0)).select("fp", path.depth(F.col("fp")).alias("d")).distinct().collect()
    for r in rows:
        for level in range(12):
            f = path.at(level)
            assert (r.fp % f.divisor == f.remainder) == (level <= r.d)


def test_trace_ends_at_the_one_shot_estimate(spark, sf):
    path = ResiduePath(2, 1, 3)
    b = W.five_files(spark, sf)
    rows = adaptive.adaptive_trace(b, "block_no", 20, 200, path).orderBy("check_no").collect()
    last = rows[-1]
    assert last.n_after == distinct_sample(b, Filter(last.divisor, last.remainder)).count()
    assert all(x.divisor <= y.divisor for x, y in zip(rows, rows[1:])) and abs(last.err) < 0.25


def test_store_follows_the_log_and_ignores_replays(spark, sf):
    before, log, live = W.log_parts(spark, sf)
    store = maintenance.SampleStore(spark, scratch(spark, "store"))
    store.initial_scan(before, 50, ResiduePath(4, 1, 2))
    for k in (0, 1):
        store.log_batch(log.where(F.pmod("file_id", F.lit(2)) == k), k)
    h = store.header
    assert h.logs == (0, 1) and h.pending == sum(content_filter(log.where("is_data"), h.filter).where(F.pmod("file_id", F.lit(2)) == k).count() for k in (0, 1))
    store.log_batch(log, 1)
    assert store.header == h
    flt = h.filter
    total = live.agg(F.sum("size")).first()[0]
    e = store.estimate_now(live, total, log.where("op = 'delete_file'")).first()
    assert e.divisor >= flt.divisor
    fresh = content_filter(live, store.header.filter)
    assert e.n_distinct == fresh.select("fp").distinct().count()
    assert store.sample.select("file_id", "block_no", "fp").exceptAll(fresh.select("file_id", "block_no", "fp")).isEmpty()


@pytest.mark.parametrize("step", ["log", "estimate"])
def test_a_crash_before_the_new_header_leaves_the_old_state(spark, sf, step, monkeypatch):
    before, log, live = W.log_parts(spark, sf)
    store = maintenance.SampleStore(spark, scratch(spark, "store"))
    store.initial_scan(before, 50, ResiduePath(4, 1, 2))
    store.log_batch(log, 0)
    h, held = store.header, store.sample.count()

    def crash(*_):
        raise OSError("crash")

    def run(s):
        return s.log_batch(log, 1) if step == "log" else s.estimate_now(live, 5)

    with monkeypatch.context() as m:
        m.setattr(maintenance.SampleStore, "_rename", crash)
        with pytest.raises(OSError):
            run(store)
    again = maintenance.SampleStore(spark, store.path)
    assert again.header == h and again.sample.count() == held
    run(again)
    assert again.header.version == h.version + 1 and (again.header.logs == (0, 1) if step == "log" else again.header.logs == () and again.header.pending == 0)


def test_a_store_keeps_what_two_headers_name(spark, sf):
    import os

    before, log, live = W.log_parts(spark, sf)
    store = maintenance.SampleStore(spark, scratch(spark, "store"))
    store.initial_scan(before, 50, ResiduePath(4, 1, 2))
    for k in range(6):
        store.log_batch(log, k)
        if k % 2:
            store.estimate_now(live, 5)
    names = os.listdir(store.path.removeprefix("file://"))
    assert sum(n.startswith("header") for n in names) == 2 and sum(n.startswith("gen") for n in names) <= 2 and sum(n.startswith("log") for n in names) <= 2
    assert store.header.estimates == 3 and store.sample.count() > 0


def test_metadata_is_never_sampled(spark, sf):
    log = W.log_parts(spark, sf)[1]
    assert log.where("not is_data").count() > 0
    assert maintenance.log_changes(log, Filter(1, 0)).where("not is_data").count() == 0


def test_older_writes_never_win(spark):
    log = spark.createDataFrame([(1, 0, 5, 8, 20), (1, 0, 5, 16, 10)], "file_id long, block_no long, size long, fp long, seq long")
    assert [r.fp for r in maintenance.latest(log).collect()] == [8]


def test_triggers():
    assert maintenance.should_estimate(100, 1000, 5, 5) and maintenance.should_estimate(0, 1000, 4, 5) and not maintenance.should_estimate(99, 1000, 6, 5)


def test_catalog_reads_only_implied_folders(spark, capsys):
    b = some(spark)
    path = scratch(spark, "catalog")
    catalog.write_catalog(b, path, 8)
    for flt in (Filter(32, 19), Filter(4, 3), Filter(5, 2)):
        df = catalog.read_catalog(spark, path, flt, 8)
        assert df.select("fp").distinct().count() == content_filter(b, flt).select("fp").distinct().count()
    catalog.read_catalog(spark, path, Filter(32, 19), 8).explain()
    assert "bucket#" in capsys.readouterr().out.split("PartitionFilters: [")[1].split("]")[0]


def test_the_sql_path_has_no_python(spark, sf, capsys):
    distinct_sample(W.documents(spark, sf), Filter(16, 3)).explain()
    plan = capsys.readouterr().out
    assert "Python" not in plan and "Arrow" not in plan and plan.count("Exchange") == 1
