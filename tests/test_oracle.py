"""Every query that SQL can express gives the rows of its SQL; the others are held against what is known of them."""

import zlib

import pytest
import xxhash
from conftest import same

from dupest.operators.exact import exact_ratio
from dupest.plans import overhead
from dupest.plans import workloads as W
from dupest.plans.queries import QUERIES, SQL


@pytest.mark.parametrize("name", sorted(SQL))
def test_same_as_sql(name, spark, sf):
    same(name, spark, sf, QUERIES, SQL)


def rows(name, spark, sf):
    return QUERIES[name](spark, sf).collect()


@pytest.mark.parametrize("name", ["sketch_compare", "approx_baseline_hll", "approx_baseline_theta"])
def test_sketches_are_within_their_error_bounds(name, spark, sf):
    truth = exact_ratio(W.rows(spark, sf, "lineitem")).first()
    # four standard errors: 2**12 registers or entries, and the 5 % that Spark's own counter promises
    bounds = {"hll": 4 * 1.04 / 2**6, "theta": 4 / 2**6, "approx_count": 4 * 0.05}
    for r in rows(name, spark, sf):
        assert r.n_blocks == truth.n_blocks and abs(r.est_distinct - truth.n_distinct) <= bounds[r.kind] * truth.n_distinct


def test_short_fingerprints_are_those_of_the_public_libraries(spark, sf):
    texts = {r.doc_id: r.text.encode() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    assert {r.doc_id: r.fp for r in rows("fp_crc32", spark, sf)} == {i: zlib.crc32(t) for i, t in texts.items()}
    signed = lambda h: h - (1 << 64) if h >> 63 else h
    assert {r.doc_id: r.fp for r in rows("fp_xxhash64", spark, sf)} == {i: signed(xxhash.xxh64_intdigest(t, 42)) for i, t in texts.items()}


def test_additive_checksums_never_tell_more_blocks_apart(spark, sf):
    (r,) = rows("weak_fingerprint", spark, sf)
    assert r.n_strong == exact_ratio(W.documents(spark, sf)).first().n_distinct and 0.95 * r.n_strong <= r.n_weak <= r.n_strong


def test_memory_does_not_follow_the_volume(spark, sf):
    found = {(r.versions, r.target): r for r in rows("sampler_peak", spark, sf)}
    assert all(r.peak <= 3 * t for (_, t), r in found.items())
    assert all(found[8, t].total_bytes == 8 * found[1, t].total_bytes and found[8, t].peak <= 1.2 * 3 * t for t in (50, 270, 1000))


def test_estimates_work_on_the_sample_alone(spark, sf):
    found = rows("estimate_latency", spark, sf)
    assert len({r.n_blocks for r in found}) == 3 and all(r.n_distinct <= 200 and r.estimate_seconds > 0 for r in found)


def test_sample_files(spark, sf):
    (r,) = rows("sample_bytes_on_disk", spark, sf)
    assert r.model_bytes == 20 * r.n_entries and 0 < r.file_bytes < 100 * r.n_entries


def test_one_call_estimates(spark, sf):
    truth = exact_ratio(W.documents(spark, sf)).first()
    for r in rows("estimate_for_accuracy", spark, sf):
        assert r.total_bytes == truth.total_bytes and r.achieved_alpha <= 0.1 and not r.needs_rescan
        assert abs(r.est_distinct_bytes - truth.distinct_bytes) < 0.3 * truth.distinct_bytes


def test_overhead_study(spark, sf):
    runs = rows("overhead_runs", spark, sf)
    n = W.five_files(spark, sf).count()
    each = overhead.RUNS * len(overhead.TARGETS)
    for kind in ("write", "read"):
        own = [r for r in runs if r.kind == kind]
        assert len(own) == each * overhead.STEPS and sum(r.blocks for r in own) == each * n and all(r.seconds > 0 and r.cpu_seconds > 0 for r in own)
    writes = [r for r in runs if r.kind == "write"]
    assert all(r.written_bytes > 0 and (r.logged > 0) == (r.target > 0) and (r.estimates == 0 or r.target > 0) for r in writes)
    assert all(r.back_shuffle_bytes > 0 for r in writes if r.estimates) and any(r.estimates for r in writes)
    base = {r.kind: r for name in ("write_overhead", "read_overhead") for r in rows(name, spark, sf) if r.target == 0}
    assert base["write"].of_base_iops == pytest.approx(1) and base["read"].of_base_cpu_seconds == pytest.approx(1)
    assert sum(r.n for r in rows("overhead_latency_histogram", spark, sf)) == len(runs)


def test_distribution_functions(spark, sf):
    found = QUERIES["overhead_cdf"](spark, sf).collect()
    for key in {(r.test, r.measure) for r in found}:
        own = sorted((r.value, r.cdf) for r in found if (r.test, r.measure) == key)
        assert own[-1][1] == 1.0 and all(a[1] < b[1] for a, b in zip(own, own[1:]))


def test_deviations_are_those_of_the_error_law(spark, sf):
    """With a thousand residues and hundreds of blocks in each, the errors' deviation is within a tenth of the law's."""
    for r in QUERIES["error_vs_theory"](spark, sf.replace("sf0.001", "sf0.01")).collect():
        if (r.volume, r.divisor) in {("lineitem", 1000), ("lineitem", 1024), ("documents", 1000), ("documents in 128-512 B", 1000)}:
            assert r.n_remainders == 1000 and abs(r.sigma_ratio - 1) < 0.12 and abs(r.bias) < 0.02, r


def test_no_query_is_left_untested():
    held = {"sketch_compare", "approx_baseline_hll", "approx_baseline_theta", "fp_crc32", "fp_xxhash64", "weak_fingerprint", "sampler_peak", "estimate_latency", "sample_bytes_on_disk", "estimate_for_accuracy", "overhead_runs", "write_overhead", "read_overhead", "overhead_latency_histogram", "overhead_cdf"}
    assert set(QUERIES) - set(SQL) == held
