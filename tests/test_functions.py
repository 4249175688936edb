"""Worked examples and invariants of cutters, fingerprints and the error law."""

import math
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from dupest.functions import accuracy, blocks, fingerprints
from dupest.plans.queries import QUERIES


@pytest.mark.parametrize("alpha,beta,want", [(0.1, 0.9, 270), (0.06, 0.99, 1843), (0.03, 0.999, 12030), (0.01, 0.9999, 151367)])
def test_target_sizes(alpha, beta, want):
    assert accuracy.target_sample_size(alpha, beta, rounding="floor") == want
    assert accuracy.target_sample_size(alpha, beta) == want + 1


def test_bounds_are_inverse():
    for alpha, beta in ((0.1, 0.9), (0.03, 0.999)):
        m = accuracy.max_divisor(alpha, beta, 1e9, 100.0)
        assert accuracy.z_of(beta) * accuracy.error_std(m, 100.0, 1e9) <= alpha < accuracy.z_of(beta) * accuracy.error_std(m + 1, 100.0, 1e9)
        n = accuracy.target_sample_size(alpha, beta)
        assert accuracy.achieved_alpha(n, beta) <= alpha < accuracy.achieved_alpha(n - 1, beta)
    assert accuracy.max_divisor(0.1, 0.9, 1e9, 100.0, power_of_two=True) & (accuracy.max_divisor(0.1, 0.9, 1e9, 100.0, power_of_two=True) - 1) == 0
    for bad in (0, 1, -1, 2):
        with pytest.raises(ValueError):
            accuracy.target_sample_size(bad, 0.9)
        with pytest.raises(ValueError):
            accuracy.target_sample_size(0.1, bad)


def test_alpha_beta():
    assert accuracy.alpha_beta_holds([0.0] * 90 + [0.2] * 10, 0.1, 0.9)
    assert not accuracy.alpha_beta_holds([0.0] * 89 + [0.2] * 11, 0.1, 0.9)


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=4000))
def test_cut_points_restore_the_file(data):
    ends = blocks.cut_points(data, 32, 32, 128).tolist()
    sizes = [b - a for a, b in zip([0, *ends], ends)]
    assert (ends[-1] if ends else 0) == len(data)
    assert all(32 <= s <= 128 for s in sizes[:-1]) and all(0 < s <= 128 for s in sizes[-1:])


def test_an_insertion_changes_blocks_near_it():
    rng = random.Random(2)
    data = bytes(rng.randrange(256) for _ in range(60_000))
    cut = lambda d: {d[a:b] for e in [blocks.cut_points(d, 128, 128, 512).tolist()] for a, b in zip([0, *e], e)}
    assert len(cut(data) ^ cut(data[:30_000] + b"x" + data[30_000:])) < 12


def test_edges_of_fixed_blocks(spark):
    df = spark.createDataFrame([(1, "abcd"), (2, "abcde"), (3, ""), (4, None), (5, "äöü")], "id long, t string")
    got = {(r.file_id, r.block_no): r["size"] for r in blocks.fixed_blocks(df, "id", "t", 2).collect()}
    assert got == {(1, 0): 2, (1, 1): 2, (2, 0): 2, (2, 1): 2, (2, 2): 1, (5, 0): 4, (5, 1): 2}
    padded = blocks.fixed_blocks(df, "id", "t", 4, unit="bytes", pad=True).collect()
    assert {r["size"] for r in padded} == {4} and len(padded) == 5
    assert blocks.line_blocks(spark.createDataFrame([(1, "a\n\nb\n"), (2, None)], "id long, t string"), "id", "t").count() == 2


def test_canonical_rows_keep_columns_apart(spark):
    df = spark.createDataFrame([(None, "a"), ("a", None), ("", "a"), ("\\N", "a"), ("a\x01", ""), ("a", "\x01")], "x string, y string")
    assert df.select(fingerprints.canonical_row(F.col("x"), F.col("y")).alias("c")).distinct().count() == 6


def test_fingerprints(spark):
    row = spark.range(1).select(*[fingerprints.fingerprint(F.lit("abc"), k).alias(k) for k in ("md5", "sha256", "xxhash64", "crc32")]).first()
    assert row.md5 == int("900150983cd24fb0d6963f7d28e17f72"[:15], 16) and 0 <= row.sha256 < 1 << 60
    assert row.crc32 == 0x352441C2
    with pytest.raises(ValueError):
        fingerprints.fingerprint(F.lit(""), "none")


@settings(max_examples=40, deadline=None)
@given(st.lists(st.one_of(st.none(), st.binary(max_size=300)), max_size=20))
def test_additive_checksum_by_its_definition(parts):
    import pyarrow as pa

    got = fingerprints.two_sums(pa.array(parts, pa.binary())).tolist()
    for part, value in zip(parts, got, strict=True):
        one, two = 1, 0
        for b in part or b"":
            one = (one + b) % fingerprints.PRIME
            two = (two + one) % fingerprints.PRIME
        assert value % 2**64 == two << 32 | one


def test_cumulative_shares(spark):
    from dupest.operators.running import cumulative_share

    rng = random.Random(4)
    rows = [(g, rng.choice([0.0, 0.5, rng.random(), 1e6 * rng.random()])) for g in ("a", "b", None) for _ in range(300)] + [("c", 1.0), ("a", None)]
    got = {(r.g, r.v): r.cdf for r in cumulative_share(spark.createDataFrame(rows, "g string, v double"), "g", "v", 8).collect()}
    for g in ("a", "b", "c", None):
        own = [v for x, v in rows if x == g and v is not None]
        assert all(got[g, v] == pytest.approx(sum(x <= v for x in own) / len(own)) for v in own)
    assert len(got) == len({(g, v) for g, v in rows if v is not None})


def test_collision_correction(spark):
    n, slots = 30_000, 1 << 16
    seen = slots * (1 - (1 - 1 / slots) ** n)
    got = spark.range(1).select(accuracy.correct_collisions(F.lit(seen), slots).alias("n")).first().n
    assert math.isclose(got, n, rel_tol=1e-6)


def test_target_sizes_are_those_of_a_given_table(spark, sf):
    """The bytes a sample needs come from the distinct blocks of the documents, read by Spark."""
    texts = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    sizes = [len(b.encode()) for b in {t[k : k + 64] for t in texts for k in range(0, len(t), 64)}]
    s, ss = sum(sizes), sum(n * n for n in sizes)
    table = QUERIES["target_size_table"](spark, sf)
    assert table.inputFiles() == [f"file://{sf}/documents.parquet"]
    rows = table.collect()
    assert [r.printed_value for r in rows if not r.matches_formula] == [1513670] and len(rows) == 4
    for r in rows:
        assert (r.n_distinct, r.distinct_bytes) == (len(sizes), s)
        assert r.target_bytes == math.ceil(accuracy.z_of(r.beta) ** 2 / r.alpha**2 * (ss / s)) and r.within_reach == (s >= r.target_bytes)
    assert {r.within_reach for r in rows} == {True, False}
