"""Block fingerprints as 64-bit integers, and the canonical form of table rows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.types import LongType


def fingerprint(content: Column, kind: str = "md5") -> Column:
    """A BIGINT of a block's content.

    ``md5`` and ``sha256`` give 60-bit non-negative prefixes, the same in every engine;
    ``md5_whole`` is the whole digest as text; ``xxhash64`` is the cheap choice; ``crc32`` is
    short; ``weak`` is an additive 64-bit checksum that shows what structural collisions do.
    """
    if kind in ("md5", "sha256"):
        digest = F.md5(content) if kind == "md5" else F.sha2(content, 256)
        return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")
    if kind == "md5_whole":
        return F.md5(content)
    if kind == "xxhash64":
        return F.xxhash64(content)
    if kind == "crc32":
        return F.crc32(content)
    if kind == "weak":
        return _two_sums(content.cast("binary"))
    raise ValueError(f"unknown fingerprint {kind}")


#: Fixed value: the largest prime below 2**32, modulus of the additive checksum's sums.
PRIME = 4_294_967_291


def two_sums(content: pa.Array) -> np.ndarray:
    """Of each block: the sum of its bytes and the sum of these running sums, 32 bits each."""
    sizes = pc.fill_null(pc.binary_length(content), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    data = np.frombuffer(b"".join(pc.fill_null(content, b"").to_pylist()), np.uint8).astype(np.int64)
    ends = np.cumsum(sizes)
    left = np.repeat(ends, sizes) - np.arange(len(data))  # bytes from this one to the block's end
    sums = [np.diff(np.r_[0, np.cumsum(x)[ends - 1] * (ends > 0)]) if len(data) else np.zeros(len(sizes), np.int64) for x in (data, data * left)]
    one, two = (1 + sums[0]) % PRIME, (sizes + sums[1]) % PRIME
    return ((two.astype(np.uint64) << np.uint64(32)) | one.astype(np.uint64)).view(np.int64)


@F.arrow_udf(LongType())
def _two_sums(content: pa.Array) -> pa.Array:
    """Some blocks at a time, so that the bytes' weights stay few."""
    out = [two_sums(content.slice(a, 256)) for a in range(0, len(content), 256)]
    found = np.concatenate(out) if out else np.zeros(0, np.int64)
    return pa.array(found, mask=content.is_null().to_numpy(zero_copy_only=False))


def short_fingerprint(fp: Column, bits: int) -> Column:
    """The low bits of a fingerprint, to study collisions."""
    return fp.bitwiseAND(F.lit((1 << bits) - 1))


def canonical_row(*columns: Column) -> Column:
    """One string per row in which null, empty and neighbouring columns stay apart.

    Backslash and the separator are escaped, null is ``\\N``.
    """
    parts = [F.coalesce(F.replace(F.replace(c.cast("string"), F.lit("\\"), F.lit("\\\\")), F.lit("\x01"), F.lit("\\1")), F.lit("\\N")) for c in columns]
    return F.concat_ws("\x01", *parts)


def cents(c: Column) -> Column:
    """An amount as an integer, so that engines agree on its text."""
    return F.round(c * 100).cast("long")
