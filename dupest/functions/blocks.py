"""Cutting tables into blocks: fixed and content-defined sizes, lines, paragraphs, rows, arrays.

All cutters return (file_id, block_no, size, fp) and the columns named in ``keep``; the content
itself never leaves the projection.  Null content makes no block; empty text makes none.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dupest.functions.fingerprints import canonical_row, fingerprint

#: Fixed values of the content-defined cutter: window, base, modulus, and the residue that cuts.
WINDOW, BASE, MODULUS, CUT = 16, 31, 1_000_003, 7


def _of(df: DataFrame, id_col: str, keep: Sequence[str], blocks: Column, fp: str) -> DataFrame:
    """From an array of contents to rows."""
    cut = df.select(df[id_col].cast("long").alias("file_id"), *[df[c] for c in keep], F.posexplode(blocks).alias("block_no", "content"))
    return cut.select("file_id", F.col("block_no").cast("long").alias("block_no"), F.octet_length("content").cast("long").alias("size"), fingerprint(F.col("content"), fp).alias("fp"), *keep)


def fixed_blocks(df: DataFrame, id_col: str, text_col: str, size: int = 4096, unit: str = "chars", pad: bool = False, fp: str = "md5", keep: Sequence[str] = ()) -> DataFrame:
    """Blocks of ``size`` characters or bytes; the last is short, or filled up with zero bytes (``pad``)."""
    if unit == "chars":
        return _of(df, id_col, keep, F.regexp_extract_all(df[text_col], F.lit(f"(?s).{{1,{size}}}"), F.lit(0)), fp)
    data = df[text_col].cast("binary")
    n = F.ceil(F.octet_length(data) / size).cast("int")
    own = df.where(F.octet_length(data) > 0).select(df[id_col].cast("long").alias("file_id"), *[df[c] for c in keep], data.alias("data"), F.explode(F.sequence(F.lit(0), n - 1)).alias("k"))
    content = F.substring("data", F.col("k") * size + 1, F.lit(size))
    if pad:
        content = F.rpad(content, size, F.lit(b"\x00"))
    own = own.select("file_id", F.col("k").cast("long").alias("block_no"), *keep, content.alias("content"))
    return own.select("file_id", "block_no", F.octet_length("content").cast("long").alias("size"), fingerprint(F.col("content"), fp).alias("fp"), *keep)


def fixed_blocks_of_sizes(df: DataFrame, id_col: str, text_col: str, sizes: Sequence[int], fp: str = "md5") -> DataFrame:
    """Blocks of several sizes (in characters) from one scan, with their ``block_size``."""
    cuts = F.array(*[F.struct(F.lit(n).cast("long").alias("block_size"), F.regexp_extract_all(df[text_col], F.lit(f"(?s).{{1,{n}}}"), F.lit(0)).alias("contents")) for n in sizes])
    rows = df.select(df[id_col].cast("long").alias("id"), F.explode(cuts).alias("c")).select("id", "c.block_size", "c.contents")
    return _of(rows, "id", ["block_size"], F.col("contents"), fp)


def line_blocks(df: DataFrame, id_col: str, text_col: str, fp: str = "md5", keep: Sequence[str] = (), separator: str = "\n") -> DataFrame:
    """Parts between separators, empty ones left out; ``\\n\\n`` cuts paragraphs."""
    return _of(df, id_col, keep, F.filter(F.split(df[text_col], separator), lambda x: x != ""), fp)


def row_blocks(df: DataFrame, columns: Sequence[Column], id_col: Column | None = None, fp: str = "md5", keep: Sequence[str] = (), size: int | None = 1) -> DataFrame:
    """Each row as a block; ``size`` of one counts rows, None takes the bytes of the canonical text."""
    content = canonical_row(*columns)
    own = df.select((F.lit(0) if id_col is None else id_col).cast("long").alias("file_id"), content.alias("content"), *keep)
    return own.select("file_id", F.lit(0).cast("long").alias("block_no"), (F.lit(size) if size else F.octet_length("content")).cast("long").alias("size"), fingerprint(F.col("content"), fp).alias("fp"), *keep)


def array_blocks(df: DataFrame, id_col: str, array_col: str, scale: int = 1_000_000, fp: str = "md5") -> DataFrame:
    """Arrays of floats as blocks, numbers as scaled integers."""
    content = F.array_join(F.transform(df[array_col], lambda x: F.floor(x.cast("double") * scale + 0.5).cast("long").cast("string")), ",")
    return df.select(df[id_col].cast("long").alias("file_id"), content.alias("content")).where("content is not null").select("file_id", F.lit(0).cast("long").alias("block_no"), F.octet_length("content").cast("long").alias("size"), fingerprint(F.col("content"), fp).alias("fp"))


def cut_points(data: bytes, least: int, average: int, most: int) -> np.ndarray:
    """Ends of a file's content-defined blocks.

    A candidate lies after a byte if the polynomial hash of the ``WINDOW`` bytes up to it leaves
    the residue ``CUT``; from the left, blocks beyond ``most`` are cut by force and candidates
    that would make a block under ``least`` are passed over.
    """
    n = len(data)
    if n == 0:
        return np.zeros(0, np.int64)
    found = np.zeros(0, np.int64)
    if n >= WINDOW:
        b = np.frombuffer(data, np.uint8).astype(np.int64)
        h = np.zeros(n - WINDOW + 1, np.int64)
        for j in range(WINDOW):
            h += b[WINDOW - 1 - j : n - j] * pow(BASE, j, MODULUS)
        found = np.flatnonzero(h % MODULUS % average == CUT) + WINDOW
    ends, last = [], 0
    for c in found.tolist():
        while c - last > most:
            last += most
            ends.append(last)
        if c - last >= least and c < n:
            ends.append(c)
            last = c
    while n - last > most:
        last += most
        ends.append(last)
    if last < n:
        ends.append(n)
    return np.array(ends, np.int64)


#: Fingerprints that the content-defined cutter computes where it cuts.
DIGESTS = {
    "md5": lambda b: int(hashlib.md5(b).hexdigest()[:15], 16),
    "sha256": lambda b: int(hashlib.sha256(b).hexdigest()[:15], 16),
    "crc32": zlib.crc32,
}


def variable_blocks(df: DataFrame, id_col: str, text_col: str, least: int = 2048, average: int = 2048, most: int = 8192, keep: Sequence[str] = (), fp: str = "md5") -> DataFrame:
    """Content-defined blocks of ``least`` to ``most`` bytes (the last may be shorter).

    The walk over a file's candidates is sequential, so it runs in Arrow batches with numpy;
    fingerprints are taken there too, so that what comes back is sizes and fingerprints and no bytes.
    """
    digest = DIGESTS[fp]
    data = df.select(df[id_col].cast("long").alias("file_id"), *[df[c] for c in keep], df[text_col].cast("binary").alias("data")).where("data is not null")
    kinds = dict(data.dtypes)

    def cut(content: bytes) -> list[dict]:
        ends = cut_points(content, least, average, most).tolist()
        return [{"block_no": k, "size": b - a, "fp": digest(content[a:b])} for k, (a, b) in enumerate(zip([0, *ends], ends))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block = pa.list_(pa.struct([("block_no", pa.int64()), ("size", pa.int64()), ("fp", pa.int64())]))
        for batch in batches:
            for a in range(0, batch.num_rows, 1000):
                part = batch.slice(a, 1000)
                found = pa.array([cut(x.as_py()) for x in part.column(part.num_columns - 1)], block)
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], found], [*part.schema.names[:-1], "blocks"])

    schema = ", ".join(f"{c} {kinds[c]}" for c in data.columns[:-1]) + ", blocks array<struct<block_no: long, size: long, fp: long>>"
    return data.mapInArrow(run, schema).select("file_id", *keep, F.explode("blocks").alias("b")).select("file_id", "b.block_no", "b.size", "b.fp", *keep)
