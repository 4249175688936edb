"""WARC files of pages, and their fixity audited by Merkle trees.

An archive is a set of WARC files whose records are gzip members, one after the other; each
record has an id of its own, a date, and its block's digest.  The index (a table) has one row
per record: file number, ordinal in the file, page, offset and length of the member, length of
the record, and SHA-256 of its block (the page's body).

The tree over a replica: leaves are the digests of the stored members in
offset order; an inner node
digests up to ``FAN`` children in order and covers their range of offsets; a file's top node
is a leaf of the tree over the archive's files.  Two replicas are compared at the root, and
only children of nodes that differ are looked at further down, so an intact file costs one
comparison and the rows compared grow with the damage, not with the archive.

Scale: pages are written where they are read, without a shuffle, in files of a bounded number
of records and bytes; files are copied and read in ranges, so a task holds a record or a range
and never a file; inner nodes gather ``FAN`` children and no group grows with the input.  Files
are written under the name of the attempt, and the index of the attempt that succeeded names
them.

Defined results: null URLs and bodies count as empty, line ends in a URL are percent-coded;
pages with a null or repeated id are records like any other; an empty table makes an empty
archive, whose audit is empty; replicas may lack files or ends of files, which count as damaged
records; other columns are not read.
"""

from __future__ import annotations

import gzip
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dupest.sources.storage import kept, scratch
from dupest.llm.token_file import _open as open_store

#: Records and bytes of one file at most (a file ends with the record that reaches the bytes), and children of an inner node.
PAGES_PER_FILE, BYTES_PER_FILE, FAN = 4096, 256_000_000, 16
#: Bytes copied at once.
RANGE = 8_000_000
#: The tables know no capture time; records carry this one unless another is given.
DATE = "2024-01-01T00:00:00Z"
INDEX = "shard long, ordinal long, page_id long, member_offset long, member_length long, record_length long, sha256 string, file string"


def record(record_id: str, url: str | None, body: bytes, date: str = DATE) -> bytes:
    """One WARC record."""
    target = (url or "").replace("\r", "%0D").replace("\n", "%0A")
    heads = {
        "WARC-Type": "resource", "WARC-Record-ID": f"<urn:uuid:{record_id}>", "WARC-Date": date, "WARC-Target-URI": target,
        "WARC-Block-Digest": f"sha256:{hashlib.sha256(body).hexdigest()}", "Content-Type": "text/html", "Content-Length": len(body),
    }
    head = "WARC/1.0\r\n" + "".join(f"{k}: {v}\r\n" for k, v in heads.items()) + "\r\n"
    return head.encode("utf-8", "surrogatepass") + body + b"\r\n\r\n"


def parse_records(data: bytes) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(offset, length, headers, body) of the records of an unpacked WARC file."""
    at = 0
    while at < len(data):
        end = data.index(b"\r\n\r\n", at)
        lines = data[at:end].decode("utf-8", "surrogatepass").split("\r\n")
        heads = dict(x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines[1:])
        size = int(heads["Content-Length"])
        yield at, end + 8 + size - at, heads, data[end + 4 : end + 4 + size]
        at = end + 8 + size


def write_archive(pages: DataFrame, folder: str, pages_per_file: int = PAGES_PER_FILE, bytes_per_file: int = BYTES_PER_FILE) -> DataFrame:
    """Write WARC files; returns the index."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        out, shard, at, ordinal, name = None, part << 20, 0, 0, ""
        for batch in batches:
            found = []
            for page, url, html in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None or ordinal == pages_per_file or at >= bytes_per_file:
                    if out is not None:
                        out.close()
                        shard += 1
                    store, root = open_store(folder)
                    store.create_dir(root, recursive=True)
                    name = f"pages-{shard}-{uuid.uuid4().hex[:12]}.warc.gz"
                    out, at, ordinal = store.open_output_stream(f"{root}/{name}", compression=None), 0, 0
                body = (html or "").encode("utf-8", "surrogatepass")
                data = record(str(uuid.uuid4()), url, body)
                member = gzip.compress(data, 4, mtime=0)
                out.write(member)
                found.append((shard, ordinal, page, at, len(member), len(data), hashlib.sha256(body).hexdigest(), f"{folder}/{name}"))
                at, ordinal = at + len(member), ordinal + 1
            if found:
                yield _batch(found)
        if out is not None:
            out.close()

    rows = pages.select(pages["page_id"].cast("long").alias("page_id"), pages["url"], pages["html"])
    return kept(rows.mapInArrow(run, INDEX), "warc-index")


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64()] * 6 + [pa.string()] * 2
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [f.split()[0] for f in INDEX.split(", ")])


def copy_archive(index: DataFrame, folder: str, flip_every: int | None = None) -> DataFrame:
    """Copy the files; returns (shard, file) of the copies.

    ``flip_every`` damages the copy for drills: the middle byte of each member whose page id
    it divides with remainder 7 is inverted.
    """
    flips = F.sort_array(F.collect_list(F.when(F.pmod("page_id", F.lit(flip_every)) == 7, F.col("member_offset") + F.floor(F.col("member_length") / 2)))) if flip_every else F.array().cast("array<long>")
    files = index.groupBy("shard", "file").agg(flips.alias("flips")) if flip_every else index.select("shard", "file").distinct().withColumn("flips", flips)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                store, path = open_store(row["file"])
                to, root = open_store(folder)
                to.create_dir(root, recursive=True)
                name = f"copy-{row['shard']}-{uuid.uuid4().hex[:12]}.warc.gz"
                with store.open_input_file(path) as f, to.open_output_stream(f"{root}/{name}", compression=None) as out:
                    at = 0
                    while data := bytearray(f.read(RANGE)):
                        for flip in row["flips"]:
                            if at <= flip < at + len(data):
                                data[flip - at] ^= 255
                        out.write(bytes(data))
                        at += len(data)
                yield pa.RecordBatch.from_arrays([pa.array([row["shard"]], pa.int64()), pa.array([f"{folder}/{name}"])], ["shard", "file"])

    return kept(files.mapInArrow(run, "shard long, file string"), "warc-copy")


def digests(index: DataFrame, files: DataFrame) -> DataFrame:
    """shard, ordinal, first, end, digest: SHA-256 of the bytes that a replica's files hold at the index's ranges."""
    ranges = index.groupBy("shard").agg(F.array_sort(F.collect_list(F.struct("ordinal", "member_offset", "member_length"))).alias("ranges"))
    work = ranges.join(files.select("shard", "file").distinct(), "shard", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                out = []
                store, path = open_store(row["file"]) if row["file"] else (None, "")
                there = bool(store) and store.get_file_info(path).type == fs.FileType.File
                f = store.open_input_file(path) if there else None
                for r in row["ranges"]:
                    data = f.read_at(r["member_length"], r["member_offset"]) if f and r["member_offset"] < f.size() else b""
                    out.append((row["shard"], r["ordinal"], r["member_offset"], r["member_offset"] + r["member_length"], hashlib.sha256(data).hexdigest()))
                if f:
                    f.close()
                cols = [pa.array(c, k) for c, k in zip(zip(*out, strict=True), [*[pa.int64()] * 4, pa.string()], strict=True)]
                yield pa.RecordBatch.from_arrays(cols, ["shard", "node", "first", "end", "digest"])

    return work.mapInArrow(run, "shard long, node long, first long, end long, digest string")


def merkle_levels(leaves: DataFrame, fan: int = FAN) -> list[DataFrame]:
    """Tables (shard, node, first, end, digest) from the leaves up to one node a file."""
    levels = [kept(leaves, "merkle")]
    most = levels[0].agg(F.max("node")).first()[0]
    while most:
        child = F.struct("node", "digest", "first", "end")
        up = levels[-1].groupBy("shard", F.floor(F.col("node") / fan).cast("long").alias("up")).agg(F.array_sort(F.collect_list(child)).alias("c"))
        up = up.select("shard", F.col("up").alias("node"), F.get("c.first", F.lit(0)).alias("first"), F.element_at("c.end", -1).alias("end"), F.sha2(F.array_join("c.digest", ""), 256).alias("digest"))
        levels.append(kept(up, "merkle"))
        most //= fan
    return levels


def root(levels: list[DataFrame], fan: int = 4096) -> str:
    """Digest over the files' top nodes, in order of file; in steps of ``fan`` so that no task gathers all files."""
    top = levels[-1].select(F.col("shard").alias("node"), "digest")
    while True:
        up = top.groupBy(F.floor(F.col("node") / fan).alias("up")).agg(F.array_sort(F.collect_list(F.struct("node", "digest"))).alias("c"))
        top = kept(up.select(F.col("up").alias("node"), F.sha2(F.array_join("c.digest", ""), 256).alias("digest")), "merkle")
        rows = top.limit(3).collect()
        if len(rows) < 3:  # files from -1 on leave two groups at most in the end
            return hashlib.sha256("".join(r["digest"] for r in sorted(rows)).encode()).hexdigest()


def audit(one: list[DataFrame], two: list[DataFrame], fan: int = FAN) -> DataFrame:
    """Leaves that differ between replicas: shard, node (ordinal), first, end."""
    if root(one) == root(two):
        return one[0].select("shard", "node", "first", "end").limit(0)
    suspect = None
    for a, b in zip(reversed(one), reversed(two), strict=True):
        if suspect is not None:  # only children of nodes that differ
            a, b = (x.join(suspect, (x["shard"] == suspect["s"]) & (F.floor(x["node"] / fan) == suspect["n"]), "left_semi") for x in (a, b))
        other = b.select(F.col("shard").alias("s2"), F.col("node").alias("n2"), F.col("digest").alias("d2"))
        found = kept(a.join(other, (F.col("shard") == F.col("s2")) & (F.col("node") == F.col("n2")), "left").where(~F.col("digest").eqNullSafe(F.col("d2"))).select("shard", "node", "first", "end"), "suspects")
        suspect = found.select(F.col("shard").alias("s"), F.col("node").alias("n"))
    return found


def fixity(pages: DataFrame, folder: str | None = None, flip_every: int | None = None, pages_per_file: int = PAGES_PER_FILE) -> DataFrame:
    """Write pages as an archive and a replica, audit the two: one row per record and whether its copy is intact."""
    folder = folder or scratch(pages.sparkSession, "warc")
    index = write_archive(pages, f"{folder}/one", pages_per_file)
    copies = copy_archive(index, f"{folder}/two", flip_every)
    one = merkle_levels(digests(index, index.select("shard", "file")))
    two = merkle_levels(digests(index, copies))
    bad = audit(one, two).select("shard", F.col("node").alias("ordinal"), F.lit(False).alias("same"))
    return index.join(bad, ["shard", "ordinal"], "left").select("page_id", "record_length", "sha256", F.coalesce("same", F.lit(True)).alias("intact"))
