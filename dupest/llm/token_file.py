"""Token ids as flat unsigned integer files with 64-bit document offsets.

Format of one data set (a folder):

* ``ids-*.bin``: the ids of consecutive documents, little-endian unsigned integers,
  16 bits wide where the vocabulary fits and 32 otherwise, nothing between them;
* ``offsets-*.bin``: signed 64-bit little-endian positions (in ids, from the start of
  that shard) of each document and of the end: one more than documents;
* ``docs-*.bin``: the document ids, signed 64-bit little-endian;
* the manifest (a table): shard number, documents, documents without an id (the shard's
  last ones), ids, first id's place in the whole set (``base``, by prefix sums over the
  shards), and the files' names.

Shards are ranges of ascending document id (those without one last), so the whole set is in
that order.  A task
writes under names of its own attempt and only the manifest row of the attempt that
succeeded points at them: a lost executor's half-written files are never read.
Files go through pyarrow's file systems (``file://``, ``hdfs://``, ``s3://``...); local
ones are memory-mapped when read.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.llm.bpe import WordTable, chunks
from dupest.llm.shared import tidy
from dupest.sources.storage import kept, scratch

#: Text characters a shard aims at.
SHARD_CHARS = 16_000_000
#: Words and ids that a worker's table keeps, across its tasks since the library is slow, and bytes of text handled at once.
KEPT_WORDS, KEPT_IDS, TEXT_BYTES = 600_000, 4_000_000, 4_000_000
#: Words given to the library at once.
WORDS_AT_ONCE = 256
MANIFEST = "shard int, n_docs long, n_nameless long, n_ids long, width int, ids_file string, offsets_file string, docs_file string"


@lru_cache(2)
def library_table(path: str) -> WordTable:
    """Words are encoded by the tokenizers library, each distinct one once while a worker's table keeps it."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(path)
    tok.no_truncation()
    tok.no_padding()

    # a special token cuts a text wherever it stands, so many words go into one text with one between each two
    marks = [(i, t.content) for i, t in tok.get_added_tokens_decoder().items() if t.special and not (t.normalized or t.lstrip or t.rstrip or t.single_word)]
    mark_id, mark = marks[0] if marks else (0, "")

    def encode(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        flat, sizes = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
        for a in range(0, len(words), WORDS_AT_ONCE):
            some = words[a : a + WORDS_AT_ONCE]
            if mark and not any(mark[0] in w for w in some):
                ids = np.array(tok.encode_batch_fast([mark.join(some)], add_special_tokens=False)[0].ids, np.uint32)
                cuts = np.flatnonzero(ids == mark_id)
                sizes.append(np.diff(np.r_[-1, cuts, len(ids)]) - 1)
                flat.append(np.delete(ids, cuts))
            else:
                each = [np.array(e.ids, np.uint32) for e in tok.encode_batch_fast(some, add_special_tokens=False)]
                sizes.append(np.array([len(x) for x in each], np.int64))
                flat += each
        return np.concatenate(flat), np.r_[0, np.cumsum(np.concatenate(sizes))].astype(np.int64)

    table = WordTable(encode, KEPT_WORDS, KEPT_IDS)
    table.width = 2 if tok.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
    return table


def _open(path: str) -> tuple[fs.FileSystem, str]:
    if path.startswith("file:"):
        return fs.LocalFileSystem(), "/" + path[5:].lstrip("/")
    return fs.FileSystem.from_uri(path)


def write_token_files(docs: DataFrame, tokenizer: str, folder: str, end_id: int = 1, shards: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode whole texts, append ``end_id`` to each, write the files; returns the manifest with bases.

    Null text counts as empty (its document holds the end id alone); documents with a null
    id come last; repeated ids stay, as many times as they occur; an empty table gives an
    empty manifest; other columns are not read.
    """
    spark = docs.sparkSession
    rows = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text"))
    if shards is None:
        chars = rows.agg(F.sum(F.length("text"))).first()[0] or 0
        shards = max(spark.sparkContext.defaultParallelism, int(chars // SHARD_CHARS) + 1)

    order = F.col("doc_id").asc_nulls_last()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        table, at = None, TaskContext.get()
        sizes, ids_of_docs, nameless, name = [], [], 0, f"{at.partitionId():06d}-{at.taskAttemptId()}-{uuid.uuid4().hex[:8]}"
        out = None
        for batch in batches:
            nameless += batch.column(0).null_count
            for first, texts in chunks(batch.column(1), TEXT_BYTES):
                if out is None:
                    table = library_table(tokenizer)
                    store, root = _open(folder)
                    store.create_dir(root, recursive=True)
                    out = store.open_output_stream(f"{root}/ids-{name}.bin")
                ids, ends = table.ids_of(texts)
                counts = np.diff(ends)
                flat = np.insert(ids, ends[1:], end_id)
                out.write(flat.astype("<u2" if table.width == 2 else "<u4").tobytes())
                sizes.append(counts + 1)
                ids_of_docs.append(batch.column(0).slice(first, len(texts)).fill_null(0).to_numpy(zero_copy_only=False))
        if out is None:
            return
        out.close()
        offsets = np.r_[0, np.cumsum(np.concatenate(sizes))].astype("<i8")
        for kind, data in (("offsets", offsets), ("docs", np.concatenate(ids_of_docs).astype("<i8"))):
            with store.open_output_stream(f"{root}/{kind}-{name}.bin") as f:
                f.write(data.tobytes())
        cols = [[at.partitionId()], [len(offsets) - 1], [nameless], [int(offsets[-1])], [table.width], *([f"{folder}/{k}-{name}.bin"] for k in ("ids", "offsets", "docs"))]
        kinds = [pa.int32(), *[pa.int64()] * 3, pa.int32(), *[pa.string()] * 3]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [f.split()[0] for f in MANIFEST.split(", ")])

    written = kept(rows.repartitionByRange(shards, order).sortWithinPartitions(order).mapInArrow(lambda batches: tidy(run(batches)), MANIFEST), "manifest")
    # one row a shard: as many as tasks, which the driver keeps track of anyway
    base, found = 0, []
    for row in sorted(written.collect(), key=lambda r: r["shard"]):
        found.append((*row, base))
        base += row["n_ids"]
    return spark.createDataFrame(found, f"{MANIFEST}, base long")


def read_token_files(spark: SparkSession, manifest: DataFrame) -> DataFrame:
    """One row per document from the files: doc_id, start, n_tokens, ids_crc32 (of 32-bit ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def whole(path: str, kind: str) -> np.ndarray:
            store, inner = _open(path)
            if isinstance(store, fs.LocalFileSystem):
                return np.memmap(inner, kind, "r")
            with store.open_input_file(inner) as f:
                return np.frombuffer(f.read(), kind)

        for batch in batches:
            for row in batch.to_pylist():
                ids = whole(row["ids_file"], f"<u{row['width']}")
                offsets, names = whole(row["offsets_file"], "<i8"), whole(row["docs_file"], "<i8")
                for a in range(0, len(names), 10_000):
                    cut = offsets[a : a + 10_001]
                    crc = [zlib.crc32(ids[x:y].astype("<u4").tobytes()) for x, y in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
                    some = np.array(names[a : a + 10_000])
                    known = pa.array(some, mask=np.arange(a, a + len(some)) >= row["n_docs"] - row["n_nameless"])
                    yield pa.RecordBatch.from_arrays([known, pa.array(np.array(cut[:-1]) + row["base"]), pa.array(np.diff(cut)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    n = max(1, manifest.count())
    return manifest.repartition(n).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_files(docs: DataFrame, tokenizer: str, folder: str | None = None, **options) -> DataFrame:
    """Write the files, then read them back."""
    folder = folder or scratch(docs.sparkSession, "tokens")
    return read_token_files(docs.sparkSession, write_token_files(docs, tokenizer, folder, **options))
