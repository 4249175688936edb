"""The experiments' volumes, made from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.functions.blocks import fixed_blocks, line_blocks, row_blocks
from dupest.functions.fingerprints import cents, fingerprint
from dupest.sources.tables import load_table

#: Block size of most runs on the small tables, in characters.
SMALL = 64
#: Block size of the change-log runs.
LOG_BLOCK = 256


def documents(spark: SparkSession, sf_dir: str, size: int = SMALL, **options) -> DataFrame:
    return fixed_blocks(load_table(spark, sf_dir, "documents"), "doc_id", "text", size, **options)


def lines(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    return line_blocks(load_table(spark, sf_dir, "documents"), "doc_id", "text", **options)


def rows(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """Rows of a table as blocks, by the columns that content is made of."""
    df = load_table(spark, sf_dir, table)
    columns = {
        "lineitem": [F.col("l_orderkey"), F.col("l_linenumber")],
        "orders": [F.col("o_custkey"), F.col("o_orderstatus"), F.col("o_orderpriority")],
        "events": [F.col("user_id"), F.col("event_type"), F.col("props")],
        "part": [F.col("p_name"), F.col("p_brand"), cents(F.col("p_retailprice"))],
    }[table]
    return row_blocks(df, columns)


def collab(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations and documents as one volume."""
    # ids below zero, so that no conversation shares one with a document
    c = load_table(spark, sf_dir, "conversations").select((-1 - F.col("conv_id") * (1 << 20) - F.col("turn")).alias("doc_id"), "text")
    return fixed_blocks(load_table(spark, sf_dir, "documents").select("doc_id", "text").unionByName(c), "doc_id", "text", LOG_BLOCK)


def builds(spark: SparkSession, sf_dir: str, versions: int = 8) -> DataFrame:
    """Daily builds: version v holds all documents, those with id % versions = v altered."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text", F.explode(F.sequence(F.lit(0), F.lit(versions - 1))).alias("v"))
    text = F.when(F.col("doc_id") % versions == F.col("v"), F.concat(F.lit("build "), F.col("v").cast("string"), F.lit(" "), F.col("text"))).otherwise(F.col("text"))
    return docs.select((F.col("doc_id") * versions + F.col("v")).alias("file_id"), F.lit(0).cast("long").alias("block_no"), F.octet_length(text).cast("long").alias("size"), fingerprint(text).alias("fp"))


def five_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five files written side by side: half of each is shared by all, nothing repeats inside one."""
    keys = load_table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("block_no"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(4).cast("long"))).alias("file_id"))
    content = F.when(F.col("block_no") % 2 == 0, F.concat(F.lit("s"), F.col("block_no").cast("string"))).otherwise(F.concat(F.lit("f"), F.col("file_id").cast("string"), F.lit("-"), F.col("block_no").cast("string")))
    return keys.select("file_id", "block_no", F.lit(4096).cast("long").alias("size"), fingerprint(content).alias("fp"))


#: Sequence numbers of a phase begin at its number times this.
PHASE = 1 << 40


def _changes(spark: SparkSession, sf_dir: str):
    """Documents beside the text they get, and which of them each phase changes."""
    docs = load_table(spark, sf_dir, "documents").select("doc_id", "text").where("text is not null")
    following = docs.select((F.col("doc_id") - 1).alias("doc_id"), F.col("text").alias("next"))
    d = F.col("doc_id")
    half = F.substring("text", F.lit(1), F.floor(F.length("text") / 2).cast("int"))
    now = docs.join(following, "doc_id", "left").withColumn("half", half)
    return docs, now, (d % 10 == 3) & F.col("next").isNotNull(), d % 10 == 7, d % 17 == 0, d % 5 == 0


def log_parts(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """A volume, the log of its changes, and the volume after them.

    In four phases, documents with id % 10 = 3 get the next document's text, those with
    id % 10 = 7 lose their second half, those with id % 17 = 0 are deleted, and new files (with
    ids below zero) copy those with id % 5 = 0.  Sequence numbers follow that order, so a
    deletion wins over earlier writes.  The first phase also writes each changed file's
    metadata block, which is logged as such.
    """
    docs, now, over, cut, dead, copy = _changes(spark, sf_dir)
    d = F.col("doc_id")

    def phase(n: int, rows: DataFrame, doc: Column) -> DataFrame:
        return rows.withColumn("seq", F.lit(n * PHASE) + doc).withColumn("op", F.lit("write")).withColumn("is_data", F.lit(True))

    before = fixed_blocks(docs, "doc_id", "text", LOG_BLOCK)
    written = phase(1, fixed_blocks(now.where(over), "doc_id", "next", LOG_BLOCK), F.col("file_id"))
    inodes = now.where(over).select(d.alias("file_id"), F.lit(0).cast("long").alias("block_no"), F.lit(128).cast("long").alias("size"), fingerprint(F.concat(F.lit("inode "), d.cast("string"))).alias("fp"))
    inodes = phase(1, inodes, F.col("file_id")).withColumn("is_data", F.lit(False))
    halves = fixed_blocks(now.where(cut), "doc_id", "half", LOG_BLOCK)
    last = halves.groupBy("file_id").agg(F.max_by(F.struct("block_no", "size", "fp"), "block_no").alias("e")).select("file_id", "e.block_no", "e.size", "e.fp")
    copies = fixed_blocks(docs.where(copy).withColumn("doc_id", -1 - d), "doc_id", "text", LOG_BLOCK)
    none = F.lit(None).cast("long")
    deleted = docs.where(dead).select(d.alias("file_id"), none.alias("block_no"), none.alias("size"), none.alias("fp"), (F.lit(3 * PHASE) + d).alias("seq"), F.lit("delete_file").alias("op"), F.lit(True).alias("is_data"))
    log = written.unionByName(inodes).unionByName(phase(2, last, F.col("file_id"))).unionByName(phase(4, copies, -1 - F.col("file_id"))).unionByName(deleted)
    text = F.when(over, F.col("next")).when(cut, F.col("half")).otherwise(F.col("text"))
    left = now.where(~dead).select("doc_id", text.alias("text")).unionByName(docs.where(copy).select((-1 - d).alias("doc_id"), "text"))
    return before, log, fixed_blocks(left, "doc_id", "text", LOG_BLOCK)


def volume_bytes(spark: SparkSession, sf_dir: str) -> list[int]:
    """The volume's bytes before the changes and after each of the four phases."""
    _, now, over, cut, dead, copy = _changes(spark, sf_dir)
    old, new = F.octet_length("text"), F.when(over, F.octet_length("next")).otherwise(F.octet_length("text"))
    short = F.when(cut & ~over, F.octet_length("half")).otherwise(new)
    left = F.when(~dead, short).otherwise(0)
    row = now.agg(*[F.coalesce(F.sum(x), F.lit(0)).alias(f"p{i}") for i, x in enumerate((old, new, short, left, left + F.when(copy, old).otherwise(0)))]).first()
    return list(row)
