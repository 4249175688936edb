"""The on-line estimate: a stored sample, a change log merged into it, stale entries removed.

A store is a folder with numbered Parquet generations of the sample, the sampled logs that are
not merged yet, and numbered JSON headers.  The newest header counts; it names the generation
and the logs.  A header appears by one rename to a name that was not there, so a crash at any
point leaves the state before or after a step, and readers keep what they have; a replayed
batch changes nothing.
"""

from __future__ import annotations

import json
import re
from dataclasses import asdict, dataclass, replace

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from dupest.operators.adaptive import ResiduePath, steps_up
from dupest.operators.content_sample import Filter, content_filter, estimate_of

LOCATION = ["file_id", "block_no"]


def log_changes(batch: DataFrame, flt: Filter) -> DataFrame:
    """The sampled log: data blocks that were written and pass the filter; metadata is never sampled."""
    return content_filter(batch.where("op = 'write' and is_data"), flt)


def latest(log: DataFrame) -> DataFrame:
    """The newest entry of each location by sequence number; older ones never win, whenever they come."""
    return log.groupBy(*LOCATION).agg(F.max_by(F.struct("size", "fp", "seq"), "seq").alias("e")).select(*LOCATION, "e.size", "e.fp", "e.seq")


def merge(sample: DataFrame, log: DataFrame) -> DataFrame:
    """Sample and sampled log as one, the newest entry of each location."""
    return latest(sample.select(*LOCATION, "size", "fp", "seq").unionByName(log.select(*LOCATION, "size", "fp", "seq")))


def drop_stale(sample: DataFrame, live: DataFrame, dead_files: DataFrame | None = None) -> DataFrame:
    """Entries whose location still holds their content; entries of dead files go before any block is looked at."""
    if dead_files is not None:
        sample = sample.join(dead_files.select("file_id").distinct(), "file_id", "left_anti")
    return sample.join(live.select(*LOCATION, "fp"), [*LOCATION, "fp"], "left_semi")


def retire_by_log(sample: DataFrame, log: DataFrame) -> DataFrame:
    """Instead of live reads: an entry goes if any newer write, sampled or not, hit its location, or its file was deleted."""
    wrote = log.where("op = 'write' and is_data").groupBy(*LOCATION).agg(F.max("seq").alias("s"))
    dead = log.where("op = 'delete_file'").groupBy("file_id").agg(F.max("seq").alias("d"))
    out = sample.join(wrote, LOCATION, "left").where("s is null or s <= seq").drop("s")
    return out.join(dead, "file_id", "left").where("d is null or d <= seq").drop("d")


def count_sample(sample: DataFrame, method: str = "hash") -> DataFrame:
    """n_distinct, bytes of a sample; ``sort`` counts changes of the fingerprint in sorted order, within ranges of it."""
    if method == "hash":
        d = sample.groupBy("fp").agg(F.first("size").alias("size"))
    else:
        w = Window.partitionBy(F.pmod("fp", F.lit(1024))).orderBy("fp")
        d = sample.withColumn("prev", F.lag("fp").over(w)).where("prev is null or prev <> fp")
    return d.agg(F.count("*").alias("n_distinct"), F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("bytes"))


def refcount(sample: DataFrame, delta: DataFrame) -> DataFrame:
    """Fingerprint -> live copies after signed changes (fp, size, delta); contents without copies go."""
    return sample.select("fp", "size", F.col("copies").alias("delta")).unionByName(delta.select("fp", "size", "delta")).groupBy("fp").agg(F.first("size").alias("size"), F.sum("delta").alias("copies")).where("copies > 0")


def should_estimate(pending: int, target: int, bytes_now: int, bytes_then: int, share: float = 0.1) -> bool:
    """Enough logged data, or a volume that shrank."""
    return pending >= share * target or bytes_now < bytes_then


#: What a sample holds: a row per location, per content, or per content with its number of live copies.
KINDS = ("location", "set", "refcount")


@dataclass(frozen=True)
class Header:
    m0: int
    x0: int
    seed: int
    level: int
    target: int
    kind: str = "location"
    generation: int = 0
    version: int = 0
    last_batch: int = -1
    logs: tuple[int, ...] = ()
    pending: int = 0
    total_bytes: int = 0
    estimates: int = 0
    fixed: bool = False

    @property
    def filter(self) -> Filter:
        return ResiduePath(self.m0, self.x0, self.seed).at(self.level)


class SampleStore:
    """A sample in a shared folder.

    ``location`` follows overwrites and deletions through stale checks; ``set`` only grows, for
    volumes that are written once; ``refcount`` takes signed changes (a column ``delta`` in the
    log) and needs no stale checks.
    """

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path

    # -- files -------------------------------------------------------------------------------
    def _path(self, name: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")

    @property
    def _fs(self):
        return self._path("x").getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _numbered(self, kind: str) -> dict[int, str]:
        """Number -> name of the headers, generations or logs that are there."""
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        names = [f.getPath().getName() for f in self._fs.listStatus(root)]
        return {int(m[1]): m[0] for m in (re.fullmatch(rf"{kind}-(\d+)(?:\.json)?", n) for n in names) if m}

    @property
    def header(self) -> Header:
        """The newest header."""
        return self._header(max(self._numbered("header")))

    def _header(self, version: int) -> Header:
        stream = self._fs.open(self._path(f"header-{version:012d}.json"))
        try:
            found = json.loads(bytes(stream.readAllBytes()).decode())
        finally:
            stream.close()
        return Header(**{**found, "logs": tuple(found["logs"])})

    def _rename(self, old: str, new: str) -> None:
        if not self._fs.rename(self._path(old), self._path(new)):
            raise RuntimeError(f"{new} is there already: another writer is at work")

    def _publish(self, header: Header) -> None:
        """The step's one visible change; then what neither of the last two headers names is removed."""
        header = replace(header, version=header.version + 1)
        name = f"header-{header.version:012d}.json"
        stream = self._fs.create(self._path(f"{name}.tmp"), True)
        stream.write(bytearray(json.dumps(asdict(header)).encode()))
        stream.close()
        self._rename(f"{name}.tmp", name)
        headers = self._numbered("header")
        last = [self._header(v) for v in sorted(headers)[-2:]]
        named = {"header": {h.version for h in last}, "gen": {h.generation for h in last}, "log": {b for h in last for b in h.logs}}
        for kind, used in named.items():
            for number, name in self._numbered(kind).items():
                if number not in used:
                    self._fs.delete(self._path(name), True)

    # -- contents ----------------------------------------------------------------------------
    def _rows(self, blocks: DataFrame, kind: str) -> DataFrame:
        if kind == "location":
            return blocks.select(*LOCATION, "size", "fp", "seq")
        if kind == "set":
            return blocks.groupBy("fp").agg(F.first("size").alias("size"))
        return blocks.groupBy("fp").agg(F.first("size").alias("size"), F.sum("delta").alias("copies"))

    def _generation(self, n: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/gen-{n}")

    @property
    def sample(self) -> DataFrame:
        """The sample without the logs that wait."""
        return self._generation(self.header.generation)

    def merged(self, h: Header) -> DataFrame:
        """Sample and waiting logs as one, under the filter of now."""
        out = self._generation(h.generation)
        if h.logs:
            log = self.spark.read.parquet(*[f"{self.path}/log-{b}" for b in h.logs])
            if h.kind == "location":
                out = merge(out, log)
            elif h.kind == "set":
                out = out.unionByName(log).groupBy("fp").agg(F.first("size").alias("size"))
            else:
                out = refcount(out, log.withColumnRenamed("copies", "delta"))
        return content_filter(out, h.filter)

    # -- steps -------------------------------------------------------------------------------
    def initial_scan(self, blocks: DataFrame, target: int, path: ResiduePath, level: int = 0, kind: str = "location", fixed: bool = False) -> None:
        """The one full scan; the volume's size is seen on the way.  ``fixed``: the filter stays, however large the sample gets."""
        if kind not in KINDS:
            raise ValueError(f"kind is one of {KINDS}")
        seen = Observation()
        rows = content_filter(blocks.observe(seen, F.sum("size").alias("total")), path.at(level))
        self._rows(rows.withColumn("seq", F.lit(0).cast("long")).withColumn("delta", F.lit(1).cast("long")), kind).write.mode("overwrite").parquet(f"{self.path}/gen-1")
        try:
            total = seen.get["total"] or 0
        except Py4JJavaError:  # an input known to be empty is folded away, and the observation with it
            total = 0
        self._publish(Header(path.m0, path.x0, path.seed, level, target, kind, generation=1, total_bytes=total, fixed=fixed))

    def log_batch(self, batch: DataFrame, batch_id: int) -> None:
        """Put by the sampled changes of one consistency point; a batch that came before is passed over."""
        h = self.header
        if batch_id > h.last_batch:
            place = f"{self.path}/log-{batch_id}"
            changes = content_filter(batch, h.filter) if h.kind == "refcount" else log_changes(batch, h.filter)
            self._rows(changes, h.kind).write.mode("overwrite").parquet(place)
            self._publish(replace(h, last_batch=batch_id, logs=(*h.logs, batch_id), pending=h.pending + self.spark.read.parquet(place).count()))

    def due(self, bytes_now: int) -> bool:
        h = self.header
        return should_estimate(h.pending, h.target, bytes_now, h.total_bytes)

    def estimate_now(self, live: DataFrame | None, total_bytes: int, dead_files: DataFrame | None = None) -> DataFrame:
        """Merge the logs, remove stale entries, count, estimate, and tighten if the sample has outgrown its target (unless the filter is fixed); one row, computed."""
        h = self.header
        entries = self.merged(h)
        if h.kind == "location":
            entries = drop_stale(entries, live, dead_files)
        h = replace(h, generation=h.generation + 1, logs=(), pending=0, total_bytes=total_bytes, estimates=h.estimates + 1)
        entries.write.mode("overwrite").parquet(f"{self.path}/gen-{h.generation}")
        up = 0 if h.fixed else steps_up(count_sample(self._generation(h.generation)).first()["n_distinct"], h.target)
        if up:
            h = replace(h, level=h.level + up, generation=h.generation + 1)
            content_filter(self._generation(h.generation - 1), h.filter).write.mode("overwrite").parquet(f"{self.path}/gen-{h.generation}")
        out = estimate_of(self._generation(h.generation).groupBy("fp").agg(F.first("size").alias("size")), h.filter, total_bytes)
        row = out.collect()
        self._publish(h)
        return self.spark.createDataFrame(row, out.schema)
