"""What the estimator costs beside sequential writes and reads, by Spark's own measures.

Five files are written side by side in steps; an operation is 64 KB, 16 blocks of 4 KB.  In the
base runs blocks are written and nothing else happens.  With the estimator, the same write also
puts blocks that pass the filter into a folder of their own (so that sampling is part of the
one pass).  Beside the client's writes, in the background, each step is logged into a store and
the trigger policy decides whether to estimate, as it would every four minutes.  Reads scan the
volume that either left.
"""

from __future__ import annotations

import time
import uuid

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupest.operators.adaptive import ResiduePath
from dupest.operators.content_sample import Filter
from dupest.operators.maintenance import SampleStore
from dupest.operators.running import even_steps
from dupest.plans.workloads import five_files
from dupest.sources.storage import scratch

BLOCKS_PER_OPERATION = 16
#: Target sample sizes (0: no estimator), runs of each, and steps of a run.
TARGETS, RUNS, STEPS = (0, 1000, 5000, 15000), 2, 3
PATH = ResiduePath(4, 1, 11)
MEASURES = ("seconds", "cpu_seconds", "read_bytes", "written_bytes", "shuffle_bytes")
RESULT = "kind string, target long, run int, step int, seconds double, cpu_seconds double, read_bytes long, written_bytes long, shuffle_bytes long, blocks long, logged long, estimates int, back_seconds double, back_cpu_seconds double, back_read_bytes long, back_written_bytes long, back_shuffle_bytes long"


class Metered:
    """Adds up the stage metrics of all jobs that ran inside."""

    def __init__(self, spark: SparkSession) -> None:
        self.sc, self.group = spark.sparkContext, uuid.uuid4().hex

    def __enter__(self) -> Metered:
        self.sc.setJobGroup(self.group, "metered")
        self.began = time.time()
        return self

    @property
    def values(self) -> tuple:
        return self.seconds, self.cpu, self.read, self.written, self.shuffled

    def __exit__(self, *_) -> None:
        self.seconds = time.time() - self.began
        self.sc.setLocalProperty("spark.jobGroup.id", None)
        jvm = self.sc._jsc.sc()
        jvm.listenerBus().waitUntilEmpty(10_000)
        tracker, store = self.sc.statusTracker(), jvm.statusStore()
        self.cpu, self.read, self.written, self.shuffled = 0.0, 0, 0, 0
        for job in tracker.getJobIdsForGroup(self.group):
            for stage in tracker.getJobInfo(job).stageIds:
                try:
                    m = store.lastStageAttempt(stage)
                except Py4JJavaError:  # a stage that was skipped
                    continue
                self.cpu += m.executorCpuTime() / 1e9
                self.read += m.inputBytes()
                self.written += m.outputBytes()
                self.shuffled += m.shuffleWriteBytes()


def volume(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five files' blocks with a payload that does not compress, and the step that writes them."""
    b = five_files(spark, sf_dir)
    return b.withColumn("payload", F.sha2(F.col("fp").cast("string"), 256)).withColumn("step", even_steps(b, "block_no", STEPS).cast("int"))


def write_run(spark: SparkSession, blocks: DataFrame, target: int, run: int) -> tuple[list[tuple], str]:
    """One run of all steps; its rows and the folder of the volume."""
    folder, rows, live = scratch(spark, "volume"), [], []
    store, path = SampleStore(spark, scratch(spark, "store")), PATH
    if target:
        store.initial_scan(blocks.limit(0), target, path)
    for step in range(STEPS):
        own, place = blocks.where(F.col("step") == step).drop("step"), f"{folder}/step={step}"
        logged = estimates = 0
        flt: Filter | None = store.header.filter if target else None
        with Metered(spark) as m:
            if flt is None:
                own.write.parquet(place)
            else:
                own.withColumn("sampled", (F.pmod("fp", F.lit(flt.divisor)) == flt.remainder).cast("int")).write.partitionBy("sampled").parquet(place)
        with Metered(spark) as back:
            if target:
                live.append(place)
                log = spark.read.parquet(place).where("sampled = 1").select("file_id", "block_no", "size", "fp", F.lit(step).cast("long").alias("seq"), F.lit("write").alias("op"), F.lit(True).alias("is_data"))
                before = store.header.pending
                store.log_batch(log, step)
                logged = store.header.pending - before
                if store.due(1 + step):
                    now = spark.read.option("basePath", folder).parquet(*live)
                    # only blocks of the sample are looked at: the folders that hold no other are pruned
                    store.estimate_now(now.where("sampled = 1").select("file_id", "block_no", "size", "fp"), 1 + step)
                    estimates = 1
        n = own.count()
        rows.append(("write", target, run, step, *m.values, n, logged, estimates, *back.values))
    return rows, folder


def study(spark: SparkSession, sf_dir: str, targets: tuple[int, ...] = TARGETS, runs: int = RUNS) -> DataFrame:
    """One row per kind of test, target, run and step."""
    blocks, rows = volume(spark, sf_dir), []
    write_run(spark, blocks, 0, -1)  # what a first run costs is no part of the study
    for run in range(runs):
        for target in targets:
            own, folder = write_run(spark, blocks, target, run)
            rows += own
            for step in range(STEPS):
                with Metered(spark) as m:
                    spark.read.option("basePath", folder).parquet(f"{folder}/step={step}").select("payload").write.format("noop").mode("overwrite").save()
                rows.append(("read", target, run, step, *m.values, own[step][9], 0, 0, 0.0, 0.0, 0, 0, 0))
    return spark.createDataFrame(rows, RESULT)


_DONE: dict[tuple[str, str], str] = {}


def measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The study, done once a session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _DONE:
        path = scratch(spark, "overhead")
        study(spark, sf_dir).write.parquet(path)
        _DONE[key] = path
    return spark.read.schema(RESULT).parquet(_DONE[key])


def rates(runs: DataFrame) -> DataFrame:
    """Per row: 64 KB operations a second of the client, and every measure, with and without the background's part, as a share of the mean base run of its kind."""
    rows = runs.withColumn("iops", F.col("blocks") / BLOCKS_PER_OPERATION / F.col("seconds"))
    rows = rows.withColumns({f"all_{c}": F.col(c) + F.col(f"back_{c}") for c in MEASURES})
    every = ("iops", *MEASURES, *(f"all_{c}" for c in MEASURES))
    base = rows.where("target = 0").groupBy("kind").agg(*[F.avg(c).alias(f"base_{c}") for c in every])
    return rows.join(base, "kind").select(*rows.columns, *[F.try_divide(F.col(c).cast("double"), F.col(f"base_{c}")).alias(f"of_base_{c}") for c in every])


def summary(runs: DataFrame) -> DataFrame:
    """Per kind and target: the mean of every measure over runs and steps, as a share of the base case."""
    r = rates(runs)
    return r.groupBy("kind", "target").agg(F.count("*").alias("n"), *[F.avg(c).alias(c) for c in r.columns if c.startswith("of_base_")], F.sum("estimates").alias("estimates"))


def latency_histogram(runs: DataFrame) -> DataFrame:
    """Per kind and target: steps by the power of two of their milliseconds."""
    return runs.groupBy("kind", "target", F.floor(F.log2(F.greatest(F.col("seconds") * 1000, F.lit(1.0)))).cast("int").alias("bucket")).agg(F.count("*").alias("n"))
