"""Session helpers: shipping the package to workers and the shared scratch folder."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_SHIPPED = set()
#: Bytes of an Arrow batch on its way to a Python worker: both ends hold a few of them a task.
ARROW_BATCH_BYTES = 4 << 20


def _bound_batches(spark: SparkSession) -> None:
    """Lower the session's bound on Arrow batches (a setting that may change at run time)."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    try:
        now = spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(spark.conf.get(name))
        if now <= 0 or now > ARROW_BATCH_BYTES:
            spark.conf.set(name, str(ARROW_BATCH_BYTES))
    except Exception as missing:  # a Spark without that setting
        if "SQL_CONF_NOT_FOUND" not in str(missing):
            raise


def ship_package(spark: SparkSession) -> None:
    """Send this package to the Python workers, once per application, so that Arrow
    functions defined in it can be imported wherever they run."""
    _bound_batches(spark)
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    if not os.path.isdir(root):  # already running from a shipped archive
        return
    target = os.path.join(tempfile.mkdtemp(prefix="lcroute-"), "lcroute-package.zip")
    with zipfile.ZipFile(target, "w") as archive:
        for folder, _, names in os.walk(root):
            for name in names:
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    archive.write(path, os.path.join("lcroute", os.path.relpath(path, root)))
    context.addPyFile(target)
    _SHIPPED.add(context.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share, as a URI: spark.checkpoint.dir of the
    session; a folder of our own only where none is set and all run on one machine."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        context = spark.sparkContext
        current = context._jsc.sc().getCheckpointDir()
        if current.isDefined():
            return current.get()
        if not re.match(r"local(\[|$)", context.master):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = "file://" + tempfile.mkdtemp(prefix="lcroute-shared-")
        context.setCheckpointDir(where)
    return where


def scratch_path(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/lcroute-{tag}-{uuid.uuid4().hex}"


#: Neighbouring partitions share a task and a file while it reads fewer bytes than this ...
TASK_BYTES = 32 << 20
#: ... and all cores have so many tasks.
TASKS_PER_CORE = 4


def _tasks(df: DataFrame) -> int:
    """Tasks for writing rows: as many as the bytes of the tables below them ask for, and
    enough to keep all cores busy where those are few."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    read = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    return max(TASKS_PER_CORE * df.sparkSession.sparkContext.defaultParallelism, min(-(-read // TASK_BYTES), 1 << 30))


def materialize(df: DataFrame, tag: str = "stage") -> DataFrame:
    """Cut the lineage: write the rows as a table in the shared folder and read it back. Where
    a plan has more partitions than its input's bytes and the cores call for, neighbours
    share a task and a file, so that a small table isn't a crowd of tiny files; a large one
    keeps all its partitions.

    Unlike a local checkpoint the files survive lost executors; unlike a cached plan the
    re-read table carries no partitioning, so later joins can be split when skewed.
    """
    spark = df.sparkSession
    path = scratch_path(spark, tag)
    df.coalesce(_tasks(df)).write.parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch = path
    return back


def discard(*frames: DataFrame) -> None:
    """Delete the tables behind materialized frames that nothing reads any more."""
    for df in frames:
        path = getattr(df, "_scratch", None)
        if path:
            jvm = df.sparkSession.sparkContext._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsparkSession.sessionState().newHadoopConf()).delete(target, True)
