"""Tables written to shared storage between the rounds of iterative plans.

Staging cuts a plan's lineage: a lost executor recomputes one round, not all of them,
and the optimizer never sees the earlier rounds again.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's spark.checkpoint.dir.

    Only a single-process session (tests) may lack the setting; it then gets one
    temporary folder, deleted at exit.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder.rstrip("/")
    sc = spark.sparkContext
    if not sc.master.startswith("local[") and sc.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if sc.applicationId not in _LOCAL:
        folder = tempfile.mkdtemp(prefix="minorlens-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        _LOCAL[sc.applicationId] = folder
    return _LOCAL[sc.applicationId]


#: Spark's setting by which an execution's shuffle files go when it ends, and not when the driver collects its garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def without_leftovers(spark: SparkSession) -> Iterator[None]:
    """What is executed inside leaves no shuffle files; for plans that are executed once."""
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(CLEANUP)
        else:
            spark.conf.set(CLEANUP, before)


#: Rows of a task that writes a table of known size; tasks that write at least.
TASK_ROWS, LEAST_TASKS = 250_000, 8


def stage(df: DataFrame, label: str, rows: int | None = None) -> DataFrame:
    """Write to shared storage and read back.

    rows: how many there are about, where that is known. Small tables are then written by
    few tasks, whatever the number of shuffle partitions, and read from few files. What was
    shuffled for the table is deleted as soon as it is written.
    """
    spark = df.sparkSession
    if rows is not None:
        df = df.coalesce(max(LEAST_TASKS, rows // TASK_ROWS))
    path = f"{shared_dir(spark)}/minorlens-{label}-{uuid.uuid4().hex}"
    with without_leftovers(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def unstage(df: DataFrame) -> None:
    """Delete what stage() wrote; for tables that no later plan reads."""
    path = getattr(df, "_staged_at", None)
    if path:
        jvm, sc = df.sparkSession._jvm, df.sparkSession.sparkContext
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(sc._jsc.hadoopConfiguration()).delete(p, True)
