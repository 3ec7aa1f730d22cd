"""Tables in the folder that driver and executors share, for what later jobs read again."""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Spark's setting that removes an execution's shuffle files when it ends.
CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``.

    Where it is unset a temporary folder takes its place, but only if driver and
    executors are one process, as in tests.
    """
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        at = getattr(shared_dir, "own", None) or tempfile.mkdtemp(prefix="noisyseq-")
        shared_dir.own = at
    return at.rstrip("/")


def delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def own_dir(spark: SparkSession) -> str:
    """This application's part of the shared folder; it is deleted when the driver exits."""
    at = f"{shared_dir(spark)}/noisyseq-{spark.sparkContext.applicationId}"
    known = own_dir.__dict__.setdefault("known", set())
    if at not in known:
        known.add(at)

        def leave() -> None:
            with contextlib.suppress(Exception):  # the JVM may be gone
                delete(spark, at)

        atexit.register(leave)
    return at


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back: short lineage that outlives executors.

    The table replaces the shuffle files that made it, so Spark is told to remove them
    when the write ends.
    """
    spark = df.sparkSession
    path = f"{own_dir(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEAN_UP, "false")
    spark.conf.set(CLEAN_UP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEAN_UP, before)
    out = spark.read.schema(df.schema).parquet(path)
    out._noisyseq_path = path
    return out


def is_stored(df: DataFrame) -> bool:
    return hasattr(df, "_noisyseq_path")


def dropped(*tables: DataFrame) -> None:
    """Delete tables that ``stored`` wrote and nothing reads any more."""
    for df in tables:
        path = getattr(df, "_noisyseq_path", None)
        if path:
            delete(df.sparkSession, path)
