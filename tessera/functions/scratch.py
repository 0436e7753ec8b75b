"""A folder for files that a query writes and reads again; all of them go when the driver exits."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import SparkSession


def folder(spark: SparkSession) -> str:
    """A new path under the cluster's shared checkpoint folder; in local mode without one, a temporary folder."""
    sc = spark.sparkContext
    base = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        base = tempfile.mkdtemp(prefix="tessera-")
        remove_at_exit(spark, base)
    if sc.getCheckpointDir() is None:
        sc.setCheckpointDir(base)
        base = sc.getCheckpointDir()
        remove_at_exit(spark, base)
    path = f"{base}/{uuid.uuid4().hex}"
    remove_at_exit(spark, path)
    return path


def remove(spark: SparkSession, path: str) -> None:
    sc = spark.sparkContext
    where = sc._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(sc._jsc.hadoopConfiguration()).delete(where, True)


def remove_at_exit(spark: SparkSession, path: str) -> None:
    """Other sessions' files stay: only paths that were made here are named."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def go() -> None:
        try:
            files.delete(where, True)
        except Exception:  # the JVM may be gone before the driver is
            pass

    atexit.register(go)
