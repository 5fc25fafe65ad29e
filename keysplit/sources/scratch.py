"""Places for intermediate tables and stream state: the folder the cluster shares, or a local one in local mode."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import SparkSession

_made: list[tuple[SparkSession, str]] = []


def scratch_path(spark: SparkSession, tag: str) -> str:
    """A new folder's name; it is removed when the driver ends."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="keysplit-")
        spark.sparkContext.setCheckpointDir(found)
    path = f"{found.rstrip('/')}/keysplit-{tag}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def make(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(folder)


def delete(spark: SparkSession, path: str) -> None:
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(folder, True)


def _delete_all() -> None:
    for spark, path in _made:
        try:
            delete(spark, path)
        except Exception:  # the session may be gone at exit; its folder is then the cluster's to clear
            return


atexit.register(_delete_all)
