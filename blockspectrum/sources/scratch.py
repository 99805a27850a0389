"""A folder that the driver and all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import SparkSession


def shared_dir(spark: SparkSession) -> str:
    """What spark.checkpoint.dir names; a folder of our own only where it is unset, as in tests."""
    at = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not at:
        own = tempfile.mkdtemp(prefix="blockspectrum-")
        atexit.register(shutil.rmtree, own, True)
        spark.sparkContext.setCheckpointDir(at := f"file://{own}")
    return at.rstrip("/")


def own_folder(spark: SparkSession, kind: str = "blocks") -> str:
    """A fresh folder that all executors share; it goes when the session ends."""
    at = f"{shared_dir(spark)}/{kind}/{uuid.uuid4().hex}"
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    return at
