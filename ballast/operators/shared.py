"""The folder of intermediate tables, which driver and executors share."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile

from pyspark.sql import SparkSession

_OWN: dict[str, str] = {}
_MADE: list[str] = []


def work_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none and all runs in one process (local tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if not re.fullmatch(r"local(\[[^]]*\])?", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN:
            _OWN[app] = "file://" + tempfile.mkdtemp(prefix="ballast-")
            # a run of tests leaves nothing behind
            atexit.register(shutil.rmtree, _OWN[app].removeprefix("file://"), ignore_errors=True)
        folder = _OWN[app]
    return folder.rstrip("/")


def made(path: str) -> str:
    """Notes a folder that release() may delete."""
    _MADE.append(path)
    return path


def release(spark: SparkSession) -> int:
    """Deletes the intermediate tables that this process has stored, once no frame that reads them is needed. Returns how many."""
    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    gone = 0
    while _MADE:
        path = jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        gone += bool(path.getFileSystem(conf).delete(path, True))
    return gone
