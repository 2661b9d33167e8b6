"""Reliable cuts of lineage for plans that are built in rounds."""

from __future__ import annotations

import tempfile
import threading
import uuid
from concurrent.futures import ThreadPoolExecutor
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_DROP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_lock, _held = threading.Lock(), {"n": 0, "before": None}


@contextmanager
def shuffles_dropped(spark: SparkSession):
    """Within it, an action that writes its rows lets go of the shuffle files it made as soon as it ends.

    Threads may be in it at the same time; the setting is put back when the last one leaves.
    """
    with _lock:
        if not _held["n"]:
            _held["before"] = spark.conf.get(_DROP, None)
            spark.conf.set(_DROP, "true")
        _held["n"] += 1
    try:
        yield
    finally:
        with _lock:
            _held["n"] -= 1
            if not _held["n"]:
                spark.conf.unset(_DROP) if _held["before"] is None else spark.conf.set(_DROP, _held["before"])


def side_by_side(makes: list) -> list:
    """Runs independent jobs from threads of the driver, so that small ones share the cluster."""
    if len(makes) < 2:
        return [make() for make in makes]
    with ThreadPoolExecutor(len(makes)) as pool:
        return [f.result() for f in [pool.submit(make) for make in makes]]


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder, which all executors share. One is made only on a single machine, as in tests."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and (not sc.master.startswith("local") or sc.master.startswith("local-cluster")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints"))
    return sc._jsc.sc().getCheckpointDir().get()


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new folder beside the checkpoints."""
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder of whatever file system it is in."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(hadoop, True)


def checkpointed(df: DataFrame) -> DataFrame:
    """The rows, written to the shared checkpoint folder, from where any executor can read them again."""
    spark = df.sparkSession
    shared_folder(spark)
    with shuffles_dropped(spark):
        return df.checkpoint()
