"""Tables written to the folder that spark.checkpoint.dir names, to cut lineage where executors may be lost."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: list[str] = []
_MADE: list[str] = []


def folder(spark: SparkSession) -> str:
    """The checkpoint folder of the session; only on one machine may it be unset, and is a temporary one then."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        if not _OWN:
            _OWN.append(tempfile.mkdtemp(prefix="pairsieve-"))
            atexit.register(shutil.rmtree, _OWN[0], ignore_errors=True)
        base = "file://" + _OWN[0]
    return base.rstrip("/") + "/pairsieve"


def written(df: DataFrame, tag: str) -> DataFrame:
    """df, computed once and read back; sweep() removes the table once nothing reads it any more."""
    return df.sparkSession.read.schema(df.schema).parquet(stored(df, tag))


def stored(df: DataFrame, tag: str) -> str:
    """The path of a table with df, for tasks that read it themselves; sweep() removes it."""
    path = f"{folder(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    made(path)
    return path


def made(path: str) -> None:
    """Notes a path under folder() for sweep(), which runs at the process's end at the latest."""
    if not _MADE:
        atexit.register(_at_exit)
    _MADE.append(path)


def sweep(spark: SparkSession) -> int:
    """Deletes everything noted by made() so far in this process; returns how many paths."""
    n = len(_MADE)
    while _MADE:
        path = spark._jvm.org.apache.hadoop.fs.Path(_MADE.pop())
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return n


def _at_exit() -> None:
    spark = SparkSession.getActiveSession()
    if spark is not None and spark.sparkContext._jsc is not None:
        try:
            sweep(spark)
        except Exception:  # the JVM may be gone before us; a temporary folder goes anyway
            pass
