"""Scratch folders that every executor sees."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_stashed: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder named in ``spark.checkpoint.dir``; only a session of one machine gets one of its own without it."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = current.get() if current.isDefined() else None
    if not named:
        if not spark.sparkContext.master.partition("[")[0] == "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="bicount-checkpoint-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A new folder's name under the shared one."""
    return f"{shared_dir(spark)}/bicount-{label}-{uuid.uuid4().hex}"


def stash_at(df: DataFrame, label: str) -> tuple[DataFrame, str]:
    """Write once as Parquet in the shared folder; the reread table, which goes when the driver ends, and its folder."""
    spark, path = df.sparkSession, scratch(df.sparkSession, label)
    df.write.parquet(path)
    _stashed.append((spark, path))
    return spark.read.schema(df.schema).parquet(path), path


def stash(df: DataFrame, label: str) -> DataFrame:
    """The table of ``stash_at`` alone."""
    return stash_at(df, label)[0]


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def drop(spark: SparkSession, path: str) -> None:
    """Delete one stashed folder that nothing reads any more."""
    _stashed.remove((spark, path))
    _delete(spark, path)


def forget() -> None:
    while _stashed:
        try:
            _delete(*_stashed.pop())
        except Exception:  # noqa: BLE001  the session may be gone already
            return


atexit.register(forget)
