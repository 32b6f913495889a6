"""Places that outlive an executor, and shipping of this package to executors."""

from __future__ import annotations

import atexit
import contextlib
import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_stashed: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder every executor sees.

    A session that names ``spark.checkpoint.dir`` decides; only a session of one machine
    without it (tests, a laptop) gets a folder of its own under the temporary directory.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        current = spark.sparkContext._jsc.sc().getCheckpointDir()
        named = current.get() if current.isDefined() else None
    if not named:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        named = "file://" + tempfile.mkdtemp(prefix="bicount-checkpoint-")
        spark.sparkContext.setCheckpointDir(named)
    return named.rstrip("/")


def stash(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and return the reread table.

    Unlike ``checkpoint()`` the last stage is computed a single time and the copy
    stays columnar, so later readers prune columns. Lost executors re-run only what
    comes after it. Files go when the driver process ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stash-{uuid.uuid4().hex}/{label}"
    df.write.parquet(path)
    _stashed.append((spark, path.rpartition("/")[0]))
    return spark.read.schema(df.schema).parquet(path)


def remember(spark: SparkSession, path: str) -> None:
    """Remove this folder, too, when the driver process ends."""
    _stashed.append((spark, path))


@contextlib.contextmanager
def arrow_rows(spark: SparkSession, rows: int) -> Iterator[None]:
    """Arrow batches of at most ``rows`` rows for the jobs run inside; wide rows need it."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


def forget() -> None:
    """Remove the stashed tables of this process; never raises."""
    while _stashed:
        spark, path = _stashed.pop()
        try:
            where = spark._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # noqa: BLE001  the session may be gone already
            return


atexit.register(forget)


def ship(spark: SparkSession) -> None:
    """Give executors this package, once per application.

    Only this subpackage and its parent's ``__init__`` are needed by Python workers.
    """
    sc = spark.sparkContext
    if getattr(sc, "_bicount_llm_shipped", False):
        return
    here = Path(__file__).resolve().parent
    bundle = os.path.join(tempfile.mkdtemp(prefix="bicount-ship-"), "bicount_llm_src.zip")
    with zipfile.ZipFile(bundle, "w") as z:
        z.write(here.parent / "__init__.py", "bicount/__init__.py")
        for f in sorted(here.glob("*.py")):
            z.write(f, f"bicount/llm/{f.name}")
    sc.addPyFile(bundle)
    sc._bicount_llm_shipped = True
