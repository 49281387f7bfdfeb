"""Lineage cuts: tables written below the folder that ``spark.checkpoint.dir`` names.

Every executor of a cluster must reach that folder, so a lost executor costs a re-read and
never a recomputed loop.  A machine-local folder is used only where the setting is absent
and the master is local.
"""

from __future__ import annotations

import atexit
import contextlib
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

_LOCAL: dict[str, str] = {}
_WRITTEN: list[DataFrame] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder for written intermediate tables."""
    conf = spark.sparkContext.getConf()
    named = conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        _LOCAL[app] = tempfile.mkdtemp(prefix="meshground-")
    return _LOCAL[app]


@contextlib.contextmanager
def _shuffles_deleted(spark: SparkSession) -> Iterator[None]:
    """Within it, the shuffle files of a query are deleted as it ends; its table takes their place."""
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    held = spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        yield
    finally:
        spark.conf.set(key, held)


def staged(df: DataFrame, name: str = "t") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back with the same columns."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with _shuffles_deleted(spark):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_path = path
    _WRITTEN.append(out)
    return out


def dispose(*frames: DataFrame) -> None:
    """Delete the files behind staged frames that nothing will read again."""
    for df in frames:
        path = getattr(df, "_staged_path", None)
        if path:
            jvm = df.sparkSession._jvm
            target = jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _at_end() -> None:
    """What is left when the driver ends is deleted, if its session still runs."""
    for df in _WRITTEN:
        with contextlib.suppress(Exception):
            dispose(df)
