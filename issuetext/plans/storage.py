"""Cutting lineage with tables in the folder that all executors share."""

from __future__ import annotations

import tempfile
import threading
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_OWN = threading.local()


def shared_dir(spark: SparkSession) -> str:
    """Folder named by spark.checkpoint.dir.

    Where that is unset, a fresh local folder serves a session whose executors are all in this
    process, as in tests; on a cluster other executors could not see it, so there it is an error.
    """
    set_by = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not set_by:
        master = spark.sparkContext.master
        if master != "local" and not master.startswith("local["):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        set_by = tempfile.mkdtemp(prefix="issuetext-")
        spark.sparkContext.setCheckpointDir(set_by)
    return set_by.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    """A path of its own below the shared folder."""
    path = f"{shared_dir(spark)}/issuetext/{label}-{uuid.uuid4().hex}"
    for made in getattr(_OWN, "open", ()):
        made.append(path)
    return path


def written(df: DataFrame, label: str) -> DataFrame:
    """The same rows, written to the shared folder as Parquet and read back.

    A later loss of executors costs a reread, not a recomputation.
    """
    path = scratch_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(make: Callable[[], DataFrame], label: str) -> DataFrame:
    """make()'s rows, written; the scratch tables that it wrote on the way are deleted.

    make must not hand out any of them but through its result.
    """
    made: list[str] = []
    _OWN.open = [*getattr(_OWN, "open", ()), made]
    try:
        out = written(make(), label)
    finally:
        _OWN.open = _OWN.open[:-1]
    for path in made[:-1]:
        _delete(out.sparkSession, path)
    return out


def forget(df: DataFrame) -> None:
    """Delete the files of a table made by written() that no later plan reads."""
    for name in df.inputFiles()[:1]:
        parent = name.rsplit("/", 1)[0]
        if "/issuetext/" in parent:
            _delete(df.sparkSession, parent)


def _delete(spark: SparkSession, path: str) -> None:
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
