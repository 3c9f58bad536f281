"""Cutting lineage with written tables in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own_dir: dict[str, str] = {}
_written: list[str] = []


@atexit.register
def _tidy() -> None:
    """Remove this process's tables on a mounted file system; elsewhere the folder's own rules apply."""
    for path in _written:
        if path.startswith(("file:", "/")):
            shutil.rmtree("/" + path.removeprefix("file:").lstrip("/"), ignore_errors=True)


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a folder of our own only in local mode without it, as in tests.

    On a cluster a local folder would hold a different part of each table on every machine, so it is refused.
    """
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    if not (spark.sparkContext.master + "[").startswith("local["):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_dir:
        _own_dir[app] = "file://" + tempfile.mkdtemp(prefix="graphlattice-")
    return _own_dir[app]


def keep_track(path: str) -> str:
    """Note a folder of this process for ``forget`` and for the end of the process."""
    _written.append(path)
    return path


def cut(df: DataFrame, purpose: str = "level") -> DataFrame:
    """Write df as Parquet to the shared folder and read it back."""
    path = f"{shared_dir(df.sparkSession)}/{purpose}-{uuid.uuid4().hex}"
    df.write.parquet(keep_track(path))
    return df.sparkSession.read.schema(df.schema).parquet(path)


def forget(spark: SparkSession) -> None:
    """Delete the written tables of this application that are older than the call; frames that read them end."""
    paths, _written[:] = _written[:], []
    for path in paths:
        target = spark._jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)
