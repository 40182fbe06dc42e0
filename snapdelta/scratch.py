"""Materialised intermediate tables in the folder that the whole cluster shares.

``materialise`` cuts lineage by writing Parquet below ``spark.checkpoint.dir`` and reading it
back: the files outlive any executor, carry statistics for the next plan and are removed when
the JVM ends.  Only a plain ``local`` master may fall back to a temporary folder of its own.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """The shared folder named by the session; set here only for a local master without one."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if root:
        return root.rstrip("/")
    named = spark.sparkContext._jsc.sc().getCheckpointDir()
    if named.isDefined():
        return named.get().rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
    root = "file://" + tempfile.mkdtemp(prefix="snapdelta-")
    spark.sparkContext.setCheckpointDir(root)
    return root


def _path(spark: SparkSession, name: str):
    return spark.sparkContext._jvm.org.apache.hadoop.fs.Path(name)


#: folders written by this session that are not released yet, in order
_MADE: list[str] = []


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` once to the shared folder and return the table that was written."""
    spark = df.sparkSession
    where = f"{shared_root(spark)}/snapdelta/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(where)
    path = _path(spark, where)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    _MADE.append(where)
    return spark.read.schema(df.schema).parquet(where)


def _delete(spark: SparkSession, where: str) -> None:
    path = _path(spark, where)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def release(df: DataFrame) -> None:
    """Delete a table that ``materialise`` wrote, once nothing reads it any more."""
    for file in {f.rpartition("/")[0] for f in df.inputFiles()}:
        if "/snapdelta/" in file:
            _delete(df.sparkSession, file)


def mark() -> int:
    """How many tables there are; for ``release_since``."""
    return len(_MADE)


def release_since(spark: SparkSession, start: int, keep: DataFrame) -> None:
    """Delete the tables written since ``mark`` gave ``start``, but for ``keep``, which must be a written table itself."""
    kept = {f.rpartition("/")[0].rpartition("/")[2] for f in keep.inputFiles()}
    gone = [w for w in _MADE[start:] if w.rpartition("/")[2] not in kept]
    for where in gone:
        _delete(spark, where)
    _MADE[start:] = [w for w in _MADE[start:] if w not in gone]
