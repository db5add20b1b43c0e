"""Cutting lineage and bounding what reaches the driver."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of metadata (map edges, summaries, sources) that may be collected or sent to every task.
METADATA_ROWS = 20_000


def workspace(spark: SparkSession) -> str:
    """A fresh folder under the shared spark.checkpoint.dir, removed when the driver ends.

    A local session may leave the setting out and gets a temporary folder; on a cluster that
    would be a folder of one machine, so there it is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="conceptbridge-")
        atexit.register(shutil.rmtree, base, True)
        base = f"file://{base}"
    where = f"{base.rstrip('/')}/work-{uuid.uuid4().hex}"
    atexit.register(forget, spark, where)
    return where


def forget(spark: SparkSession, where: str) -> None:
    """Delete a folder of this module; nothing may read it any more."""
    with contextlib.suppress(Exception):  # at the driver's end the JVM may be gone
        path = spark._jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


_KEPT: dict[tuple, object] = {}


def kept(spark: SparkSession, name: str, sf_dir: str, make):
    """What make() gives, built once for a Spark application, a name and a folder of tables: registered metadata, not answers."""
    key = (spark.sparkContext.applicationId, name, sf_dir)
    if key not in _KEPT:
        for old in [k for k in _KEPT if k[0] != key[0]]:
            del _KEPT[old]
        _KEPT[key] = make()
    return _KEPT[key]


def refresh(spark: SparkSession, sf_dir: str) -> None:
    """Forget what was registered of a folder of tables, after they changed."""
    for key in [k for k in _KEPT if k[0] == spark.sparkContext.applicationId and k[2] == sf_dir]:
        del _KEPT[key]


def written(df: DataFrame, where: str | None = None) -> DataFrame:
    """Write to the shared folder and read again; survives lost executors."""
    where = where or workspace(df.sparkSession)
    df.write.mode("overwrite").parquet(where)
    return df.sparkSession.read.parquet(where)


def bounded(df: DataFrame, most: int = METADATA_ROWS) -> list | None:
    """The rows if there are at most so many, else None; never more than most + 1 travel."""
    rows = df.limit(most + 1).collect()
    return None if len(rows) > most else rows


def settled(df: DataFrame, most: int = METADATA_ROWS) -> DataFrame:
    """Metadata evaluated once: a local relation within the bound, a written table beyond it."""
    rows = bounded(df, most)
    return df.sparkSession.createDataFrame([tuple(r) for r in rows], df.schema) if rows is not None else written(df)


def small(df: DataFrame, most: int = METADATA_ROWS) -> bool:
    """Whether there are at most so many rows, by counting no more than one beyond."""
    return df.limit(most + 1).count() <= most


def checked_broadcast(df: DataFrame, most: int = METADATA_ROWS) -> DataFrame:
    """The frame with a broadcast hint if it is small, else as it is."""
    return F.broadcast(df) if small(df, most) else df
