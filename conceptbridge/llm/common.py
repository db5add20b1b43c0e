"""Helpers that the operators share."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space of every contract, as a class for Java's and DuckDB's regular expressions.
SPACE = r"[\x20\x09-\x0D]"
#: Rows of a batch that a worker turns into Python objects at once.
ROWS_AT_ONCE = 512
#: A group with more than this part of all rows meets them by broadcast; there are fewer such groups than this, whatever the data.
HOT_GROUPS = 1 << 16


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read by Spark alone so that any store works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Give executors this package through Spark's file server, once per context."""
    sc = spark.sparkContext
    if getattr(sc, "_conceptbridge_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    target = os.path.join(tempfile.mkdtemp(), "conceptbridge_src.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(target)
    sc._conceptbridge_shipped = True


def workspace(spark: SparkSession) -> str:
    """A fresh folder under the shared spark.checkpoint.dir, removed when the driver ends.

    A local session may leave the setting out and gets a temporary folder; on a cluster that would be
    a folder of one machine, so there it is an error.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.split("[")[0] == "local":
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
        jvm = spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def written(df: DataFrame, where: str) -> DataFrame:
    """Write to the shared folder and read again: cuts the lineage and survives lost executors."""
    df.write.mode("overwrite").parquet(where)
    return df.sparkSession.read.parquet(where)


def join_groups(rows: DataFrame, groups: DataFrame, on: str, size: str, total: int) -> DataFrame:
    """The columns of rows and of groups, for the rows whose group is there; groups has one row per value of on, and its number of rows in size.

    Of total rows, groups with over total / HOT_GROUPS are broadcast; only the others are shuffled, so no
    group of copies lands in one task.  Both frames are read twice: give written ones.
    """
    hot = F.col(size) * HOT_GROUPS > total
    large = F.broadcast(groups.where(hot))
    small = rows.join(F.broadcast(groups.where(hot).select(on)), on, "left_anti").join(groups.where(~hot), on)
    return rows.join(large, on).unionByName(small)


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def shards_for(spark: SparkSession, rows: int, per_shard: int) -> int:
    """A power of two: enough groups for memory and, several a partition, for an even deal."""
    want = max(4 * shuffle_width(spark), -(-rows // per_shard), 1)
    return 1 << (want - 1).bit_length()


def squeezed(text: Column) -> Column:
    """Each run of white space as one space; null counts as empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE + "+", " ")


def slices(batches: Iterator[pa.RecordBatch], rows: int = ROWS_AT_ONCE) -> Iterator[pa.RecordBatch]:
    """The rows of all batches in their order, a few at a time, so that whole batches are never Python objects.

    At the end freed memory goes back to the system: workers live on, beside the executor's next stages.
    """
    try:
        for batch in batches:
            for at in range(0, batch.num_rows, rows):
                yield batch.slice(at, rows)
    finally:
        give_back()


def give_back() -> None:
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries do without
        ctypes.CDLL(None).malloc_trim(0)
