"""Incremental registration: the semantic index and map aggregates over arriving objects."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..functions.terms import concept
from ..storage import checked_broadcast, workspace


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as a stream with an event time that watermarks accept."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(_folder(sf_dir))
    return raw.withColumn("at", F.col("ts").cast("timestamp"))


def _folder(sf_dir: str) -> str:
    """events.parquet is a file at some scales and a folder at others; a glob reads both."""
    return f"{sf_dir}/events.parquet*"


def daily_counts(events: DataFrame) -> DataFrame:
    """day, concept, n of anchored events; the same plan for a stream and a batch."""
    anchored = events.withColumn("concept", concept("event", F.col("event_type")))
    return anchored.groupBy(F.window("at", "1 day").alias("w"), "concept").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("day"), "concept", "n")


def late_tolerant(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Events once each, late ones dropped after the delay."""
    return events.withWatermark("at", delay).dropDuplicatesWithinWatermark(["event_id"])


def checked(events: DataFrame, holds) -> tuple[DataFrame, DataFrame]:
    """(rows that keep a row-local constraint, rows that break it), split in-stream."""
    ok = F.coalesce(holds, F.lit(False))
    return events.where(ok), events.where(~ok)


def run_to_end(df: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """All available input through the query into Parquet under the shared folder; complete results replace the ones before."""
    spark, where = df.sparkSession, workspace(df.sparkSession)
    out = df.writeStream.queryName(name).outputMode(mode).option("checkpointLocation", workspace(spark)).trigger(availableNow=True)
    if mode == "append":
        q = out.format("parquet").option("path", where).start()
    else:
        q = out.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(where)).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(where)


def sliding_counts(events: DataFrame, length: str = "2 days", step: str = "1 day", delay: str = "3650 days") -> DataFrame:
    """start, concept, n over windows that overlap; rows later than the delay are dropped."""
    anchored = events.withWatermark("at", delay).withColumn("concept", concept("event", F.col("event_type")))
    return anchored.groupBy(F.window("at", length, step).alias("w"), "concept").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "concept", "n")


def sessions(events: DataFrame, by: str = "user_id", gap: str = "1 day", delay: str = "3650 days") -> DataFrame:
    """by, start, end, n: runs of a key's events with no pause of the gap or longer."""
    return events.withWatermark("at", delay).groupBy(by, F.session_window("at", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(by, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def maintain_index(stream: DataFrame, path: str, source: str = "events", cls: str = "event") -> StreamingQuery:
    """Keeps sem_summary deltas per batch under path; a batch that runs again replaces its own delta, so counts stay exact."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        delta = batch.groupBy(concept("event", F.col("event_type")).alias("concept")).agg(F.count(F.lit(1)).alias("n"))
        delta.select("concept", F.lit(source).alias("src"), F.lit(cls).alias("cls"), "n").write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(merge).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).start()


def read_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("concept", "src", "cls").agg(F.sum("n").alias("n"))


def enriched(stream: DataFrame, below: DataFrame, lookup: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Stream-static join with a map segment (root, node, depth): each event under every concept above it."""
    anchored = stream.withColumn("node", concept("event", F.col("event_type")))
    return anchored.join(checked_broadcast(below), "node")
