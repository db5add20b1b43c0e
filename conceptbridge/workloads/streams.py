"""Streaming registration, run to the end of the given events."""

from pyspark.sql import functions as F

from ..operators.closure import descend
from ..operators.commerce import commerce_map
from ..storage import workspace
from ..streaming import index as st
from .registry import workload


@workload("stream_index_daily", "SELECT date_trunc('day', ts)::VARCHAR AS day, 'event:' || event_type AS concept, count(*) AS n FROM events GROUP BY ALL")
def daily(spark, d):
    out = st.run_to_end(st.daily_counts(st.event_stream(spark, d)), f"daily_{abs(hash(d))}")
    return out.select(F.date_format("day", "yyyy-MM-dd HH:mm:ss").alias("day"), "concept", "n")


@workload("stream_index_merge", "SELECT 'event:' || event_type AS concept, 'events' AS src, 'event' AS cls, count(*) AS n FROM events GROUP BY 1")
def merged(spark, d):
    where = workspace(spark)
    st.maintain_index(st.event_stream(spark, d), where).awaitTermination()
    return st.read_index(spark, where)


@workload("stream_map_levels", "SELECT CASE WHEN event_type = 'error' THEN 'SystemSignal' ELSE 'UserAction' END AS root, count(*) AS n FROM events GROUP BY 1")
def levels(spark, d):
    below = descend(commerce_map(spark, d).role("isa").select(F.col("y").alias("x"), F.col("x").alias("y")), ["UserAction", "SystemSignal"])
    counts = st.enriched(st.event_stream(spark, d), below).groupBy("root").agg(F.count(F.lit(1)).alias("n"))
    return st.run_to_end(counts, f"levels_{abs(hash(d))}")


@workload("stream_dedup", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def dedup(spark, d):
    once = st.late_tolerant(st.event_stream(spark, d), "3650 days").select("event_type")
    return st.run_to_end(once, f"once_{abs(hash(d))}", "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@workload("stream_constraint", "SELECT event_id FROM events WHERE NOT coalesce(value >= 1, false)")
def constraint(spark, d):
    bad = st.checked(st.event_stream(spark, d), F.col("value") >= 1)[1].select("event_id")
    return st.run_to_end(bad, f"bad_{abs(hash(d))}", "append")
