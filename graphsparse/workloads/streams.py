"""Streaming workloads, run to the end of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.params.table import merge_deltas
from graphsparse.plans.lineage import keep, shared_path
from graphsparse.streaming import feeds


def _run(df: DataFrame, spark: SparkSession, name: str, mode: str = "append") -> DataFrame:
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", shared_path(spark, "stream")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feeds.read_events(spark, f"{sf_dir}/events.parquet")


def stream_event_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by day and kind, from tumbling windows over the stream."""
    e = _events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    got = _run(e, spark, "gs_event_counts", "complete")
    return got.select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def stream_delta_sync(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Newest value of each key after a stream of updates went through the delta log."""
    path = shared_path(spark, "delta")
    s = _events(spark, sf_dir).select(F.col("k").alias("rid"), F.array("value").alias("vec"), F.col("event_id").alias("ver"))
    feeds.sync_deltas(s, f"{path}/log", f"{path}/checkpoint").awaitTermination()
    now = merge_deltas(spark.read.parquet(f"{path}/log"))
    return keep(now.select("rid", F.round(F.get("vec", F.lit(0)), 6).alias("x"), "ver"))


QUERIES = {"stream_event_counts": stream_event_counts, "stream_delta_sync": stream_delta_sync}

ORACLE_SQL = {
    "stream_event_counts": "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_delta_sync": "WITH e AS (SELECT (props::JSON->>'k')::BIGINT AS rid, value, event_id FROM events) SELECT rid, round(arg_max(value, event_id), 6) AS x, max(event_id) AS ver FROM e GROUP BY rid",
}
