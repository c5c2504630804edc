"""Streams: feedback to samples, incremental training and synchronisation to the serving log, sessions, late rows.

Event times are cast to timestamps with a zone before a watermark. Sinks are idempotent by batch id: a batch that runs
again after a failure overwrites its own version.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from graphsparse.models.core import Model
from graphsparse.train.loop import Config, Trained, fit, tables_of

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 8) -> DataFrame:
    """The event log as a stream, with ``k`` parsed and an event time that a watermark accepts."""
    folder, _, name = path.rstrip("/").rpartition("/")
    # a stream watches a folder: where the path is one file, its folder with that name as the filter
    single = spark.read.schema(EVENTS).parquet(path).inputFiles()[0].rstrip("/").endswith(f"/{name}")
    r = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", name if single else "*.parquet")
    s = r.parquet(folder if single else path)
    return s.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("k", F.get_json_object("props", "$.k").cast("long"))


def feedback_join(shown: DataFrame, acted: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Impressions with their later action of the same user and item: a stream-stream join bounded in time. Those
    without one come out, as negatives, when the watermark has passed."""
    a = shown.withWatermark("ts", late).select(F.col("event_id"), F.col("user_id").alias("u"), F.col("k").alias("i"), F.col("ts").alias("at"))
    b = acted.withWatermark("ts", late).select(F.col("user_id").alias("u2"), F.col("k").alias("i2"), F.col("ts").alias("then"))
    on = (F.col("u") == F.col("u2")) & (F.col("i") == F.col("i2")) & (F.col("then") >= F.col("at")) & (F.col("then") <= F.col("at") + F.expr(f"interval {within}"))
    return a.join(b, on, "leftOuter").select("event_id", "u", "i", F.col("at").alias("ts"), F.col("then").isNotNull().cast("int").alias("y"))


def session_metrics(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """(user_id, begin, seconds, n) of sessions, by session windows."""
    w = F.session_window("ts", gap)
    g = events.withWatermark("ts", late).groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.min("ts").alias("begin"), F.max("ts").alias("last"))
    return g.select("user_id", "begin", (F.unix_timestamp("last") - F.unix_timestamp("begin")).alias("seconds"), "n")


def importance(samples: DataFrame, w_max: float = 10.0) -> DataFrame:
    """``weight``: target over logged probability of a batch's items, cut at a maximum and scaled to a mean of 1. The
    logged one is the item's share of the batch, the target uniform over its items."""
    n = samples.groupBy("i").agg(F.count(F.lit(1)).alias("c_"))
    all_ = n.agg(F.sum("c_").alias("t_"), F.count(F.lit(1)).alias("m_"))
    w = n.crossJoin(F.broadcast(all_)).select("i", F.least(F.col("t_") / (F.col("m_") * F.col("c_")), F.lit(w_max)).alias("w_"))  # one row
    mean = samples.join(w, "i").agg(F.avg("w_").alias("a_"))
    return samples.join(w, "i").crossJoin(F.broadcast(mean)).withColumn("weight", F.col("w_") / F.col("a_")).drop("w_", "a_")  # one row


class OnlineTrainer:
    """A model that goes on learning from micro-batches, each of which appends its touched rows to the serving log."""

    def __init__(self, model: Model, to_samples: Callable[[DataFrame], DataFrame], log: str, config: Config | None = None):
        self.model, self.to_samples, self.log = model, to_samples, log
        self.config = config or Config(epochs=1, parts=4)
        self.trained: Trained | None = None

    def batch(self, rows: DataFrame, batch_id: int) -> None:
        samples = self.to_samples(rows)
        if samples.isEmpty():
            return
        self.trained = fit(self.model, samples, self.config, self.trained)
        names = [F.lit(t) for t in tables_of(self.model)]
        touched = self.trained.table.select(F.element_at(F.array(*names), (F.col("tbl") + 1).cast("int")).alias("tbl"), "rid", "vec", F.lit(batch_id).cast("long").alias("ver"))
        touched.write.mode("overwrite").parquet(f"{self.log}/ver={batch_id}")

    def start(self, stream: DataFrame, checkpoint: str, available_now: bool = True) -> StreamingQuery:
        w = stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint)
        return (w.trigger(availableNow=True) if available_now else w).start()


def sync_deltas(stream: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Appends a stream of (rid, vec, ver) to the serving log, one folder for each batch."""

    def put(rows: DataFrame, batch_id: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
