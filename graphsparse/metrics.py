"""Accuracy and cost measures: AUC, hit ratio, recall, retention time, skip rate, improvements, data statistics."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def auc(scores: DataFrame, y: str = "y", s: str = "score", by: list[str] | None = None, bins: int | None = None) -> DataFrame:
    """(*by, auc): area under the ROC curve, ties at half; null where one class is missing.

    Positives and negatives are counted per distinct score first, so what is ordered is the set of scores, not the
    rows; with ``bins`` scores in [0, 1] are cut to a bounded number of values.
    """
    by = by or []
    value = F.least(F.floor(F.col(s) * bins), F.lit(bins - 1)) if bins else F.col(s)
    c = scores.groupBy(*by, value.alias("v_")).agg(F.sum(F.col(y).cast("long")).alias("p_"), F.sum(1 - F.col(y).cast("long")).alias("n_"))
    below = Window.partitionBy(*by).orderBy("v_").rowsBetween(Window.unboundedPreceding, -1)
    won = F.col("p_") * (2 * F.coalesce(F.sum("n_").over(below), F.lit(0)) + F.col("n_"))
    t = c.withColumn("won_", won).groupBy(*by).agg(F.sum("won_").alias("w_"), F.sum("p_").alias("p_"), F.sum("n_").alias("n_"))
    return t.select(*by, F.try_divide(F.col("w_"), 2 * F.col("p_") * F.col("n_")).alias("auc"))


def hit_ratio(ranked: DataFrame, clicks: DataFrame, k: int) -> DataFrame:
    """(users, hits, hit_ratio): share of users with a click whose item is among their first k (u, i, rank from 1)."""
    hit = clicks.join(ranked.where(F.col("rank") <= k).select("u", "i", F.lit(1).alias("hit_")), ["u", "i"], "left")
    per = hit.groupBy("u").agg(F.coalesce(F.max("hit_"), F.lit(0)).alias("h_"))
    return per.agg(F.count(F.lit(1)).alias("users"), F.sum("h_").cast("long").alias("hits")).withColumn("hit_ratio", F.try_divide("hits", "users"))


def recall(pred: DataFrame, y: str = "y", s: str = "score", threshold: float = 0.5) -> DataFrame:
    """(tp, fp, fn, recall, precision, f1) of predictions at a threshold."""
    hit, real = F.col(s) >= threshold, F.col(y) == 1
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    t = pred.agg(one(hit & real).alias("tp"), one(hit & ~real).alias("fp"), one(~hit & real).alias("fn"))
    return t.select("tp", "fp", "fn", F.try_divide("tp", F.col("tp") + F.col("fn")).alias("recall"), F.try_divide("tp", F.col("tp") + F.col("fp")).alias("precision"), F.try_divide(2 * F.col("tp"), 2 * F.col("tp") + F.col("fp") + F.col("fn")).alias("f1"))


def sessions(events: DataFrame, gap_seconds: int) -> DataFrame:
    """(user_id, session, begin, end, n): runs of a user's events with no pause longer than the gap."""
    w = Window.partitionBy("user_id").orderBy("t", "event_id")
    e = events.select("user_id", "event_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t"))
    new = F.when(F.coalesce(F.col("t") - F.lag("t").over(w), F.lit(gap_seconds + 1)) > gap_seconds, 1).otherwise(0)
    e = e.withColumn("new_", new).withColumn("session", F.sum("new_").over(w))
    return e.groupBy("user_id", "session").agg(F.min("t").alias("begin"), F.max("t").alias("end"), F.count(F.lit(1)).alias("n"))


def retention_time(events: DataFrame, gap_seconds: int) -> DataFrame:
    """(users, seconds, mean_seconds): time in sessions for each user."""
    s = sessions(events, gap_seconds).agg(F.countDistinct("user_id").alias("users"), F.sum(F.col("end") - F.col("begin")).alias("seconds"))
    return s.withColumn("mean_seconds", F.try_divide("seconds", "users"))


def skip_rate(events: DataFrame, min_seconds: int) -> DataFrame:
    """(plays, skips, skip_rate): plays left for another event of the user before the least time has passed."""
    w = Window.partitionBy("user_id").orderBy("t", "event_id")
    e = events.select("user_id", "event_id", F.unix_timestamp(F.col("ts").cast("timestamp")).alias("t"))
    n = e.select((F.lead("t").over(w) - F.col("t")).alias("d")).where("d is not null")
    t = n.agg(F.count(F.lit(1)).alias("plays"), F.sum(F.when(F.col("d") < min_seconds, 1).otherwise(0)).cast("long").alias("skips"))
    return t.withColumn("skip_rate", F.try_divide("skips", "plays"))


def relative_improvement(new: Column, base: Column) -> Column:
    """Per cent by which a measure is above its baseline."""
    return F.try_divide((new - base) * 100.0, base)


def dataset_stats(edges: DataFrame) -> DataFrame:
    """(nodes, edges) of a graph."""
    n = edges.select("src").unionByName(edges.select(F.col("dst").alias("src"))).distinct().agg(F.count(F.lit(1)).alias("nodes"))
    return n.crossJoin(edges.agg(F.count(F.lit(1)).alias("edges")))  # one row each


@contextmanager
def timed(into: dict, name: str):
    """Adds the wall seconds of a block to ``into[name]``."""
    t = time.perf_counter()
    yield
    into[name] = into.get(name, 0.0) + time.perf_counter() - t


def throughput(examples: int, seconds: float) -> float:
    """Examples per second of training."""
    return examples / max(seconds, 1e-9)
