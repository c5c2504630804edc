"""Measures of the experiments on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse import metrics
from graphsparse.graph import build
from graphsparse.rng import draw, draw_sql


def _scored(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines with a label by return flag and a coarse score, so that there are ties."""
    line = build.table(spark, sf_dir, "lineitem")
    return line.select(F.col("l_suppkey"), (F.col("l_returnflag") == "R").cast("int").alias("y"), (F.floor("l_extendedprice") % 97 / 97).alias("score"))


def auc_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.auc(_scored(spark, sf_dir)).select(F.round("auc", 6).alias("auc"))


def auc_binned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.auc(_scored(spark, sf_dir), bins=16).select(F.round("auc", 6).alias("auc"))


def ab_auc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """AUC of two arms and the relative improvement of one over the other."""
    s = _scored(spark, sf_dir).withColumn("arm", F.when(draw(51, "l_suppkey") < 0.5, "a").otherwise("b"))
    a = metrics.auc(s, by=["arm"])
    wide = a.agg(F.max(F.when(F.col("arm") == "a", F.col("auc"))).alias("base"), F.max(F.when(F.col("arm") == "b", F.col("auc"))).alias("new"))
    return wide.select(F.round("base", 6).alias("base"), F.round("new", 6).alias("new"), F.round(metrics.relative_improvement(F.col("new"), F.col("base")), 4).alias("improvement"))


def hit_ratio_at_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranking by popularity against each customer's last purchase."""
    p = build.purchases(spark, sf_dir)
    top = p.groupBy(F.col("dst").alias("i")).agg(F.sum("weight").alias("w"))
    ranked = top.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("w"), "i"))).where("rank <= 100")
    o = build.table(spark, sf_dir, "orders").join(build.table(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    last = o.groupBy(F.col("o_custkey").alias("u")).agg(F.max_by("l_partkey", F.struct("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey")).alias("i"))
    per_user = last.select("u").distinct().crossJoin(F.broadcast(ranked.select("i", "rank")))  # 100 rows
    out = None
    for k in (50, 100):
        one = metrics.hit_ratio(per_user, last, k).select(F.lit(k).alias("k"), "users", "hits", F.round("hit_ratio", 6).alias("hit_ratio"))
        out = one if out is None else out.unionByName(one)
    return out


def recall_at_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxic documents found by a word list of six tokens, as a share of the labelled ones."""
    d = build.table(spark, sf_dir, "documents").join(build.table(spark, sf_dir, "labels"), "doc_id")
    score = F.when(F.lower("text").rlike(r"\b(idiot|moron|pathetic|clown|worthless|stupid)\b"), 1.0).otherwise(0.0)
    t = metrics.recall(d.select(F.col("toxic").alias("y"), score.alias("score")))
    return t.select("tp", "fp", "fn", F.round("recall", 6).alias("recall"), F.round("precision", 6).alias("precision"), F.round("f1", 6).alias("f1"))


GAP = 12 * 3600


def retention_time(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.retention_time(build.table(spark, sf_dir, "events"), GAP).select("users", "seconds", F.round("mean_seconds", 4).alias("mean_seconds"))


def skip_rate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.skip_rate(build.table(spark, sf_dir, "events"), 3600).select("plays", "skips", F.round("skip_rate", 6).alias("skip_rate"))


def relative_improvements(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each kind of event, by how many per cent its mean value in one arm of users is above that in the other."""
    e = build.table(spark, sf_dir, "events").withColumn("new", draw(53, "user_id") >= 0.5)
    of = lambda arm: F.avg(F.when(arm, F.col("value")))
    w = e.groupBy(F.col("event_type").alias("measure")).agg(of(~F.col("new")).alias("base"), of(F.col("new")).alias("new"))
    return w.select("measure", F.round(metrics.relative_improvement(F.col("new"), F.col("base")), 4).alias("improvement"))


def arm_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by arm and kind, with totals of each grouping."""
    e = build.table(spark, sf_dir, "events").withColumn("arm", F.when(draw(52, "user_id") < 0.5, "a").otherwise("b"))
    return e.cube("arm", "event_type").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"), F.grouping_id().cast("int").alias("level"))


def as_of_version(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every order of a customer, the total of the order before: an as-of join by a window."""
    o = build.table(spark, sf_dir, "orders")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, -1)
    return o.select("o_orderkey", "o_custkey", F.round(F.last("o_totalprice", ignorenulls=True).over(w), 2).alias("before"))


QUERIES = {
    "auc_exact": auc_exact,
    "auc_binned": auc_binned,
    "ab_auc": ab_auc,
    "hit_ratio_at_k": hit_ratio_at_k,
    "recall_at_threshold": recall_at_threshold,
    "retention_time": retention_time,
    "skip_rate": skip_rate,
    "relative_improvements": relative_improvements,
    "arm_report": arm_report,
    "as_of_version": as_of_version,
}

_S = "s AS (SELECT l_suppkey, (l_returnflag = 'R')::INT AS y, (floor(l_extendedprice)::BIGINT % 97) / 97.0::DOUBLE AS score FROM lineitem)"
_RANK = "r AS (SELECT {by} y, rank() OVER ({part} ORDER BY {v}) + (count(*) OVER (PARTITION BY {by} {v}) - 1) / 2.0 AS r FROM s)"
_AUC = "(sum(r) FILTER (y = 1) - sum(y) * (sum(y) + 1) / 2.0) / (sum(y) * (count(*) - sum(y)))"
_SESS = f"e AS (SELECT user_id, event_id, floor(epoch(ts))::BIGINT AS t FROM events), g AS (SELECT *, CASE WHEN coalesce(t - lag(t) OVER w, {GAP + 1}) > {GAP} THEN 1 ELSE 0 END AS f FROM e WINDOW w AS (PARTITION BY user_id ORDER BY t, event_id)), h AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY t, event_id) AS n FROM g), s AS (SELECT user_id, n, max(t) - min(t) AS d FROM h GROUP BY 1, 2)"

ORACLE_SQL = {
    "auc_exact": f"WITH {_S}, {_RANK.format(by='', part='', v='score')} SELECT round({_AUC}, 6) AS auc FROM r",
    "auc_binned": f"WITH {_S}, {_RANK.format(by='', part='', v='floor(score * 16)')} SELECT round({_AUC}, 6) AS auc FROM r",
    "ab_auc": f"WITH {_S.replace('FROM lineitem', ', CASE WHEN ' + draw_sql(51, 'l_suppkey') + " < 0.5 THEN 'a' ELSE 'b' END AS arm FROM lineitem")}, {_RANK.format(by='arm,', part='PARTITION BY arm', v='score')}, a AS (SELECT arm, {_AUC} AS auc FROM r GROUP BY arm), w AS (SELECT max(auc) FILTER (arm = 'a') AS base, max(auc) FILTER (arm = 'b') AS new FROM a) SELECT round(base, 6) AS base, round(new, 6) AS new, round((new - base) * 100 / base, 4) AS improvement FROM w",
    "hit_ratio_at_k": """WITH t AS (SELECT l_partkey AS i, sum(l_quantity) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1), r AS (SELECT i, row_number() OVER (ORDER BY w DESC, i) AS rank FROM t),
 l AS (SELECT o_custkey AS u, l_partkey AS i, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate DESC, o_orderkey DESC, l_linenumber DESC, l_partkey DESC) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
SELECT k::INT AS k, count(*) AS users, count(*) FILTER (rank <= k) AS hits, round(count(*) FILTER (rank <= k) / count(*), 6) AS hit_ratio FROM l LEFT JOIN r USING (i), (VALUES (50), (100)) v(k) WHERE n = 1 GROUP BY k""",
    "recall_at_threshold": r"""WITH s AS (SELECT toxic, regexp_matches(lower(text), '\b(idiot|moron|pathetic|clown|worthless|stupid)\b') AS h FROM documents JOIN labels USING (doc_id)),
 c AS (SELECT count(*) FILTER (h AND toxic = 1) AS tp, count(*) FILTER (h AND toxic != 1) AS fp, count(*) FILTER (NOT h AND toxic = 1) AS fn FROM s)
SELECT tp, fp, fn, round(tp / (tp + fn), 6) AS recall, round(tp / (tp + fp), 6) AS precision, round(2 * tp / (2 * tp + fp + fn), 6) AS f1 FROM c""",
    "retention_time": f"WITH {_SESS} SELECT count(DISTINCT user_id) AS users, sum(d)::BIGINT AS seconds, round(sum(d) / count(DISTINCT user_id), 4) AS mean_seconds FROM s",
    "skip_rate": "WITH e AS (SELECT lead(floor(epoch(ts))::BIGINT) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT, event_id) - floor(epoch(ts))::BIGINT AS d FROM events) SELECT count(d) AS plays, count(*) FILTER (d < 3600) AS skips, round(count(*) FILTER (d < 3600) / count(d), 6) AS skip_rate FROM e",
    "relative_improvements": f"WITH w AS (SELECT event_type AS m, avg(value) FILTER ({draw_sql(53, 'user_id')} < 0.5) AS b, avg(value) FILTER ({draw_sql(53, 'user_id')} >= 0.5) AS n FROM events GROUP BY 1) SELECT m AS measure, round((n - b) * 100.0 / nullif(b, 0), 4) AS improvement FROM w",
    "arm_report": f"WITH e AS (SELECT *, CASE WHEN {draw_sql(52, 'user_id')} < 0.5 THEN 'a' ELSE 'b' END AS arm FROM events) SELECT arm, event_type, count(*) AS n, count(DISTINCT user_id) AS users, grouping_id(arm, event_type)::INT AS level FROM e GROUP BY CUBE (arm, event_type)",
    "as_of_version": "SELECT o_orderkey, o_custkey, round(lag(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), 2) AS before FROM orders",
}
