"""Parameter operators, retrieval, serving and synchronisation on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.graph import build
from graphsparse.params import ops
from graphsparse.params.optim import OPTIMIZERS
from graphsparse.params.table import apply_pushes, loss_report, merge_deltas
from graphsparse.rng import draw_sql
from graphsparse.serve.kv import drift, serve_topk
from graphsparse.train.loop import Config, apply_change


def _vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("rid"), F.col("embedding").cast("array<double>").alias("vec"))


def _visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, u, i): the user and key of every event, as row numbers of vectors."""
    e = build.table(spark, sf_dir, "events")
    return e.select("event_id", (F.col("user_id") % 100).alias("u"), F.get_json_object("props", "$.k").cast("long").alias("i"))


def lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = ops.lookup(_visits(spark, sf_dir).select("event_id", (F.col("i") * 7).alias("rid")), _vectors(spark, sf_dir))
    return got.select("event_id", "rid", F.round(F.get("vec", F.lit(0)), 6).alias("x0"), F.round(F.get("vec", F.lit(63)), 6).alias("x63"))


def lookup_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = _visits(spark, sf_dir).groupBy("u").agg(F.array_sort(F.collect_list("i")).alias("rids")).select(F.col("u").alias("bid"), "rids")
    got = ops.lookup_batch(b, _vectors(spark, sf_dir))
    return got.select("bid", F.size("vecs").cast("long").alias("n"), F.round(F.aggregate("vecs", F.lit(0.0), lambda s, v: s + F.get(v, F.lit(0))), 6).alias("x0"))


def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _visits(spark, sf_dir).select("u", "i").distinct()


def _dot_of(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v, p = _vectors(spark, sf_dir), _pairs(spark, sf_dir)
        if kind == "batch":
            u, i = v.select(F.col("rid").alias("u"), F.col("vec").alias("uvec")), v.select(F.col("rid").alias("i"), F.col("vec").alias("ivec"))
            got = ops.batch_dot(p.join(u, "u").join(i, "i")).select("u", "i", "dot")
        else:
            got = {"fused": ops.lookup_dot, "unfused": ops.lookup_then_dot, "naive": ops.pair_dot_naive}[kind](p, v, v)
        return got.select("u", "i", F.round("dot", 6).alias("dot"))

    return run


def aggregate(how: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        j = ops.lookup(_visits(spark, sf_dir).select("event_id", "u", F.col("i").alias("rid")), _vectors(spark, sf_dir))
        got = ops.aggregate_vectors(j, "u", how, weight="rid" if how == "weighted_mean" else None, order="event_id" if how == "concat" else None)
        if how == "concat":
            return got.select("u", F.size("vec").cast("long").alias("n"), F.round(F.element_at("vec", 1), 6).alias("first"), F.round(F.element_at("vec", -1), 6).alias("last"))
        return got.select("u", F.posexplode("vec").alias("d", "x")).select("u", "d", F.round("x", 6).alias("x"))

    return run


def block_dot_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _vectors(spark, sf_dir)
    return ops.nearest(v, v, 5, exclude_self=True).select("q", "rid", F.round("score", 6).alias("score"))


def serve(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _vectors(spark, sf_dir)
    requests = _visits(spark, sf_dir).select(F.col("event_id").alias("req"), "u", F.array("i", (F.col("i") + 100), (F.col("i") + 200), (F.col("i") + 300)).alias("candidates"))
    return serve_topk(requests, v, v, 2).select("req", "rank", "i", F.round("score", 6).alias("score"))


def _log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A log of versions: the value of a key after each of its events."""
    e = build.table(spark, sf_dir, "events")
    return e.select(F.get_json_object("props", "$.k").cast("long").alias("rid"), F.array(F.col("value")).alias("vec"), F.col("event_id").alias("ver"))


def delta_sync(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = _log(spark, sf_dir)
    half = log.agg((F.max("ver") / 2).cast("long")).first()[0]
    base = merge_deltas(log.where(F.col("ver") <= half))
    now = merge_deltas(base.unionByName(log.where(F.col("ver") > half)))
    return now.select("rid", F.round(F.get("vec", F.lit(0)), 6).alias("x"), "ver")


def drift_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = _vectors(spark, sf_dir)
    new = v.select("rid", F.transform("vec", lambda x, d: x + F.when(d == 0, 0.1).otherwise(0.0)).alias("vec"))
    return drift(v, new).agg(F.count(F.lit(1)).alias("rows"), F.round(F.avg("cosine"), 6).alias("mean_cosine"), F.round(F.min("cosine"), 6).alias("least_cosine"))


def _pushes(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = build.table(spark, sf_dir, "events")
    return e.select(F.expr("event_id div 100").alias("batch"), F.col("event_id").alias("seq"), F.get_json_object("props", "$.k").cast("long").alias("rid"), F.array(F.round(F.col("value"))).cast("array<double>").alias("grad"))


def lost_push_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loss_report(_pushes(spark, sf_dir), 0.1, 41)


def resent_pushes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every batch is sent twice; batch ids let each count once."""
    p = _pushes(spark, sf_dir)
    twice = p.unionByName(p)
    got = apply_pushes(twice)
    return got.select("rid", F.get("grad", F.lit(0)).alias("total"), "batches")


def optimizer_rounds(name: str):
    """Two rounds of an optimizer on the first places of the given vectors: gradients are sums over events by key, and
    twice that in the second round."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = build.table(spark, sf_dir, "embeddings").select(F.lit(0).cast("long").alias("tbl"), F.col("vec_id").alias("rid"), F.slice(F.col("embedding").cast("array<double>"), 1, 3).alias("vec"), F.lit(None).cast("array<double>").alias("state"))
        e = build.table(spark, sf_dir, "events").select(F.get_json_object("props", "$.k").cast("long").alias("rid"), "value")
        total = e.groupBy("rid").agg(F.round(F.sum("value"), 3).alias("g"))
        cfg = Config(mode="sync", optimizer=name, lr=0.01)
        for turn in (1, 2):
            g = F.array(*[turn * F.col("g") / d for d in (1, 2, 3)])
            v = apply_change(v, total.select(F.lit(0).cast("long").alias("tbl"), "rid", g.alias("g"), F.lit(1.0).alias("w")), 3, cfg)
        return v.select("rid", F.posexplode("vec").alias("d", "x")).select("rid", "d", F.round("x", 6).alias("x"))

    return run


QUERIES = {
    **{f"optimizer_{name}": optimizer_rounds(name) for name in OPTIMIZERS},
    "lookup": lookup,
    "lookup_batch": lookup_batch,
    "batch_dot": _dot_of("batch"),
    "lookup_dot": _dot_of("fused"),
    "lookup_then_dot_baseline": _dot_of("unfused"),
    "pair_dot_naive_baseline": _dot_of("naive"),
    **{f"aggregate_{how}": aggregate(how) for how in ("mean", "sum", "max", "concat", "weighted_mean")},
    "block_dot_topk": block_dot_topk,
    "serve_topk": serve,
    "delta_sync": delta_sync,
    "drift_report": drift_report,
    "lost_push_report": lost_push_report,
    "resent_pushes": resent_pushes,
}

V = "v AS (SELECT event_id, user_id % 100 AS u, (props::JSON->>'k')::BIGINT AS i FROM events)"
_DOT = f"""WITH {V}, p AS (SELECT DISTINCT u, i FROM v) SELECT u, i, round(list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS dot
 FROM p JOIN embeddings a ON a.vec_id = u JOIN embeddings b ON b.vec_id = i"""


def _agg(expr: str) -> str:
    return f"""WITH {V}, f AS (SELECT u, i, unnest(embedding)::DOUBLE AS x, generate_subscripts(embedding, 1) - 1 AS d FROM v JOIN embeddings ON vec_id = i)
 SELECT u, d::INT AS d, round({expr}, 6) AS x FROM f GROUP BY u, d"""


#: Two steps in closed form, with the gradients g and 2 g.
_STEPS = {
    "sgd": "x - 0.01 * 3 * g",
    "adagrad": "x - 0.01 * (g / sqrt(0.01 + m) + 2 * g / sqrt(0.01 + 5 * m))",
    "adam": "x - 0.01 * (g / (abs(g) + 1e-8) + (0.1 * 2.9 / 0.19) * g / (sqrt((4.999 * 0.001 / (1 - 0.999 * 0.999)) * g * g) + 1e-8))",
}


def _rounds_sql(name: str) -> str:
    return f"""WITH t AS (SELECT (props::JSON->>'k')::BIGINT AS rid, round(sum(value), 3) AS s FROM events GROUP BY 1),
 r AS (SELECT vec_id AS rid, unnest([0, 1, 2]) AS d, embedding FROM embeddings), g AS (SELECT r.rid, d::INT AS d, embedding[d + 1]::DOUBLE AS x, s / (d + 1) AS g, s * s * (1 + 1 / 4.0 + 1 / 9.0) / 3 AS m FROM r LEFT JOIN t USING (rid))
SELECT rid, d, round(CASE WHEN g IS NULL OR g = 0 THEN x ELSE {_STEPS[name]} END, 6) AS x FROM g"""


ORACLE_SQL = {
    **{f"optimizer_{name}": _rounds_sql(name) for name in OPTIMIZERS},
    "lookup": f"WITH {V} SELECT event_id, i * 7 AS rid, round(embedding[1]::DOUBLE, 6) AS x0, round(embedding[64]::DOUBLE, 6) AS x63 FROM v LEFT JOIN embeddings ON vec_id = i * 7",
    "lookup_batch": f"WITH {V}, r AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY i) AS n FROM v) SELECT u AS bid, count(*) AS n, round(sum(embedding[1]::DOUBLE ORDER BY n), 6) AS x0 FROM r LEFT JOIN embeddings ON vec_id = i GROUP BY u",
    "batch_dot": _DOT,
    "lookup_dot": _DOT,
    "lookup_then_dot_baseline": _DOT,
    "pair_dot_naive_baseline": _DOT,
    "aggregate_mean": _agg("avg(x)"),
    "aggregate_sum": _agg("sum(x)"),
    "aggregate_max": _agg("max(x)"),
    "aggregate_weighted_mean": _agg("sum(x * i) / sum(i)"),
    "aggregate_concat": f"WITH {V} SELECT u, 64 * count(*) AS n, round(first(embedding[1]::DOUBLE ORDER BY event_id), 6) AS first, round(last(embedding[64]::DOUBLE ORDER BY event_id), 6) AS last FROM v JOIN embeddings ON vec_id = i GROUP BY u",
    "block_dot_topk": """WITH d AS (SELECT a.vec_id AS q, b.vec_id AS rid, list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS s FROM embeddings a JOIN embeddings b ON a.vec_id != b.vec_id),
 r AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY round(s, 12) DESC, rid) AS n FROM d) SELECT q, rid, round(s, 6) AS score FROM r WHERE n <= 5""",
    "serve_topk": f"""WITH {V}, c AS (SELECT event_id AS req, u, unnest([i, i + 100, i + 200, i + 300]) AS i FROM v), s AS (SELECT req, i, round(list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS score FROM c JOIN embeddings a ON a.vec_id = u JOIN embeddings b ON b.vec_id = i),
 r AS (SELECT *, row_number() OVER (PARTITION BY req ORDER BY score DESC, i) AS rank FROM s) SELECT req, rank::INT AS rank, i, score FROM r WHERE rank <= 2""",
    "delta_sync": "WITH e AS (SELECT (props::JSON->>'k')::BIGINT AS rid, value, event_id FROM events) SELECT rid, round(arg_max(value, event_id), 6) AS x, max(event_id) AS ver FROM e GROUP BY rid",
    "drift_report": """WITH d AS (SELECT embedding::DOUBLE[] AS a, list_concat([embedding[1]::DOUBLE + 0.1], embedding[2:]::DOUBLE[]) AS b FROM embeddings), c AS (SELECT list_inner_product(a, b) / sqrt(list_inner_product(a, a)) / sqrt(list_inner_product(b, b)) AS c FROM d)
 SELECT count(*) AS rows, round(avg(c), 6) AS mean_cosine, round(min(c), 6) AS least_cosine FROM c""",
    "lost_push_report": f"WITH b AS (SELECT DISTINCT event_id // 100 AS batch FROM events) SELECT count(*) AS pushes, count(*) FILTER ({draw_sql(41, 'batch')} < 0.1) AS lost, round(count(*) FILTER ({draw_sql(41, 'batch')} < 0.1) / count(*), 6) AS loss_ratio FROM b",
    "resent_pushes": "WITH p AS (SELECT event_id // 100 AS batch, (props::JSON->>'k')::BIGINT AS rid, round(value) AS g FROM events) SELECT rid, sum(g) AS total, count(DISTINCT batch) AS batches FROM p GROUP BY rid",
}
