"""Storage, sampling and walks on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.codec import decode_id, decode_type, encode_type
from graphsparse.graph import build
from graphsparse.graph.partition import assign_edges, assign_nodes, partition_quality, vertex_cut_quality
from graphsparse.graph.store import build_adjacency, build_typed_adjacency, of_type, type_overhead
from graphsparse.metrics import dataset_stats
from graphsparse.rng import draw_sql
from graphsparse.sample import walk as walks
from graphsparse.sample.negative import negatives_in_batch, negatives_sharded, negatives_uniform
from graphsparse.sample.neighbor import sample_blocks, sample_neighbors, sample_rows
from graphsparse.sample.secondorder import class_counts, expected_trials_dynamic, expected_trials_plain, transition_probs
from graphsparse.sample.static import build_alias, its_prefix

# ------------------------------------------------------------------ graphs as SQL
G1 = """g1 AS (SELECT o_custkey AS src, l_partkey AS dst, CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END AS etype, sum(l_quantity) AS weight
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2, 3)"""
G3 = """g3 AS (SELECT src, dst, count(*)::DOUBLE AS weight FROM (
  SELECT k AS src, lead(k) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM (SELECT *, (props::JSON->>'k')::BIGINT AS k FROM events))
  WHERE dst IS NOT NULL AND src != dst GROUP BY 1, 2)"""
G5 = """one AS (
  SELECT o_custkey AS src, (6::BIGINT << 48) | o_orderkey AS dst FROM orders
  UNION SELECT (6::BIGINT << 48) | l_orderkey, (1::BIGINT << 48) | l_partkey FROM lineitem
  UNION SELECT (1::BIGINT << 48) | l_partkey, (2::BIGINT << 48) | l_suppkey FROM lineitem
  UNION SELECT c_custkey, (3::BIGINT << 48) | c_nationkey FROM customer
  UNION SELECT (2::BIGINT << 48) | s_suppkey, (3::BIGINT << 48) | s_nationkey FROM supplier
  UNION SELECT (3::BIGINT << 48) | n_nationkey, (4::BIGINT << 48) | n_regionkey FROM nation
  UNION SELECT (1::BIGINT << 48) | p_partkey, (5::BIGINT << 48) | regexp_extract(p_brand, '(\\d+)$', 1)::BIGINT FROM part
), g5 AS (SELECT src, dst FROM one UNION ALL SELECT dst, src FROM one)"""


def _joined(path: str) -> F.Column:
    return F.array_join(F.transform(path, lambda x: x.cast("string")), ",")


# ------------------------------------------------------------------ storage
def type_codec_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = build.table(spark, sf_dir, "part").select("p_partkey", "p_size")
    code = encode_type(F.col("p_size"), F.col("p_partkey"))
    return p.select("p_partkey", "p_size", code.alias("code")).select("p_partkey", "p_size", "code", decode_type(F.col("code")).alias("ntype"), decode_id(F.col("code")).alias("nid"))


def adjacency_encoded(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.schema_graph(spark, sf_dir), weight=None)
    return adj.select("nid", F.size("nbr").cast("long").alias("degree"), _joined("nbr.code").alias("codes"))


def adjacency_typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_typed_adjacency(build.schema_graph(spark, sf_dir))
    return adj.select("nid", F.explode("lists").alias("t", "codes")).select("nid", "t", F.size("codes").cast("long").alias("n"), F.element_at("codes", 1).alias("least"))


def type_overhead_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return type_overhead(build.schema_graph(spark, sf_dir))


def typed_neighbor_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.schema_graph(spark, sf_dir), weight=None)
    parts = of_type(F.col("nbr"), build.PART)
    return adj.select("nid", _joined(F.transform(parts, lambda x: decode_id(x["code"]))).alias("parts")).where("parts != ''")


def dataset_stats_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    graphs = {"purchases": build.purchases, "part_sequences": build.part_sequences, "event_steps": build.event_steps, "schema": build.schema_graph}
    out = None
    for name, make in graphs.items():
        e = make(spark, sf_dir)
        if name == "purchases":  # customers and parts share key values
            e = e.select(encode_type(F.lit(0), F.col("src"), False).alias("src"), encode_type(F.lit(1), F.col("dst"), False).alias("dst"))
        one = dataset_stats(e).select(F.lit(name).alias("graph"), "nodes", "edges")
        out = one if out is None else out.unionByName(one)
    return out


def dataset_stats_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = build.table(spark, sf_dir, "documents").select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"[a-z]+"), F.lit(0)))).alias("w"))
    docs = d.agg(F.countDistinct("w").alias("dimension"), F.countDistinct("doc_id").alias("samples"), F.count(F.lit(1)).alias("nonzeros")).select(F.lit("tokens").alias("data"), "*")
    c = build.table(spark, sf_dir, "customer").join(build.purchases(spark, sf_dir).select(F.col("src").alias("c_custkey"), "dst").distinct(), "c_custkey")
    p = c.agg((F.countDistinct("c_custkey") + F.countDistinct("dst") + F.countDistinct("c_mktsegment")).alias("dimension"), F.count(F.lit(1)).alias("samples"), (3 * F.count(F.lit(1))).alias("nonzeros")).select(F.lit("pairs").alias("data"), "*")
    return docs.unionByName(p)


# ------------------------------------------------------------------ partitioning
def partition_nodes(how: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = build.event_steps(spark, sf_dir)
        return partition_quality(e, assign_nodes(e, 8, how))

    return run


def partition_edges(how: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = build.purchases(spark, sf_dir).select(encode_type(F.lit(0), F.col("src"), False).alias("src"), encode_type(F.lit(1), F.col("dst"), False).alias("dst")).distinct()
        return vertex_cut_quality(assign_edges(e, 16, how))

    return run


# ------------------------------------------------------------------ static and second-order sampling
def its_prefix_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return its_prefix(build.event_steps(spark, sf_dir)).select("src", "dst", "prefix")


def alias_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = build_alias(build_adjacency(build.event_steps(spark, sf_dir)))
    share = F.transform("prob", lambda x: x)
    return a.select("nid", F.size("nbr").cast("long").alias("n"), F.round(F.aggregate(share, F.lit(0.0), lambda s, x: s + x), 6).alias("kept"))


P, Q = 0.5, 4.0


def transition_probs_second_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = build.event_steps(spark, sf_dir)
    t = transition_probs(e, P, Q)
    return t.groupBy("t", "v").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("prob"), 6).alias("most"), F.round(F.sum(F.when(F.col("x") == F.col("t"), F.col("prob")).otherwise(0.0)), 6).alias("back"))


def expected_trials_vanilla(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = class_counts(build.event_steps(spark, sf_dir))
    return expected_trials_plain(c, P, Q).groupBy("n0", "n1", "n2").agg(F.count(F.lit(1)).alias("arcs"), F.round(F.max("trials"), 6).alias("trials"))


def expected_trials_drj(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = class_counts(build.event_steps(spark, sf_dir)).select("n0", "n1", "n2").distinct()
    return expected_trials_dynamic(c, 1.0, 1 / 1024).select("n0", "n1", "n2", F.round("trials", 4).alias("trials"))


# ------------------------------------------------------------------ walks
def _event_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.event_steps(spark, sf_dir).select(F.col("src").alias("nid")).distinct()


def walk_uniform(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = build.event_steps(spark, sf_dir)
    w = walks.walk_first_order(build_adjacency(e), walks.starts(_event_nodes(spark, sf_dir), 4), 6, 11)
    return w.select("wid", "start", _joined("path").alias("path"))


META = [build.CUSTOMER, build.ORDER, build.PART, build.ORDER]


def walk_metapath(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.schema_graph(spark, sf_dir), weight=None)
    nodes = build.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("nid"))
    w = walks.walk_first_order(adj, walks.starts(nodes, 2), 5, 12, path_types=META)
    return w.select("wid", "start", _joined("path").alias("path"))


def visit_counts_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = build.event_steps(spark, sf_dir)
    w = walks.walk_first_order(build_adjacency(e), walks.starts(_event_nodes(spark, sf_dir), 4), 6, 11)
    return walks.visit_counts(w).select("start", "x", "cnt", F.round("l1w", 6).alias("l1w"))


def second_order_walk(method: str, q: float):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = build.nearest_vectors(spark, sf_dir, 4)
        w = walks.walk_second_order(e, walks.starts(e.select(F.col("src").alias("nid")).distinct(), 1), 20, 5, 1.0, q, method)
        return w.select("wid", "start", F.size("path").cast("long").alias("steps"), F.aggregate("trials", F.lit(0), lambda s, x: s + x).cast("long").alias("trials"))

    return run


def walk_trials_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trials of an accepted move by graph, q and method: dynamic rejection needs fewer than plain in every cell."""
    graphs = {"nearest4": build.nearest_vectors(spark, sf_dir, 4), "nearest16": build.nearest_vectors(spark, sf_dir, 16)}
    out = None
    for name, e in graphs.items():
        e = walks.keep(e)
        begin = walks.keep(walks.starts(e.select(F.col("src").alias("nid")).distinct(), 1))
        for q in (1 / 1024, 1024.0):
            for method in ("reject", "drj"):
                t = walks.average_trials(walks.walk_second_order(e, begin, 20, 5, 1.0, q, method))
                row = t.select(F.lit(name).alias("graph"), F.lit(q).alias("q"), F.lit(method).alias("method"), "moves", F.round("per_move", 4).alias("trials"))
                out = row if out is None else out.unionByName(row)
    return out


# ------------------------------------------------------------------ neighbours and negatives
def neighbor_sample_uniform(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.event_steps(spark, sf_dir))
    return sample_neighbors(adj, None, 5, 21).select("nid", _joined("nbr.code").alias("sample"))


def neighbor_sample_typed(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.schema_graph(spark, sf_dir), weight=None)
    s = sample_neighbors(adj, None, 3, 22, ntype=build.PART).where(F.size("nbr") > 0)
    return s.select("nid", _joined(F.transform("nbr.code", decode_id)).alias("sample"))


def neighbor_sample_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.schema_graph(spark, sf_dir), weight=None)
    s = sample_neighbors(adj, None, 4, 24, ntype=[build.SUPPLIER, build.BRAND, build.NATION]).where(F.size("nbr") > 0)
    return s.select("nid", _joined("nbr.code").alias("sample"))


def neighbor_sample_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sample_rows(build.event_steps(spark, sf_dir), 5, 21).select("src", "dst", "weight")


def neighbor_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    adj = build_adjacency(build.part_sequences(spark, sf_dir))
    seeds = build.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("nid"))
    b = sample_blocks(adj, seeds, [4, 2], 23)
    return b.groupBy("layer").agg(F.count(F.lit(1)).alias("nodes"), F.sum(F.size("nbr")).cast("long").alias("sampled"))


def negatives_uniform_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = build.pairs(spark, sf_dir)
    pool = build.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("rid"))
    return negatives_uniform(pairs, pool, 2, 31, exclude=pairs)


def negatives_same_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Negatives from the parts of the positive's own brand."""
    p = build.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("rid"), "p_brand")
    pairs = build.pairs(spark, sf_dir).join(p.withColumnRenamed("rid", "i"), "i")
    return negatives_uniform(pairs, p, 1, 34, exclude=pairs.select("u", "i"), by=["p_brand"])


def negatives_in_batch_query(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = build.table(spark, sf_dir, "events").select(F.floor(F.col("event_id") / 8).cast("long").alias("batch"), F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("long").alias("i"))
    return negatives_in_batch(e, "batch", 3, 35)


def _pool(spark: SparkSession, sf_dir: str) -> DataFrame:
    return build.purchases(spark, sf_dir).groupBy(F.col("dst").alias("rid")).agg(F.count(F.lit(1)).cast("double").alias("w")).withColumn("part", F.when(F.col("rid") % 10 == 0, 0).otherwise(1))


def negatives_by_shard(how: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        pairs = build.table(spark, sf_dir, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderkey").alias("i"))
        got = negatives_sharded(pairs, _pool(spark, sf_dir), 2, 33, how)
        return got.groupBy("part").agg(F.count(F.lit(1)).alias("drawn"))

    return run


QUERIES = {
    "type_codec_roundtrip": type_codec_roundtrip,
    "adjacency_encoded": adjacency_encoded,
    "adjacency_typed_baseline": adjacency_typed,
    "type_overhead": type_overhead_query,
    "typed_neighbor_range": typed_neighbor_range,
    "dataset_stats_graph": dataset_stats_graph,
    "dataset_stats_sparse": dataset_stats_sparse,
    "partition_modulo": partition_nodes("modulo"),
    "partition_random": partition_nodes("random"),
    "partition_edge_cut": partition_nodes("edge_cut"),
    "partition_multilevel": partition_nodes("multilevel"),
    "node_cut_hash": partition_edges("hash"),
    "node_cut_grid": partition_edges("grid"),
    "node_cut_degree": partition_edges("degree"),
    "its_prefix": its_prefix_query,
    "alias_table": alias_table,
    "transition_probs_second_order": transition_probs_second_order,
    "expected_trials_vanilla": expected_trials_vanilla,
    "expected_trials_drj": expected_trials_drj,
    "walk_uniform": walk_uniform,
    "walk_metapath": walk_metapath,
    "visit_counts": visit_counts_query,
    "walk_reject": second_order_walk("reject", 1024.0),
    "walk_drj": second_order_walk("drj", 1024.0),
    "walk_trials_summary": walk_trials_summary,
    "neighbor_sample_uniform": neighbor_sample_uniform,
    "neighbor_sample_typed": neighbor_sample_typed,
    "neighbor_sample_types": neighbor_sample_types,
    "neighbor_sample_rows": neighbor_sample_rows,
    "neighbor_blocks": neighbor_blocks,
    "negatives_uniform": negatives_uniform_query,
    "negatives_same_brand": negatives_same_brand,
    "negatives_in_batch": negatives_in_batch_query,
    "negatives_hierarchical": negatives_by_shard("hierarchical"),
    "negatives_naive_shards": negatives_by_shard("naive"),
}

_LIST = "(SELECT string_agg(x::VARCHAR, ',' ORDER BY x) FROM (SELECT unnest(l) AS x))"
_WALK = """WITH RECURSIVE {graph}, adj AS (SELECT src, list(dst ORDER BY dst) AS l FROM {name} GROUP BY src),
 w AS (SELECT (src * 4 + r)::BIGINT AS wid, src AS start, src AS cur, [src] AS path, 0 AS step FROM (SELECT DISTINCT src FROM {name}), range(4) t(r)
  UNION ALL SELECT wid, start, l[floor({u} * len(l))::INT + 1], list_append(path, l[floor({u} * len(l))::INT + 1]), step + 1 FROM w JOIN adj ON adj.src = w.cur WHERE step < 5)"""
_U = draw_sql(11, "wid", "step + 1")
_WALKED = _WALK.format(graph=G3, name="g3", u=_U) + ", done AS (SELECT wid, start, path FROM w WHERE step = 5)"
_SQL_SAMPLE = """row_number() OVER (PARTITION BY {by} ORDER BY {d}, dst)"""
_META_STEPS = "[0, 6, 1, 6]"

ORACLE_SQL = {
    "type_codec_roundtrip": "SELECT p_partkey, p_size, (p_size::BIGINT << 48) | p_partkey AS code, p_size AS ntype, p_partkey AS nid FROM part",
    "adjacency_encoded": f"WITH {G5} SELECT src AS nid, count(*) AS degree, string_agg(dst::VARCHAR, ',' ORDER BY dst) AS codes FROM g5 GROUP BY src",
    "adjacency_typed_baseline": f"WITH {G5} SELECT src AS nid, (dst >> 48)::INT AS t, count(*) AS n, min(dst) AS least FROM g5 GROUP BY 1, 2",
    "type_overhead": f"WITH {G5}, per AS (SELECT DISTINCT src, dst >> 48 AS t FROM g5) SELECT 4::INT AS int_bytes, count(DISTINCT src) AS nodes, count(DISTINCT t) AS types, count(DISTINCT src) * count(DISTINCT t) * 4 AS bound, count(*) * 4 AS saved, 0::BIGINT AS encoded FROM per",
    "typed_neighbor_range": f"WITH {G5} SELECT src AS nid, string_agg((dst & 281474976710655)::VARCHAR, ',' ORDER BY dst) AS parts FROM g5 WHERE dst >> 48 = 1 GROUP BY src",
    "dataset_stats_graph": f"""WITH {G1}, {G3}, {G5}, g2 AS (SELECT DISTINCT src, dst FROM (
  SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey, l_linenumber, l_partkey) AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey) WHERE dst IS NOT NULL AND src != dst),
 a AS (SELECT 'purchases' AS graph, src AS s, (1::BIGINT << 48) | dst AS d FROM g1 UNION ALL SELECT 'part_sequences', src, dst FROM g2 UNION ALL SELECT 'event_steps', src, dst FROM g3 UNION ALL SELECT 'schema', src, dst FROM g5)
SELECT graph, nodes, edges FROM (SELECT graph, count(*) AS edges FROM a GROUP BY 1) JOIN (SELECT graph, count(DISTINCT n) AS nodes FROM (SELECT graph, s AS n FROM a UNION ALL SELECT graph, d FROM a) GROUP BY 1) USING (graph)""",
    "dataset_stats_sparse": f"""WITH {G1}, d AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents), p AS (SELECT DISTINCT src, dst FROM g1)
SELECT 'tokens' AS data, count(DISTINCT w) AS dimension, count(DISTINCT doc_id) AS samples, count(*) AS nonzeros FROM d
UNION ALL SELECT 'pairs', count(DISTINCT src) + count(DISTINCT dst) + count(DISTINCT c_mktsegment), count(*), 3 * count(*) FROM p JOIN customer ON src = c_custkey""",
    "partition_modulo": f"WITH {G3}, n AS (SELECT src AS nid FROM g3 UNION SELECT dst FROM g3), s AS (SELECT nid % 8 AS part, count(*) AS c FROM n GROUP BY 1) SELECT (SELECT round(avg(CASE WHEN src % 8 != dst % 8 THEN 1.0 ELSE 0.0 END), 6) FROM g3) AS cut_ratio, round(max(c) / (sum(c) / 8), 6) AS balance, count(*) AS parts FROM s",
    "partition_random": f"WITH {G3}, n AS (SELECT nid, floor({draw_sql(7, 'nid')} * 8)::INT AS part FROM (SELECT src AS nid FROM g3 UNION SELECT dst FROM g3)), s AS (SELECT part, count(*) AS c FROM n GROUP BY 1) SELECT (SELECT round(avg(CASE WHEN a.part != b.part THEN 1.0 ELSE 0.0 END), 6) FROM g3 JOIN n a ON src = a.nid JOIN n b ON dst = b.nid) AS cut_ratio, round(max(c) / (sum(c) / 8), 6) AS balance, count(*) AS parts FROM s",
    "its_prefix": f"WITH {G3} SELECT src, dst, sum(weight) OVER (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING) AS prefix FROM g3",
    "transition_probs_second_order": f"""WITH {G3}, s AS (SELECT a.src AS t, a.dst AS v, b.dst AS x, b.weight * CASE WHEN b.dst = a.src THEN {1 / P} WHEN n.dst IS NOT NULL THEN 1.0 ELSE {1 / Q} END::DOUBLE AS a
 FROM g3 a JOIN g3 b ON a.dst = b.src LEFT JOIN g3 n ON n.src = a.src AND n.dst = b.dst), z AS (SELECT *, a / sum(a) OVER (PARTITION BY t, v) AS prob FROM s)
SELECT t, v, count(*) AS n, round(max(prob), 6) AS most, round(sum(CASE WHEN x = t THEN prob ELSE 0 END), 6) AS back FROM z GROUP BY t, v""",
    "expected_trials_vanilla": f"""WITH {G3}, e AS (SELECT src, dst FROM g3), c AS (
 SELECT a.src AS t, a.dst AS v, sum((b.dst = a.src)::INT) AS n0, sum((b.dst != a.src AND n.dst IS NOT NULL)::INT) AS n1, sum((b.dst != a.src AND n.dst IS NULL)::INT) AS n2
 FROM e a JOIN e b ON a.dst = b.src LEFT JOIN e n ON n.src = a.src AND n.dst = b.dst GROUP BY 1, 2)
SELECT n0::BIGINT AS n0, n1::BIGINT AS n1, n2::BIGINT AS n2, count(*) AS arcs, round({max(1 / P, 1.0, 1 / Q)}::DOUBLE * (n0 + n1 + n2) / (n0 * {1 / P}::DOUBLE + n1 + n2 * {1 / Q}::DOUBLE), 6) AS trials FROM c GROUP BY 1, 2, 3, trials""",
    "expected_trials_drj": f"""WITH RECURSIVE {G3}, c AS (SELECT DISTINCT n0, n1, n2 FROM (
 SELECT a.src, a.dst, sum((b.dst = a.src)::INT)::BIGINT AS n0, sum((b.dst != a.src AND n.dst IS NOT NULL)::INT)::BIGINT AS n1, sum((b.dst != a.src AND n.dst IS NULL)::INT)::BIGINT AS n2
 FROM g3 a JOIN g3 b ON a.dst = b.src LEFT JOIN g3 n ON n.src = a.src AND n.dst = b.dst GROUP BY 1, 2)),
 r AS (SELECT n0, n1, n2, n0 AS a, n1 AS b, n2 AS c, 1.0::DOUBLE AS p FROM c
  UNION ALL SELECT n0, n1, n2, a, b, c, sum(p) FROM (
   SELECT n0, n1, n2, a - (k = 0)::INT AS a, b - (k = 1)::INT AS b, c - (k = 2)::INT AS c,
    p * [a, b, c][k + 1] * (1024 - [1, 1, 1024][k + 1]) / (1024.0::DOUBLE * (a + b + c) + (n0 - a) + (n1 - b) + (n2 - c) * 1024) AS p
   FROM r, range(3) t(k) WHERE [a, b, c][k + 1] > 0 AND k < 2) GROUP BY ALL)
SELECT n0, n1, n2, round(sum(p), 4) AS trials FROM r GROUP BY 1, 2, 3""",
    "walk_uniform": _WALKED + " SELECT wid, start, array_to_string(path, ',') AS path FROM done",
    "walk_metapath": f"""WITH RECURSIVE {G5}, adj AS (SELECT src, dst >> 48 AS t, list(dst ORDER BY dst) AS l FROM g5 GROUP BY 1, 2),
 w AS (SELECT c_custkey * 2 + r AS wid, c_custkey AS start, c_custkey AS cur, [c_custkey] AS path, 0 AS step FROM customer, range(2) t(r)
  UNION ALL SELECT wid, start, l[floor({draw_sql(12, "wid", "step + 1")} * len(l))::INT + 1], list_append(path, l[floor({draw_sql(12, "wid", "step + 1")} * len(l))::INT + 1]), step + 1
  FROM w JOIN adj ON adj.src = w.cur AND adj.t = {_META_STEPS}[(step + 1) % 4 + 1] WHERE step < 4)
SELECT wid, start, array_to_string(arg_max(path, step), ',') AS path FROM w GROUP BY wid, start""",
    "visit_counts": _WALKED + ", v AS (SELECT start, unnest(path[2:]) AS x FROM done), c AS (SELECT start, x, count(*) AS cnt FROM v WHERE x != start GROUP BY 1, 2) SELECT start, x, cnt, round(cnt / sum(cnt) OVER (PARTITION BY start), 6) AS l1w FROM c",
    "neighbor_sample_uniform": f"WITH {G3}, r AS (SELECT *, {draw_sql(21, 'src', 'dst', 'dst >> 32')} AS d FROM g3), k AS (SELECT *, {_SQL_SAMPLE.format(by='src', d='d')} AS n FROM r) SELECT src AS nid, string_agg(dst::VARCHAR, ',' ORDER BY n) AS sample FROM k WHERE n <= 5 GROUP BY src",
    "neighbor_sample_typed": f"WITH {G5}, r AS (SELECT *, {draw_sql(22, 'src', 'dst', 'dst >> 32')} AS d FROM g5 WHERE dst >> 48 = 1), k AS (SELECT *, {_SQL_SAMPLE.format(by='src', d='d')} AS n FROM r) SELECT src AS nid, string_agg((dst & 281474976710655)::VARCHAR, ',' ORDER BY n) AS sample FROM k WHERE n <= 3 GROUP BY src",
    "neighbor_sample_rows": f"WITH {G3}, r AS (SELECT *, {draw_sql(21, 'src', 'dst', 'dst >> 32')} AS d FROM g3), k AS (SELECT *, {_SQL_SAMPLE.format(by='src', d='d')} AS n FROM r) SELECT src, dst, weight FROM k WHERE n <= 5",
    "negatives_uniform": f"""WITH {G1}, p AS (SELECT DISTINCT src AS u, dst AS i FROM g1), pool AS (SELECT p_partkey AS rid, row_number() OVER (ORDER BY p_partkey) - 1 AS place FROM part),
 d AS (SELECT u, i, k, floor({draw_sql(31, "u", "i", "k")} * (SELECT count(*) FROM pool))::BIGINT AS place FROM p, range(2) t(k))
SELECT u, i, k::INT AS k, rid AS neg FROM d JOIN pool USING (place) WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.u = d.u AND p.i = pool.rid)""",
    "neighbor_sample_types": f"WITH {G5}, r AS (SELECT *, {draw_sql(24, 'src', 'dst', 'dst >> 32')} AS d FROM g5 WHERE dst >> 48 IN (2, 3, 5)), k AS (SELECT *, {_SQL_SAMPLE.format(by='src', d='d')} AS n FROM r) SELECT src AS nid, string_agg(dst::VARCHAR, ',' ORDER BY n) AS sample FROM k WHERE n <= 4 GROUP BY src",
    "negatives_same_brand": f"""WITH {G1}, p AS (SELECT DISTINCT src AS u, dst AS i FROM g1), pool AS (SELECT p_partkey AS rid, p_brand, row_number() OVER (PARTITION BY p_brand ORDER BY p_partkey) - 1 AS place, count(*) OVER (PARTITION BY p_brand) AS size FROM part),
 d AS (SELECT u, i, 0 AS k, p_brand, floor({draw_sql(34, "u", "i", "0")} * size)::BIGINT AS place FROM p JOIN pool ON rid = i)
SELECT u, i, k::INT AS k, rid AS neg FROM (SELECT d.u, d.i, d.k, d.p_brand, d.place FROM d) d JOIN pool ON pool.p_brand = d.p_brand AND pool.place = d.place WHERE NOT EXISTS (SELECT 1 FROM p WHERE p.u = d.u AND p.i = pool.rid)""",
    "negatives_in_batch": f"""WITH e AS (SELECT DISTINCT event_id // 8 AS batch, user_id AS u, (props::JSON->>'k')::BIGINT AS i FROM events), o AS (SELECT DISTINCT batch, i AS neg FROM e),
 g AS (SELECT batch, u, i, neg FROM e JOIN o USING (batch) WHERE NOT EXISTS (SELECT 1 FROM e m WHERE m.batch = e.batch AND m.u = e.u AND m.i = o.neg)),
 r AS (SELECT *, row_number() OVER (PARTITION BY batch, u, i ORDER BY {draw_sql(35, "u", "i", "neg")}, neg) - 1 AS k FROM g) SELECT batch, u, i, k::INT AS k, neg FROM r WHERE k < 3""",
    "negatives_hierarchical": f"""WITH {G1}, pool AS (SELECT dst AS rid, count(*) AS w, CASE WHEN dst % 10 = 0 THEN 0 ELSE 1 END AS part FROM g1 GROUP BY 1), x AS (SELECT {draw_sql(33, "o_custkey", "o_orderkey", "k")} AS x FROM orders, range(2) t(k)),
 s AS (SELECT sum(w) FILTER (part = 0) / sum(w) AS hi FROM pool) SELECT CASE WHEN x < hi THEN 0 ELSE 1 END::INT AS part, count(*) AS drawn FROM x, s GROUP BY 1""",
    "negatives_naive_shards": f"WITH x AS (SELECT {draw_sql(33, 'o_custkey', 'o_orderkey', 'k')} AS x FROM orders, range(2) t(k)) SELECT CASE WHEN x < 0.5 THEN 0 ELSE 1 END::INT AS part, count(*) AS drawn FROM x GROUP BY 1",
}
