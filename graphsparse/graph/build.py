"""Graphs on the given tables. Edges are (src, dst, etype, weight); nodes carry their type in the id where there are several."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.codec import encode_type

#: Node types of the schema graph.
CUSTOMER, PART, SUPPLIER, NATION, REGION, BRAND, ORDER = range(7)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bipartite customer to part graph: edge type by return flag, weight the quantity."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_returnflag")
    flag = F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 1).otherwise(2)
    return line.join(o, line.l_orderkey == o.o_orderkey).groupBy(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst"), flag.alias("etype")).agg(F.sum("l_quantity").alias("weight"))


def pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct (u, i) of the purchase graph."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("u"))
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("i"))
    return line.join(o, line.l_orderkey == o.o_orderkey).select("u", "i").distinct()


def part_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part to next part of the same customer, in order of purchase, weighted by count."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey", "l_linenumber", "l_partkey")
    steps = line.join(o, line.l_orderkey == o.o_orderkey).select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"))
    return steps.where("dst is not null and src != dst").groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def event_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Key to next key of the same user's events, weighted by count."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = e.select(F.col("k").alias("src"), F.lead("k").over(w).alias("dst"))
    return steps.where("dst is not null and src != dst").groupBy("src", "dst").agg(F.count(F.lit(1)).cast("double").alias("weight"))


def nearest_vectors(spark: SparkSession, sf_dir: str, k: int = 4) -> DataFrame:
    """Undirected graph of the k nearest unit vectors by cosine, from blocks of vectors against broadcast blocks."""
    from graphsparse.params.ops import nearest

    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("rid"), F.col("embedding").alias("vec"))
    near = nearest(v, v, k, exclude_self=True).select(F.col("q").alias("src"), F.col("rid").alias("dst"))
    return undirected(near.withColumn("weight", F.lit(1.0)))


def undirected(edges: DataFrame) -> DataFrame:
    """Both directions of every edge, each once, with the greater weight."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight")
    return edges.select("src", "dst", "weight").unionByName(back).groupBy("src", "dst").agg(F.max("weight").alias("weight"))


def schema_links(spark: SparkSession, sf_dir: str, types: list[int] | None = None) -> DataFrame:
    """All key links between typed nodes, both directions: src, dst are codes. With ``types``, those between nodes of
    these types, of which other tables aren't read."""
    t = lambda name: table(spark, sf_dir, name)
    code = lambda kind, col: encode_type(F.lit(kind), F.col(col).cast("long"), checked=False)
    part = lambda: t("part").withColumn("brand", F.regexp_extract("p_brand", r"(\d+)$", 1).cast("long"))
    links = [
        (CUSTOMER, "o_custkey", ORDER, "o_orderkey", lambda: t("orders")),
        (ORDER, "l_orderkey", PART, "l_partkey", lambda: t("lineitem")),
        (PART, "l_partkey", SUPPLIER, "l_suppkey", lambda: t("lineitem")),
        (CUSTOMER, "c_custkey", NATION, "c_nationkey", lambda: t("customer")),
        (SUPPLIER, "s_suppkey", NATION, "s_nationkey", lambda: t("supplier")),
        (NATION, "n_nationkey", REGION, "n_regionkey", lambda: t("nation")),
        (PART, "p_partkey", BRAND, "brand", part),
    ]
    one = None
    for a, x, b, y, of in links:
        if types is None or {a, b} <= set(types):
            got = of().select(code(a, x).alias("src"), code(b, y).alias("dst"))
            one = got if one is None else one.unionByName(got)
    one = one.distinct()
    return one.unionByName(one.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def schema_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All key links between typed nodes, both directions: src, dst are codes."""
    return schema_links(spark, sf_dir)
