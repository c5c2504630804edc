"""Adjacency storage: one sorted list of typed codes per node, its baseline of one list per type, and what types cost.

A hub's list is cut into chunks of bounded length, so no list outgrows a task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsparse.codec import decode_type, type_range

CHUNK = 100_000


def build_adjacency(edges: DataFrame, weight: str | None = "weight", chunk: int | None = None) -> DataFrame:
    """(nid, nbr): neighbours as (code, w), sorted by code. With ``chunk`` also a chunk number, from a hash of the
    neighbour, so that a hub is several rows, each sorted."""
    w = F.col(weight).cast("double") if weight and weight in edges.columns else F.lit(1.0)
    rows = edges.select(F.col("src").alias("nid"), F.col("dst").alias("code"), w.alias("w"))
    listed = F.array_sort(F.collect_list(F.struct("code", "w"))).alias("nbr")
    if chunk is None:
        return rows.groupBy("nid").agg(listed)
    n = rows.groupBy("nid").agg(F.ceil(F.count(F.lit(1)) / chunk).alias("parts"))
    rows = rows.join(n, "nid").withColumn("chunk", F.pmod(F.xxhash64("code"), F.col("parts")).cast("int"))
    return rows.groupBy("nid", "chunk").agg(listed)


def build_typed_adjacency(edges: DataFrame) -> DataFrame:
    """Baseline: (nid, lists): a map from type to a list of ids, as stores without type bits keep."""
    rows = edges.select(F.col("src").alias("nid"), decode_type(F.col("dst")).alias("t"), F.col("dst").alias("code"))
    per = rows.groupBy("nid", "t").agg(F.array_sort(F.collect_list("code")).alias("codes"))
    return per.groupBy("nid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("t", "codes")))).alias("lists"))


def of_type(nbr: Column, ntype: int | Column) -> Column:
    """The contiguous run of a sorted neighbour list that has the type."""
    if isinstance(ntype, int):
        lo, hi = (F.lit(x) for x in type_range(ntype))
    else:
        lo, hi = F.shiftleft(ntype.cast("long"), 48), F.shiftleft((ntype + 1).cast("long"), 48)
    return F.filter(nbr, lambda x: (x["code"] >= lo) & (x["code"] < hi))


def type_overhead(edges: DataFrame, int_bytes: int = 4) -> DataFrame:
    """Bytes that per-type lists spend on types and type bits save: an upper bound for a full table of nodes by types,
    and what the lists present here take."""
    per = edges.select("src", decode_type(F.col("dst")).alias("t")).distinct().groupBy().agg(F.count(F.lit(1)).alias("lists"), F.countDistinct("t").alias("types"), F.countDistinct("src").alias("nodes"))
    return per.select(F.lit(int_bytes).cast("int").alias("int_bytes"), "nodes", "types", (F.col("nodes") * F.col("types") * int_bytes).alias("bound"), (F.col("lists") * int_bytes).alias("saved"), F.lit(0).cast("long").alias("encoded"))


def storage_bound(nodes: int, types: int, int_bytes: int) -> int:
    """Bytes of a full table of types by nodes."""
    return nodes * types * int_bytes
