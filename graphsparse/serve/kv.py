"""Serving: the online key-value snapshot, ranking of candidates, precomputed node vectors and how stale they are."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsparse.params.ops import dot
from graphsparse.params.table import changed_since, merge_deltas
from graphsparse.plans.lineage import small


def serve_topk(requests: DataFrame, users: DataFrame, items: DataFrame, k: int) -> DataFrame:
    """(req, u, i, score, rank): each request's best k candidates; unknown users or items score nothing. A request's
    candidates are few, so they are ranked in an array, without another shuffle."""
    u = users.select(F.col("rid").alias("u"), F.col("vec").alias("uvec"))
    i = items.select(F.col("rid").alias("i"), F.col("vec").alias("ivec"))
    flat = requests.select("req", "u", F.explode("candidates").alias("i")).join(small(u), "u").join(small(i), "i")
    s = flat.select("req", "u", "i", F.round(dot(F.col("uvec"), F.col("ivec")), 6).alias("score"))
    best = s.groupBy("req", "u").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("neg"), "i"))), 1, k).alias("best"))
    return best.select("req", "u", F.posexplode("best").alias("r", "x")).select("req", "u", F.col("x.i").alias("i"), (-F.col("x.neg")).alias("score"), (F.col("r") + 1).alias("rank"))


def drift(old: DataFrame, new: DataFrame) -> DataFrame:
    """(rid, cosine) between stored and fresh vectors."""
    j = old.select("rid", F.col("vec").alias("a")).join(new.select("rid", F.col("vec").alias("b")), "rid")
    norm = lambda v: F.sqrt(dot(v, v))
    return j.select("rid", F.try_divide(dot(F.col("a"), F.col("b")), norm(F.col("a")) * norm(F.col("b"))).alias("cosine"))


def topk_overlap(old: DataFrame, new: DataFrame) -> DataFrame:
    """(q, overlap): the share of a query's ranked items (q, rid) that both rankings have."""
    n = old.groupBy("q").agg(F.count(F.lit(1)).alias("n"))
    both = old.select("q", "rid").join(new.select("q", "rid"), ["q", "rid"]).groupBy("q").agg(F.count(F.lit(1)).alias("b"))
    return n.join(both, "q", "left").select("q", (F.coalesce("b", F.lit(0)) / F.col("n")).alias("overlap"))


class KVStore:
    """An online snapshot held by a serving process: vectors without optimizer state, refreshed by deltas."""

    def __init__(self) -> None:
        self.rows: dict[int, np.ndarray] = {}
        self.version = -1

    def load(self, log: DataFrame, limit: int = 5_000_000) -> None:
        """Reads what changed since the last load; refuses more rows than a process may hold."""
        rows = merge_deltas(log) if self.version < 0 else changed_since(log, self.version)
        if rows.limit(limit + 1).count() > limit:
            raise ValueError("more rows than one serving process holds; shard the store")
        for r in rows.toLocalIterator():
            self.rows[r["rid"]] = np.array(r["vec"], np.float32)
            self.version = max(self.version, r["ver"])

    def rank(self, user: int, candidates: list[int], k: int) -> list[tuple[int, float]]:
        """One request, from memory."""
        u = self.rows.get(user)
        if u is None:
            return []
        known = [c for c in candidates if c in self.rows]
        scores = np.stack([self.rows[c] for c in known]) @ u if known else np.zeros(0)
        order = np.lexsort((known, -scores))[:k]
        return [(known[j], float(scores[j])) for j in order]
