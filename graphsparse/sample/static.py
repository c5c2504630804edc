"""Picking an edge by its weight alone: inverse transform sampling, the alias method and plain rejection."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def its_prefix(edges: DataFrame) -> DataFrame:
    """Row form of inverse transform sampling: prefix sums of the weights of each node's edges, by code."""
    w = Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, 0)
    return edges.select("src", "dst", F.col("weight").cast("double").alias("weight")).withColumn("prefix", F.sum("weight").over(w))


def its_pick(nbr: Column, u: Column) -> Column:
    """The first neighbour whose prefix sum exceeds u times the total; null for an empty list."""
    total = F.aggregate(nbr, F.lit(0.0), lambda s, x: s + x["w"])
    # the goal is part of the state, as a function over the elements would compute it anew for each of them
    state = F.struct(F.lit(0.0).alias("s"), F.lit(None).cast("long").alias("c"), (u * total).alias("t"))
    found = F.aggregate(nbr, state, lambda a, x: F.struct((a["s"] + x["w"]).alias("s"), F.coalesce(a["c"], F.when(a["s"] + x["w"] > a["t"], x["code"])).alias("c"), a["t"].alias("t")), lambda a: a["c"])
    return F.coalesce(found, F.element_at(F.filter(nbr, lambda x: x["w"] > 0), -1)["code"])


def alias_arrays(w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Acceptance probabilities and alias places of a weight vector."""
    n = len(w)
    prob, alias = np.ones(n), np.arange(n)
    total = float(w.sum())
    if n == 0 or total <= 0:
        return prob, alias
    scaled = w * n / total
    small = [k for k in range(n) if scaled[k] < 1]
    large = [k for k in range(n) if scaled[k] >= 1]
    while small and large:
        s, g = small.pop(), large[-1]
        prob[s], alias[s] = scaled[s], g
        scaled[g] -= 1 - scaled[s]
        if scaled[g] < 1:
            small.append(large.pop())
    return prob, alias


def build_alias(adj: DataFrame) -> DataFrame:
    """(nid, nbr, prob, alias) of an adjacency."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            probs, aliases = [], []
            for nbr in b.column("nbr").to_pylist():
                p, a = alias_arrays(np.array([x["w"] for x in nbr], float))
                probs.append(p)
                aliases.append(a.astype(np.int32))
            yield pa.RecordBatch.from_arrays([b.column("nid"), b.column("nbr"), pa.array(probs, pa.list_(pa.float64())), pa.array(aliases, pa.list_(pa.int32()))], ["nid", "nbr", "prob", "alias"])

    return adj.select("nid", "nbr").mapInArrow(run, "nid long, nbr array<struct<code:long,w:double>>, prob array<double>, alias array<int>")


def alias_pick(nbr: Column, prob: Column, alias: Column, u1: Column, u2: Column) -> Column:
    """One neighbour by two uniform numbers in constant time."""
    k = F.floor(u1 * F.size(nbr)).cast("int")
    return F.get(nbr, F.when(u2 < F.get(prob, k), k).otherwise(F.get(alias, k)))["code"]


def reject_pick(w: np.ndarray, draws: Iterator[float]) -> tuple[int, int]:
    """A place by weight from uniform candidates kept with probability w / max; and the trials it took."""
    top, trials = float(w.max()), 0
    while True:
        trials += 1
        k = min(int(next(draws) * len(w)), len(w) - 1)
        if next(draws) * top < w[k]:
            return k, trials
