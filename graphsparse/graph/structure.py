"""Structural similarity: how alike the degree sequences of two nodes' rings are, and walks over that.

Rings grow by joins; candidate partners of a node are those next to it in order of degree (a bounded window on each
side, as comparing all pairs would be quadratic); the distance of two sorted degree sequences is a time warp whose
local cost is max/min - 1, summed over rings 0..k. A sequence is kept as runs of equal degrees with their lengths, and
matching two runs costs as often as the longer one is long: rings of any size are compared whole.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.plans.lineage import keep
from graphsparse.sample.walk import starts, walk_first_order


def warp(a: np.ndarray, b: np.ndarray) -> float:
    """Dynamic time warp of two sorted sequences of runs (degree, length)."""
    cost = (np.maximum.outer(a[:, 0], b[:, 0]) / np.minimum.outer(a[:, 0], b[:, 0]) - 1) * np.maximum.outer(a[:, 1], b[:, 1])
    # plain floats: single items of arrays cost many times their sum
    last = [0.0] + [math.inf] * len(b)
    for costs in cost.tolist():
        row = [math.inf]
        for j, c in enumerate(costs):
            row.append(c + min(last[j], row[j], last[j + 1]))
        last = row
    return last[-1]


def rings(edges: DataFrame, k: int) -> DataFrame:
    """(nid, ring, degrees): runs (degree, length) of the sorted degrees of the nodes first reached after ``ring`` steps."""
    e = keep(edges.select("src", "dst").distinct())
    degree = keep(e.groupBy(F.col("src").alias("nid")).agg(F.count(F.lit(1)).cast("double").alias("deg")))
    seen = keep(degree.select(F.col("nid"), F.col("nid").alias("at"), F.lit(0).alias("ring")))
    last = seen
    for r in range(1, k + 1):
        step = last.join(e.select(F.col("src").alias("at"), F.col("dst").alias("to")), "at").select("nid", F.col("to").alias("at")).distinct()
        last = keep(step.join(seen.select("nid", "at"), ["nid", "at"], "left_anti").withColumn("ring", F.lit(r)))
        seen = keep(seen.unionByName(last))
    runs = seen.join(degree.withColumnRenamed("nid", "at"), "at").groupBy("nid", "ring", "deg").agg(F.count(F.lit(1)).cast("double").alias("length"))
    return runs.groupBy("nid", "ring").agg(F.sort_array(F.collect_list(F.array("deg", "length"))).alias("degrees"))


def structural_layers(edges: DataFrame, k: int, window: int = 4, of: Callable[[Column], Column] | None = None) -> DataFrame:
    """(layer, src, dst, weight): exp(-distance) between candidate pairs; a layer holds the pairs with all its rings.
    With ``of``, a condition on nodes, only the pairs from such nodes are compared and returned."""
    r = keep(rings(edges, k))
    own = r.groupBy("nid").agg(F.map_from_entries(F.collect_list(F.struct("ring", "degrees"))).alias("rings"))
    degree = r.where("ring = 0").select("nid", F.get("degrees", F.lit(0))[0].alias("deg"))
    # groups of equal degree bits keep the order's windows in many partitions
    order = Window.partitionBy(F.floor(F.log2("deg"))).orderBy("deg", "nid")
    ahead = degree.select("nid", *[F.lead("nid", j).over(order).alias(f"o{j}") for j in range(1, window + 1)])
    near = ahead.select("nid", F.explode(F.array(*[f"o{j}" for j in range(1, window + 1)])).alias("other")).where("other is not null")
    if of is not None:
        near = near.where(of(F.col("nid")) | of(F.col("other")))
    pairs = near.join(own, "nid").join(own.select(F.col("nid").alias("other"), F.col("rings").alias("rings2")), "other")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for u, v, x, y in zip(*(b.column(c).to_pylist() for c in ("nid", "other", "rings", "rings2")), strict=True):
                x, y, f = dict(x), dict(y), 0.0
                for layer in range(k + 1):
                    if layer not in x or layer not in y:
                        break
                    f += warp(np.array(x[layer]), np.array(y[layer]))
                    rows += [(layer, u, v, float(np.exp(-f))), (layer, v, u, float(np.exp(-f)))]
            cols = list(zip(*rows, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int64(), pa.int64(), pa.float64()), strict=True)], ["layer", "src", "dst", "weight"])

    out = pairs.select("nid", "other", "rings", "rings2").mapInArrow(run, "layer int, src long, dst long, weight double")
    return out if of is None else out.where(of(F.col("src")))


def structural_walks(edges: DataFrame, k: int, num_walks: int, length: int, seed: int, stay: float = 0.3) -> DataFrame:
    """(wid, start, path): walks over all layers at once. A node of a layer is a code layer * 2**40 + id; its edges are
    the layer's similarities, with the probability of staying, and the links to the layers above and below."""
    layers = keep(structural_layers(edges, k))
    code = lambda layer, node: layer.cast("long") * (1 << 40) + node
    mean = layers.groupBy("layer").agg(F.avg("weight").alias("mean"))
    within = layers.join(layers.groupBy("layer", "src").agg(F.sum("weight").alias("z")), ["layer", "src"]).select(code(F.col("layer"), F.col("src")).alias("src"), code(F.col("layer"), F.col("dst")).alias("dst"), (F.col("weight") / F.col("z") * stay).alias("weight"))
    heavy = layers.join(F.broadcast(mean), "layer").groupBy("layer", "src").agg(F.sum((F.col("weight") > F.col("mean")).cast("int")).alias("g"))  # a row for each layer
    up_w = F.log(F.lit(2.718281828) + F.col("g"))
    up = heavy.join(heavy.select((F.col("layer") - 1).alias("layer"), "src", F.lit(1).alias("has")), ["layer", "src"], "left")
    change = 1 - stay
    ups = up.where("has = 1").select(code(F.col("layer"), F.col("src")).alias("src"), code(F.col("layer") + 1, F.col("src")).alias("dst"), (F.when(F.col("layer") > 0, up_w / (up_w + 1)).otherwise(F.lit(1.0)) * change).alias("weight"))
    downs = up.where("layer > 0").select(code(F.col("layer"), F.col("src")).alias("src"), code(F.col("layer") - 1, F.col("src")).alias("dst"), (F.when(F.col("has") == 1, 1 / (up_w + 1)).otherwise(F.lit(1.0)) * change).alias("weight"))
    from graphsparse.graph.store import build_adjacency

    adj = keep(build_adjacency(within.unionByName(ups).unionByName(downs)))
    nodes = layers.where("layer = 0").select(F.col("src").alias("nid")).distinct()
    w = walk_first_order(adj, starts(nodes, num_walks), length, seed, weighted=True)
    flat = F.transform("path", lambda x: x % (1 << 40))
    return w.select("wid", "start", F.filter(flat, lambda x, k: (k == 0) | (x != F.get(flat, k - 1))).alias("path"))
