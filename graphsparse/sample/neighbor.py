"""Neighbour sampling: fixed-size samples per node, uniform or weighted, by type or predicate, over several layers.

Every neighbour gets a keyed number and the n smallest are the sample without replacement; with replacement, n keyed
places are drawn. Samples need no second pass over the edges and don't depend on the partitioning.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.graph.store import of_type
from graphsparse.rng import draw, mixed_np

NBR = "array<struct<code:long,w:double>>"


def sample_list(nbr: Column, n: int, seed: int, node: Column, how: str = "uniform", replace: bool = False) -> Column:
    """A sample of a neighbour list, as a list of (code, w)."""
    if replace:
        return F.when(F.size(nbr) > 0, F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda k: F.get(nbr, F.floor(draw(seed, node, k) * F.size(nbr)).cast("int"))))
    u = lambda x: draw(seed, node, x["code"], F.shiftright(x["code"], 32))
    key = (lambda x: -F.log(F.greatest(u(x), F.lit(1e-12))) / x["w"]) if how == "weighted" else u
    ranked = F.array_sort(F.transform(nbr, lambda x: F.struct(key(x).alias("k"), x["code"].alias("code"), x["w"].alias("w"))))
    return F.transform(F.slice(ranked, 1, n), lambda x: F.struct(x["code"].alias("code"), x["w"].alias("w")))


def _smallest(n: int, seed: int):
    """The uniform sample without replacement of ``sample_list``, of whole batches of (nid, nbr)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            nid, nbr = b.column("nid").to_numpy(), b.column("nbr")
            bounds = np.asarray(nbr.offsets).astype(np.int64)
            inner, bounds = nbr.flatten(), bounds - bounds[0]
            code, size = inner.field("code").to_numpy(), np.diff(bounds)
            owner = np.repeat(np.arange(len(size)), size)
            key = mixed_np(seed, nid[owner], code, code >> 32)
            order = np.lexsort((inner.field("w").to_numpy(), code, key, owner))
            order = order[np.arange(len(order)) - bounds[owner] < n]
            ends = np.concatenate([[0], np.cumsum(np.minimum(size, n))])
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), inner.take(pa.array(order)))
            yield pa.RecordBatch.from_arrays([b.column("nid"), lists], ["nid", "nbr"])

    return run


def sample_neighbors(adj: DataFrame, nodes: DataFrame | None, n: int | None, seed: int, how: str = "uniform", replace: bool = False, ntype: int | list[int] | None = None) -> DataFrame:
    """(nid, nbr): a sample for each of ``nodes`` (nid), of one type or several; ``n=None`` is the whole neighbourhood."""
    base = adj if nodes is None else nodes.select("nid").distinct().join(adj, "nid", "left")
    nbr = F.coalesce(F.col("nbr"), F.array().cast(NBR))
    if isinstance(ntype, list):
        nbr = F.concat(*[of_type(nbr, t) for t in sorted(set(ntype))])
    elif ntype is not None:
        nbr = of_type(nbr, ntype)
    if n is not None and how == "uniform" and not replace:
        return base.select("nid", nbr.alias("nbr")).mapInArrow(_smallest(n, seed), f"nid long, nbr {NBR}")
    return base.select("nid", (nbr if n is None else F.coalesce(sample_list(nbr, n, seed, F.col("nid"), how, replace), nbr)).alias("nbr"))


def sample_rows(edges: DataFrame, n: int, seed: int, where: Column | None = None) -> DataFrame:
    """Row form for graphs with hubs: (src, dst, weight) of the n smallest draws of each node. Rows beyond the n-th of
    a task are cut before the shuffle by Spark's partial window-group limit."""
    e = edges if where is None else edges.where(where)
    w = Window.partitionBy("src").orderBy("d_", "dst")
    return e.withColumn("d_", draw(seed, "src", "dst", F.shiftright("dst", 32))).withColumn("r_", F.row_number().over(w)).where(F.col("r_") <= n).drop("d_", "r_")


def sample_blocks(adj: DataFrame, seeds: DataFrame, fanouts: list[int | None], seed: int) -> DataFrame:
    """(layer, nid, nbr): layer 1 for the seeds, layer 2 for what layer 1 sampled, ...; a node once in each layer."""
    frontier, out = seeds.select("nid").distinct(), None
    for layer, n in enumerate(fanouts, 1):
        block = sample_neighbors(adj, frontier, n, seed + layer).select(F.lit(layer).alias("layer"), "nid", "nbr")
        out = block if out is None else out.unionByName(block)
        frontier = frontier.unionByName(block.select(F.explode("nbr.code").alias("nid"))).distinct()
    return out


#: Edges that are cut at once to those that samples need.
CUT_ROWS = 1 << 20


def _ranked(group: np.ndarray, key: np.ndarray, dst: np.ndarray) -> np.ndarray:
    """The order of rows by group (small numbers, ascending), key (32 bits) and neighbour."""
    both = (group << 32) | key
    order = np.argsort(both)
    at = both[order]
    return np.lexsort((dst, both)) if (at[1:] == at[:-1]).any() else order


def _smallest_of(src: np.ndarray, dst: np.ndarray, fanouts: list[int], seed: int) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray]]]:
    """The nodes, and for each layer the places of its samples, node by node in their order, and how many each node has."""
    by = np.argsort(src, kind="stable")
    src, dst = src[by], dst[by]
    new = np.diff(src, prepend=src[:1] - 1) != 0
    group, first = np.cumsum(new) - 1, np.flatnonzero(new)
    out = []
    for layer, n in enumerate(fanouts, 1):
        order = _ranked(group, mixed_np(seed + layer, src, dst, dst >> 32), dst)
        order = order[np.arange(len(order)) - first[group] < n]
        out.append((by[order], np.minimum(np.diff(first, append=len(src)), n)))
    return src[first], out


def sample_layers(edges: DataFrame, fanouts: list[int], seed: int) -> DataFrame:
    """(nid, l1, l2, ...): for every node with edges (src, dst) the codes that ``sample_blocks`` samples in each layer,
    without lists of all neighbours: a task leaves of a node's edges only those that some layer's sample may have, before
    they are shuffled and after."""

    def cut(src: list[np.ndarray], dst: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        s, d = np.concatenate(src), np.concatenate(dst)
        at = np.unique(np.concatenate([x for x, _ in _smallest_of(s, d, fanouts, seed)[1]]))
        return s[at], d[at]

    def gathered(batches: Iterator[pa.RecordBatch], whole: bool) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        src, dst, n, least = [], [], 0, 0
        for b in batches:
            src.append(b.column("src").to_numpy())
            dst.append(b.column("dst").to_numpy())
            n += b.num_rows
            if n >= max(CUT_ROWS, 2 * least):
                s, d = cut(src, dst)
                if whole:
                    src, dst, n = [s], [d], len(s)
                    least = n
                else:
                    yield s, d
                    src, dst, n = [], [], 0
        if n:
            yield cut(src, dst)

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for s, d in gathered(batches, False):
            yield pa.RecordBatch.from_arrays([pa.array(s), pa.array(d)], ["src", "dst"])

    def final(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for s, d in gathered(batches, True):
            nid, layers = _smallest_of(s, d, fanouts, seed)
            lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]), pa.int32()), pa.array(d[at])) for at, size in layers]
            whole = pa.RecordBatch.from_arrays([pa.array(nid), *lists], names)
            for lo in range(0, len(nid), 10_000):
                yield whole.slice(lo, 10_000)

    names = ["nid", *(f"l{k}" for k in range(1, len(fanouts) + 1))]
    some = edges.select("src", "dst").where("src is not null and dst is not null").mapInArrow(partial, "src long, dst long")
    return some.repartition("src").mapInArrow(final, ", ".join([f"{c} array<long>" if c != "nid" else "nid long" for c in names]))
