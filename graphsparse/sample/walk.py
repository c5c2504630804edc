"""Truncated random walks: uniform, weighted, along a path of types, and second-order.

A step is a join of walkers with the adjacency of the node they stand on. Second-order walkers carry the neighbours of
the node they came from, so all trials of a step are local. Graphs below a checked size may instead be broadcast, and
whole walks made in one pass (``execution='local'``); both give the same walks, for every draw is keyed by walk, step
and trial.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsparse.codec import decode_type
from graphsparse.graph.store import build_adjacency, of_type
from graphsparse.plans.lineage import keep
from graphsparse.rng import draw, draw_np
from graphsparse.sample.secondorder import PICKERS, bias, envelope

#: Edges up to which a graph may be broadcast.
LOCAL_EDGES = 2_000_000
#: Steps between lineage cuts.
CUT = 8
WALKS = "wid long, start long, path array<long>, trials array<int>"


def starts(nodes: DataFrame, num_walks: int) -> DataFrame:
    """(wid, start) for every node and repetition; wid = node * num_walks + repetition."""
    r = F.explode(F.sequence(F.lit(0), F.lit(num_walks - 1)))
    return nodes.select(F.col("nid"), r.alias("r")).select((F.col("nid") * num_walks + F.col("r")).alias("wid"), F.col("nid").alias("start"))


def typed_adjacency(edges: DataFrame, path_types: list[int]) -> dict[int, DataFrame]:
    """For each type that walks along a path of types step to, the adjacency of the edges that they may take to it: those
    from nodes of the types before it in the path. The lists are kept, as many steps read them."""
    before: dict[int, set[int]] = {}
    for k, t in enumerate(path_types):
        before.setdefault(t, set()).add(path_types[k - 1])
    src, dst = decode_type(F.col("src")), decode_type(F.col("dst"))
    return {t: keep(build_adjacency(edges.where((dst == t) & src.isin(sorted(of))), weight=None)) for t, of in before.items()}


def walk_first_order(adj: DataFrame | dict[int, DataFrame], begin: DataFrame, length: int, seed: int, weighted: bool = False, path_types: list[int] | None = None, restart: float = 0.0) -> DataFrame:
    """(wid, start, path) of first-order walks by SQL expressions only. A walker without a permitted neighbour stops;
    with ``restart``, this share of steps goes back to the start. ``adj`` may be a ``typed_adjacency`` for ``path_types``."""
    from graphsparse.sample.static import its_pick

    w = begin.select("wid", "start", F.col("start").alias("cur"), F.array("start").alias("path"))
    for step in range(1, length):
        if isinstance(adj, dict):
            lists, nbr = adj[path_types[step % len(path_types)]], F.col("nbr")
        else:
            lists, nbr = adj, of_type(F.col("nbr"), path_types[step % len(path_types)]) if path_types else F.col("nbr")
        # weights aren't shuffled where nobody reads them
        w = w.join(lists.select(F.col("nid").alias("cur"), (nbr if weighted else nbr["code"]).alias("nbr")), "cur", "left")
        u = draw(seed, "wid", F.lit(step))
        to = its_pick(F.col("nbr"), u) if weighted else F.get("nbr", F.floor(u * F.size("nbr")).cast("int"))
        if restart:
            to = F.when(draw(seed + 1_000, "wid", F.lit(step)) < restart, F.col("start")).otherwise(to)
        w = w.select("wid", "start", F.when(F.size("nbr") > 0, to).alias("cur"), "path")
        w = w.select("wid", "start", "cur", F.when(F.col("cur").isNotNull(), F.array_append("path", F.col("cur"))).otherwise(F.col("path")).alias("path"))
        if step % CUT == 0:
            w = keep(w)
    return w.select("wid", "start", "path")


def _draws(seed: int, wid: int, step: int) -> Iterator[float]:
    for block in count():
        yield from draw_np(seed, wid & 0xFFFFFFFF, wid >> 32, step, np.arange(block * 8, block * 8 + 8)).tolist()


def _step(codes: np.ndarray, weights: np.ndarray | None, prev: int | None, near: frozenset[int], p: float, q: float, method: str, seed: int, wid: int, step: int) -> tuple[int, int]:
    if prev is None:  # the first step has no node behind it
        k, trials = PICKERS["its"](codes, weights, lambda x: 1.0, 1.0, _draws(seed, wid, step))
    else:
        k, trials = PICKERS[method](codes, weights, lambda x: bias(x, prev, near, p, q), envelope(p, q), _draws(seed, wid, step))
    return int(codes[k]), trials


def _lists(nbr: pa.Array) -> list[tuple[np.ndarray, np.ndarray | None]]:
    values, bounds = nbr.values, np.asarray(nbr.offsets)
    codes, w = values.field("code").to_numpy(zero_copy_only=False), values.field("w").to_numpy(zero_copy_only=False)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        out.append((codes[a:b], None if (w[a:b] == 1.0).all() else w[a:b]))
    return out


def _carry(adj: DataFrame, begin: DataFrame, length: int, seed: int, p: float, q: float, method: str) -> DataFrame:
    w = begin.select("wid", "start", F.lit(None).cast("long").alias("prev"), F.col("start").alias("cur"), F.array().cast("array<long>").alias("near"), F.array("start").alias("path"), F.array().cast("array<int>").alias("trials"))
    for step in range(1, length):

        def run(batches: Iterator[pa.RecordBatch], step=step) -> Iterator[pa.RecordBatch]:
            for b in batches:
                rows = {c: b.column(c).to_pylist() for c in ("wid", "prev", "cur", "near", "path", "trials")}
                prev, cur, near, paths, trials = [], [], [], [], []
                for k, (codes, weights) in enumerate(_lists(b.column("nbr").fill_null([]))):
                    path, tried = rows["path"][k], rows["trials"][k]
                    if len(codes):
                        to, t = _step(codes, weights, rows["prev"][k], frozenset(rows["near"][k]), p, q, method, seed, rows["wid"][k], step)
                        path, tried = [*path, to], [*tried, t]
                        prev.append(rows["cur"][k])
                        cur.append(to)
                        near.append(codes)
                    else:
                        prev.append(rows["prev"][k])
                        cur.append(None)
                        near.append(np.zeros(0, np.int64))
                    paths.append(path)
                    trials.append(tried)
                longs = pa.list_(pa.int64())
                yield pa.RecordBatch.from_arrays([b.column("wid"), b.column("start"), pa.array(prev, pa.int64()), pa.array(cur, pa.int64()), pa.array(near, longs), pa.array(paths, longs), pa.array(trials, pa.list_(pa.int32()))], ["wid", "start", "prev", "cur", "near", "path", "trials"])

        joined = w.join(adj.select(F.col("nid").alias("cur"), "nbr"), "cur", "left").select("wid", "start", "prev", "cur", "near", "path", "trials", "nbr")
        w = joined.mapInArrow(run, "wid long, start long, prev long, cur long, near array<long>, path array<long>, trials array<int>")
        if step % CUT == 0:
            w = keep(w)
    return w.select("wid", "start", "path", "trials")


def _local(adj: DataFrame, begin: DataFrame, length: int, seed: int, p: float, q: float, method: str) -> DataFrame:
    got = adj.select("nid", "nbr").toArrow().combine_chunks()
    ids = got.column("nid").to_pylist()
    lists = _lists(pa.chunked_array(got.column("nbr")).combine_chunks()) if len(ids) else []
    shared = adj.sparkSession.sparkContext.broadcast(dict(zip(ids, lists, strict=True)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph = shared.value
        near = {n: frozenset(c.tolist()) for n, (c, _) in graph.items()}
        for b in batches:
            paths, trials = [], []
            for wid, at in zip(b.column("wid").to_pylist(), b.column("start").to_pylist(), strict=True):
                path, tried, prev = [at], [], None
                for step in range(1, length):
                    if at not in graph or not len(graph[at][0]):
                        break
                    codes, weights = graph[at]
                    to, t = _step(codes, weights, prev, near.get(prev, frozenset()), p, q, method, seed, wid, step)
                    path.append(to)
                    tried.append(t)
                    prev, at = at, to
                paths.append(path)
                trials.append(tried)
            yield pa.RecordBatch.from_arrays([b.column("wid"), b.column("start"), pa.array(paths, pa.list_(pa.int64())), pa.array(trials, pa.list_(pa.int32()))], ["wid", "start", "path", "trials"])

    return begin.select("wid", "start").mapInArrow(run, WALKS)


def walk_second_order(edges: DataFrame, begin: DataFrame, length: int, seed: int, p: float = 1.0, q: float = 1.0, method: str = "drj", execution: str = "auto") -> DataFrame:
    """(wid, start, path, trials) of second-order walks; ``trials`` has one number for each move."""
    if execution == "auto":
        execution = "local" if edges.limit(LOCAL_EDGES + 1).count() <= LOCAL_EDGES else "carry"
    adj = keep(build_adjacency(edges))
    return (_local if execution == "local" else _carry)(adj, begin, length, seed, p, q, method)


def average_trials(walks: DataFrame) -> DataFrame:
    """(trials, moves, per_move): darts for each accepted second-order move; first moves have no choice to refuse."""
    t = walks.select(F.explode(F.slice("trials", 2, F.greatest(F.size("trials") - 1, F.lit(0)))).alias("t"))
    return t.agg(F.coalesce(F.sum("t"), F.lit(0)).alias("trials"), F.count(F.lit(1)).alias("moves")).withColumn("per_move", F.try_divide("trials", "moves"))


def visit_counts(walks: DataFrame) -> DataFrame:
    """(start, x, cnt, l1w): how often walks from a node visit another, and that as a share."""
    v = walks.select("start", F.explode(F.slice("path", 2, F.greatest(F.size("path") - 1, F.lit(1)))).alias("x")).where("x != start")
    c = v.groupBy("start", "x").agg(F.count(F.lit(1)).alias("cnt"))
    total = c.groupBy("start").agg(F.sum("cnt").alias("all"))
    return c.join(total, "start").select("start", "x", "cnt", (F.col("cnt") / F.col("all")).alias("l1w"))


def skip_gram_pairs(walks: DataFrame, window: int) -> DataFrame:
    """(center, context) for all places of a path at most ``window`` apart, without a join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            path = b.column("path")
            at = path.flatten().to_numpy(zero_copy_only=False)
            owner = np.repeat(np.arange(len(path)), path.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
            for d in range(1, window + 1):
                same = owner[d:] == owner[:-d]
                a, c = at[:-d][same], at[d:][same]
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([a, c]), pa.int64()), pa.array(np.concatenate([c, a]), pa.int64())], ["center", "context"])

    return walks.select("path").mapInArrow(run, "center long, context long")
