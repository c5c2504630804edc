"""The parameter table as an append log of versions: pull, push, apply, checkpoint and merge.

A row is (rid, vec, state..., ver). Rounds append the rows that they touched, with a new version; the current value of
a row is that of its greatest version, and logs are compacted by keeping only it. Old versions stay readable, which is
what makes stale pulls and incremental export possible.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsparse.rng import draw


def merge_deltas(log: DataFrame) -> DataFrame:
    """(rid, vec, ver): each row's newest version."""
    return log.groupBy("rid").agg(F.max_by("vec", "ver").alias("vec"), F.max("ver").alias("ver"))


def as_of(log: DataFrame, ver: int) -> DataFrame:
    """The table as it was at a version."""
    return merge_deltas(log.where(F.col("ver") <= ver))


def changed_since(log: DataFrame, ver: int) -> DataFrame:
    """Newest rows of those that changed after a version: what incremental export sends."""
    return merge_deltas(log.where(F.col("ver") > ver))


def vector_sum(pushes: DataFrame, keys: list[str], vec: str, n: str | None = None, shards: int | None = None, partial: bool = True) -> DataFrame:
    """(keys, vec, n): element-wise sums of vectors by key. Vectors are first summed within each task in NumPy, then
    once more after a shuffle of the partial sums, so a hot row costs one vector for each task. ``partial=False`` leaves
    the first sum out, for pushes of which a task has hardly two of one key."""
    count = F.col(n).cast("double") if n else F.lit(1.0)
    rows = pushes.select(*[F.col(k).cast("long") for k in keys], F.col(vec).cast("array<double>").alias("vec_"), count.alias("n_"))
    schema = ", ".join(f"{k} long" for k in keys) + ", vec_ array<double>, n_ double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            held.append(b)
            if sum(x.num_rows for x in held) > HELD_ROWS:
                held = [_summed(held, keys)]
                if held[0].num_rows > HELD_ROWS // 2:  # little of it repeats
                    yield held.pop()
        if held:
            yield _summed(held, keys)

    part = rows.mapInArrow(run, schema) if partial else rows
    dealt = part.repartition(shards, *keys) if shards else part.repartition(*keys)
    # a task may pass on a row in two sums if it holds very many rows; runs of equal keys meet in one task
    return dealt.sortWithinPartitions(*keys).mapInArrow(_runs(keys, schema), schema).select(*keys, F.col("vec_").alias("vec"), F.col("n_").alias("n"))


#: Rows that a task of ``vector_sum`` holds at once.
HELD_ROWS = 100_000


def _summed(batches: list[pa.RecordBatch], keys: list[str]) -> pa.RecordBatch:
    """Sums by key, in the order of the keys. Rows of one key have vectors of one width."""
    t = pa.Table.from_batches(batches).combine_chunks()
    names = [t.column(k).to_numpy() for k in keys]
    vecs = t.column("vec_").combine_chunks()
    n = t.column("n_").to_numpy()
    flat, bounds = vecs.values.to_numpy(zero_copy_only=False), np.asarray(vecs.offsets).astype(np.int64)
    width = np.diff(bounds)
    parts = []
    for w in np.unique(width).tolist():
        at = np.flatnonzero(width == w)
        at = at[np.lexsort([x[at] for x in names[::-1]])]
        new = np.ones(len(at), bool)
        new[1:] = np.any([x[at][1:] != x[at][:-1] for x in names], axis=0)
        first = np.flatnonzero(new)
        rows = flat[bounds[at][:, None] + np.arange(w)]
        parts.append(([x[at[first]] for x in names], np.add.reduceat(rows, first, axis=0), np.add.reduceat(n[at], first)))
    cols = [pa.array(np.concatenate([p[0][j] for p in parts] or [np.zeros(0, np.int64)]), pa.int64()) for j in range(len(keys))]
    size = np.concatenate([np.zeros(1, np.int64), *(np.full(len(p[2]), p[1].shape[1]) for p in parts)])
    values = pa.array(np.concatenate([np.zeros(0), *(p[1].ravel() for p in parts)]), pa.float64())
    lists = pa.ListArray.from_arrays(pa.array(np.cumsum(size), pa.int32()), values)
    counts = pa.array(np.concatenate([np.zeros(0), *(p[2] for p in parts)]), pa.float64())
    return pa.RecordBatch.from_arrays([*cols, lists, counts], [*keys, "vec_", "n_"])


def _runs(keys: list[str], schema: str):
    """Sums of consecutive rows with equal keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: pa.RecordBatch | None = None
        for b in batches:
            if not b.num_rows:
                continue
            held = [b] if rest is None else [rest, b]
            last = [b.column(k)[b.num_rows - 1].as_py() for k in keys]
            got = _summed(held, keys)
            # the last key may go on in the next batch
            open_ = np.all([got.column(k).to_numpy() == x for k, x in zip(keys, last, strict=True)], axis=0)
            rest = got.filter(pa.array(open_))
            yield got.filter(pa.array(~open_))
        if rest is not None:
            yield rest

    return run


def apply_pushes(pushes: DataFrame) -> DataFrame:
    """(rid, grad, batches): gradient sums by row, from pushes (batch, seq, rid, grad). A batch that was sent again
    because no answer came counts once: its rows have the same batch id and sequence number."""
    once = pushes.dropDuplicates(["batch", "seq"])
    total = vector_sum(once, ["rid"], "grad").select("rid", F.col("vec").alias("grad"))
    return total.join(once.groupBy("rid").agg(F.countDistinct("batch").alias("batches")), "rid")


def loss_report(pushes: DataFrame, loss: float, seed: int) -> DataFrame:
    """(pushes, lost, loss_ratio): batches whose push is lost when each is lost with a given probability."""
    b = pushes.select("batch").distinct().select((draw(seed, "batch") < loss).alias("lost"))
    t = b.agg(F.count(F.lit(1)).alias("pushes"), F.sum(F.col("lost").cast("long")).alias("lost"))
    return t.withColumn("loss_ratio", F.round(F.try_divide("lost", "pushes"), 6))


def surviving(pushes: DataFrame, loss: float, seed: int) -> DataFrame:
    """The pushes that arrive when nobody waits for an answer."""
    return pushes if loss <= 0 else pushes.where(draw(seed, "batch") >= loss)
