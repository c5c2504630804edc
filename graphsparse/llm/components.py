"""Connected components of a link table by alternating large-star and small-star rounds."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphsparse.llm._io import keep


#: Links up to which one task joins them in memory (16 bytes each); beyond, rounds of joins do.
ONE_TASK = 1_000_000


def _united(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, component) of a bounded number of links, by repeated minima over both ends."""
    got = pa.Table.from_batches(list(batches), pa.schema([("u", pa.int64()), ("v", pa.int64())]))
    ids, at = np.unique(np.concatenate([got.column("u").to_numpy(), got.column("v").to_numpy()]), return_inverse=True)
    a, b = at[: got.num_rows], at[got.num_rows :]
    low = np.arange(len(ids))
    while True:
        least = np.minimum(low[a], low[b])
        new = low.copy()
        for end in (low[a], low[b], a, b):
            np.minimum.at(new, end, least)
        new = new[new]
        if (new == low).all():
            break
        low = new
    other = low != np.arange(len(ids))
    yield pa.RecordBatch.from_arrays([pa.array(ids[other]), pa.array(ids[low[other]])], ["id", "component"])


def _state(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v") % 1_000_003)).first())


def components(links: DataFrame) -> DataFrame:
    """(id, component) of every id in ``links(u, v)`` but the smallest of each component, which stands for it.

    Few links, by their count, are joined in one task.

    Rounds join every link with the least neighbour of its end, a pre-aggregated minimum, so a node of any degree
    is never gathered. They are kept in the shared folder and end when the links no longer change.
    """
    e = keep(links.where("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    if e.limit(ONE_TASK + 1).count() <= ONE_TASK:
        return e.select("u", "v").coalesce(1).mapInArrow(_united, "id long, component long")
    return rounds(e)


def rounds(e: DataFrame) -> DataFrame:
    """The components by rounds of joins, for any number of links (u > v, distinct, kept)."""
    before = _state(e)
    while before[0]:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        e = both.join(low, "u").where("v > u and v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = e.groupBy("u").agg(F.min("v").alias("m"))
        j = e.join(low, "u")
        e = keep(j.where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(j.select("u", F.col("m").alias("v"))).distinct())
        after = _state(e)
        if after == before:
            break
        before = after
    return e.select(F.col("u").alias("id"), F.col("v").alias("component"))
