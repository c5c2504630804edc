"""Sharding by jump consistent hashing: a stable key and the number of shards decide the shard, without a ring table.

One more shard takes rows only into itself: about 1/(n+1) of the rows move, all of them to the new shard.

Defined cases: a null id is the key 0 with a constant mark of its own; a null text has size 1 and checksum 0; rows with
equal ids lie in one shard, ordered by size and checksum; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.llm import _words as W
from graphsparse.llm._io import col, keep

SHARDS = 16
#: Fixed values of the hash: multiplier of its linear congruential steps, and the mark of a null key.
JUMP_MULTIPLIER = 2862933555777941757
NULL_KEY = 0x6E756C6C
#: Rows that one slot-numbering group holds at about most.
GROUP = 100_000


def jump(keys: np.ndarray, shards: int) -> np.ndarray:
    """Shard of each unsigned 64-bit key."""
    key = keys.astype(np.uint64)
    at, following = np.full(len(key), -1, np.int64), np.zeros(len(key), np.int64)
    live = np.arange(len(key))
    while len(live):
        at[live] = following[live]
        key[live] = key[live] * np.uint64(JUMP_MULTIPLIER) + np.uint64(1)
        following[live] = ((at[live] + 1) * (float(1 << 31) / ((key[live] >> np.uint64(33)).astype(np.float64) + 1.0))).astype(np.int64)
        live = live[following[live] < shards]
    return at


def with_shard(rows: DataFrame, key: str, shards: int = SHARDS, out: str = "shard", grown: str | None = None) -> DataFrame:
    """The rows with their shard, and under ``grown`` their shard when there is one more."""
    names = rows.columns
    more = [out, *[grown] * bool(grown)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column(key)
            values = W.mix(ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64))
            values = np.where(ids.is_null().to_numpy(zero_copy_only=False), np.uint64(NULL_KEY), values)
            cols = [pa.array(jump(values, n).astype(np.int32)) for n in (shards, shards + 1)[: len(more)]]
            yield pa.RecordBatch.from_arrays([*b.columns, *cols], [*names, *more])

    return rows.mapInArrow(run, ", ".join(f"`{c}` {t}" for c, t in rows.dtypes) + "".join(f", {c} int" for c in more))


def numbered(rows: DataFrame, shard: str, order: list[str | Column], out: str = "slot") -> DataFrame:
    """The rows (kept) with gapless places from 0 within each shard. A shard may hold any share of the rows: they are
    dealt by ranges of (shard, order), and only the counts of each range are gathered and summed."""
    n = max(1, -(-rows.count() // GROUP), int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = keep(rows.repartitionByRange(n, shard, *order).sortWithinPartitions(shard, *order).withColumn("pid_", F.spark_partition_id()).withColumn("row_", F.monotonically_increasing_id()))
    counts = dealt.groupBy("pid_", shard).agg(F.count(F.lit(1)).alias("n_"), F.min("row_").alias("low_"))
    before = Window.partitionBy(shard).orderBy("pid_").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("pid_", shard, (F.coalesce(F.sum("n_").over(before), F.lit(0)) - F.col("low_")).alias("base_"))
    return dealt.join(bases, ["pid_", shard]).withColumn(out, F.col("base_") + F.col("row_")).drop("pid_", "row_", "base_")


def shard_documents(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard of every document."""
    text = F.coalesce(col(text_col), F.lit(""))
    rows = docs.select(col(id_col).cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.lit("key").alias("law"))
    placed = keep(with_shard(rows, "doc_id", shards, grown="grown_shard"))
    slots = numbered(placed, "shard", [F.col("doc_id").asc_nulls_first(), "size", "text_crc32"])
    return slots.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")


def op7_jump_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
