"""Best-fit packing of token sequences by large-item matching.

Pieces longer than a third of the capacity are matched greedily, the longest with the longest that still fits, so at
most two share a sequence; shorter pieces, longest first, go where they leave the smallest gap. Lengths are whole
numbers up to the capacity, so the decisions depend only on how many pieces each length has. They are taken once, on
that bounded table of counts, for runs of equal sequences; then the pieces, ranked within their length without ever
being gathered, look up their sequence and offset.

Defined cases: a null text has only the end id; texts longer than the capacity are cut so that the first piece is the
short one; repeated rows and null ids are packed like any other; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.llm import _tokens as T
from graphsparse.llm import _words as W
from graphsparse.llm._io import col, keep, small_batches

CAPACITY = 1024
TOKEN_SLICE = 2 << 20
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def plan(counts: dict[int, int], capacity: int = CAPACITY) -> dict[int, list[tuple[int, int, int, int]]]:
    """For each length, runs (first rank, first sequence, pieces per sequence, first offset) by ascending rank."""
    left = {n: c for n, c in counts.items() if c}
    out: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
    rank: dict[int, int] = defaultdict(int)
    gaps: dict[int, list[tuple[int, int]]] = defaultdict(list)  # gap -> runs (first sequence, number of sequences)
    sizes: list[int] = []  # gaps that have runs, ascending
    sequences = 0

    def add_gap(gap: int, first: int, number: int) -> None:
        if gap and number:
            if not gaps[gap]:
                insort(sizes, gap)
            gaps[gap].append((first, number))

    def place(n: int, first: int, each: int, offset: int, pieces: int) -> None:
        out[n].append((rank[n], first, each, offset))
        rank[n] += pieces
        left[n] -= pieces

    large = sorted((n for n in left if 3 * n > capacity), reverse=True)
    for n in large:
        while left[n]:
            mate = next((m for m in large if m <= capacity - n and left[m] - (m == n) > 0), None)
            if mate is None:
                number = left[n]
                place(n, sequences, 1, 0, number)
                add_gap(capacity - n, sequences, number)
            elif mate == n:
                number = left[n] // 2
                place(n, sequences, 2, 0, 2 * number)
                add_gap(capacity - 2 * n, sequences, number)
            else:
                number = min(left[n], left[mate])
                place(n, sequences, 1, 0, number)
                place(mate, sequences, 1, n, number)
                add_gap(capacity - n - mate, sequences, number)
            sequences += number
    for n in sorted((n for n in left if left[n]), reverse=True):
        while left[n]:
            i = bisect_left(sizes, n)
            if i == len(sizes):
                number = -(-left[n] // (capacity // n))
                add_gap(capacity, sequences, number)
                sequences += number
                continue
            gap = sizes[i]
            first, number = gaps[gap].pop()
            if not gaps[gap]:
                sizes.pop(i)
            each = gap // n
            full = min(number, left[n] // each)
            if full:
                place(n, first, each, capacity - gap, full * each)
                add_gap(gap - each * n, first, full)
            if full < number and left[n]:
                last = min(each, left[n])
                place(n, first + full, last, capacity - gap, last)
                add_gap(gap - last * n, first + full, 1)
                full += 1
            add_gap(gap, first + full, number - full)
    return out


def ranked(pieces: DataFrame, length: str = "length") -> DataFrame:
    """The rows with ``rank``: 0, 1, ... within each length. ``pieces`` must be kept (its partitions are read twice
    and must not change). A length may hold any share of the rows: only counts by partition and length are gathered."""
    names = pieces.columns

    def within(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(1, np.int64)
        pid = TaskContext.get().partitionId()
        for b in batches:
            n = b.column(length).to_numpy(zero_copy_only=False)
            if not len(n):
                continue
            if n.max() >= len(seen):
                seen = np.concatenate([seen, np.zeros(n.max() + 1 - len(seen), np.int64)])
            order = np.argsort(n, kind="stable")
            at = np.flatnonzero(np.diff(n[order], prepend=-1))
            run = np.arange(len(n)) - np.repeat(at, np.diff(np.append(at, len(n))))
            local = np.empty(len(n), np.int64)
            local[order] = run + seen[n[order]]
            np.add.at(seen, n, 1)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(len(n), pid), pa.int32()), pa.array(local)], [*names, "pid_", "local_"])

    rows = pieces.mapInArrow(within, ", ".join(f"{c} {t}" for c, t in pieces.dtypes) + ", pid_ int, local_ long")
    counts = rows.groupBy("pid_", length).agg(F.count(F.lit(1)).alias("n_"))
    w = Window.partitionBy(length).orderBy("pid_").rowsBetween(Window.unboundedPreceding, -1)
    bases = counts.select("pid_", length, F.coalesce(F.sum("n_").over(w), F.lit(0)).alias("base_"))
    return rows.join(bases, ["pid_", length]).select(*names, (F.col("base_") + F.col("local_")).alias("rank"))


def pack(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """``pieces`` (kept, with ``length`` from 1 to the capacity) with their ``sequence_id`` and ``offset``."""
    counts = {int(r[0]): int(r[1]) for r in pieces.groupBy("length").count().collect()}  # at most `capacity` rows
    runs = plan(counts, capacity)
    rows = ranked(pieces)
    names = pieces.columns
    tables = {n: tuple(np.array(c, np.int64) for c in zip(*r, strict=True)) for n, r in runs.items()}

    def look_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n, r = (b.column(c).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            seq, off = np.zeros(len(n), np.int64), np.zeros(len(n), np.int64)
            for size in np.unique(n):
                at = np.flatnonzero(n == size)
                first, sequence, each, offset = tables[int(size)]
                k = np.searchsorted(first, r[at], "right") - 1
                step = r[at] - first[k]
                seq[at] = sequence[k] + step // each[k]
                off[at] = offset[k] + step % each[k] * size
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(seq), pa.array(off)], [*names, "sequence_id", "offset"])

    return rows.mapInArrow(look_up, ", ".join(f"{c} {t}" for c, t in pieces.dtypes) + ", sequence_id long, offset long")


def cut_pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, tokenizer: str | None = None, with_ids: bool = False) -> DataFrame:
    """Token pieces of every document: place, length and checksum, and their ids if asked for."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, "t", TOKEN_SLICE):
                who, piece, start, length, crc, kept = [], [], [], [], [], []
                for k, ids in enumerate(T.encoded(part.column("t"), tokenizer)):
                    raw, n = memoryview(ids.astype("<u4", copy=False)).cast("B"), len(ids)
                    cuts = [0, *range(n % capacity or capacity, n + 1, capacity)]
                    for j, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
                        who.append(k)
                        piece.append(j)
                        start.append(a)
                        length.append(b - a)
                        crc.append(zlib.crc32(raw[4 * a : 4 * b]))
                        if with_ids:
                            kept.append(ids[a:b].astype(np.int32))
                cols = [part.column("i").take(pa.array(who, pa.int64())), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
                if with_ids:
                    cols.append(pa.array(kept, pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * with_ids])

    return docs.select(col(id_col).cast("long").alias("i"), col(text_col).alias("t")).mapInArrow(run, PIECES + ", ids array<int>" * with_ids)


def sequences(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str | None = None) -> DataFrame:
    """The packed training sequences themselves: sequence_id, ids, and the pieces (doc_id, start, offset, length)."""
    with small_batches(docs.sparkSession):
        pieces = keep(cut_pieces(docs, capacity=capacity, tokenizer=tokenizer, with_ids=True))
    packed = pack(pieces, capacity)
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "start", "length", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("p")).select("sequence_id", F.flatten("p.ids").alias("ids"), F.transform("p", lambda x: x.dropFields("ids")).alias("pieces"))


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str | None = None) -> DataFrame:
    """One row per piece with its place: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    with small_batches(docs.sparkSession):
        pieces = keep(cut_pieces(docs, capacity=capacity, tokenizer=tokenizer))
    return pack(pieces, capacity)


def op8_large_item_matching(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
