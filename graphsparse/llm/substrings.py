"""Removal of passages that repeat anywhere: every window of LENGTH words whose sequence also starts elsewhere.

A suffix automaton of a bounded reference can be broadcast (``automaton.py``), but here every document is reference to
every other: streaming all documents past the automata of all shards costs the square of the corpus, and an automaton
of the corpus has no size bound. Matching statistics cut off at the threshold are therefore taken relationally:

1. Two equal windows have the same minimizer (smallest hash of their SEED-word runs). Minimizers, a tenth of all
   places, are counted; a window whose minimizer stands nowhere else can't repeat.
2. The other windows' 64-bit hashes are counted after a first count within each slice of texts.
3. Windows counted twice or more go back to their texts, where the union of their words is removed.

Copies of a text need no marks: all their windows repeat, so copies are only counted. No group of copies or frequent
passage is gathered: every count is a partial sum first, and marks are joined, which Spark splits where they are hot.
Defined cases: a null text has no words; texts shorter than a window lose nothing; repeated rows are copies; an empty
table gives an empty result. Hashes of 64 bits stand for windows, 96 bits for texts.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import col, keep

LENGTH, SEED = 35, 16
_NONE = np.uint64(0xFFFFFFFFFFFFFFFF)


def minimizers(w: W.Words, length: int = LENGTH, seed: int = SEED) -> tuple[np.ndarray, np.ndarray]:
    """Places of all windows, and each one's minimizer."""
    at, g = W.windows(w, seed)
    low = np.full(len(w.hashes) + 2 * length, _NONE, np.uint64)
    low[at] = g
    width, want = 1, length - seed + 1
    while 2 * width <= want:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    if width < want:
        low = np.minimum(low[: len(low) - (want - width)], low[want - width :])
    at = np.flatnonzero(w.room() >= length)
    return at, low[at]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def _seeds(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each text's minimizers with the number of places that they stand at."""
    for batch in batches:
        for part in W.slices(batch, "text"):
            w = W.words(part.column("text"))
            at, low = minimizers(w)
            text = w.text_of()[at]
            new = np.ones(len(at), bool)
            new[1:] = (low[1:] != low[:-1]) | (text[1:] != text[:-1])
            keys, first = np.unique(W.per_text(w, low[new], text[new]), return_index=True)
            at, low = at[new][first], low[new][first]
            # how often that run of words stands in its text: windows of a periodic text share one minimizer
            begins, g = W.windows(w, SEED)
            places = np.sort(W.per_text(w, g, w.text_of()[begins]))
            n = np.searchsorted(places, keys, "right") - np.searchsorted(places, keys, "left")
            rows = pa.array(w.text_of()[at])
            yield pa.RecordBatch.from_arrays([_signed(low), part.column("k1").take(rows), part.column("k2").take(rows), pa.array(np.minimum(n, 2))], ["h", "k1", "k2", "n"])


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a list column, and the row that each is in; null is empty."""
    sizes = np.zeros(len(column), np.int64)
    valid = column.is_valid().to_numpy(zero_copy_only=False)
    sizes[valid] = np.diff(np.asarray(column.offsets))[valid] if column.null_count == 0 else np.array([len(x) for x in column.drop_null()], np.int64)
    return column.flatten().to_numpy(zero_copy_only=False), np.repeat(np.arange(len(column)), sizes)


def _open(part: pa.RecordBatch) -> tuple[W.Words, np.ndarray, np.ndarray, np.ndarray]:
    """Windows of the texts that can repeat: places, texts, hashes."""
    w = W.words(part.column("text"))
    at, low = minimizers(w)
    text = w.text_of()[at]
    seeds, row = _flat(part.column("seeds"))
    known = np.unique(W.per_text(w, seeds.astype(np.int64).view(np.uint64), row))
    keys = W.per_text(w, low, text)
    ok = np.zeros(len(at), bool)
    if len(known):
        ok = known[np.minimum(np.searchsorted(known, keys), len(known) - 1)] == keys
    at = at[ok]
    return w, at, text[ok], W.grams(w.hashes, LENGTH)[at] if len(at) else np.zeros(0, np.uint64)


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in W.slices(batch, "text"):
            _, _, _, g = _open(part)
            g, n = np.unique(g, return_counts=True)
            yield pa.RecordBatch.from_arrays([_signed(g), pa.array(np.minimum(n, 2))], ["w", "n"])


def _placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in W.slices(batch, "text"):
            w, at, text, g = _open(part)
            rows = pa.array(text)
            yield pa.RecordBatch.from_arrays([_signed(g), part.column("k1").take(rows), part.column("k2").take(rows), pa.array((at - w.first[text]).astype(np.int32))], ["w", "k1", "k2", "at"])


def _removed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in W.slices(batch, "text"):
            w = W.words(part.column("text"))
            marks, row = _flat(part.column("marks"))
            gone = W.covered(w.first[row] + marks.astype(np.int64), LENGTH, len(w.hashes)) if len(marks) else np.zeros(len(w.hashes), bool)
            copies = part.column("copies").fill_null(1).to_numpy(zero_copy_only=False) > 1
            gone |= np.repeat(copies & (w.counts >= LENGTH), w.counts)
            raw = w.data.tobytes()
            kept, texts = [], []
            for k in range(len(w)):
                a, b = w.first[k], w.first[k + 1]
                live = np.flatnonzero(~gone[a:b]) + a
                out = b" ".join([raw[s:e] for s, e in zip(w.starts[live].tolist(), w.ends[live].tolist(), strict=True)])
                texts.append(out.decode())
                kept.append(hashlib.sha256(out).hexdigest())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(w.counts), pa.array(W.sums(gone, w.first)), pa.array(kept), pa.array(texts)], ["doc_id", "n_words", "n_removed", "kept_sha256", "text"])


def dedupe_substrings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and the remaining text of every document."""
    text = F.coalesce(col(text_col), F.lit(""))
    base = docs.select(col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("k1"), F.hash(text).alias("k2"))
    seeds = base.select("text", "k1", "k2").mapInArrow(_seeds, "h long, k1 long, k2 int, n long")
    shared = seeds.groupBy("h").agg(F.sum("n").alias("all")).where("all > 1").select("h")
    by_text = seeds.select("h", "k1", "k2").join(shared, "h").groupBy("k1", "k2").agg(F.collect_set("h").alias("seeds"))
    copies = base.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("copies"))
    facts = keep(by_text.join(copies, ["k1", "k2"]))
    known = base.join(facts, ["k1", "k2"], "left").select("doc_id", "text", "k1", "k2", "seeds", "copies")
    windows = known.where(F.col("seeds").isNotNull()).select("text", "k1", "k2", "seeds", "copies")
    counted = windows.mapInArrow(_counted, "w long, n long").groupBy("w").agg(F.sum("n").alias("all")).where("all > 1").select("w")
    placed = windows.where("copies = 1").mapInArrow(_placed, "w long, k1 long, k2 int, at int")
    marks = placed.join(counted, "w").groupBy("k1", "k2").agg(F.collect_list("at").alias("marks"))
    return known.join(marks, ["k1", "k2"], "left").select("doc_id", "text", "copies", "marks").mapInArrow(_removed, "doc_id long, n_words long, n_removed long, kept_sha256 string, text string")


def op10_repeated_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedupe_substrings(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("text")
