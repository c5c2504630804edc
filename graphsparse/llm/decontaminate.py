"""Benchmark decontamination by spaced-seed hashing.

Fixed masks choose some places of a short run of words and ignore the others, so a substituted word spoils only the
runs that look at it. Hashes of masked runs of benchmark items are joined to those of every place of every document;
each hit names a document, an item and their relative shift, along which the words around the hit are compared. A
document overlaps an item if a stretch with at most one substitution in five agrees in enough words; the stretch may be
the whole item. No such stretch is without a hit: one of 20 words or more has four words in a row between its
substitutions, and for 6 to 19 words every layout is found by one of the masks of four places (enumerated in the tests);
items of 5 words have a mask of their own besides.

The benchmark is a stated query set, held in blocks of bounded size that are compared with all rows one after another.
Words are taken in lower case A-Z. Defined cases: null texts and items are empty; items of fewer than MIN_ITEM words
can't be told from chance and never match; repeated rows are judged each on its own; an empty benchmark leaves every
document clean.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import col, fresh, keep, numbered

#: The masks, as the places that they look at: four of 7 places, two of 4, and one for items of MIN_ITEM words.
MASKS = ((0, 1, 2, 4, 7, 9, 10), (0, 1, 3, 5, 6, 9, 10), (0, 2, 3, 4, 6, 8, 10), (0, 1, 2, 3, 4, 5, 6), (0, 1, 2, 3), (0, 1, 3, 4))
LEAST_MASK = (0, 1, 2)
MIN_ITEM = 5
#: Words that must agree, or this share of a shorter item's; and what a substitution costs against an agreement.
MIN_WORDS, MIN_SHARE, COST = 13, 0.8, 4
#: Words of the benchmark held in memory at once.
BLOCK_WORDS = 500_000


class Index:
    """Masked hashes of a block of benchmark items, sorted, with the place of each."""

    def __init__(self, ids: list[int], texts: list[str | None]):
        w = W.words(pa.array(texts, pa.string()), lower=True)
        self.ids, self.words, self.first = np.array(ids, np.int64), w.hashes, w.first
        self.least = bool((w.counts == MIN_ITEM).any())
        item = w.text_of()
        keys, places = [], []
        for m in self.masks():
            at, g = _masked(w, m)
            size = w.counts[item[at]]
            ok = size == MIN_ITEM if m == LEAST_MASK else size >= MIN_ITEM
            keys.append(g[ok])
            places.append(at[ok])
        keys, places = np.concatenate([np.zeros(0, W.U64), *keys]), np.concatenate([np.zeros(0, np.int64), *places])
        order = np.argsort(keys, kind="stable")
        self.keys, self.places, self.item = keys[order], places[order], item

    def masks(self) -> list[tuple[int, ...]]:
        return [*MASKS, LEAST_MASK] if self.least else [*MASKS]


def _masked(w: W.Words, mask: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """Places at which a masked run lies within one text, and its hash."""
    span = mask[-1] + 1
    n = len(w.hashes) - span + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, W.U64)
    g = np.full(n, sum(1 << k for k in mask), W.U64)
    for k in mask:
        g = g * W.U64(0xD1342543DE82EF95) + w.hashes[k : k + n]
    ok = w.room()[:n] >= span
    return np.flatnonzero(ok), W.mix(g[ok])


def agreement(same: np.ndarray) -> int:
    """Most agreeing words of a stretch that has at least COST of them for every substitution."""
    score = np.concatenate([[0], np.cumsum(np.where(same, 1, -COST))])
    # from each place on, the last end whose score isn't lower: the highest score from an end on falls with the end
    later = np.maximum.accumulate(score[::-1])
    end = len(same) - np.searchsorted(later, score, "left")
    agree = np.concatenate([[0], np.cumsum(same)])
    return int((agree[end] - agree).max())


def overlaps(column: pa.Array, index: Index) -> list[dict[int, int]]:
    """For each text, the items that it overlaps and the agreeing words of the best stretch."""
    w = W.words(column, lower=True)
    out: list[dict[int, int]] = [{} for _ in range(len(w))]
    text = w.text_of()
    hits = []
    for m in index.masks() if len(index.keys) else ():
        at, g = _masked(w, m)
        lo = np.searchsorted(index.keys, g, "left")
        found = np.flatnonzero(index.keys[np.minimum(lo, len(index.keys) - 1)] == g)
        if not len(found):
            continue
        lo, n = lo[found], np.searchsorted(index.keys, g[found], "right") - lo[found]
        place = index.places[np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
        hits.append(np.stack([np.repeat(at[found], n) - place, place]))
    if not hits:
        return out
    hits = np.concatenate(hits, axis=1)
    doc, item, shift = text[hits[0] + hits[1]], index.item[hits[1]], hits[0]
    for t, i, s in np.unique(np.stack([doc, item, shift]), axis=1).T.tolist():
        # the item's words that fall inside the text along this shift
        lo = max(index.first[i], w.first[t] - s)
        hi = min(index.first[i + 1], w.first[t + 1] - s)
        same = w.hashes[lo + s : hi + s] == index.words[lo:hi]
        agree = agreement(same)
        size = int(index.first[i + 1] - index.first[i])
        if agree >= min(MIN_WORDS, -(-size * 4 // 5)):
            name = int(index.ids[i])
            out[t][name] = max(out[t].get(name, 0), agree)
    return out


def blocks(bench: DataFrame, id_col: str, text_col: str) -> Iterator[Index]:
    """The benchmark in blocks of about BLOCK_WORDS words."""
    ids, texts, size = [], [], 0
    for r in bench.select(col(id_col).cast("long"), col(text_col)).orderBy(col(id_col), col(text_col)).toLocalIterator():
        ids.append(-1 if r[0] is None else r[0])
        texts.append(r[1])
        size += len(r[1] or "") // 4 + 1
        if size > BLOCK_WORDS:
            yield Index(ids, texts)
            ids, texts, size = [], [], 0
    if ids:
        yield Index(ids, texts)


def with_overlaps(docs: DataFrame, bench: DataFrame, text_col: str = "text", bench_id: str = "item_id", bench_text: str = "text", items: str = "items_", agree: str = "agree_") -> DataFrame:
    """The rows with arrays of the items that they overlap and of the words that agree, under names that are free."""
    rows, names = numbered(docs)
    text = names[text_col]
    out = rows.select("*", F.array().cast("array<long>").alias("items"), F.array().cast("array<long>").alias("agree"))
    shared = None
    for index in blocks(bench, bench_id, bench_text):
        if shared is not None:  # what the block before found is written, so that one block is in memory at a time
            out = keep(out)
            shared.unpersist()
        shared = docs.sparkSession.sparkContext.broadcast(index)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for part in W.slices(batch, text):
                    found = overlaps(part.column(text), shared.value)
                    new = [[*a, *f] for a, f in zip(part.column("items").to_pylist(), found, strict=True)]
                    n = [[*a, *f.values()] for a, f in zip(part.column("agree").to_pylist(), found, strict=True)]
                    cols = {"items": pa.array(new, pa.list_(pa.int64())), "agree": pa.array(n, pa.list_(pa.int64()))}
                    yield pa.RecordBatch.from_arrays([cols.get(c, part.column(c)) for c in part.schema.names], part.schema.names)

        out = out.mapInArrow(run, out.schema)
    return out.toDF(*docs.columns, items, agree)


def decontaminate(docs: DataFrame, bench: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that overlap no benchmark item, with their own columns, whatever their names."""
    items, agree = fresh(docs, "items"), fresh(docs, "agree")
    return with_overlaps(docs, bench, text_col, items=items, agree=agree).where(F.size(items) == 0).select(*[col(c) for c in docs.columns])


def op6_spaced_seeds(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = with_overlaps(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), items="found", agree="agree")
    return found.select("doc_id", (F.size("found") > 0).alias("contaminated"), F.sort_array("found").alias("items"), F.coalesce(F.array_max("agree"), F.lit(0)).cast("long").alias("overlap_words"))
