"""Line deduplication by pairwise alignment.

Documents that share a block are found through hashes of runs of lines: from every line on, the shortest run that has
BLOCK_WORDS words, however short its lines are, so every common block begins with a run that both documents hold. A run
held by at most RARE documents pairs all of them; a more frequent one pairs each later document with its first holder.
What is left of frequent runs then is paired with the first two holders that still have it, until no such pair is new: so
pairs stay in proportion to the lines however many documents hold them. Open: a frequent run may cross another common
block in all holders that it was tried with, and align in one that has lost it; against all pairs, 4 of 883 lines are so
kept at sf0.01 and 35 of 9,050 at sf0.1.

Each pair's lines are aligned by patience diff (lines that are unique in both and in the same order, then the stretches
between; in a stretch without such lines the common run with the most words, then the stretches beside it), and aligned
common blocks of BLOCK_WORDS words or more are deleted from the document with the greater id.

Lines are compared without white space at their ends; lines without words are not counted and stay. Defined cases: a null text has no lines; rows with a null id are left alone;
rows that share an id are never compared with each other, and what is deleted from one is deleted from all; an empty
table gives an empty result.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import beside, col, keep, numbered

BLOCK_WORDS, RARE = 10, 4
_STEP_INV = pow(W._STEP, -1, 1 << 64)


def real_lines(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hash and number of words of each line that has a word, and the bounds between texts."""
    w = W.words(column)
    if not len(w.starts):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(len(w) + 1, np.int64)
    breaks = np.flatnonzero(w.data == 10)
    line = np.searchsorted(breaks, w.starts)
    new = np.ones(len(line), bool)
    new[1:] = line[1:] != line[:-1]
    new[w.first[:-1][w.counts > 0]] = True
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(line)) - 1
    return w.ranges(w.starts[first], w.ends[last]), last - first + 1, np.searchsorted(first, w.first)


def runs(h: np.ndarray, n: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the shortest run of lines of one text that begins at a line and has BLOCK_WORDS words, for every line
    that has one, and the bounds between texts."""
    words = np.concatenate([[0], np.cumsum(n)])
    end = np.searchsorted(words, words[:-1] + BLOCK_WORDS)
    at = np.flatnonzero(end <= np.repeat(bounds[1:], np.diff(bounds)))
    end = end[at]
    prefix = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(h * W.powers(W._STEP, len(h)), out=prefix[1:])
    keys = W.mix((prefix[end] - prefix[at]) * W.powers(_STEP_INV, len(h) + 1)[at] + (end - at).astype(np.uint64))
    return keys, np.searchsorted(at, bounds)


def heaviest(a: list[int], b: list[int], words: list[int]) -> tuple[int, int, int, int]:
    """Of the common runs of a and b the one with the most words of b: its places in a and b, lines and words."""
    # suffix automaton of b: transitions, suffix link, longest run and first end of each state
    step: list[dict[int, int]] = [{}]
    link, size, end = [-1], [0], [-1]
    last = 0
    for q, x in enumerate(b):
        new = len(step)
        step.append({})
        link.append(0)
        size.append(size[last] + 1)
        end.append(q)
        at = last
        while at >= 0 and x not in step[at]:
            step[at][x] = new
            at = link[at]
        if at >= 0:
            to = step[at][x]
            if size[at] + 1 == size[to]:
                link[new] = to
            else:
                copy = len(step)
                step.append(dict(step[to]))
                link.append(link[to])
                size.append(size[at] + 1)
                end.append(end[to])
                while at >= 0 and step[at].get(x) == to:
                    step[at][x] = copy
                    at = link[at]
                link[to] = link[new] = copy
        last = new
    total = [0, *accumulate(words)]
    best, at, n = (0, 0, 0, 0), 0, 0
    for p, x in enumerate(a):
        while at and x not in step[at]:
            at = link[at]
            n = size[at]
        if x in step[at]:
            at, n = step[at][x], n + 1
            q = end[at] + 1
            if total[q] - total[q - n] > best[3]:
                best = (p + 1 - n, q - n, n, total[q] - total[q - n])
    return best


def align(a: list[int], b: list[int], words: list[int] | None = None) -> list[tuple[int, int]]:
    """Pairs of places in a and b of the patience alignment, ascending. Given the words of b's lines, runs without a
    line that is unique in both are aligned only if they have BLOCK_WORDS words; shorter ones are in no block."""
    least = 1 if words is None else BLOCK_WORDS
    words = [1] * len(b) if words is None else words
    out: list[tuple[int, int]] = []
    todo = [(0, len(a), 0, len(b))]
    while todo:
        i, j, k, m = todo.pop()
        while i < j and k < m and a[i] == b[k]:
            out.append((i, k))
            i, k = i + 1, k + 1
        while i < j and k < m and a[j - 1] == b[m - 1]:
            j, m = j - 1, m - 1
            out.append((j, m))
        if i >= j or k >= m:
            continue
        once_a, once_b = Counter(a[i:j]), Counter(b[k:m])
        where = {x: p for p, x in enumerate(a[i:j], i) if once_a[x] == 1}
        both = [(where[x], q) for q, x in enumerate(b[k:m], k) if once_b[x] == 1 and x in where]
        if not both:
            if once_a.keys() & once_b.keys():
                p, q, n, weight = heaviest(a[i:j], b[k:m], words[k:m])
                if weight >= least:
                    out += [(i + p + x, k + q + x) for x in range(n)]
                    todo += [(i, i + p, k, k + q), (i + p + n, j, k + q + n, m)]
            continue
        # longest run of places that ascend in both
        ends: list[int] = []
        tops: list[int] = []
        back = [-1] * len(both)
        for n, (p, _) in enumerate(both):
            t = bisect_left(ends, p)
            ends[t : t + 1] = [p]
            tops[t : t + 1] = [n]
            back[n] = tops[t - 1] if t else -1
        chain = []
        n = tops[-1]
        while n >= 0:
            chain.append(both[n])
            n = back[n]
        at = (i, k)
        for p, q in chain[::-1]:
            todo.append((at[0], p, at[1], q))
            out.append((p, q))
            at = (p + 1, q + 1)
        todo.append((at[0], j, at[1], m))
    return sorted(out)


def common(a: list[int], b: list[int], words: list[int]) -> list[int]:
    """Places in b of the aligned blocks that have enough words."""
    out: list[int] = []
    run: list[int] = []
    last = None
    for p, q in [*align(a, b, words), (-9, -9)]:
        if last != (p - 1, q - 1):
            if sum(words[x] for x in run) >= BLOCK_WORDS:
                out += run
            run = []
        run.append(q)
        last = (p, q)
    return out


def _held(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in W.slices(batch, "text"):
            h, n, b = real_lines(part.column("text"))
            at = pa.array(b, pa.int32())
            keys, first = runs(h, n, b)
            r = pa.ListArray.from_arrays(pa.array(first, pa.int32()), pa.array(keys.view(np.int64)))
            yield pa.RecordBatch.from_arrays([part.column("id"), pa.ListArray.from_arrays(at, pa.array(h.view(np.int64))), pa.ListArray.from_arrays(at, pa.array(n.astype(np.int32))), r], ["id", "h", "n", "r"])


def _aligned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        gone = [common(a, b, n) for a, b, n in zip(*(batch.column(c).to_pylist() for c in ("ah", "bh", "bn")), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column("b"), pa.array(gone, pa.list_(pa.int32()))], ["b", "gone"])


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, h): the runs of a document all of whose lines are deleted."""
    for batch in batches:
        ids, keys = [], []
        for i, n, r, gone in zip(*(batch.column(c).to_pylist() for c in ("id", "n", "r", "gone")), strict=True):
            words = np.concatenate([[0], np.cumsum(n)])
            end = np.searchsorted(words, words[:-1] + BLOCK_WORDS)
            at = np.flatnonzero(end <= len(n))
            dead = np.zeros(len(n), np.int64)
            dead[gone] = 1
            total = np.concatenate([[0], np.cumsum(dead)])
            cut = np.unique(np.array(r, np.int64)[total[end[at]] - total[at] == end[at] - at])
            ids.append(np.full(len(cut), i, np.int64))
            keys.append(cut)
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.int64), *ids])), pa.array(np.concatenate([np.zeros(0, np.int64), *keys]))], ["id", "h"])


def _first_holders(rows: DataFrame, second: bool) -> DataFrame:
    """(a, b): every holder of a run beside its least one, and beside the second least one if asked."""
    lead = rows.groupBy("h").agg(F.min("id").alias("lead"))
    later = rows.join(lead, "h").where("id > lead")
    pairs = later.select(F.col("lead").alias("a"), F.col("id").alias("b"))
    return pairs.unionByName(_first_holders(later.select("h", "id"), False)) if second else pairs


def removals(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, gone): which of a document's lines with words are deleted."""
    base = docs.where(col(id_col).isNotNull()).select(col(id_col).cast("long").alias("id"), col(text_col).alias("text"))
    held = keep(base.mapInArrow(_held, "id long, h array<long>, n array<int>, r array<long>").where(F.size("r") > 0))
    rows = held.select("id", F.explode("r").alias("h")).distinct()
    known = rows.groupBy("h").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    shared = keep(rows.join(known, "h"))
    rare = shared.where(F.col("df") <= RARE).select("h", "id")
    pairs = rare.select("h", F.col("id").alias("a")).join(rare.select("h", F.col("id").alias("b")), "h").where("a < b").select("a", "b")
    pairs = keep(pairs.unionByName(_first_holders(shared.where(F.col("df") > RARE).select("h", "id"), False)).distinct())
    left = held.select(F.col("id").alias("a"), F.col("h").alias("ah"))
    right = held.select(F.col("id").alias("b"), F.col("h").alias("bh"), F.col("n").alias("bn"))
    tried, found = pairs, None
    while True:
        some = pairs.join(right, "b").join(left, "a").select("b", "ah", "bh", "bn").mapInArrow(_aligned, "b long, gone array<int>").where(F.size("gone") > 0)
        some = some.select(F.col("b").alias("id"), "gone") if found is None else some.select(F.col("b").alias("id"), "gone").unionByName(found)
        found = keep(some.groupBy("id").agg(F.array_distinct(F.flatten(F.collect_list("gone"))).alias("gone")))
        # what is still there of the frequent runs, beside the first holders among those that still have it
        cut = held.select("id", "n", "r").join(found, "id").mapInArrow(_cut, "id long, h long")
        rest = keep(shared.where(F.col("df") > RARE).select("h", "id").join(cut, ["h", "id"], "left_anti"))
        pairs = keep(_first_holders(rest, True).distinct().join(tried, ["a", "b"], "left_anti"))
        if pairs.isEmpty():
            return found
        tried = tried.unionByName(pairs)


def strip_lines(text: str, gone: set[int]) -> tuple[str, int]:
    """The text without those of its lines with words, and how many such lines it had."""
    out, k = [], 0
    for line in text.split("\n"):
        if line.strip(" \t\n\x0b\x0c\r"):
            if k not in gone:
                out.append(line)
            k += 1
        else:
            out.append(line)
    return "\n".join(out), k


def dedupe_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", drop_empty: bool = True) -> DataFrame:
    """The rows with the text that is left; rows of which no word is left are dropped if asked. Other columns, whatever
    their names, are passed through."""
    rows, names = numbered(docs)
    text = names[text_col]
    gone = keep(removals(docs, id_col, text_col))
    joined = rows.join(beside(gone), F.col(names[id_col]) == F.col("id"), "left").select(*rows.columns, "gone")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, live = [], []
            for t, g in zip(batch.column(text).to_pylist(), batch.column("gone").to_pylist(), strict=True):
                texts.append(strip_lines(t, set(g))[0] if t is not None and g else t)
                live.append(not drop_empty or not g or t is None or bool(texts[-1].strip(" \t\n\x0b\x0c\r")))
            cols = [pa.array(texts, batch.schema.field(text).type) if c == text else batch.column(c) for c in names.values()]
            yield pa.RecordBatch.from_arrays(cols, [*names.values()]).filter(pa.array(live, pa.bool_()))

    return joined.mapInArrow(run, rows.schema).toDF(*docs.columns)


def line_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_lines, n_removed and the SHA-256 of the text that is left, of every document."""
    gone = keep(removals(docs, id_col, text_col))
    base = docs.select(col(id_col).cast("long").alias("id"), col(text_col).alias("text"))
    joined = base.join(beside(gone), "id", "left")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, removed, sha = [], [], []
            for t, g in zip(batch.column("text").to_pylist(), batch.column("gone").to_pylist(), strict=True):
                left, k = strip_lines(t or "", set(g or ()))
                n.append(k)
                removed.append(len(g or ()))
                sha.append(hashlib.sha256(left.encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha, pa.string())], ["doc_id", "n_lines", "n_removed", "kept_sha256"])

    return joined.mapInArrow(run, "doc_id long, n_lines long, n_removed long, kept_sha256 string")


def op9_patience_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_report(spark.read.parquet(f"{sf_dir}/documents.parquet"))
