"""Stupid-backoff language-model scores of documents, from n-gram counts over all documents.

Every n-gram of order 1 to ORDER whose count is at least MIN_COUNT is in the model; the counts of the others are the
unknown words' mass (order 1) or lead to the next lower order, at ALPHA for each step. No table of counts is ever sent
to the driver or broadcast:

1. Documents are put into chunks of about CHUNK_BYTES, named by what they hold. A chunk asks for each of its distinct
   n-grams once, with its own count; what it asks is dealt over ranges of the n-gram hash, in numbers that grow with the
   texts. Within a range the sorted hashes travel as their differences.
2. Each range sums its counts and answers every chunk in the order of its keys. However frequent an n-gram is, a range
   has it at most once a chunk.
3. The answers meet their chunk's texts again and the scores are summed per document.

The chunks are made twice, from a scan of files, whose rows come in the same order each time (``scan``), or from kept
rows; a chunk whose answers are missing, or the reverse, is an error.

Words are taken in lower case A-Z. Defined cases: a null text has no words and a null score; a null id is passed
through; repeated rows are scored each (and counted); an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import col, keep, small_batches

ORDER, ALPHA, MIN_COUNT = 3, 0.4, 2
#: Text of a chunk, and text whose n-grams (with repeats) make up a range of hashes.
CHUNK_BYTES, RANGE_BYTES = 12 << 20, 12 << 20
#: A chunk's or the model's n-grams of an order in a range: how many, their sorted hashes, and their counts.
ROWS = "range long, chunk long, o int, size long, keys binary, n binary"
#: Names that stand for no chunk: the model's rows; and, as their size, the sums of all (o = 0) and of known (1) words.
MODEL, SUMS = -1, -2
_ZSTD = pa.Codec("zstd", compression_level=1)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    types = [pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary()]
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(types)], ["range", "chunk", "o", "size", "keys", "n"])


def _pack(values: np.ndarray) -> bytes:
    """Whole numbers as compressed byte planes, lowest first; the first byte is their number."""
    width = max(1, (int(values.max(initial=0)).bit_length() + 7) // 8)
    planes = values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]
    return bytes([width]) + _ZSTD.compress(np.ascontiguousarray(planes.T), asbytes=True)


def _unpack(raw: bytes, size: int) -> np.ndarray:
    out = np.zeros((size, 8), np.uint8)
    if size:
        out[:, : raw[0]] = np.frombuffer(_ZSTD.decompress(memoryview(raw)[1:], size * raw[0]), np.uint8).reshape(raw[0], size).T
    return out.view("<u8").ravel()


def _least(r: int, ranges: int) -> np.uint64:
    """The smallest hash of a range."""
    return np.uint64((r << 64) // ranges)


def _pack_keys(keys: np.ndarray, r: int, ranges: int) -> bytes:
    return _pack(np.diff(keys, prepend=_least(r, ranges)))


def _unpack_keys(raw: bytes, size: int, r: int, ranges: int) -> np.ndarray:
    return np.cumsum(_unpack(raw, size), dtype=np.uint64) + _least(r, ranges)


def _chunked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of (chunk, body); a body is a compressed table of i and t. Where a chunk ends depends on the rows alone, and
    so does its name."""
    held: list[pa.RecordBatch] = []
    size = 0

    def flush() -> pa.RecordBatch:
        sink, parts = pa.BufferOutputStream(), [xxhash.xxh64() for _ in range(3)]
        for x in held:
            data, offsets = W.buffers(x.column("t"))
            for h, part in zip(parts, (np.diff(offsets), x.column("i").fill_null(0).to_numpy(zero_copy_only=False), data), strict=True):
                h.update(np.ascontiguousarray(part))
        name = xxhash.xxh64_intdigest(b"".join(h.digest() for h in parts)) >> 1
        with pa.ipc.new_stream(sink, held[0].schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=6))) as out:
            out.write_table(pa.Table.from_batches(held).combine_chunks())
        return pa.RecordBatch.from_arrays([pa.array([name], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["chunk", "body"])

    for batch in batches:
        total = np.cumsum(np.diff(W.buffers(batch.column("t"))[1]))
        at = done = 0
        while at < batch.num_rows:
            end = max(int(np.searchsorted(total, done + CHUNK_BYTES - size, "right")), at if held else at + 1)
            if end > at:
                held.append(batch.slice(at, end - at))
                size += int(total[end - 1]) - done
                done, at = int(total[end - 1]), end
            if at < batch.num_rows:
                yield flush()
                held, size = [], 0
    if held:
        yield flush()


class Chunks:
    """The documents of a table in chunks; ``map`` runs a function over their (chunk, body) rows, the same each time."""

    def __init__(self, docs: DataFrame, id_col: str | None, text_col: str, scan: bool):
        rows = docs.select((col(id_col) if id_col else F.lit(None)).cast("long").alias("i"), col(text_col).alias("t"))
        self.bytes = rows.agg(F.sum(F.octet_length("t"))).first()[0] or 0
        self.rows = rows if scan else keep(rows.mapInArrow(_chunked, "chunk long, body binary"))
        self.scan = scan

    def map(self, run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
        if not self.scan:
            return self.rows.mapInArrow(run, schema)
        return self.rows.mapInArrow(lambda batches: run(_chunked(batches)), schema)

    @property
    def ranges(self) -> int:
        return self.bytes // RANGE_BYTES + 1


def _texts(body: pa.BinaryScalar) -> Iterator[tuple[pa.Array, W.Words]]:
    for batch in pa.ipc.open_stream(body.as_buffer()):
        for part in W.slices(batch, "t"):
            yield part.column("i"), W.words(part.column("t"), lower=True)


def asked(docs: Chunks, order: int, ranges: int, counted: bool) -> DataFrame:
    """ROWS of the n-grams of every chunk, with the chunk's counts where they are to be counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk, body in zip(batch.column("chunk").to_pylist(), batch.column("body"), strict=True):
                grams: list[list[np.ndarray]] = [[] for _ in range(order)]
                for _, w in _texts(body):
                    for k in range(order):
                        grams[k].append(W.windows(w, k + 1)[1])
                for k in range(order):
                    keys, n = np.unique(np.concatenate(grams[k]), return_counts=True)
                    grams[k] = []
                    at = _bounds(keys, ranges)
                    for some in np.array_split(np.flatnonzero(np.diff(at)), max(1, len(keys) >> 18)):
                        rows = [(r, chunk, k + 1, int(at[r + 1] - at[r]), _pack_keys(keys[at[r] : at[r + 1]], r, ranges), _pack(n[at[r] : at[r + 1]]) if counted else None) for r in some.tolist()]
                        if rows:
                            yield _rows(rows)
                W.release()

    return docs.map(run, ROWS)


def _bounds(keys: np.ndarray, ranges: int) -> np.ndarray:
    """Where each of the ranges of hashes begins among sorted keys, and the number of keys."""
    least = np.array([_least(r, ranges) for r in range(1, ranges)], np.uint64)
    return np.concatenate([[0], np.searchsorted(keys, least), [len(keys)]])


def answered(rows: DataFrame, ranges: int, min_count: int, reply: bool, table: bool) -> DataFrame:
    """ROWS: every chunk's rows with the counts of all rows that have some, 0 where they are below min_count (without
    keys); a range's n-grams and counts of an order as those of MODEL, if asked for; and SUMS."""

    def run(group: pa.Table) -> pa.Table:
        out = []
        orders = group.column("o").to_numpy()
        for o in np.unique(orders).tolist():
            at = pa.array(np.flatnonzero(orders == o))
            name, chunk, size, raw, n = (group.column(c).take(at).to_pylist() for c in ("range", "chunk", "size", "keys", "n"))
            keys = [_unpack_keys(k, m, name[0], ranges) for k, m in zip(raw, size, strict=True)]
            every = np.unique(np.concatenate([np.zeros(0, np.uint64), *(k for k, c in zip(keys, n, strict=True) if c is not None)]))
            total = np.zeros(len(every) + 1, np.int64)  # the last stands for keys that nobody counts
            where = [np.searchsorted(every, k) for k in keys]
            for p, c, m in zip(where, n, size, strict=True):
                if c is not None:
                    total[p] += _unpack(c, m).astype(np.int64)
            words = int(total.sum())
            total[total < min_count] = 0
            if reply:
                for c, m, k, p in zip(chunk, size, keys, where, strict=True):
                    if c >= 0:
                        found = np.append(every, 0)[p] == k
                        found[p == len(every)] = False
                        out.append((name[0], c, o, m, None, _pack(np.where(found, total[p], 0))))
            if table:
                ok = total[:-1] > 0
                out.append((name[0], MODEL, o, int(ok.sum()), _pack_keys(every[ok], name[0], ranges), _pack(total[:-1][ok])))
            if o == 1:
                out += [(name[0], SUMS, 0, words, None, None), (name[0], SUMS, 1, int(total.sum()), None, None)]
        W.release()
        return pa.Table.from_batches([_rows(out)])

    return rows.repartition(ranges, "range").groupBy("range").applyInArrow(run, ROWS)


def _sums(answers: DataFrame) -> tuple[int, int]:
    """Numbers of all words and of those that aren't known, 1 at least."""
    found = dict(answers.where(F.col("chunk") == SUMS).groupBy("o").agg(F.sum("size")).collect())
    return found.get(0, 0), max(1, found.get(0, 0) - found.get(1, 0))


class Model:
    """Kept count tables in ranges of n-gram hashes, and the numbers of all and of unknown words."""

    def __init__(self, rows: DataFrame, ranges: int, order: int, alpha: float):
        self.rows, self.ranges, self.order, self.alpha = rows.where(F.col("chunk") == MODEL), ranges, order, alpha
        self.words, self.unknown = _sums(rows)

    @cached_property
    def tables(self) -> list[tuple[np.ndarray, np.ndarray]]:
        """Sorted hashes and counts by order, on the driver: to look into a small model, used by no query."""
        got = self.rows.orderBy("range").collect()
        out = []
        for o in range(1, self.order + 1):
            keys = [_unpack_keys(r["keys"], r["size"], r["range"], self.ranges) for r in got if r["o"] == o]
            n = [_unpack(r["n"], r["size"]) for r in got if r["o"] == o]
            out.append((np.concatenate([np.zeros(0, np.uint64), *keys]), np.concatenate([np.zeros(0, np.int64), *n])))
        return out


def word_scores(w: W.Words, counts: list[np.ndarray], words: int, unknown: int, alpha: float) -> tuple[np.ndarray, np.ndarray]:
    """Log score of every word, and which words are unknown; counts are those of the n-grams that begin at each word."""
    n, order = len(w.hashes), len(counts)
    place = np.arange(n) - np.repeat(w.first[:-1], w.counts)
    logs = [np.log(np.maximum(c, 1)) for c in counts]
    steps = np.minimum(place, order - 1)
    out = np.where(counts[0] > 0, logs[0], math.log(unknown)) + steps * math.log(alpha) - math.log(max(1, words))
    for k in range(1, order):
        at = np.flatnonzero((place >= k) & (np.concatenate([np.zeros(k, np.int64), counts[k][: n - k]])[:n] > 0))
        out[at] = logs[k][at - k] - logs[k - 1][at - k] + (steps[at] - k) * math.log(alpha)
    return out, counts[0] == 0


def train(docs: DataFrame, text_col: str = "text", order: int = ORDER, min_count: int = MIN_COUNT, alpha: float = ALPHA, scan: bool = False) -> Model:
    """The model of a table's texts."""
    texts = Chunks(docs, None, text_col, scan)
    return Model(keep(answered(asked(texts, order, texts.ranges, True), texts.ranges, min_count, False, True)), texts.ranges, order, alpha)


def _scored(texts: Chunks, answers: DataFrame, words: int, unknown: int, ranges: int, order: int, alpha: float) -> DataFrame:
    def score_body(body: pa.BinaryScalar, answer: dict[int, dict[int, tuple[int, bytes]]]) -> Iterator[pa.RecordBatch]:
        every = []
        for i, w in _texts(body):
            every.append((w, i))
            w.prefix = w.data = w.ends = w.starts[:0]
        counts = [[np.zeros(len(w.hashes), np.int64) for _ in range(order)] for w, _ in every]
        for k in range(order):
            found = [W.windows(w, k + 1) for w, _ in every]
            grams = np.concatenate([g for _, g in found])
            place = np.argsort(grams)
            grams = grams[place]
            new = np.ones(len(grams), bool)
            new[1:] = grams[1:] != grams[:-1]
            at, got = _bounds(grams[new], ranges), answer.get(k + 1, {})
            if {r: int(at[r + 1] - at[r]) for r in np.flatnonzero(np.diff(at)).tolist()} != {r: size for r, (size, _) in got.items()}:
                raise ValueError("rows came in another order when read again; keep the table, or leave out scan")
            total = np.concatenate([np.zeros(0, np.int64), *(_unpack(n, size).astype(np.int64) for _, (size, n) in sorted(got.items()))])
            grams[place] = total[np.cumsum(new) - 1]
            ends = np.cumsum([len(g) for _, g in found])
            for c, (at, _), some in zip(counts, found, np.split(grams.view(np.int64), ends[:-1]), strict=True):
                c[k][at] = some
        for c, (w, i) in zip(counts, every, strict=True):
            s, new = word_scores(w, c, words, unknown, alpha)
            total = np.bincount(w.text_of(), weights=s, minlength=len(w))
            mean = np.round(total / np.maximum(w.counts, 1), 6)
            yield pa.RecordBatch.from_arrays([i, pa.array(w.counts), pa.array(W.sums(new, w.first)), pa.array(mean, mask=w.counts == 0)], ["doc_id", "n_words", "n_unknown", "mean_log_score"])

    def run(group: pa.Table) -> pa.Table:
        orders, raw = group.column("o").to_pylist(), group.column("n").combine_chunks()
        answer: dict[int, dict[int, tuple[int, bytes]]] = {}
        for k, (o, r, size) in enumerate(zip(orders, group.column("range").to_pylist(), group.column("size").to_pylist(), strict=True)):
            if o:
                answer.setdefault(o, {})[r] = (size, raw[k].as_py())
        out = [b for k, o in enumerate(orders) if o == 0 for b in score_body(raw[k], answer)]
        if not out:
            raise ValueError("rows came in another order when read again; keep the table, or leave out scan")
        W.release()
        return pa.Table.from_batches(out)

    def as_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield _rows([(-1, c, 0, 0, None, body) for c, body in zip(b.column("chunk").to_pylist(), b.column("body").to_pylist(), strict=True)])

    both = answers.where(F.col("chunk") >= 0).unionByName(texts.map(as_rows, ROWS)).drop("keys")
    return both.groupBy("chunk").applyInArrow(run, "doc_id long, n_words long, n_unknown long, mean_log_score double")


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", scan: bool = False) -> DataFrame:
    """doc_id, n_words, n_unknown and the mean log score of a word of every document."""
    texts = Chunks(docs, id_col, text_col, scan)
    rows = asked(texts, model.order, model.ranges, False).unionByName(model.rows)
    return _scored(texts, answered(rows, model.ranges, 1, True, False), model.words, model.unknown, model.ranges, model.order, model.alpha)


def score_own(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", order: int = ORDER, min_count: int = MIN_COUNT, alpha: float = ALPHA, scan: bool = False) -> DataFrame:
    """The scores by the model of the same documents: what train() and score() give, asked once."""
    texts = Chunks(docs, id_col, text_col, scan)
    with small_batches(docs.sparkSession):
        answers = keep(answered(asked(texts, order, texts.ranges, True), texts.ranges, min_count, True, False))
    return _scored(texts, answers, *_sums(answers), texts.ranges, order, alpha)


def op3_stupid_backoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_own(spark.read.parquet(f"{sf_dir}/documents.parquet"), scan=True)


OP3_SQL = f"""
WITH words AS (
  SELECT doc_id, row_number() OVER (PARTITION BY doc_id ORDER BY i) - 1 AS pos, w
  FROM (SELECT doc_id, unnest(ws) AS w, generate_subscripts(ws, 1) AS i FROM (
    SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents))
), grams AS (
  SELECT doc_id, pos, w, lag(w, 1) OVER d AS v, lag(w, 2) OVER d AS u FROM words WINDOW d AS (PARTITION BY doc_id ORDER BY pos)
), total AS (SELECT count(*) AS n FROM words
), c1 AS (SELECT w, count(*) AS c FROM grams GROUP BY w HAVING count(*) >= {MIN_COUNT}
), c2 AS (SELECT v, w, count(*) AS c FROM grams WHERE v IS NOT NULL GROUP BY v, w HAVING count(*) >= {MIN_COUNT}
), c3 AS (SELECT u, v, w, count(*) AS c FROM grams WHERE u IS NOT NULL GROUP BY u, v, w HAVING count(*) >= {MIN_COUNT}
), unknown AS (SELECT greatest(1, (SELECT n FROM total) - coalesce(sum(c), 0)) AS c FROM c1
), scored AS (
  SELECT g.doc_id, a.c IS NULL AS unk, CASE
    WHEN t.c IS NOT NULL THEN ln(t.c) - ln(uv.c)
    WHEN b.c IS NOT NULL THEN ln(b.c) - ln(va.c) + CASE WHEN g.pos >= 2 THEN ln({ALPHA}::DOUBLE) ELSE 0 END
    ELSE ln(coalesce(a.c, (SELECT c FROM unknown))) - ln((SELECT n FROM total)) + least(g.pos, 2) * ln({ALPHA}::DOUBLE) END AS s
  FROM grams g LEFT JOIN c1 a ON g.w = a.w LEFT JOIN c2 b ON g.v = b.v AND g.w = b.w LEFT JOIN c3 t ON g.u = t.u AND g.v = t.v AND g.w = t.w
  LEFT JOIN c2 uv ON g.u = uv.v AND g.v = uv.w LEFT JOIN c1 va ON g.v = va.w
)
SELECT d.doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_unknown, 0) AS n_unknown, mean_log_score
FROM documents d LEFT JOIN (SELECT doc_id, count(*) AS n_words, count(*) FILTER (unk) AS n_unknown, round(sum(s) / count(*), 6) AS mean_log_score FROM scored GROUP BY doc_id) USING (doc_id)
"""
