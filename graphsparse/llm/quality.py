"""Quality rules: how much of a text lies inside n-grams and lines that repeat within it.

Method: rolling hashes of several n-gram lengths over each whole text, in NumPy. The characters of words covered by
an n-gram that repeats an earlier one, and of lines equal to an earlier one, are measured against all characters.

Defined cases: a null text is an empty one (no words, fails the base rule); a null id is passed through; repeated rows
are judged each on its own; other columns are not looked at; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphsparse.llm import _words as W
from graphsparse.llm._io import col, numbered

#: Largest share of characters inside duplicated n-grams, by n.
NGRAM_SHARE = {5: 0.15, 6: 0.14, 7: 0.13, 8: 0.12, 9: 0.11, 10: 0.10}
LINE_SHARE = 0.30
LINE_CHAR_SHARE = 0.20
MIN_WORDS = 20
REPEAT_WINDOW = 8
REPEAT_PERCENT = 30

SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, "
    + "".join(f"dup_{n}gram_chars long, " for n in NGRAM_SHARE)
    + "dup_line_chars long, base_failed boolean, kept boolean"
)
_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True


def measure(column: pa.Array) -> dict[str, np.ndarray]:
    """All measures and the verdict of each text of an Arrow string column."""
    w = W.words(column)
    n, text = w.counts, w.text_of()
    chars_to = np.zeros(len(w.data) + 1, np.int64)
    np.cumsum((w.data & 0xC0) != 0x80, out=chars_to[1:])
    chars = chars_to[w.ends] - chars_to[w.starts]
    out = {"n_words": n, "word_chars": W.sums(chars, w.first), "n_symbols": W.sums(_SYMBOL[w.data], w.offsets)}

    # a text of k line breaks has k + 1 lines
    breaks = np.flatnonzero(w.data == 10)
    line_lo = np.sort(np.concatenate([w.offsets[:-1], breaks + 1]), kind="stable")
    lines = np.searchsorted(breaks, w.offsets)
    first_line = lines + np.arange(len(w) + 1)
    line_text = np.repeat(np.arange(len(w)), np.diff(first_line))
    line_hi = np.append(line_lo[1:], len(w.data))
    last = np.zeros(len(line_lo), bool)
    last[first_line[1:] - 1] = True
    line_hi = np.where(last, w.offsets[line_text + 1] if len(line_text) else line_hi, line_hi - 1)
    w_lo, w_hi = np.searchsorted(w.starts, line_lo), np.searchsorted(w.starts, line_hi)
    real = w_hi > w_lo
    keys = W.per_text(w, w.ranges(line_lo, line_hi), line_text)
    dup = np.zeros(len(line_lo), bool)
    dup[real] = W.repeats(keys[real])[1]
    chars_sum = np.concatenate([[0], np.cumsum(chars)])
    line_chars = chars_sum[w_hi] - chars_sum[w_lo]
    out |= {"n_lines": W.sums(real, first_line), "n_dup_lines": W.sums(dup, first_line), "dup_line_chars": W.sums(np.where(dup, line_chars, 0), first_line)}

    # a repeated n-gram begins with a repeated shorter one, so only those places are looked at again
    at, g = W.windows(w, min(NGRAM_SHARE))
    keys = W.per_text(w, g, text[at])
    for size in NGRAM_SHARE:
        if size != min(NGRAM_SHARE):
            g = W.grams(w.hashes, size)
            at = at[w.room()[at] >= size]
            keys = W.per_text(w, g[at], text[at])
        again, later = W.repeats(keys)
        inside = W.covered(at[later], size, len(text))
        out[f"dup_{size}gram_chars"] = W.sums(np.where(inside, chars, 0), w.first)
        if size == REPEAT_WINDOW:
            out["n_repeat_words"] = W.sums(W.covered(at[again], size, len(text)), w.first)
        at = at[again]

    out["base_failed"] = (n < MIN_WORDS) | (100 * out["n_repeat_words"] > REPEAT_PERCENT * n)
    total = np.maximum(out["word_chars"], 1)
    bad = (out["n_dup_lines"] > LINE_SHARE * np.maximum(out["n_lines"], 1)) | (out["dup_line_chars"] > LINE_CHAR_SHARE * total)
    for size, most in NGRAM_SHARE.items():
        bad |= out[f"dup_{size}gram_chars"] > most * total
    out["kept"] = ~out["base_failed"] & ~bad
    return out


def repetition(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document with every measure and ``kept``. Narrow: no shuffle, one slice of texts in memory."""
    names = [f.split()[0] for f in SCHEMA.split(", ")][1:]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, "t"):
                m = measure(part.column("t"))
                yield pa.RecordBatch.from_arrays([part.column("i"), *(pa.array(m[c]) for c in names)], ["doc_id", *names])

    return docs.select(col(id_col).cast("long").alias("i"), col(text_col).alias("t")).mapInArrow(run, SCHEMA)


def passing(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that the rules keep, with their own columns, whatever their names."""
    rows, names = numbered(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, names[text_col]):
                yield part.filter(pa.array(measure(part.column(names[text_col]))["kept"]))

    return rows.mapInArrow(run, rows.schema).toDF(*docs.columns)


def op2_repetition(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repetition(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def _gram_sql(n: int) -> str:
    cover = f"(SELECT DISTINCT doc_id, unnest(range(pos, pos + {n})) AS pos FROM g WHERE n = {n} AND {{}})"
    out = f"d{n} AS (SELECT doc_id, sum(len) AS c FROM {cover.format('rn > 1')} JOIN w USING (doc_id, pos) GROUP BY doc_id)"
    return out + (f", again AS (SELECT doc_id, count(*) AS c FROM {cover.format('c > 1')} GROUP BY doc_id)" if n == REPEAT_WINDOW else "")


OP2_SQL = f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS l FROM documents),
w AS (SELECT doc_id, pos, length(l[pos]) AS len FROM (SELECT doc_id, l, unnest(range(1, len(l) + 1)) AS pos FROM t)),
g AS (SELECT doc_id, n, pos, row_number() OVER (PARTITION BY doc_id, n, gram ORDER BY pos) AS rn, count(*) OVER (PARTITION BY doc_id, n, gram) AS c FROM (
  SELECT doc_id, n, pos, array_to_string(l[pos:pos + n - 1], ' ') AS gram FROM (SELECT doc_id, l, n, unnest(range(1, len(l) - n + 2)) AS pos FROM t, (VALUES {", ".join(f"({n})" for n in NGRAM_SHARE)}) v(n) WHERE len(l) >= n))),
{", ".join(_gram_sql(n) for n in NGRAM_SHARE)},
lines AS (SELECT doc_id, line, row_number() OVER (PARTITION BY doc_id, line ORDER BY k) AS rn FROM (
  SELECT doc_id, s[k] AS line, k FROM (SELECT doc_id, s, unnest(range(1, len(s) + 1)) AS k FROM (SELECT doc_id, string_split(text, chr(10)) AS s FROM t))) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]')),
q AS (SELECT doc_id, count(*) AS n_lines, count(*) FILTER (rn > 1) AS n_dup_lines, coalesce(sum(length(regexp_replace(line, '[\\x20\\x09-\\x0D]+', '', 'g'))) FILTER (rn > 1), 0) AS dup_line_chars FROM lines GROUP BY doc_id),
m AS (SELECT t.doc_id, len(l)::BIGINT AS n_words, length(regexp_replace(text, '[\\x20\\x09-\\x0D]+', '', 'g')) AS word_chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
  coalesce(n_dup_lines, 0) AS n_dup_lines, coalesce(again.c, 0) AS n_repeat_words, coalesce(n_lines, 0) AS n_lines, coalesce(dup_line_chars, 0)::BIGINT AS dup_line_chars,
  {", ".join(f"coalesce(d{n}.c, 0)::BIGINT AS dup_{n}gram_chars" for n in NGRAM_SHARE)}
  FROM t LEFT JOIN q USING (doc_id) LEFT JOIN again ON again.doc_id = t.doc_id {" ".join(f"LEFT JOIN d{n} ON d{n}.doc_id = t.doc_id" for n in NGRAM_SHARE)})
SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {REPEAT_PERCENT} * n_words AS base_failed,
  NOT (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {REPEAT_PERCENT} * n_words OR n_dup_lines > {LINE_SHARE} * greatest(n_lines, 1) OR dup_line_chars > {LINE_CHAR_SHARE} * greatest(word_chars, 1)
  {" ".join(f"OR dup_{n}gram_chars > {x} * greatest(word_chars, 1)" for n, x in NGRAM_SHARE.items())}) AS kept FROM m
"""
