"""Similarity join of documents on word shingles by a token-group matrix, and its connected components.

Two documents link when 100 * |A and B| >= PERCENT * |A or B| for their sets of SHINGLE-word shingles. Copies (equal
sets) are one class throughout. Then

1. *Groups*: classes that share a min-hash are compared with the class of least id that has it, if half of all their
   min-hashes agree. Those that link form groups of similar documents: a near copy joins its group for one comparison, however many there are.
2. *Documents that meet other groups*: if A and B link, they share at least MORE/100 * 0.8 of |A| among the lowest
   (100 - PERCENT + MORE) percent of both by hash. Tokens in one group only can't link groups; documents with too few
   others are done, and so are those with too few among all their tokens.
3. *Token-group matrix*: which groups hold which token among the rarest tokens of their members, a union with the least
   size and the largest partner of the members that hold it. A document's tokens that meet the bounds open a group
   (``_matrix_pairs`` has them); its members with that token that meet their own bounds are compared exactly.

No group is gathered in one task, no pairs within a group are listed, and no link between different groups is lost.
Defined cases: texts of fewer words than a shingle are one shingle, texts without words link with nothing; rows with a
null id take no part and have a null component; rows that share an id link if one of them does; an empty table gives
an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.llm import _words as W
from graphsparse.llm._io import beside, col, fresh, keep, small_batches
from graphsparse.llm.components import components

SHINGLE, PERCENT, MORE = 5, 80, 5
#: Min-hashes of a set, those that name a leader, and those that must agree for a comparison with it.
MIN_HASHES, FIRST_HASHES, LIKE = 6, 3, 3
#: Tokens before a token that travel with it.
BEFORE = 16


def shingle_sets(column: pa.Array, n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, one after another, and the bounds between texts."""
    w = W.words(column, lower=True)
    at, g = W.windows(w, n)
    text = w.text_of()[at]
    short = np.flatnonzero((w.counts > 0) & (w.counts < n))
    if len(short):
        whole = [W.grams(w.hashes[w.first[k] : w.first[k + 1]], int(w.counts[k]))[0] for k in short]
        g = np.concatenate([g, np.array(whole, np.uint64)])
        text = np.concatenate([text, short])
        order = np.argsort(text, kind="stable")
        g, text = g[order], text[order]
    bounds = np.searchsorted(text, np.arange(len(w) + 1))
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        g[a:b].sort()
    new = np.ones(len(g), bool)
    new[1:] = (g[1:] != g[:-1]) | (text[1:] != text[:-1])
    return g[new], np.searchsorted(text[new], np.arange(len(w) + 1))


def _xor(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    total = np.concatenate([[np.uint64(0)], np.bitwise_xor.accumulate(values)]) if len(values) else np.zeros(1, np.uint64)
    return total[bounds[1:]] ^ total[bounds[:-1]]


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Size, a 128-bit signature of the set, and its min-hashes."""
    for batch in batches:
        for part in W.slices(batch, "text"):
            g, b = shingle_sets(part.column("text"))
            n = np.diff(b)
            total = np.concatenate([[np.uint64(0)], np.cumsum(W.mix(g ^ W.U64(0x5851F42D4C957F2D)))])
            cols = [pa.array(n), pa.array((total[b[1:]] - total[b[:-1]]).view(np.int64)), pa.array(_xor(W.mix(g + W.U64(0x14057B7EF767814F)), b).view(np.int64))]
            for k in range(MIN_HASHES):
                h = np.append(W.mix(g + W.U64(0x9E3779B97F4A7C15 * (2 * k + 1) & 0xFFFFFFFFFFFFFFFF)), W.U64(0xFFFFFFFFFFFFFFFF))
                cols.append(pa.array(np.minimum.reduceat(h, b[:-1]).view(np.int64) if len(n) else np.zeros(0, np.int64)))
            yield pa.RecordBatch.from_arrays([part.column("id"), *cols], ["id", "n", "s1", "s2", *(f"m{k}" for k in range(MIN_HASHES))])


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The rows with the token set in place of the text."""
    for batch in batches:
        names = [c for c in batch.schema.names if c != "text"]
        for part in W.slices(batch, "text"):
            g, b = shingle_sets(part.column("text"))
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.ListArray.from_arrays(pa.array(b, pa.int32()), pa.array(g.view(np.int64)))], [*names, "tokens"])


def _lowest(percent: int, more: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in W.slices(batch, "text"):
                g, b = shingle_sets(part.column("text"))
                n = np.diff(b)
                size = np.minimum(n, (100 - percent) * n // 100 + more * n // 100 + 1)
                at = np.repeat(b[:-1] - (np.cumsum(size) - size), size) + np.arange(size.sum())
                rows = pa.array(np.repeat(np.arange(len(n)), size))
                yield pa.RecordBatch.from_arrays([pa.array(g[at].view(np.int64)), part.column("id").take(rows), part.column("grp").take(rows)], ["token", "id", "grp"])

    return run


def _linked(percent: int):
    """Of rows sorted by (v, salt, turn), where turn 0 holds the set of v itself, the (u, v) that link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lead, y = None, np.zeros(0, np.uint64)
        for batch in batches:
            ids, vs, turns = (batch.column(c).to_pylist() for c in ("id", "v", "turn"))
            values = batch.column("tokens")
            flat, bounds = values.values.to_numpy(zero_copy_only=False).view(np.uint64), np.asarray(values.offsets)
            out: list[tuple[int, int]] = []
            for k in range(batch.num_rows):
                x = flat[bounds[k] : bounds[k + 1]]
                if turns[k] == 0:
                    lead, y = vs[k], x.copy()
                    continue
                if lead != vs[k] or 100 * min(len(x), len(y)) < percent * max(len(x), len(y)):
                    continue
                both = int((y[np.minimum(np.searchsorted(y, x), len(y) - 1)] == x).sum())
                if 100 * both >= percent * (len(x) + len(y) - both):
                    out.append((ids[k], vs[k]))
            yield pa.RecordBatch.from_arrays([pa.array([u for u, _ in out], pa.int64()), pa.array([v for _, v in out], pa.int64())], ["u", "v"])

    return run


#: Partners that one copy of a document's set is compared with.
SALT = 2048


def _verified(pairs: DataFrame, base: DataFrame, percent: int) -> DataFrame:
    """The (u, v) of ``pairs`` that link. A set travels to each of its partners v once; a v with many partners is
    copied to several places, so no task compares more than about SALT sets with it."""
    sizes = pairs.groupBy("v").agg(F.ceil(F.count(F.lit(1)) / SALT).cast("int").alias("salts"))
    to = pairs.join(sizes, "v").select(F.col("u").alias("id"), "v", F.pmod(F.xxhash64("u"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("turn"))
    own = sizes.select(F.col("v").alias("id"), "v", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("turn"))
    routes = keep(to.unionByName(own))
    rows = base.join(beside(routes), "id").select("id", "v", "salt", "turn", "text").mapInArrow(_sets, "id long, v long, salt int, turn int, tokens array<long>")
    with small_batches(base.sparkSession):
        return keep(rows.repartition("v", "salt").sortWithinPartitions("v", "salt", "turn").mapInArrow(_linked(percent), "u long, v long"))


def _leads(classes: DataFrame, percent: int) -> DataFrame:
    """(u, v): classes and the class of least id that has one of their first min-hashes, if the sizes allow a link and
    LIKE of all min-hashes agree."""
    mins = [f"m{k}" for k in range(MIN_HASHES)]
    row = F.struct("rep", "n", *mins)
    named = classes.select(row.alias("x"), F.posexplode(F.array(*mins[:FIRST_HASHES])).alias("k", "m"))
    lead = named.groupBy("k", "m").agg(F.min("x").alias("y"), F.max("x.rep").alias("last")).where("y.rep < last").drop("last")
    alike = F.expr(" + ".join(f"int(x.{m} = y.{m})" for m in mins)) >= LIKE
    fits = F.expr(f"100 * least(x.n, y.n) >= {percent} * greatest(x.n, y.n) and x.rep > y.rep")
    return named.join(lead, ["k", "m"]).where(fits & alike).select(F.col("x.rep").alias("u"), F.col("y.rep").alias("v")).distinct()


def _matrix_pairs(rows: DataFrame, rare: DataFrame, percent: int) -> DataFrame:
    """(u, v) of documents in different groups that the token-group matrix leaves open.

    Every set is put in one order: tokens of one group only, then the others by their number of documents. If the first
    common token of two sets of n and m tokens is the n's one at place p, they share at most n - p; and never more than
    the s tokens that other groups hold too. A link shares at least percent / (100 + percent) * (n + m), so both bound
    m: ``percent * m <= r``, and rows whose r is below any partner's size are left out. Of a pair the smaller document is
    in the matrix, which needs its r to reach its own size. A token that comes after another common one (of the BEFORE
    places before, and in groups of one document) isn't the first, and is passed over.
    """
    p = F.col("n") - F.col("s") + F.col("i")
    spread = rows.join(rare, "token").groupBy("id", "grp", "n").agg(F.transform(F.array_sort(F.collect_list(F.struct("df", "token"))), lambda x: x["token"]).alias("t"))
    places = F.floor(F.col("n") * (100 - percent) / 100) - F.col("n") + F.size("t") + 1
    before = lambda i: F.slice("t", F.greatest(i + 1 - BEFORE, F.lit(1)), F.least(i, F.lit(BEFORE)))
    entries = F.transform(F.slice("t", 1, F.greatest(places, F.lit(0)).cast("int")), lambda x, i: F.struct(i.alias("i"), x.alias("token"), before(i).alias("before")))
    spread = spread.select("id", "grp", "n", F.size("t").alias("s"), F.inline(entries))
    spread = spread.withColumn("r", F.least(100 * F.col("n") - (100 + percent) * p, (100 + percent) * F.col("s") - percent * F.col("n")))
    probe = keep(spread.where(100 * F.col("r") >= percent * percent * F.col("n")).select("id", "grp", "n", "r", "token", "before"))
    held = probe.where(F.col("r") >= percent * F.col("n")).select("token", F.col("grp").alias("of"), F.col("id").alias("v"), F.col("n").alias("nv"), F.col("r").alias("rv"), F.col("before").alias("earlier"))
    alone = F.when(F.count(F.lit(1)) == 1, F.first("earlier")).otherwise(F.array().cast("array<long>"))
    matrix = held.groupBy("token", "of").agg(F.min("nv").alias("least"), F.max("rv").alias("most"), alone.alias("earlier"))
    new = "not arrays_overlap(before, earlier)"
    opened = probe.join(matrix, "token").where(f"grp != of and least <= n and {percent} * least <= r and {percent} * n <= most and {new}").select("id", "n", "r", "token", "of", "before")
    pairs = opened.join(held, ["token", "of"]).where(f"nv <= n and {percent} * nv <= r and {percent} * n <= rv and {new}")
    return pairs.select(F.greatest("id", "v").alias("u"), F.least("id", "v").alias("v")).distinct()


def similar_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id of every document."""
    base = docs.select(col(id_col).cast("long").alias("id"), col(text_col).alias("text"))
    mins = [f"m{k}" for k in range(MIN_HASHES)]
    with small_batches(docs.sparkSession):
        facts = keep(base.mapInArrow(_facts, "id long, n long, s1 long, s2 long, " + ", ".join(f"{m} long" for m in mins)))
    real = facts.where("n > 0 and id is not null")
    classes = keep(real.groupBy("n", "s1", "s2").agg(F.min("id").alias("rep"), *(F.first(m).alias(m) for m in mins)))

    # groups of similar classes
    links = _verified(keep(_leads(classes, percent)), base, percent)
    groups = keep(components(links))

    # documents whose lowest tokens stand in other groups too
    reps = classes.select(F.col("rep").alias("id"))
    others = keep(real.select("id").distinct().join(reps, "id", "left_anti"))
    alone = base.where("id is not null").join(beside(others), "id", "left_anti").join(beside(groups), "id", "left").select("id", "text", F.coalesce("component", "id").alias("grp"))
    low = alone.mapInArrow(_lowest(percent, MORE), "token long, id long, grp long")
    open_tokens = low.groupBy("token").agg(F.min("grp").alias("lo"), F.max("grp").alias("hi")).where("lo < hi").select("token")
    need = F.floor(F.col("n") * MORE * percent / 10000).cast("int") + 1
    sizes = real.groupBy("id").agg(F.min("n").alias("n"))
    met = low.select("token", "id").join(open_tokens, "token").groupBy("id").agg(F.count(F.lit(1)).alias("k"))
    left = keep(met.join(sizes, "id").where(F.col("k") >= need).select("id").join(groups, "id", "left").select("id", F.coalesce("component", "id").alias("grp")))

    # of those, the ones that share enough of all their tokens; looked at twice, as fewer documents share less
    for turn in range(2):
        rest = base.join(beside(left), "id").select("id", "grp", "text").mapInArrow(_sets, "id long, grp long, tokens array<long>")
        rows = rest.select("id", "grp", F.size("tokens").cast("long").alias("n"), F.explode("tokens").alias("token"))
        rare = rows.groupBy("token").agg(F.count(F.lit(1)).alias("df"), F.min("grp").alias("lo"), F.max("grp").alias("hi")).where("lo < hi").select("token", "df")
        if turn == 0:
            shared = rows.join(rare.select("token"), "token").groupBy("id", "grp", "n").agg(F.count(F.lit(1)).alias("k"))
            left = keep(shared.where(100 * F.col("k") >= percent * F.col("n")).select("id", "grp"))
    links2 = _verified(keep(_matrix_pairs(rows, rare, percent)), base, percent)

    joined = components(groups.select(F.col("id").alias("u"), F.col("component").alias("v")).unionByName(links2))
    named = classes.join(joined, classes["rep"] == joined["id"], "left").select("n", "s1", "s2", F.coalesce("component", "rep").alias("component_id"))
    linked = real.join(named, ["n", "s1", "s2"]).select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), "component_id")
    single = facts.where("n = 0 or id is null").select(F.col("id").alias("doc_id"), F.col("n").alias("n_shingles"), F.col("id").alias("component_id"))
    return linked.unionByName(single)


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` without those of a component that aren't its least id; of rows that share an id one stays.
    Other columns, whatever their names, are passed through."""
    name = fresh(docs, "id")
    found = keep(similar_components(docs, id_col, text_col, percent))
    gone = keep(found.where("doc_id != component_id").select(F.col("doc_id").alias(name)).distinct())
    left = docs.join(beside(gone), col(id_col) == F.col(name), "left_anti")
    again = keep(found.where("doc_id is not null and n_shingles > 0").groupBy(F.col("doc_id").alias(name)).count().where("count > 1").select(name))
    if again.isEmpty():
        return left
    repeated = left.join(beside(again), col(id_col) == F.col(name), "left_semi").dropDuplicates([id_col])
    return left.join(beside(again), col(id_col) == F.col(name), "left_anti").unionByName(repeated)


def op4_token_group_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))
