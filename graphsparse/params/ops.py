"""Parameter operators on vectors kept as (rid, vec): lookup, dot products alone, in blocks and fused with lookup,
pooling, nearest vectors and export. Each is a function from DataFrames to a DataFrame.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.rng import draw

#: Rows of a block of vectors that is broadcast to the other side.
BLOCK = 65_536


def initial(rid: Column, dim: int, seed: int, scale: float = 0.1) -> Column:
    """The vector that a row has before anything was learned: a function of seed, row and place."""
    return F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: ((draw(seed, rid, F.shiftright(rid, 32), d) * 2 - 1) * scale).cast("double"))


def lookup(ids: DataFrame, table: DataFrame, dim: int | None = None, seed: int = 0) -> DataFrame:
    """The rows of ``ids`` (with rid) and their vectors. Only distinct ids meet the table; rows that it lacks get their
    initial vector if ``dim`` is given, else null."""
    need = ids.select("rid").distinct()
    got = need.join(table.select("rid", "vec"), "rid", "left")
    if dim is not None:
        got = got.select("rid", F.coalesce(F.col("vec"), initial(F.col("rid"), dim, seed)).alias("vec"))
    return ids.join(got, "rid", "left")


def lookup_batch(batches: DataFrame, table: DataFrame, key: str = "bid", ids: str = "rids") -> DataFrame:
    """(key, vecs): the vectors of an array of ids, in its order."""
    flat = batches.select(key, F.posexplode(ids).alias("pos", "rid"))
    got = lookup(flat, table)
    return got.groupBy(key).agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "vec"))), lambda x: x["vec"]).alias("vecs"))


def dot(a: Column, b: Column) -> Column:
    """Row-wise dot product as a SQL expression."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _matrix(column: pa.Array) -> np.ndarray:
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, -1) if n else np.zeros((0, 0))


def batch_dot(df: DataFrame, a: str = "uvec", b: str = "ivec", out: str = "dot") -> DataFrame:
    """The rows with the dot products of two vector columns, taken over whole Arrow batches."""
    names = df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for x in batches:
            if x.num_rows:
                s = np.einsum("nd,nd->n", _matrix(x.column(a)).astype(np.float64), _matrix(x.column(b)).astype(np.float64))
                yield pa.RecordBatch.from_arrays([*x.columns, pa.array(s)], [*names, out])

    from pyspark.sql import types as T

    return df.mapInArrow(run, T.StructType([*df.schema.fields, T.StructField(out, T.DoubleType())]))


def lookup_dot(pairs: DataFrame, users: DataFrame, items: DataFrame) -> DataFrame:
    """(u, i, dot) for pairs of ids, fused: vectors meet the pairs and are gone in the same stage. A side is broadcast if
    its measured bytes are below Spark's bound for that."""
    u = users.select(F.col("rid").alias("u"), F.col("vec").alias("uvec"))
    i = items.select(F.col("rid").alias("i"), F.col("vec").alias("ivec"))
    return pairs.select("u", "i").join(u, "u").join(i, "i").select("u", "i", dot(F.col("uvec"), F.col("ivec")).alias("dot"))


def lookup_then_dot(pairs: DataFrame, users: DataFrame, items: DataFrame) -> DataFrame:
    """Baseline of ``lookup_dot``: both lookups are made and kept before the products."""
    from graphsparse.plans.lineage import keep

    a = lookup(pairs.select("u", "i", F.col("u").alias("rid")), users).select("u", "i", F.col("vec").alias("uvec"))
    b = lookup(a.select("u", "i", "uvec", F.col("i").alias("rid")), items).select("u", "i", "uvec", F.col("vec").alias("ivec"))
    return batch_dot(keep(b)).select("u", "i", "dot")


def pair_dot_naive(pairs: DataFrame, users: DataFrame, items: DataFrame) -> DataFrame:
    """Baseline: a join and a row-wise product for every pair."""
    u = users.select(F.col("rid").alias("u"), F.posexplode("vec").alias("d", "x"))
    i = items.select(F.col("rid").alias("i"), F.posexplode("vec").alias("d", "y"))
    return pairs.select("u", "i").join(u, "u").join(i, ["i", "d"]).groupBy("u", "i").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))


def _blocks(table: DataFrame, block: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    ids: list[int] = []
    vecs: list[list[float]] = []
    for r in table.select("rid", "vec").toLocalIterator():
        ids.append(r[0])
        vecs.append(r[1])
        if len(ids) == block:
            yield np.array(ids), np.array(vecs, np.float64)
            ids, vecs = [], []
    if ids:
        yield np.array(ids), np.array(vecs, np.float64)


def nearest(queries: DataFrame, table: DataFrame, k: int, exclude_self: bool = False, block: int = BLOCK) -> DataFrame:
    """(q, rid, score): the k vectors of greatest dot product for every query vector, exactly.

    The table is taken in blocks of bounded size, each broadcast to all queries; a block leaves k candidates of a query,
    and the best k of all blocks are kept. Ties go to the smaller id.
    """
    sc = queries.sparkSession.sparkContext
    out = None
    for ids, vecs in _blocks(table, block):
        shared = sc.broadcast((ids, vecs))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            ids, vecs = shared.value
            for b in batches:
                for lo in range(0, b.num_rows, 1024):
                    part = b.slice(lo, 1024)
                    q = np.asarray(part.column("rid"))
                    s = _matrix(part.column("vec")).astype(np.float64) @ vecs.T
                    if exclude_self:
                        s[q[:, None] == ids[None, :]] = -np.inf
                    n = min(k, s.shape[1])
                    s = np.round(s, 12)
                    # only what reaches a query's n-th score is sorted
                    row, at = np.nonzero((s >= np.partition(s, s.shape[1] - n, axis=1)[:, s.shape[1] - n, None]) & np.isfinite(s))
                    score = s[row, at]
                    order = np.lexsort((ids[at], -score, row))
                    row, at, score = row[order], at[order], score[order]
                    ok = np.arange(len(row)) - np.searchsorted(row, row) < n
                    yield pa.RecordBatch.from_arrays([pa.array(q[row[ok]]), pa.array(ids[at[ok]]), pa.array(score[ok])], ["q", "rid", "score"])

        best = queries.select("rid", "vec").mapInArrow(run, "q long, rid long, score double")
        out = best if out is None else out.unionByName(best)
    if out is None:
        return queries.sparkSession.createDataFrame([], "q long, rid long, score double")
    w = Window.partitionBy("q").orderBy(F.desc("score"), "rid")
    return out.withColumn("r_", F.row_number().over(w)).where(F.col("r_") <= k).drop("r_")


def aggregate_vectors(df: DataFrame, by: str, how: str, vec: str = "vec", weight: str | None = None, order: str | None = None) -> DataFrame:
    """(by, vec): sum, mean, max, weighted mean, or concatenation in the order of a column."""
    if how == "concat":
        return df.groupBy(by).agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct(order, vec))), lambda x: x[vec])).alias("vec"))
    w = F.col(weight) if weight else F.lit(1.0)
    flat = df.select(by, w.cast("double").alias("w_"), F.posexplode(vec).alias("d_", "x_"))
    x = F.col("x_").cast("double")
    one = {"sum": F.sum(x), "mean": F.avg(x), "max": F.max(x), "weighted_mean": F.sum(x * F.col("w_")) / F.sum("w_")}[how]
    return flat.groupBy(by, "d_").agg(one.alias("x_")).groupBy(by).agg(F.transform(F.array_sort(F.collect_list(F.struct("d_", "x_"))), lambda s: s["x_"]).alias("vec"))


def export(table: DataFrame, path: str, since: int | None = None, rows_per_file: int = 1_000_000) -> None:
    """Writes serving rows (rid, vec, ver) in place, without a shuffle; only rows changed after a version if asked."""
    rows = table if since is None else table.where(F.col("ver") > since)
    rows.select("rid", "vec", "ver").write.option("maxRecordsPerFile", rows_per_file).mode("append").parquet(path)
