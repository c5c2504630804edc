"""Negative sampling: uniform, by degree, within a type or attribute, hierarchical over shards, and in-batch or hard.

Pools are ranked once; a draw names a place, found by a join on that place or, for weighted pools, on a bounded number
of buckets of the cumulated weight. Collisions with known positives are removed and drawn again for a few rounds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.plans.lineage import BROADCAST_ROWS, keep
from graphsparse.rng import draw, draw_np, mixed


def ranked_pool(pool: DataFrame, by: list[str] | None = None) -> DataFrame:
    """(*by, rid, place): places from 0 within each stratum. Pools are item tables, far smaller than samples."""
    w = Window.partitionBy(*by).orderBy("rid") if by else Window.orderBy("rid")
    return pool.select(*(by or []), "rid", (F.row_number().over(w) - 1).cast("long").alias("place"))


def negatives_uniform(pairs: DataFrame, pool: DataFrame, n: int, seed: int, exclude: DataFrame | None = None, by: list[str] | None = None, rounds: int = 1) -> DataFrame:
    """(u, i, k, neg): n draws for each pair from the pool, of the same stratum with ``by``; positives are removed."""
    ranked = ranked_pool(pool, by)
    sizes = ranked.groupBy(*(by or [])).agg(F.count(F.lit(1)).alias("size"))
    todo = pairs.select("u", "i", *(by or [])).withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    todo = todo.join(F.broadcast(sizes), by) if by else todo.crossJoin(F.broadcast(sizes))  # one row for each stratum
    out = None
    for r in range(rounds):
        drawn = todo.withColumn("place", F.floor(draw(seed + r, "u", "i", "k") * F.col("size")).cast("long"))
        got = drawn.join(ranked, [*(by or []), "place"]).withColumnRenamed("rid", "neg")
        if exclude is not None:
            got = got.join(exclude.select("u", F.col("i").alias("neg")), ["u", "neg"], "left_anti")
        got = got.select("u", "i", "k", "neg")
        out = got if out is None else out.unionByName(got)
        if r + 1 < rounds:
            todo = todo.join(got.select("u", "i", "k"), ["u", "i", "k"], "left_anti")
    return out


#: Low bits of an id that lie in one task of ``id_runs``, which so needs no order of all ids.
RUN_BITS = 16


def id_runs(ids: DataFrame, limit: int = BROADCAST_ROWS) -> tuple[np.ndarray, np.ndarray] | None:
    """The stretches of consecutive ids of a pool (rid), in order: where each begins, and how many ids are before it, with
    the number of all ids at the end. None if there are too many to send to every task. No stretch goes beyond an id
    whose low RUN_BITS are zero."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last: int | None = None
        for b in batches:
            x = b.column("rid").to_numpy()
            if last is not None:
                x = x[x > last]
            if not len(x):
                continue
            x, last = x[np.diff(x, prepend=x[0] - 1) > 0], int(x[-1])
            first = np.flatnonzero((np.diff(x, prepend=x[0] - 2) != 1) | (x & ((1 << RUN_BITS) - 1) == 0))
            yield pa.RecordBatch.from_arrays([pa.array(x[first], pa.int64()), pa.array(np.diff(first, append=len(x)), pa.int64())], ["lo", "n"])

    dealt = ids.select("rid").where("rid is not null").repartition(F.shiftright("rid", RUN_BITS)).sortWithinPartitions("rid")
    runs = keep(dealt.mapInArrow(run, "lo long, n long"))
    if runs.limit(limit + 1).count() > limit:
        return None
    got = runs.toArrow()
    lo, n = got.column("lo").to_numpy(), got.column("n").to_numpy()
    order = np.argsort(lo)
    return lo[order], np.concatenate([[0], np.cumsum(n[order])])


def draws_by_type(pairs: DataFrame, nodes: DataFrame, n: int, seed: int, limit: int = BROADCAST_ROWS) -> DataFrame | None:
    """Pairs (a, b, ...) with the list ``neg``: what ``negatives_uniform`` draws for them from the nodes (nid) of b's type.
    The pool goes to the pairs as stretches of ids, so that no draw is shuffled; None if it has too many of them."""
    runs = id_runs(nodes.select(F.col("nid").alias("rid")), limit)
    if runs is None:
        return None
    shared = nodes.sparkSession.sparkContext.broadcast(runs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, before = shared.value
        types, first = np.unique(lo >> 48, return_index=True)
        base = before[np.append(first, len(lo))]
        for rows in batches:
            kind = rows.column("b").to_numpy() >> 48
            at = np.minimum(np.searchsorted(types, kind), max(0, len(types) - 1))
            known = types[at] == kind if len(types) else np.zeros(len(kind), bool)
            rows, at = rows.filter(pa.array(known)), at[known]
            a, b = rows.column("a").to_numpy(), rows.column("b").to_numpy()
            u = draw_np(seed, a[:, None], b[:, None], np.arange(n)[None, :])
            place = np.floor(u * (base[at + 1] - base[at])[:, None]).astype(np.int64) + base[at][:, None]
            k = np.searchsorted(before, place, "right") - 1
            neg = pa.ListArray.from_arrays(pa.array(np.arange(len(a) + 1) * n, pa.int32()), pa.array((lo[k] + place - before[k]).ravel(), pa.int64()))
            yield pa.RecordBatch.from_arrays([*rows.columns, neg], [*rows.schema.names, "neg"])

    return pairs.mapInArrow(run, ", ".join(f"`{c}` {t}" for c, t in pairs.dtypes) + ", neg array<long>")


#: Rows that a task of ``negatives_of_users`` holds, about.
USER_ROWS = 500_000


def negatives_of_users(rows: DataFrame, pool: DataFrame, n: int, seed: int, rounds: int = 1, limit: int = BROADCAST_ROWS) -> DataFrame:
    """(u, i, neg) for rows (u, i, ask) that are asked for: the list of what ``negatives_uniform`` draws for them from a pool
    (rid) when all rows are excluded. Pairs without a draw are left out. Draws are made where a user's rows lie, and the pool
    goes there as stretches of ids; where it has too many of them, or an id twice, joins do it."""
    runs = id_runs(pool, limit)
    if runs is None or runs[1][-1] != pool.count():
        asked = rows.where("ask").select("u", "i")
        drawn = negatives_uniform(asked, pool, n, seed, exclude=rows.select("u", "i"), rounds=rounds)
        return drawn.groupBy("u", "i").agg(F.sort_array(F.collect_list(F.struct("k", "neg"))).getField("neg").alias("neg"))
    shared = pool.sparkSession.sparkContext.broadcast(runs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lo, before = shared.value
        got = [b for b in batches if b.num_rows]
        if not got or not before[-1]:
            return
        all_ = pa.Table.from_batches(got)
        users, items = all_.column("u").to_numpy(), all_.column("i").to_numpy()
        order = np.lexsort((items, users))
        users, items = users[order], items[order]
        nth, known = np.cumsum(np.diff(users, prepend=users[0]) != 0), np.unique(items)
        pair = nth * len(known) + np.searchsorted(known, items)  # ascending, as the rows are

        def excluded(nth: np.ndarray, x: np.ndarray) -> np.ndarray:
            at = np.minimum(np.searchsorted(known, x), len(known) - 1)
            p = nth * len(known) + at
            return (known[at] == x) & (pair[np.minimum(np.searchsorted(pair, p), len(pair) - 1)] == p)

        ask = all_.column("ask").to_numpy()[order].astype(bool)
        u, i, whose = (np.repeat(x[ask], n) for x in (users, items, nth))
        k = np.tile(np.arange(n), int(ask.sum()))
        neg, todo = np.full(len(u), -1), np.arange(len(u))
        for r in range(rounds):
            place = np.floor(draw_np(seed + r, u[todo], i[todo], k[todo]) * float(before[-1])).astype(np.int64)
            at = np.searchsorted(before, place, "right") - 1
            x = lo[at] + place - before[at]
            out = excluded(whose[todo], x)
            neg[todo[~out]] = x[~out]
            todo = todo[out]
        there = np.ones(len(u), bool)
        there[todo] = False
        size = there.reshape(-1, n).sum(1)
        lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(size)]), pa.int32()), pa.array(neg[there], pa.int64()))
        whole = pa.table({"u": pa.array(users[ask], pa.int64()), "i": pa.array(items[ask], pa.int64()), "neg": lists}).filter(pa.array(size > 0))
        yield from whole.to_batches(max_chunksize=10_000)

    dealt = rows.select(F.col("u").cast("long").alias("u"), F.col("i").cast("long").alias("i"), "ask")
    return dealt.repartition(max(8, -(-rows.count() // USER_ROWS)), "u").mapInArrow(run, "u long, i long, neg array<long>")


def distinct_uniform(users: DataFrame, pool: DataFrame, n: int, seed: int, by: list[str]) -> DataFrame:
    """(u, rid, r): n different items of each user's stratum, or all if it has fewer, numbered from 1 in a drawn order.
    Every set of n is as likely as any other (Floyd's method: n draws, whatever the pool's size), so nothing is made for
    the other pairs of users and items."""
    ranked = ranked_pool(pool, by)
    sizes = ranked.groupBy(*by).agg(F.count(F.lit(1)).alias("size"))
    most = F.least(F.lit(n).cast("long"), F.col("size"))

    def one(got: Column, k: Column) -> Column:
        last = F.col("size") - most + k
        t = F.floor(draw(seed, "u", k) * (last + 1)).cast("long")
        return F.array_append(got, F.when(F.array_contains(got, t), last).otherwise(t))

    places = F.aggregate(F.sequence(F.lit(0).cast("long"), most - 1), F.array().cast("array<long>"), one)
    drawn = users.select("u", *by).join(F.broadcast(sizes), by).select("u", *by, F.explode(places).alias("place"))  # one row for each stratum
    got = drawn.join(ranked, [*by, "place"])
    w = Window.partitionBy("u").orderBy(mixed(seed + 1, "u", "rid"), "rid")
    return got.select("u", "rid", F.row_number().over(w).alias("r"))


def negatives_weighted(pairs: DataFrame, pool: DataFrame, n: int, seed: int, alpha: float = 0.75, buckets: int = 1024) -> DataFrame:
    """Draws by weight**alpha (``pool``: rid, w), by a range join made an equality join on buckets of [0, 1)."""
    w = pool.select("rid", F.pow("w", F.lit(alpha)).alias("w"))
    total = w.agg(F.sum("w").alias("all"))
    order = Window.orderBy("rid").rowsBetween(Window.unboundedPreceding, 0)
    cdf = w.crossJoin(F.broadcast(total)).select("rid", (F.sum("w").over(order) / F.col("all")).alias("hi"), (F.col("w") / F.col("all")).alias("width"))
    cdf = cdf.withColumn("lo", F.col("hi") - F.col("width"))
    cdf = cdf.withColumn("bucket", F.explode(F.sequence(F.floor(F.greatest("lo", F.lit(0.0)) * buckets).cast("int"), F.least(F.floor(F.col("hi") * buckets), F.lit(buckets - 1)).cast("int"))))
    d = pairs.select("u", "i").withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("x", draw(seed, "u", "i", "k"))
    d = d.withColumn("bucket", F.floor(F.col("x") * buckets).cast("int"))
    hit = d.join(cdf, "bucket").where((F.col("x") < F.col("hi")) & (F.col("x") >= F.col("lo")))
    return hit.groupBy("u", "i", "k").agg(F.min("rid").alias("neg"))


def shard_totals(pool: DataFrame) -> DataFrame:
    """(part, total, lo, hi): cumulated share of each shard of a pool (part, rid, w); one row for each shard."""
    t = pool.groupBy("part").agg(F.sum("w").alias("total"))
    w = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.partitionBy()
    return t.select("part", "total", (F.sum("total").over(w) / F.sum("total").over(all_)).alias("hi")).withColumn("lo", F.coalesce(F.lag("hi").over(Window.orderBy("part")), F.lit(0.0)))


def negatives_sharded(pairs: DataFrame, pool: DataFrame, n: int, seed: int, how: str = "hierarchical") -> DataFrame:
    """(u, i, k, part, neg). ``hierarchical``: the shard by its total weight, then a node within it, which gives the law
    of one server that holds everything. ``naive``: each shard alike, which doesn't."""
    shards = shard_totals(pool)
    if how == "naive":
        m = Window.partitionBy()
        r = F.row_number().over(Window.orderBy("part"))
        shards = shards.select("part", "total", ((r - 1) / F.count(F.lit(1)).over(m)).alias("lo"), (r / F.count(F.lit(1)).over(m)).alias("hi"))
    w = Window.partitionBy("part").orderBy("rid").rowsBetween(Window.unboundedPreceding, 0)
    inside = pool.select("part", "rid", F.sum("w").over(w).alias("upto"), "w").join(F.broadcast(shards.select("part", "total")), "part")
    inside = inside.select("part", "rid", ((F.col("upto") - F.col("w")) / F.col("total")).alias("a"), (F.col("upto") / F.col("total")).alias("b"))
    buckets = 256
    inside = inside.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("a") * buckets).cast("int"), F.least(F.floor(F.col("b") * buckets), F.lit(buckets - 1)).cast("int"))))
    d = pairs.select("u", "i").withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    d = d.withColumn("x", draw(seed, "u", "i", "k")).withColumn("y", draw(seed + 1, "u", "i", "k")).withColumn("bucket", F.floor(F.col("y") * buckets).cast("int"))
    d = d.join(F.broadcast(shards.select("part", "lo", "hi")), (F.col("x") >= F.col("lo")) & (F.col("x") < F.col("hi")))
    hit = d.join(inside, ["part", "bucket"]).where((F.col("y") >= F.col("a")) & (F.col("y") < F.col("b")))
    return hit.select("u", "i", "k", "part", F.col("rid").alias("neg"))


def negatives_in_batch(pairs: DataFrame, batch: str, n: int | None = None, seed: int = 0) -> DataFrame:
    """(u, i, k, neg): the other items of a pair's batch that aren't positives of its user in that batch, all or n of
    them by draw. Batches are small, and a pair meets its own batch alone."""
    other = pairs.select(batch, F.col("i").alias("neg")).distinct()
    mine = pairs.select(batch, "u", F.col("i").alias("neg")).distinct()
    got = pairs.select(batch, "u", "i").distinct().join(other, batch).join(mine, [batch, "u", "neg"], "left_anti")
    w = Window.partitionBy(batch, "u", "i").orderBy(draw(seed, "u", "i", "neg"), "neg")
    got = got.withColumn("k", F.row_number().over(w) - 1)
    return (got if n is None else got.where(F.col("k") < n)).select(batch, "u", "i", "k", "neg")


def hard_negatives(users: DataFrame, items: DataFrame, positives: DataFrame, n: int) -> DataFrame:
    """The n items of greatest score for each user that aren't positives of theirs (vectors: rid, vec)."""
    from graphsparse.params.ops import nearest

    most = positives.groupBy("u").agg(F.count(F.lit(1)).alias("c")).agg(F.coalesce(F.max("c"), F.lit(0))).first()[0]
    near = nearest(users, items, n + int(most)).select(F.col("q").alias("u"), F.col("rid").alias("neg"), "score")
    left = near.join(positives.select("u", F.col("i").alias("neg")), ["u", "neg"], "left_anti")
    w = Window.partitionBy("u").orderBy(F.desc("score"), "neg")
    return left.withColumn("k", F.row_number().over(w) - 1).where(F.col("k") < n)
