"""Graph partitioning: nodes by modulo, by hash, by edge-cut refinement or multilevel coarsening; edges by node cut.

The iterative methods run bounded rounds of joins and aggregates; only part sizes (one row for each part) and, for the
multilevel method, a coarse graph of at most ``COARSE`` nodes come to the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.plans.lineage import keep
from graphsparse.rng import draw

COARSE = 2_000
SEED = 7


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("nid")).unionByName(edges.select(F.col("dst").alias("nid"))).distinct()


def _weighted(edges: DataFrame) -> DataFrame:
    w = F.col("weight").cast("double") if "weight" in edges.columns else F.lit(1.0)
    both = edges.select("src", "dst", w.alias("w")).unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), w.alias("w")))
    return both.where("src != dst").groupBy("src", "dst").agg(F.sum("w").alias("w"))


def refine(edges: DataFrame, assign: DataFrame, n: int, rounds: int, slack: float = 1.1) -> DataFrame:
    """Moves nodes to the part that most of their neighbours' weight is in, while it has room. ``edges``: (src, dst, w)
    both ways; ``assign``: (nid, part, size). In each round half the nodes, by a draw, may move, best gains first."""
    for r in range(rounds):
        pull = edges.join(assign.select(F.col("nid").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("nid"), F.col("part").alias("to")).agg(F.sum("w").alias("pull"))
        own = assign.join(pull.select("nid", F.col("to").alias("part"), F.col("pull").alias("own")), ["nid", "part"], "left")
        best = pull.groupBy("nid").agg(F.max_by(F.col("to"), F.struct("pull", -F.col("to"))).alias("to"), F.max("pull").alias("pull"))
        want = own.join(best, "nid").where(F.col("to") != F.col("part")).withColumn("gain", F.col("pull") - F.coalesce("own", F.lit(0.0)))
        want = want.where((F.col("gain") > 0) & (draw(SEED + r, "nid", F.shiftright("nid", 32)) < 0.5))
        sizes = {x[0]: x[1] for x in assign.groupBy("part").agg(F.sum("size")).collect()}  # a row for each part
        room = slack * sum(sizes.values()) / n
        left = F.element_at(F.create_map(*[F.lit(v) for p in range(n) for v in (p, float(room - sizes.get(p, 0)))]), F.col("to"))
        ahead = Window.partitionBy("to").orderBy(F.desc("gain"), "nid").rowsBetween(Window.unboundedPreceding, 0)
        moved = want.withColumn("upto", F.sum("size").over(ahead)).where(F.col("upto") <= left).select("nid", "to")
        assign = keep(assign.join(moved, "nid", "left").select("nid", F.coalesce("to", "part").alias("part"), "size"))
    return assign


def _match(edges: DataFrame, sizes: DataFrame, seed: int) -> DataFrame:
    """(nid, into): heavy-edge matching by mutual choice, a few rounds over the nodes that are left."""
    pairs, left = None, edges
    for r in range(3):
        choice = left.groupBy("src").agg(F.max_by("dst", F.struct("w", draw(seed + r, F.least("src", "dst"), F.greatest("src", "dst")))).alias("dst"))
        mutual = keep(choice.alias("a").join(choice.alias("b"), (F.col("a.dst") == F.col("b.src")) & (F.col("b.dst") == F.col("a.src"))).select(F.col("a.src").alias("nid"), F.least("a.src", "a.dst").alias("into")))
        pairs = mutual if pairs is None else pairs.unionByName(mutual)
        done = mutual.select(F.col("nid").alias("src"))
        left = left.join(done, "src", "left_anti").join(done.withColumnRenamed("src", "dst"), "dst", "left_anti")
    return sizes.select("nid").join(pairs, "nid", "left").select("nid", F.coalesce("into", "nid").alias("into"))


def _multilevel(edges: DataFrame, n: int, levels: int, rounds: int) -> DataFrame:
    e = keep(_weighted(edges))
    sizes = keep(nodes_of(edges).withColumn("size", F.lit(1.0)))
    stack = []
    count = sizes.count()
    for level in range(levels):
        if count <= max(4 * n, COARSE // 8):
            break
        into = keep(_match(e, sizes, SEED + 10 * level))
        stack.append((e, sizes, into))
        m = into.select(F.col("nid").alias("src"), F.col("into").alias("a"))
        e = keep(e.join(m, "src").join(m.select(F.col("src").alias("dst"), F.col("a").alias("b")), "dst").where("a != b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("w").alias("w")))
        sizes = keep(sizes.join(into, "nid").groupBy(F.col("into").alias("nid")).agg(F.sum("size").alias("size")))
        count, before = sizes.count(), count
        if count > 0.95 * before and count <= COARSE:
            break
    if sizes.limit(COARSE + 1).count() <= COARSE:
        # greedy placement of the coarse nodes: most attached part that has room, heaviest nodes first
        size = {r[0]: r[1] for r in sizes.collect()}
        near: dict[int, list[tuple[int, float]]] = {}
        for s, d, w in e.collect():
            near.setdefault(s, []).append((d, w))
        load, part = [0.0] * n, {}
        room = 1.1 * sum(size.values()) / n
        for v in sorted(size, key=lambda v: (-size[v], v)):
            pull = [0.0] * n
            for d, w in near.get(v, ()):
                if d in part:
                    pull[part[d]] += w
            fits = [p for p in range(n) if load[p] + size[v] <= room] or [min(range(n), key=lambda p: load[p])]
            part[v] = max(fits, key=lambda p: (pull[p], -load[p], -p))
            load[part[v]] += size[v]
        assign = sizes.join(edges.sparkSession.createDataFrame(list(part.items()), "nid long, part int"), "nid").select("nid", "part", "size")
    else:
        assign = sizes.select("nid", F.floor(draw(SEED, "nid", F.shiftright("nid", 32)) * n).cast("int").alias("part"), "size")
    assign = refine(e, keep(assign), n, rounds)
    for fine, weights, into in stack[::-1]:
        down = into.join(assign.select(F.col("nid").alias("into"), "part"), "into").join(weights, "nid").select("nid", "part", "size")
        assign = refine(fine, keep(down), n, rounds)
    return assign.select("nid", "part")


def assign_nodes(edges: DataFrame, n: int, how: str = "modulo", rounds: int = 3, levels: int = 40) -> DataFrame:
    """(nid, part): ``modulo`` of the id, ``random`` by hash, ``edge_cut`` refinement of a random start, ``multilevel``."""
    nodes = nodes_of(edges)
    if how == "modulo":
        return nodes.select("nid", F.pmod("nid", F.lit(n)).cast("int").alias("part"))
    start = nodes.select("nid", F.floor(draw(SEED, "nid") * n).cast("int").alias("part"))
    if how == "random":
        return start
    if how == "edge_cut":
        return refine(keep(_weighted(edges)), keep(start.withColumn("size", F.lit(1.0))), n, rounds).select("nid", "part")
    if how == "multilevel":
        return _multilevel(edges, n, levels, rounds)
    raise ValueError(how)


def assign_edges(edges: DataFrame, n: int, how: str = "hash") -> DataFrame:
    """(src, dst, part): node cut by ``hash`` of the edge, on a ``grid`` of rows and columns (n a square), or by the end
    of lower ``degree``, whose edges stay together."""
    h = lambda c, m: F.floor(draw(SEED, c, F.shiftright(c, 32)) * m).cast("int")
    e = edges.select("src", "dst")
    if how == "hash":
        return e.withColumn("part", F.floor(draw(SEED, "src", F.shiftright("src", 32), "dst", F.shiftright("dst", 32)) * n).cast("int"))
    if how == "grid":
        side = int(n**0.5)
        return e.withColumn("part", h(F.col("src"), side) * side + h(F.col("dst"), side))
    both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    degree = both.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    e = e.join(degree.withColumnRenamed("deg", "ds"), "src").join(degree.select(F.col("src").alias("dst"), F.col("deg").alias("dd")), "dst")
    low = F.when((F.col("ds") < F.col("dd")) | ((F.col("ds") == F.col("dd")) & (F.col("src") <= F.col("dst"))), F.col("src")).otherwise(F.col("dst"))
    return e.select("src", "dst", h(low, n).alias("part"))


def partition_quality(edges: DataFrame, assign: DataFrame) -> DataFrame:
    """(cut_ratio, balance, parts) of a node partition: share of edges between parts, greatest part over the mean."""
    a = assign.select(F.col("nid").alias("src"), F.col("part").alias("pa"))
    b = assign.select(F.col("nid").alias("dst"), F.col("part").alias("pb"))
    cut = edges.join(a, "src").join(b, "dst").agg(F.round(F.avg(F.when(F.col("pa") != F.col("pb"), 1.0).otherwise(0.0)), 6).alias("cut_ratio"))
    s = assign.groupBy("part").agg(F.count(F.lit(1)).alias("c")).agg(F.round(F.max("c") / (F.sum("c") / F.count(F.lit(1))), 6).alias("balance"), F.count(F.lit(1)).alias("parts"))
    return cut.crossJoin(s)  # one row each


def vertex_cut_quality(placed: DataFrame) -> DataFrame:
    """(replication, balance, parts) of an edge partition: copies of a node on average, greatest part over the mean."""
    copies = placed.select(F.col("src").alias("nid"), "part").unionByName(placed.select(F.col("dst").alias("nid"), "part")).distinct().groupBy("nid").agg(F.count(F.lit(1)).alias("c"))
    s = placed.groupBy("part").agg(F.count(F.lit(1)).alias("c")).agg(F.round(F.max("c") / F.avg("c"), 6).alias("balance"), F.count(F.lit(1)).alias("parts"))
    return copies.agg(F.round(F.avg("c"), 6).alias("replication")).crossJoin(s)  # one row each
