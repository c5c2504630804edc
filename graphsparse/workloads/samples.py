"""Samples of the experiments, from the given tables, with labels planted by formula where the tables have none."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.graph import build
from graphsparse.plans.lineage import BROADCAST_ROWS, keep, release
from graphsparse.rng import mixed
from graphsparse.sample.negative import distinct_uniform, draws_by_type, negatives_of_users, negatives_uniform
from graphsparse.train.loop import Sides
from graphsparse.workloads.neighborhoods import BRAND, FAN2, FANOUT, KIND, NATION, SIZE, Views, code, padded, views

SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
N_NEG = 4


def _ids(*cols: Column) -> Column:
    return F.array(*[c.cast("long") for c in cols])


def pair_id(u: str = "u", i: str = "i") -> Column:
    """An id of a pair: 20 bits of the item, 32 of the user, and 11 more of the item."""
    return F.col(u) * (1 << 20) + F.col(i).bitwiseAND(F.lit((1 << 20) - 1)) + F.shiftleft(F.shiftright(F.col(i), 20), 52)


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = build.table(spark, sf_dir, "customer")
    seg = F.array_position(F.array(*[F.lit(s) for s in SEGMENTS]), F.col("c_mktsegment")) - 1
    return c.select(F.col("c_custkey").alias("u"), seg.alias("seg"), F.col("c_nationkey").alias("nation"), F.col("c_acctbal").alias("bal"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = build.table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").alias("i"), F.regexp_extract("p_brand", r"(\d+)$", 1).cast("int").alias("b"), (F.xxhash64("p_type") % 97 + 97).alias("kind"), F.col("p_size").alias("size"))


def _above_median(df: DataFrame, key: str, value: Column, name: str, of: DataFrame | None = None) -> DataFrame:
    """(key, name): whether a key's mean is above the median of all, or of those that ``of`` has."""
    m = df.groupBy(key).agg(F.avg(value).alias("m_"))
    m = m if of is None else m.join(of, key, "left_semi")
    return m.crossJoin(F.broadcast(m.agg(F.median("m_").alias("mid_")))).select(key, (F.col("m_") > F.col("mid_")).cast("int").alias(name))  # one row


def _side(made: Views, kind: int, want: tuple[str, ...], prefix: str) -> DataFrame:
    """The views of users or items, named by the side: (u or i, u_near, ...)."""
    v = made.of(kind, want)
    return v.select(F.col("key").alias(prefix), *[F.col(c).alias(f"{prefix}_{c}") for c in v.columns if c != "key"])


def click_samples(spark: SparkSession, sf_dir: str, want: tuple[str, ...] = ("two_layers", "paths_and_far")) -> DataFrame:
    """Every purchased pair with a drawn click: its chance depends on a crossed attribute (sparse fields) and on the
    means over graph neighbourhoods. Ids of users and items are no features, so that nothing is learned by heart. A
    conversion after a click is more likely for customers of the first half of the nations."""
    bought = keep(build.pairs(spark, sf_dir))
    c, p = customers(spark, sf_dir), parts(spark, sf_dir)
    t_u, t_i = _above_median(bought.join(p, "i"), "u", F.col("size"), "tu", c), _above_median(bought.join(c, "u"), "i", F.col("bal"), "ti", p)
    k = (F.col("seg") + F.col("b")) % 2 + F.col("tu") + F.col("ti")
    chance = F.element_at(F.array(*[F.lit(x) for x in (1500, 3500, 6500, 8500)]), (k + 1).cast("int"))
    # what a user and what an item brings is joined before the pairs are, which so meet each side once
    users, items = c.join(t_u, "u"), p.join(t_i, "i")
    if want:
        made = Views(spark, sf_dir, (build.CUSTOMER, build.PART), bought)
        users = users.join(_side(made, build.CUSTOMER, want, "u"), "u")
        items = items.join(_side(made, build.PART, tuple(w for w in want if w != "paths_and_far"), "i"), "i")
    s = bought.join(users, "u").join(items, "i")
    y = (mixed(77, "u", "i") % 10000 < chance).cast("int")
    y2 = (mixed(79, "u", "i") % 10000 < F.when(F.col("nation") < 13, 7500).otherwise(2500)).cast("int")
    seen = [c for c in s.columns if c.startswith(("u_", "i_"))]
    return s.select(
        pair_id().alias("sid"), "u", "i", "tu", "ti", y.alias("y"), y2.alias("y2"),
        _ids(F.col("seg")).alias("f0"), _ids(BRAND + F.col("b")).alias("f1"),
        _ids(F.col("seg"), NATION + F.col("nation")).alias("uf"), _ids(BRAND + F.col("b"), KIND + F.col("kind"), SIZE + F.col("size")).alias("if"),
        _ids(F.col("seg")).alias("u_node"), _ids(BRAND + F.col("b")).alias("i_node"), *seen,
    )


def _user_rows(spark: SparkSession, sf_dir: str, made: Views | None) -> DataFrame:
    if made is None:
        return customers(spark, sf_dir).select("u", _ids(F.col("seg"), NATION + F.col("nation")).alias("uf"))
    c = customers(spark, sf_dir).join(_side(made, build.CUSTOMER, ("two_layers",), "u"), "u")
    return c.select("u", _ids(F.col("seg"), NATION + F.col("nation")).alias("uf"), _ids(F.col("seg")).alias("u_node"), "u_near", "u_near2")


def _item_rows(spark: SparkSession, sf_dir: str, made: Views | None) -> DataFrame:
    if made is None:
        return parts(spark, sf_dir).select("i", _ids(BRAND + F.col("b"), KIND + F.col("kind"), SIZE + F.col("size")).alias("if"))
    p = parts(spark, sf_dir).join(_side(made, build.PART, ("two_layers",), "i"), "i", "left")
    near = [padded("i_near", FANOUT).alias("i_near"), padded("i_near2", FANOUT * FAN2).alias("i_near2")]
    return p.select("i", _ids(BRAND + F.col("b"), KIND + F.col("kind"), SIZE + F.col("size")).alias("if"), _ids(BRAND + F.col("b")).alias("i_node"), *near)


def everything(spark: SparkSession, sf_dir: str, graph: bool = True) -> tuple[DataFrame, DataFrame]:
    """(users, items) with the columns of one side, for scoring all pairs of a block; those of the graph if asked for."""
    made = Views(spark, sf_dir, (build.CUSTOMER, build.PART)) if graph else None
    users, items = keep(_user_rows(spark, sf_dir, made)), keep(_item_rows(spark, sf_dir, made))
    del made
    release(spark)
    return users.withColumn("sid", F.col("u").cast("long")), items.withColumn("sid", F.col("i").cast("long"))


def pair_samples(pairs: DataFrame, users: DataFrame, items: DataFrame, liked: DataFrame, seed: int = 63) -> DataFrame:
    """Samples of (u, i) with the columns of both sides and of N_NEG items that the user doesn't like."""
    pool = items.select(F.col("i").alias("rid"))
    drawn = negatives_uniform(pairs, pool, N_NEG, seed, exclude=liked.select("u", "i"), rounds=3)
    wide = {"nf": ("if", 3), "n_node": ("i_node", 1), "n_near": ("i_near", FANOUT), "n_near2": ("i_near2", FANOUT * FAN2)}
    wide = {n: (c, w) for n, (c, w) in wide.items() if c in items.columns}
    cols = drawn.join(items.withColumnRenamed("i", "neg"), "neg").groupBy("u", "i").agg(F.array_sort(F.collect_list(F.struct("k", *[c for c, _ in wide.values()]))).alias("x_"))
    cols = cols.select("u", "i", *[F.flatten(F.col("x_").getField(c)).alias(n) for n, (c, _) in wide.items()])
    cols = cols.select("u", "i", *[padded(n, N_NEG * w).alias(n) for n, (_, w) in wide.items()])
    j = pairs.join(cols, ["u", "i"]).join(users.drop("sid"), "u").join(items.drop("sid"), "i")
    return j.withColumn("sid", pair_id()).withColumn("y", F.lit(1))


def likes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(u, i, r): 12 drawn parts that fit a user's taste, or all if fewer do: those whose brand class is the user's
    segment and whose size is on the side of the mean of the parts that they bought."""
    c, p = customers(spark, sf_dir), parts(spark, sf_dir)
    j = build.pairs(spark, sf_dir).join(c, "u").join(p, "i")
    users = c.join(_above_median(j, "u", F.col("size"), "tu"), "u")
    mine = users.select("u", F.col("seg").cast("long").alias("kind"), F.col("tu").cast("int").alias("large"))
    pool = p.select(F.col("i").alias("rid"), (F.col("b") % 5).cast("long").alias("kind"), (F.col("size") > 25).cast("int").alias("large"))
    return distinct_uniform(mine, pool, 12, 78, ["kind", "large"]).select("u", F.col("rid").alias("i"), "r")


def retrieval_samples(spark: SparkSession, sf_dir: str, graph: bool = True) -> tuple[DataFrame, DataFrame]:
    """Samples of each user's likes, with negatives, and one held-out click for each user. Neighbours are sampled only
    for models that read the graph."""
    liked = keep(likes(spark, sf_dir))
    users, items = everything(spark, sf_dir, graph)
    return pair_samples(liked.where("r > 1").select("u", "i"), users, items, liked), liked.where("r = 1").select("u", "i")


def retrieval_by_key(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, Sides, DataFrame]:
    """What ``retrieval_samples`` gives with the graph, but samples name users and items (u, i, neg) and don't carry what
    these bring, which is beside them; and the held-out clicks."""
    users, items = everything(spark, sf_dir)
    liked = keep(likes(spark, sf_dir))
    pairs = negatives_of_users(liked.select("u", "i", (F.col("r") > 1).alias("ask")), items.select(F.col("i").alias("rid")), N_NEG, 63, rounds=3)
    known = pairs.join(users.select("u"), "u", "left_semi").withColumn("sid", pair_id()).withColumn("y", F.lit(1))
    return known, Sides(users.drop("sid"), items.drop("sid"), N_NEG), liked.where("r = 1").select("u", "i")


def history_samples(spark: SparkSession, sf_dir: str, last: int = 8) -> DataFrame:
    """Each purchase after a customer's first ones: the parts bought before it as ``uf``, its age in years at the end of
    the table, and negatives."""
    o = build.table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    line = build.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    b = line.join(o, line.l_orderkey == o.o_orderkey).select(F.col("o_custkey").alias("u"), F.col("l_partkey").alias("i"), "o_orderdate", "l_orderkey", "l_linenumber")
    w = Window.partitionBy("u").orderBy("o_orderdate", "l_orderkey", "l_linenumber")
    p = parts(spark, sf_dir).select("i", (BRAND + F.col("b")).cast("long").alias("brand"))
    seen = b.join(p, "i").withColumn("uf", F.collect_list("brand").over(w.rowsBetween(-last, -1)))
    end = b.agg(F.max("o_orderdate").alias("end_"))
    first = seen.where(F.size("uf") > 0).crossJoin(F.broadcast(end)).groupBy("u", "i").agg(F.min_by(F.struct("uf", (F.datediff("end_", "o_orderdate") / 365.0).alias("age")), "o_orderdate").alias("x"))  # one row
    pool = p.select(F.col("i").alias("rid"))
    drawn = negatives_uniform(first, pool, N_NEG, 64, exclude=b.select("u", "i").distinct(), rounds=3).join(p.select(F.col("i").alias("neg"), F.col("brand").alias("nb")), "neg")
    neg = drawn.groupBy("u", "i").agg(F.sort_array(F.collect_list(F.struct("k", "nb"))).getField("nb").alias("nf"))
    out = first.join(p, "i").join(neg, ["u", "i"]).select(pair_id().alias("sid"), "u", "i", "x.uf", F.col("x.age").alias("age"), F.array("brand").alias("if"), padded("nf", N_NEG).alias("nf"))
    return out.withColumn("y", F.lit(1))


def document_samples(spark: SparkSession, sf_dir: str, label: str = "toxic") -> DataFrame:
    """Labelled documents with their distinct tokens as a multi-hot field and language as another: a real label. The
    rows are kept; ``node`` and ``near`` are other names of the fields."""
    d = build.table(spark, sf_dir, "documents").join(build.table(spark, sf_dir, "labels"), "doc_id")
    words = F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}]+"), F.lit(0)))
    token = F.transform(words, lambda x: F.xxhash64(x).bitwiseAND(F.lit((1 << 40) - 1)))
    lang = _ids(F.xxhash64("lang").bitwiseAND(F.lit(0xFFFF)))
    kept = keep(d.select(F.col("doc_id").alias("sid"), F.col(label).cast("int").alias("y"), token.alias("f0"), lang.alias("f1")))
    return kept.select("*", F.col("f1").alias("node"), F.col("f0").alias("near"))


NODE_VIEWS = ("two_layers", "visited", "alike", "meta_paths", "paths_and_far")


def node_samples(spark: SparkSession, sf_dir: str, want: tuple[str, ...] = NODE_VIEWS) -> DataFrame:
    """Customers with their sampled neighbourhoods by several views, and whether their parts are larger than most."""
    c, p = customers(spark, sf_dir), parts(spark, sf_dir)
    label = _above_median(build.pairs(spark, sf_dir).join(p, "i"), "u", F.col("size"), "y")
    v = views(spark, sf_dir, build.CUSTOMER, want)
    v = v.select(F.col("key").alias("u"), *[F.col(x).alias({"far": "neg"}.get(x, x)) for x in v.columns if x != "key"])
    return label.join(c, "u").join(v, "u").select(F.col("u").alias("sid"), "y", _ids(F.col("seg")).alias("node"), *[x for x in v.columns if x != "u"])


def feature_vectors(spark: SparkSession, sf_dir: str, dim: int, epochs: int = 2) -> DataFrame:
    """(rid, vec): vectors of feature ids learned from walks alone, without a label."""
    from graphsparse.models.core import SkipGram
    from graphsparse.train.loop import Config, fit, vectors
    from graphsparse.workloads.neighborhoods import feature_pairs

    own = customers(spark, sf_dir).select(code(build.CUSTOMER, "u").alias("code"), F.col("seg").cast("long").alias("fid"))
    own = own.unionByName(parts(spark, sf_dir).select(code(build.PART, "i").alias("code"), (BRAND + F.col("b")).cast("long").alias("fid")))
    near, nodes = feature_pairs(spark, sf_dir, own)
    drawn = keep(_with_negatives(near.distinct(), nodes, 3, 72))
    return vectors(fit(SkipGram(dim=dim), drawn, Config(epochs=epochs, parts=4, lr=0.05)), "node")


def _with_negatives(pairs: DataFrame, nodes: DataFrame, n_neg: int, seed: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """Samples (sid, center, context, neg, ...) of distinct pairs (a, b, ...), with negatives of the context's type."""
    got = draws_by_type(pairs, nodes, n_neg, seed, limit)
    if got is None:
        kind = lambda c: F.shiftright(c, 48).alias("type")
        pool = nodes.select(F.col("nid").alias("rid"), kind("nid")).distinct()
        drawn = negatives_uniform(pairs.select(F.col("a").alias("u"), F.col("b").alias("i"), kind("b")), pool, n_neg, seed, by=["type"])
        drawn = drawn.groupBy(F.col("u").alias("a"), F.col("i").alias("b")).agg(F.sort_array(F.collect_list(F.struct("k", "neg"))).getField("neg").alias("neg"))
        got = pairs.join(drawn, ["a", "b"])
    more = [c for c in pairs.columns if c not in ("a", "b")]
    return got.select("a", "b", F.xxhash64("a", "b").bitwiseAND(F.lit((1 << 60) - 1)).alias("sid"), F.array("a").alias("center"), F.array("b").alias("context"), "neg", *more)


def walk_samples(walks: DataFrame, window: int, n_neg: int, nodes: DataFrame, seed: int = 71, side: DataFrame | None = None) -> DataFrame:
    """Center and context pairs of walks with uniform negatives from the graph's nodes (nid) of the context's type, and
    side information of the center (``side``: nid and arrays of ids)."""
    from graphsparse.sample.walk import skip_gram_pairs

    p = skip_gram_pairs(walks, window).select(F.col("center").alias("a"), F.col("context").alias("b"))
    if side is None:
        return _with_negatives(p.distinct(), nodes, n_neg, seed).withColumn("mix", F.array("a")).drop("a", "b")
    # pairs that lie by their center are distinct and meet its side information where they are
    p = p.repartition("a").distinct().join(side.withColumnRenamed("nid", "a"), "a", "left")
    return _with_negatives(p, nodes, n_neg, seed).withColumn("mix", F.array("a")).drop("a", "b")
