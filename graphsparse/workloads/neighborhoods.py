"""Neighbourhood columns of training samples, each from the sampler that its model is made for.

Nodes are typed codes of an interaction graph; what a model looks up are feature ids of the sampled nodes, so that
unseen nodes share what is learned. All views are (nid, ...) tables that samples join by user and by item.
"""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphsparse.codec import encode_type, type_range
from graphsparse.graph import build
from graphsparse.graph.store import build_adjacency
from graphsparse.graph.structure import structural_layers
from graphsparse.plans.lineage import keep, release
from graphsparse.sample import walk as walks
from graphsparse.sample.negative import negatives_uniform
from graphsparse.sample.neighbor import sample_layers, sample_neighbors

#: Offsets that keep the ids of different attributes apart in one table.
BRAND, KIND, SIZE, BALANCE, NATION, SUPPLIER = 100, 1_000, 3_000, 4_000, 5_000, 6_000
#: Neighbours of a node, and of each of those.
FANOUT, FAN2 = 8, 3
N_FAR = 4
#: The types that each kind of node is asked for one by one.
TYPES = {build.CUSTOMER: (build.PART, build.NATION), build.PART: (build.CUSTOMER, build.SUPPLIER)}


def code(kind: int, col: str | Column) -> Column:
    return encode_type(F.lit(kind), (F.col(col) if isinstance(col, str) else col).cast("long"), checked=False)


def interaction_graph(spark: SparkSession, sf_dir: str, bought: DataFrame | None = None) -> DataFrame:
    """Customers and the parts that they bought, the parts' suppliers and brands, the customers' nations: both ways."""
    t = lambda name: build.table(spark, sf_dir, name)
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1)
    one = (build.pairs(spark, sf_dir) if bought is None else bought).select(code(build.CUSTOMER, "u").alias("src"), code(build.PART, "i").alias("dst"))
    one = one.unionByName(t("lineitem").select(code(build.PART, "l_partkey").alias("src"), code(build.SUPPLIER, "l_suppkey").alias("dst")).distinct())
    one = one.unionByName(t("part").select(code(build.PART, "p_partkey").alias("src"), code(build.BRAND, brand).alias("dst")))
    one = one.unionByName(t("customer").select(code(build.CUSTOMER, "c_custkey").alias("src"), code(build.NATION, "c_nationkey").alias("dst")))
    # both ways in one pass, as Spark would make the purchases once more for a union
    return one.select(F.inline(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))))


def features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(code, fid): what a node looks like to its neighbours."""
    t = lambda name: build.table(spark, sf_dir, name)
    brand = F.regexp_extract("p_brand", r"(\d+)$", 1).cast("long")
    parts = [
        t("customer").select(code(build.CUSTOMER, "c_custkey").alias("code"), (BALANCE + F.floor(F.col("c_acctbal") / 1000)).alias("fid")),
        t("part").select(code(build.PART, "p_partkey").alias("code"), (SIZE + F.col("p_size")).alias("fid")),
        t("supplier").select(code(build.SUPPLIER, "s_suppkey").alias("code"), (SUPPLIER + F.col("s_nationkey")).alias("fid")),
        t("part").select(code(build.BRAND, brand).alias("code"), (BRAND + brand).alias("fid")).distinct(),
        t("nation").select(code(build.NATION, "n_nationkey").alias("code"), (NATION + F.col("n_nationkey")).alias("fid")),
    ]
    out = parts[0].select("code", F.col("fid").cast("long"))
    for p in parts[1:]:
        out = out.unionByName(p.select("code", F.col("fid").cast("long")))
    return out


def _listed(rows: DataFrame, feats: DataFrame, name: str, *more: str) -> DataFrame:
    """(nid, name, ...): the feature ids of rows (nid, k, code) in the order of k, and other columns alike."""
    got = rows.join(feats, "code").groupBy("nid").agg(F.array_sort(F.collect_list(F.struct("k", "fid", *more))).alias("x_"))
    return got.select("nid", F.col("x_.fid").alias(name), *[F.col(f"x_.{m}").alias(m) for m in more])


def padded(column: str, size: int, of: str = "long") -> Column:
    """The list filled up with -1, which names no row."""
    listed = F.coalesce(F.col(column), F.array().cast(f"array<{of}>"))
    return F.concat(listed, F.array_repeat(F.lit(-1).cast(of), F.greatest(F.lit(size) - F.size(listed), F.lit(0))))


def two_layers(edges: DataFrame, feats: DataFrame, seeds: DataFrame, seed: int = 61) -> DataFrame:
    """(nid, near, near2): sampled neighbours, and for each of them FAN2 of its own. Feature ids are 32-bit integers."""
    sampled = keep(sample_layers(edges, [FANOUT, FAN2], seed))
    release(edges.sparkSession)  # the edges' shuffles are the largest
    feats = feats.select("code", F.col("fid").cast("int").alias("fid"))
    inner = _listed(sampled.select("nid", F.posexplode("l2").alias("k", "code")), feats, "inner").select(F.col("nid").alias("code"), "inner")
    # what a node looks like, with its own neighbours: the rows of the first layer meet it once
    node = feats.join(inner, "code", "left").select("code", "fid", padded("inner", FAN2, "int").alias("inner"))
    first = sampled.join(seeds.select("nid").distinct(), "nid", "left_semi").select("nid", F.posexplode("l1").alias("k", "code"))
    return _listed(first, node, "near", "inner").select("nid", "near", F.flatten("inner").alias("near2"))


def typed(adj: DataFrame, feats: DataFrame, seeds: DataFrame, kind: int, seed: int = 62) -> DataFrame:
    """(nid, near0, near1): neighbours of each of two types, for nodes of one kind."""
    out = seeds
    for k, t in enumerate(TYPES[kind]):
        got = sample_neighbors(adj, seeds, FANOUT, seed + k, ntype=t).select("nid", F.posexplode("nbr.code").alias("k", "code"))
        out = out.join(_listed(got, feats, f"near{k}"), "nid", "left")
    return out


def visited(adj: DataFrame, feats: DataFrame, seeds: DataFrame, seed: int = 63) -> DataFrame:
    """(nid, visited, visited_w): the nodes that short walks visit most often, with the share of their visits."""
    v = walks.visit_counts(walks.walk_first_order(adj, walks.starts(seeds, 8), 5, seed, restart=0.15))
    w = Window.partitionBy("start").orderBy(F.desc("cnt"), "x")
    top = v.withColumn("k", F.row_number().over(w)).where(F.col("k") <= FANOUT)
    return _listed(top.select(F.col("start").alias("nid"), "k", F.col("x").alias("code"), F.col("l1w").alias("visited_w")), feats, "visited", "visited_w")


def alike(edges: DataFrame, feats: DataFrame, seeds: DataFrame, kind: int, most: int = 4) -> DataFrame:
    """(nid, alike): the nodes whose neighbourhoods have the most similar degrees, for nodes of one kind."""
    layers = structural_layers(edges, 1, of=lambda x: _of_kind(x, kind)).where("layer = 1").join(seeds.select(F.col("nid").alias("src")), "src", "left_semi")
    w = Window.partitionBy("src").orderBy(F.desc("weight"), "dst")
    top = layers.withColumn("k", F.row_number().over(w)).where(F.col("k") <= most)
    return _listed(top.select(F.col("src").alias("nid"), "k", F.col("dst").alias("code")), feats, "alike")


def meta_paths(adj: DataFrame, feats: DataFrame, seeds: DataFrame, seed: int = 65) -> DataFrame:
    """(nid, path0, path1): ends of walks by the paths customer-part and customer-part-customer."""
    w = keep(walks.walk_first_order(adj, walks.starts(seeds, FANOUT), 3, seed, path_types=[build.CUSTOMER, build.PART]))
    out = seeds
    for k in range(2):
        ends = w.where(F.size("path") > k + 1).select(F.col("start").alias("nid"), F.col("wid").alias("k"), F.get("path", F.lit(k + 1)).alias("code"))
        out = out.join(_listed(ends, feats, f"path{k}"), "nid", "left")
    return out


def paths_and_far(edges: DataFrame, adj: DataFrame, feats: DataFrame, seeds: DataFrame, seed: int = 66) -> DataFrame:
    """(nid, path, far): nodes on walks from a node, and nodes drawn from the whole graph that aren't its neighbours.
    Of the edges only those that begin at ``seeds`` are needed; all nodes of the graph are in ``adj``."""
    w = walks.walk_first_order(adj, walks.starts(seeds, 1), 4, seed)
    on = w.select(F.col("start").alias("nid"), F.posexplode(F.slice("path", 2, 3)).alias("k", "code"))
    pool = adj.select(F.col("nid").alias("rid"))
    far = negatives_uniform(seeds.select(F.col("nid").alias("u"), F.col("nid").alias("i")), pool, N_FAR, seed + 1, exclude=edges.select(F.col("src").alias("u"), F.col("dst").alias("i")), rounds=2)
    far = far.select(F.col("u").alias("nid"), "k", F.col("neg").alias("code"))
    return _listed(on, feats, "path").join(_listed(far, feats, "far"), "nid", "full")


class Views:
    """The views of customers and parts on one graph, which is made once, and their two layers, which are sampled once
    for all of ``kinds``."""

    def __init__(self, spark: SparkSession, sf_dir: str, kinds: tuple[int, ...], bought: DataFrame | None = None):
        self.links = interaction_graph(spark, sf_dir, bought)
        self.feats = keep(features(spark, sf_dir))
        key = {build.CUSTOMER: ("customer", "c_custkey"), build.PART: ("part", "p_partkey")}
        self.seeds = {k: keep(build.table(spark, sf_dir, key[k][0]).select(code(k, key[k][1]).alias("nid"))) for k in kinds}
        self.layers: DataFrame | None = None

    @functools.cached_property
    def edges(self) -> DataFrame:
        return keep(self.links)

    @functools.cached_property
    def adj(self) -> DataFrame:
        """Whole neighbourhoods, which the two layers don't need."""
        return keep(build_adjacency(self.edges, weight=None))

    def _two_layers(self, kind: int) -> DataFrame:
        if self.layers is None:
            seeds = list(self.seeds.values())
            for s in seeds[1:]:
                seeds[0] = seeds[0].unionByName(s)
            links = self.__dict__.get("edges", self.links)
            self.layers = keep(two_layers(links, self.feats, seeds[0])) if len(seeds) > 1 else two_layers(links, self.feats, seeds[0])
        return self.layers.where(_of_kind(F.col("nid"), kind))

    def of(self, kind: int, want: tuple[str, ...]) -> DataFrame:
        """(key, ...): the wanted views (names of the functions above) of all customers or parts. Feature ids are
        small, and every sample carries many: they are 32-bit integers here."""
        seeds = self.seeds[kind]
        made = {
            "two_layers": lambda: self._two_layers(kind),
            "typed": lambda: typed(self.adj, self.feats, seeds, kind),
            "visited": lambda: visited(self.adj, self.feats, seeds),
            "alike": lambda: alike(self.edges, self.feats, seeds, kind),
            "meta_paths": lambda: meta_paths(self.adj, self.feats, seeds),
            "paths_and_far": lambda: paths_and_far(self.edges.where(_of_kind(F.col("src"), kind)), self.adj, self.feats, seeds),
        }
        if set(want) - {"two_layers"}:
            self.edges  # noqa: B018  # is made once for all views
        out = seeds
        for name in want:
            out = out.join(made[name](), "nid", "left")
        ids = [F.col(c).cast("array<int>").alias(c) if t == "array<bigint>" else F.col(c) for c, t in out.dtypes if c != "nid"]
        return keep(out.select(*ids, F.col("nid").bitwiseAND(F.lit((1 << 48) - 1)).alias("key")))


def _of_kind(node: Column, kind: int) -> Column:
    lo, hi = type_range(kind)
    return (node >= lo) & (node < hi)


def views(spark: SparkSession, sf_dir: str, kind: int, want: tuple[str, ...]) -> DataFrame:
    """(key, ...): the wanted views of all customers or parts."""
    return Views(spark, sf_dir, (kind,)).of(kind, want)


def feature_pairs(spark: SparkSession, sf_dir: str, own: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Center and context pairs of feature ids near each other on walks, and all feature ids (nid): what vectors are
    learned from without labels. ``own`` (code, fid): further features of a center."""
    edges = keep(interaction_graph(spark, sf_dir))
    feats = features(spark, sf_dir)
    w = walks.walk_first_order(build_adjacency(edges, weight=None), walks.starts(edges.select(F.col("src").alias("nid")).distinct(), 2), 5, 67)
    near = walks.skip_gram_pairs(w, 1)
    centers = feats.unionByName(own)
    p = near.join(centers.select(F.col("code").alias("center"), F.col("fid").alias("a")), "center").join(feats.select(F.col("code").alias("context"), F.col("fid").alias("b")), "context")
    return p.select("a", "b"), feats.select(F.col("fid").alias("nid")).distinct()
