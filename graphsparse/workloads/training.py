"""Training workloads: throughput and accuracy of modes, and what joint training with the graph adds."""

from __future__ import annotations

import dataclasses

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse import metrics
from graphsparse.graph import build
from graphsparse.graph.partition import nodes_of
from graphsparse.models.core import Graph, HistorySoftmax, Model, NodeClassifier, Ranker, SkipGram, TwoTower, catalogue
from graphsparse.params.ops import nearest
from graphsparse.plans.lineage import keep, release, shared_path
from graphsparse.sample import walk as walks
from graphsparse.sample.negative import negatives_uniform
from graphsparse.serve.embed import side_vectors
from graphsparse.streaming.feeds import OnlineTrainer, importance, read_events
from graphsparse.train.loop import Config, Trained, fit, predict, read_by, self_train, split, vectors
from graphsparse.workloads import samples

#: Small dimension and few rounds, so that every workload also runs on one machine.
DIM, EPOCHS = 8, 2


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _auc(trained, test: DataFrame) -> float:
    return metrics.auc(predict(trained, test).join(test.select("sid", "y"), "sid")).first()[0]


def ctr(mode: str):
    """Click-style prediction of a real label from documents' tokens, by rounds with or without waiting."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        train, test = split(samples.document_samples(spark, sf_dir))
        t = fit(Ranker(dim=DIM), train, Config(mode=mode, epochs=EPOCHS + 1, parts=2, rounds=3, batch=32, lr=0.2))
        return _rows(spark, [(mode, t.examples, float(t.losses[0]), float(t.losses[-1]), float(_auc(t, test)))], "mode string, examples long, first_loss double, last_loss double, auc double")

    return run


def lost_push_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """AUC when a share of all pushes is lost and never sent again."""
    train, test = split(samples.document_samples(spark, sf_dir))
    rows = []
    for rate in (0.0, 0.01, 0.1):
        t = fit(Ranker(dim=DIM), train, Config(epochs=EPOCHS, parts=4, batch=32, lr=0.2, loss_rate=rate))
        rows.append((rate, float(_auc(t, test))))
    return _rows(spark, rows, "loss_rate double, auc double")


def ranking_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """AUC on planted clicks of fields alone, with node vectors that were learned from walks and then frozen, and trained
    together with the graph."""
    joint = Ranker(dim=DIM, graph=Graph(second="near2"), path_weight=0.01)
    train, test = split(keep(read_by(samples.click_samples(spark, sf_dir), joint)))  # the others read less
    cfg = Config(epochs=EPOCHS + 1, parts=4, batch=256, lr=0.05)
    given = {"pre": samples.feature_vectors(spark, sf_dir, DIM)}
    runs = {
        "deep_fm": fit(Ranker(dim=DIM), train, cfg, kept=True),
        "given_vectors": fit(Ranker(dim=DIM, graph=Graph(second="near2"), pretrained=True), train, cfg, given=given, frozen=("pre",), kept=True),
        "graph_deep_fm": fit(joint, train, cfg, kept=True),
    }
    return _rows(spark, [(name, float(_auc(t, test))) for name, t in runs.items()], "model string, auc double")


def _best(t: Trained, users: DataFrame, items: DataFrame, n: int) -> tuple[DataFrame, DataFrame]:
    """(q, i, rank), the n best items of one user of all that the model can't tell apart, and (u, q), whose they are: what
    it reads of them is equal, so that their vectors and items are."""
    reads = [c for c in t.model.columns if c == "uf" or c.startswith("u_")]
    groups = users.groupBy(*reads).agg(F.min("u").alias("q"))
    of = users.join(groups, reads).select("u", "q")
    top = nearest(side_vectors(t, groups.withColumnRenamed("q", "sid"), "u"), side_vectors(t, items, "i"), n)
    w = F.row_number().over(metrics.Window.partitionBy("q").orderBy(F.desc("score"), "rid"))
    return top.select("q", F.col("rid").alias("i"), w.alias("rank")), of


def retrieval_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hit ratios at 50 and 100 of two towers with and without the graph, on planted tastes."""
    train, sides, clicks = samples.retrieval_by_key(spark, sf_dir)
    train, clicks = keep(train), keep(clicks)
    users, items = (x.withColumn("sid", F.col(k).cast("long")) for x, k in ((sides.users, "u"), (sides.items, "i")))
    rows = []
    for name, model in (("two_tower", TwoTower(dim=DIM, per_item=3)), ("graph_two_tower", TwoTower(dim=DIM, per_item=3, graph=Graph(second="near2")))):
        t = fit(model, train, Config(epochs=3 * EPOCHS, parts=4, batch=128, lr=0.05), kept=True, sides=sides)
        top, of = _best(t, users, items, 100)
        # only ranks of clicked items are asked for
        ranked = keep(clicks.join(of, "u").join(top, ["q", "i"]).select("u", "i", "rank"))
        for k in (50, 100):
            rows.append((name, k, float(metrics.hit_ratio(ranked, clicks, k).first()["hit_ratio"])))
    return _rows(spark, rows, "model string, k int, hit_ratio double")


def retrieve_then_rank(spark: SparkSession, sf_dir: str, pool: int = 200, k: int = 10) -> DataFrame:
    """Users with a pool of items by two towers, ordered by a click model: the k best of each user."""
    train, _ = samples.retrieval_samples(spark, sf_dir, graph=False)
    users, items = samples.everything(spark, sf_dir, graph=False)
    cfg = Config(epochs=EPOCHS, parts=4, batch=128, lr=0.05)
    t = fit(TwoTower(dim=DIM, per_item=3), keep(train), cfg)
    top, of = _best(t, users, items, pool)
    ranker = fit(Ranker(dim=DIM), samples.click_samples(spark, sf_dir, want=()), cfg)
    # users with equal features, of whom the click model reads a part, have one pool and one order
    c, p = samples.customers(spark, sf_dir).withColumnRenamed("u", "q"), samples.parts(spark, sf_dir)
    pairs = keep(top.select("q", "i").join(c, "q").join(p, "i").select(samples.pair_id("q").alias("sid"), "q", "i", F.array(F.col("seg").cast("long")).alias("f0"), F.array((samples.BRAND + F.col("b")).cast("long")).alias("f1")))
    w = metrics.Window.partitionBy("q").orderBy(F.desc("score"), "i")
    best = pairs.join(predict(ranker, pairs), "sid").select("q", "i", F.row_number().over(w).alias("rank")).where(F.col("rank") <= k)
    return of.join(best, "q").select("u", "i", "rank")


def modes_and_threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Examples and AUC of the click model waiting and not waiting, and with 1 to 5 sub-shards for each shard. Times are
    in ``bench.py``, as they differ from run to run."""
    train, test = split(keep(samples.click_samples(spark, sf_dir, want=())))
    rows = []
    settings = [("sync", 1, Config(mode="sync", epochs=1, rounds=4, parts=4, shards=2))] + [("async", n, Config(epochs=1, parts=4, shards=2, shard_parallelism=n)) for n in range(1, 6)]
    for mode, n, cfg in settings:
        t = fit(Ranker(dim=DIM), train, cfg)
        rows.append((mode, n, t.examples, t.jobs, float(_auc(t, test))))
    return _rows(spark, rows, "mode string, shard_parallelism int, examples long, jobs int, auc double")


def switches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An epoch of the joint models with every optimisation on (parts run on one version, several sub-shards) and off
    (a written table after every batch, one shard): examples, jobs that an epoch takes, and the loss after it."""
    rows = []
    ranker, towers = Ranker(dim=DIM, graph=Graph(second="near2"), path_weight=0.01), TwoTower(dim=DIM, per_item=3, graph=Graph(second="near2"))
    click = keep(read_by(samples.click_samples(spark, sf_dir), ranker))
    pairs, sides = samples.retrieval_by_key(spark, sf_dir)[:2]
    pairs = keep(pairs)
    for name, model, data, by in (("graph_deep_fm", ranker, click, None), ("graph_two_tower", towers, pairs, sides)):
        for setting, cfg in (("on", Config(epochs=1, parts=4, shard_parallelism=4, shards=2)), ("off", Config(epochs=1, parts=4, mode="sync", rounds=8, shards=1))):
            t = fit(model, data, cfg, kept=True, sides=by)
            rows.append((name, setting, t.examples, t.jobs, float(t.losses[-1])))
    return _rows(spark, rows, "model string, switches string, examples long, jobs int, loss double")


def toxic_recall(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recall of flagged documents: fields alone against a graph encoder over the document and token graph."""
    train, test = split(samples.document_samples(spark, sf_dir))
    rows = []
    for name, model in (("deep_fm", Ranker(dim=DIM)), ("graph_sage", NodeClassifier(dim=DIM, graph=Graph()))):
        t = fit(model, train, Config(epochs=EPOCHS + 2, parts=2, batch=32, lr=0.2))
        s = keep(predict(t, test).join(test.select("sid", "y"), "sid"))
        r = metrics.recall(s, threshold=0.3).first()
        rows.append((name, float(metrics.auc(s).first()[0]), float(r["recall"] or 0.0)))
    return _rows(spark, rows, "model string, auc double, recall double")


def embedding(how: str):
    """Node vectors from walks on the event graph: losses by epoch."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = graph = build.event_steps(spark, sf_dir)
        begin = walks.starts(e.select(F.col("src").alias("nid")).distinct(), 4)
        side = None
        if how == "node2vec":
            w = walks.walk_second_order(e, begin, 20, 3, 1.0, 0.5)
        elif how == "struc2vec":
            from graphsparse.graph.structure import structural_walks

            graph = build.nearest_vectors(spark, sf_dir, 4)
            w = structural_walks(graph, 2, 2, 10, 3)
        elif how == "metapath2vec":
            graph, along = build.schema_graph(spark, sf_dir), [build.CUSTOMER, build.ORDER, build.PART, build.ORDER]
            begin = walks.starts(build.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("nid")), 1)
            w = walks.walk_first_order(walks.typed_adjacency(build.schema_links(spark, sf_dir, along), along), begin, 9, 3, path_types=along)
        elif how == "side_information_walks":
            from graphsparse.graph.store import build_adjacency

            # what customers bought next, with the parts' brand and kind
            adj = keep(build_adjacency(build.part_sequences(spark, sf_dir)))
            graph = adj.select(F.col("nid").alias("src"), F.explode("nbr.code").alias("dst"))
            w = walks.walk_first_order(adj, walks.starts(adj, 1), 6, 3, weighted=True)
            side = samples.parts(spark, sf_dir).select(F.col("i").alias("nid"), F.array((samples.BRAND + F.col("b")).cast("long")).alias("brand"), F.array((samples.KIND + F.col("kind")).cast("long")).alias("kind"))
        else:
            from graphsparse.graph.store import build_adjacency

            w = walks.walk_first_order(build_adjacency(e), begin, 10, 3)
        # the walks are kept, as what is drawn for their pairs has a pool of its own
        pairs = keep(samples.walk_samples(keep(w), 3 if side is None else 2, 3, nodes_of(graph), side=side))
        model = SkipGram(dim=DIM, side=("brand", "kind")) if side is not None else SkipGram(dim=DIM)
        t = fit(model, pairs, Config(epochs=EPOCHS, parts=4, lr=0.1), kept=True)
        return _rows(spark, [(how, k, float(x), vectors(t, "node").count()) for k, x in enumerate(t.losses)], "model string, epoch int, loss double, nodes long")

    return run


def _data(spark: SparkSession, sf_dir: str, name: str, model: Model) -> DataFrame:
    """The samples that a model is made for, with the views that it reads."""
    reads = set(model.columns)
    if isinstance(model, NodeClassifier):
        of = {"near2": "two_layers", "visited": "visited", "alike": "alike", "path0": "meta_paths", "path": "paths_and_far"}
        return samples.node_samples(spark, sf_dir, tuple(dict.fromkeys(["two_layers", *(v for c, v in of.items() if c in reads)])))
    if isinstance(model, Ranker):
        of = {"u_near2": "two_layers", "u_near0": "typed", "u_path": "paths_and_far"}
        return samples.click_samples(spark, sf_dir, tuple(v for c, v in of.items() if c in reads))
    if isinstance(model, HistorySoftmax):
        return samples.history_samples(spark, sf_dir)
    return samples.retrieval_samples(spark, sf_dir, graph=model.graph is not None)[0]


def _model(name: str) -> Model:
    model: Model = catalogue(DIM)[name]
    if isinstance(model, HistorySoftmax):
        model.columns["uf"] = "item"
        return model
    return dataclasses.replace(model, per_item=3) if isinstance(model, TwoTower) else model


def one_model(name: str):
    """One epoch of a model of the catalogue on the samples that it is made for: its loss and its test AUC if it
    predicts a label."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        model, sides = _model(name), None
        if isinstance(model, TwoTower) and model.graph:
            data, sides = samples.retrieval_by_key(spark, sf_dir)[:2]
        else:
            data = _data(spark, sf_dir, name, model)
        train, test = split(keep(read_by(data, model, also=("u", "i", "neg") if sides else ())))
        del data
        release(spark)
        t = fit(model, train, Config(epochs=1, parts=2, batch=256, lr=0.05), kept=True, sides=sides)
        auc = _auc(t, test) if isinstance(model, (NodeClassifier, Ranker)) else None
        return _rows(spark, [(name, t.examples, float(t.losses[-1]), None if auc is None else float(auc))], "model string, examples long, loss double, auc double")

    return run


def self_training(name: str):
    """Two rounds: fitted on the labelled samples, then with those that the model itself is sure of. A classifier labels
    nodes whose label it wasn't given; two towers take the best-scored of pairs that nobody has rated."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        model, cfg = _model(name), Config(epochs=2, parts=2, batch=128, lr=0.05)
        if isinstance(model, NodeClassifier):
            train, test = split(keep(_data(spark, sf_dir, name, model)))
            given, rest = split(train, 0.3, seed=10)
            t, made = self_train(model, given, rest.drop("y"), cfg, share=0.2)
            auc = float(_auc(t, test))
        else:
            liked = keep(samples.likes(spark, sf_dir))
            users, items = samples.everything(spark, sf_dir, graph=model.graph is not None)
            given = keep(samples.pair_samples(liked.where("r > 1").select("u", "i"), users, items, liked))
            some = negatives_uniform(users.select("u", F.col("u").alias("i")), items.select(F.col("i").alias("rid")), 4, 73).select("u", F.col("neg").alias("i")).distinct()
            rest = keep(samples.pair_samples(some.join(liked, ["u", "i"], "left_anti"), users, items, liked))
            t, made = self_train(model, given, rest.drop("y"), cfg, lo=None, share=0.1)
            auc = None
        return _rows(spark, [(name, t.examples - made[-1], made[-1], float(t.losses[-1]), auc)], "model string, labelled long, pseudo_labels long, loss double, auc double")

    return run


def online_two_tower(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two towers that go on learning from a stream of clicks and purchases in micro-batches, with importance weights and
    negatives from the batch, and append what they touched to the serving log."""
    path = shared_path(spark, "online")
    build.table(spark, sf_dir, "events").repartitionByRange(4, "event_id").write.parquet(f"{path}/events")

    def to_samples(rows: DataFrame) -> DataFrame:
        s = keep(rows.where("event_type != 'view' and k is not null").select("event_id", F.col("user_id").alias("u"), F.col("k").alias("i")).dropDuplicates(["u", "i"]))
        drawn = negatives_uniform(s, s.select(F.col("i").alias("rid")).distinct(), samples.N_NEG, 74, exclude=s.select("u", "i"), rounds=3)
        neg = drawn.groupBy("u", "i").agg(F.sort_array(F.collect_list(F.struct("k", "neg"))).getField("neg").alias("nf"))
        j = importance(s).join(neg, ["u", "i"], "left")
        return j.select(F.col("event_id").alias("sid"), F.array("u").alias("uf"), F.array("i").alias("if"), samples.padded("nf", samples.N_NEG).alias("nf"), "weight", F.lit(1).alias("y"))

    trainer = OnlineTrainer(catalogue(DIM)["online_two_tower"], to_samples, f"{path}/log", Config(epochs=1, parts=2, lr=0.05))
    trainer.start(read_events(spark, f"{path}/events", 1), f"{path}/checkpoint").awaitTermination()
    log = spark.read.parquet(f"{path}/log")
    return keep(log.groupBy(F.col("ver").cast("long").alias("ver"), "tbl").agg(F.count(F.lit(1)).alias("rows")))


WALK_MODELS = ("deep_walk", "node2vec", "struc2vec", "metapath2vec", "side_information_walks")

SELF_TRAINED = ("self_training_two_tower", "self_training_sage")

QUERIES = {
    "ctr_sync": ctr("sync"),
    "ctr_async": ctr("async"),
    "lost_push_ablation": lost_push_ablation,
    "ranking_ablation": ranking_ablation,
    "retrieval_ablation": retrieval_ablation,
    "toxic_recall_gnn": toxic_recall,
    **{f"model_{n}": embedding(n) for n in WALK_MODELS},
    **{f"model_{n}": self_training(n) for n in SELF_TRAINED},
    "model_online_two_tower": online_two_tower,
    **{f"model_{n}": one_model(n) for n in catalogue() if n not in (*WALK_MODELS, *SELF_TRAINED, "online_two_tower")},
    "retrieve_then_rank": retrieve_then_rank,
    "modes_and_threads": modes_and_threads,
    "switches_on_and_off": switches,
}

ORACLE_SQL: dict[str, str] = {}
