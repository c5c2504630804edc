"""Laws of the samplers, codec, gradients, measures and training on small inputs."""

from __future__ import annotations

import dataclasses
from fractions import Fraction
from itertools import count

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from graphsparse import codec, metrics, rng
from graphsparse.graph.partition import assign_edges, assign_nodes, partition_quality, vertex_cut_quality
from graphsparse.graph.store import build_adjacency, of_type, storage_bound, type_overhead
from graphsparse.models import autodiff as ad
from graphsparse.models.core import Ranker, catalogue
from graphsparse.sample import secondorder as so
from graphsparse.sample import walk as walks
from graphsparse.sample.negative import negatives_sharded
from graphsparse.sample.neighbor import sample_neighbors
from graphsparse.sample.static import alias_arrays, its_pick
from graphsparse.train.loop import Config, fit, predict, restore, save, self_train


def edges(spark, rows):
    return spark.createDataFrame([(a, b, float(w)) for a, b, w in rows], "src long, dst long, weight double")


def ring(n):
    return [(v, (v + d) % n, 1) for v in range(n) for d in (-2, -1, 1, 2)]


# ---------------------------------------------------------------- draws and codec
def test_draws_agree_between_engines(spark):
    import duckdb

    got = [r[0] for r in spark.range(200).select(rng.mixed(5, "id", F.col("id") % 7)).collect()]
    assert got == rng.mixed_np(5, np.arange(200), np.arange(200) % 7).tolist()
    assert got == [r[0] for r in duckdb.sql(f"SELECT {rng.mixed_sql(5, 'id', 'id % 7')} FROM range(200) t(id) ORDER BY id").fetchall()]


def test_codec_limits(spark):
    rows = [(0, 0), (codec.MAX_TYPE, codec.MAX_ID), (3, 17)]
    df = spark.createDataFrame(rows, "t int, i long").select("t", "i", codec.encode_type(F.col("t"), F.col("i")).alias("c"))
    assert df.select("t", "i").collect() == df.select(codec.decode_type(F.col("c")), codec.decode_id(F.col("c"))).collect()
    for t, i in ((1 << 15, 0), (0, 1 << 48), (-1, 0), (0, -1)):
        with pytest.raises(Exception):
            spark.createDataFrame([(t, i)], "t int, i long").select(codec.encode_type(F.col("t"), F.col("i"))).collect()


def test_sql_functions(spark):
    codec.register(spark)
    assert spark.sql("SELECT decode_type(encode_type(5, 77)), decode_id(encode_type(5, 77)), vector_dot(array(1D, 2D), array(3D, 4D))").first()[:] == (5, 77, 11.0)


def test_type_storage(spark):
    assert storage_bound(10**9, 100, 4) == 400 * 10**9 and storage_bound(10**9, 100, 8) == 800 * 10**9
    t = lambda k, i: (k << 48) | i
    e = spark.createDataFrame([(1, t(1, 1)), (1, t(1, 2)), (1, t(2, 1)), (2, t(2, 5))], "src long, dst long")
    assert type_overhead(e).first().asDict() == {"int_bytes": 4, "nodes": 2, "types": 2, "bound": 16, "saved": 12, "encoded": 0}
    run = build_adjacency(e, weight=None).select("nid", of_type(F.col("nbr"), 2).alias("x")).collect()
    assert {r[0]: [x["code"] for x in r[1]] for r in run} == {1: [t(2, 1)], 2: [t(2, 5)]}


def test_chunked_hub(spark):
    e = edges(spark, [(0, k, 1) for k in range(1, 5001)])
    a = build_adjacency(e, chunk=1000)
    assert a.count() == 5 and a.agg(F.sum(F.size("nbr"))).first()[0] == 5000


# ---------------------------------------------------------------- second-order sampling
def dynamic_law(weights, heights, top):
    """Exact law and expected trials of dynamic rejection, by enumerating its states."""
    n, law, trials = len(weights), [Fraction(0)] * len(weights), Fraction(0)
    todo = {frozenset(): Fraction(1)}
    while todo:
        later = {}
        for closed, p in todo.items():
            w = sum(weights[k] for k in range(n) if k not in closed)
            a = sum(weights[k] * heights[k] for k in closed)
            area = w * top + a
            trials += p
            for k in range(n):
                law[k] += p * weights[k] * heights[k] / area
                if k not in closed and heights[k] < top:
                    key = closed | {k}
                    later[key] = later.get(key, Fraction(0)) + p * weights[k] * (top - heights[k]) / area
        todo = later
    return law, trials


@pytest.mark.parametrize("heights", [[Fraction(1, 4), 1, 1, 4, 4], [Fraction(1, 4)] * 3, [1], [4, 1]])
def test_dynamic_law_is_exact(heights):
    heights = [Fraction(h) for h in heights]
    top = max(max(heights), Fraction(1))
    law, trials = dynamic_law([Fraction(1)] * len(heights), heights, top)
    total = sum(heights)
    assert law == [h / total for h in heights]
    assert 1 <= trials <= len(heights) + 1 and trials <= top * len(heights) / total


def test_expected_trials_reference_values():
    assert dynamic_law([Fraction(1)] * 5, [Fraction(1, 4), *map(Fraction, (1, 1, 4, 4))], Fraction(4))[1] == Fraction(5107, 2968)
    table = {(1, 98, 0, 1 / 1024): 91.265, (1, 97, 1, 1 / 1024): 47.738, (1, 90, 8, 1 / 1024): 11.004, (1, 3, 6, 1024): 2.198, (1, 0, 9, 1024): 5.478, (0, 0, 10, 1024): 10.903}
    for (a, b, c, q), want in table.items():
        assert so.expected_dynamic(a, b, c, 1.0, q) == pytest.approx(want, abs=1e-3)


@pytest.mark.parametrize("weights", [None, [1.0, 2.0, 3.0, 10.0, 4.0]])
@pytest.mark.parametrize("method", ["drj", "reject", "its", "alias"])
def test_pickers_follow_the_law(method, weights):
    codes, heights, top = np.arange(5), [0.25, 1, 1, 4, 4], 4.0
    w = np.array(weights) if weights else None
    rand = np.random.default_rng(3)
    draws = (float(rand.random()) for _ in count())
    n, hits, trials = 20_000, np.zeros(5), 0
    for _ in range(n):
        k, t = so.PICKERS[method](codes, w, lambda x: heights[x], top, draws)
        hits[k] += 1
        trials += t
        assert 1 <= t and (method != "drj" or t <= 6)
    target = np.array(heights) * (w if w is not None else 1)
    expect = n * target / target.sum()
    assert ((hits - expect) ** 2 / expect).sum() < 20  # 4 degrees of freedom
    if weights is None and method == "drj":
        assert trials / n == pytest.approx(5107 / 2968, rel=0.03)


def test_walks_are_the_same_both_ways(spark):
    e = edges(spark, ring(12))
    begin = walks.starts(e.select(F.col("src").alias("nid")).distinct(), 2)
    got = {x: sorted(walks.walk_second_order(e, begin, 6, 1, 0.5, 4.0, "drj", x).collect()) for x in ("local", "carry")}
    assert got["local"] == got["carry"]
    legal = {(a, b) for a, b, _ in ring(12) for b in [b % 12]}
    assert all((a, b) in legal for r in got["local"] for a, b in zip(r["path"], r["path"][1:]))


def test_no_bias_needs_one_trial(spark):
    e = edges(spark, ring(10))
    begin = walks.starts(e.select(F.col("src").alias("nid")).distinct(), 1)
    for m in ("drj", "reject"):
        assert walks.average_trials(walks.walk_second_order(e, begin, 8, 2, 1.0, 1.0, m)).first()["per_move"] == 1.0


def test_dead_ends(spark):
    e = edges(spark, [(1, 2, 1), (2, 3, 1)])
    w = walks.walk_second_order(e, walks.starts(spark.createDataFrame([(1,), (9,)], "nid long"), 1), 5, 1)
    assert {r["start"]: r["path"] for r in w.collect()} == {1: [1, 2, 3], 9: [9]}


def test_static_picks(spark):
    w = np.array([1.0, 2.0, 3.0, 10.0])
    prob, alias = alias_arrays(w)
    law = np.zeros(4)
    for k in range(4):
        law[k] += prob[k] / 4
        law[alias[k]] += (1 - prob[k]) / 4
    assert law == pytest.approx(w / 16)
    adj = build_adjacency(edges(spark, [(0, k, x) for k, x in enumerate(w)]))
    u = spark.range(160).select((F.col("id") / 160 + 1e-9).alias("u")).crossJoin(adj)
    got = dict(u.select(its_pick(F.col("nbr"), F.col("u")).alias("k")).groupBy("k").count().collect())
    assert got == {0: 10, 1: 20, 2: 30, 3: 100}


# ---------------------------------------------------------------- neighbours, negatives, partitions
def test_samples_don_t_depend_on_partitioning(spark):
    e = edges(spark, ring(30))
    a = sorted(map(str, sample_neighbors(build_adjacency(e.repartition(1)), None, 2, 3).collect()))
    b = sorted(map(str, sample_neighbors(build_adjacency(e.repartition(7)), None, 2, 3).collect()))
    assert a == b


def test_hierarchical_negatives_follow_the_weights(spark):
    pool = spark.createDataFrame([(0, 0, 1.0), (1, 1, 4.0), (1, 2, 5.0)], "part int, rid long, w double")
    pairs = spark.range(4000).select(F.col("id").alias("u"), F.col("id").alias("i"))
    share = lambda how: dict(negatives_sharded(pairs, pool, 1, 4, how).groupBy("part").count().collect())[0] / 4000
    assert share("hierarchical") == pytest.approx(0.1, abs=0.02)
    assert share("naive") == pytest.approx(0.5, abs=0.03)


def test_walk_negatives_come_from_the_nodes_of_the_context_s_type(spark):
    from graphsparse.workloads.samples import walk_samples

    t = 1 << 48
    nodes = [*range(1000, 1020), *range(t + 5, t + 15)]
    w = spark.createDataFrame([(k, k, [1000 + k, t + 5 + k, 1001 + k], [1, 1, 1]) for k in range(10)], "wid long, start long, path array<long>, trials array<int>")
    rows = walk_samples(w, 2, 3, spark.createDataFrame([(n,) for n in nodes], "nid long")).collect()
    assert len({r["sid"] for r in rows}) == len(rows) > 30 and all(len(r["neg"]) == 3 for r in rows)
    assert all(x in nodes and x >> 48 == r["context"][0] >> 48 for r in rows for x in r["neg"])
    assert len({x for r in rows for x in r["neg"]}) > 25


def test_partitioners(spark):
    two = [(a, b, 1) for base in (0, 10) for a in range(base, base + 10) for b in range(base, base + 10) if a != b] + [(0, 10, 1)]
    e = edges(spark, two)
    cut = {h: partition_quality(e, assign_nodes(e, 2, h, rounds=6)).first() for h in ("modulo", "random", "edge_cut", "multilevel")}
    assert cut["multilevel"]["cut_ratio"] < 0.1 < cut["modulo"]["cut_ratio"]
    assert all(r["balance"] <= 1.6 for r in cut.values())
    rep = {h: vertex_cut_quality(assign_edges(e, 4, h)).first()["replication"] for h in ("hash", "grid", "degree")}
    assert rep["grid"] <= 3.0


# ---------------------------------------------------------------- measures
def test_auc_ties_and_one_class(spark):
    df = spark.createDataFrame([(1, 0.5), (0, 0.5), (1, 0.9), (0, 0.1)], "y int, score double")
    assert metrics.auc(df).first()[0] == pytest.approx(0.875)
    assert metrics.auc(df.where("y = 1")).first()[0] is None


def test_improvements():
    from pyspark.sql import SparkSession

    df = SparkSession.active().createDataFrame([(38520.0, 40900.0)], "b double, n double")
    assert df.select(metrics.relative_improvement(F.col("n"), F.col("b"))).first()[0] == pytest.approx(6.18, abs=0.005)


# ---------------------------------------------------------------- gradients and training
@pytest.mark.parametrize("name", sorted(catalogue(4)))
def test_gradients(name):
    m, rand, size = catalogue(4)[name], np.random.default_rng(0), 5
    width = {"uf": 3, "nf": 4, "neg": 4, "near": 3, "near2": 6, "visited": 3, "path0": 2, "path1": 3, "alike": 2, "path": 3, "u_path": 3, "u_far": 2, "n_near": 12, "n_near2": 24, "n_node": 4, "u_near2": 6, "i_near2": 6}
    ids = {c: rand.integers(0, 7, (size, width.get(c, 3 if c[2:].startswith("near") else 1))) for c in m.columns}
    tables = {t: rand.normal(0, 0.5, (7, 4)) for t in set(m.columns.values())}
    dense = m.init(rand)
    batch = {"y": rand.integers(0, 2, size).astype(float), "y2": rand.integers(0, 2, size).astype(float), "visited_w": rand.random((size, 3))}

    def loss():
        t, d = ({k: ad.Tensor(v) for k, v in x.items()} for x in (tables, dense))
        cache = {}

        def rows(c):
            if c not in cache:
                cache[c] = (t[m.columns[c]].take(ids[c]), np.ones(ids[c].shape))
            return cache[c]

        return m.loss(rows, d, batch), t, d

    out, t, d = loss()
    out.backward()
    for arrays, tensors in ((tables, t), (dense, d)):
        for k, v in arrays.items():
            at = tuple(int(rand.integers(0, n)) for n in v.shape)
            old, h = v[at], 1e-6
            v[at] = old + h
            up = float(loss()[0].data)
            v[at] = old - h
            down = float(loss()[0].data)
            v[at] = old
            g = 0.0 if tensors[k].grad is None else tensors[k].grad[at]
            assert (up - down) / 2 / h == pytest.approx(g, abs=1e-5)


@pytest.mark.parametrize("mode", ["sync", "async"])
def test_training_learns_a_field(spark, mode):
    s = spark.range(400).select(F.col("id").alias("sid"), (F.col("id") % 2).cast("int").alias("y"), F.array(F.col("id") % 4).alias("f0"), F.array(F.col("id") % 3).alias("f1"))
    t = fit(Ranker(dim=4), s, Config(mode=mode, epochs=4, parts=2, rounds=4, batch=32, lr=0.3))
    assert t.losses[-1] < t.losses[0]
    assert metrics.auc(predict(t, s).join(s, "sid")).first()[0] > 0.95


def _field_samples(spark, n=400):
    return spark.range(n).select(F.col("id").alias("sid"), (F.col("id") % 2).cast("int").alias("y"), F.array(F.col("id") % 4).alias("f0"), F.array(F.col("id") % 3).alias("f1"))


def _rows_of(trained):
    return {(r["tbl"], r["rid"]): np.array(r["vec"]) for r in trained.table.collect()}


@pytest.mark.parametrize("optimizer", ["sgd", "adam"])
def test_training_goes_on_after_restore(spark, tmp_path, optimizer):
    """Two epochs are one epoch, a written and restored model with the state of its optimizer, and one more."""
    s, model = _field_samples(spark), Ranker(dim=4)
    cfg = Config(mode="sync", epochs=1, parts=2, rounds=3, lr=0.02, optimizer=optimizer)
    both = fit(model, s, dataclasses.replace(cfg, epochs=2))
    save(fit(model, s, cfg), str(tmp_path / "m"))
    again = restore(spark, str(tmp_path / "m"), model)
    assert again.config == cfg and again.examples == 400
    one = fit(model, s, cfg, again)
    a, b = _rows_of(both), _rows_of(one)
    assert a.keys() == b.keys() and all(np.allclose(a[k], b[k]) for k in a)
    assert all(np.allclose(both.dense[k], one.dense[k]) for k in both.dense)


def test_frozen_rows_stay_and_staleness_sets_the_rounds(spark):
    s, model = _field_samples(spark), Ranker(dim=4)
    given = spark.createDataFrame([(k, [float(k)] * 4) for k in range(4)], "rid long, vec array<double>")
    cfg = Config(epochs=2, parts=1, batch=50, staleness=2)
    t = fit(model, s, cfg, given={"f0": given}, frozen=("f0",))
    assert t.jobs == 2 * 4  # 400 samples are 8 batches, 2 on each version
    rows = _rows_of(t)
    assert all((rows[0, k] == k).all() for k in range(4)) and t.losses[-1] < t.losses[0]


def test_self_training_adds_labels(spark):
    s = _field_samples(spark)
    t, made = self_train(Ranker(dim=4), s.where("sid < 200"), s.where("sid >= 200").drop("y"), Config(epochs=3, parts=2, batch=32, lr=0.3), share=0.25)
    assert len(made) == 1 and made[0] >= 50 and t.examples == 200 + made[0]


def test_importance_weights(spark):
    from graphsparse.streaming.feeds import importance

    s = spark.createDataFrame([(k, 0 if k < 6 else k) for k in range(9)], "event_id long, i long")
    w = {r["event_id"]: r["weight"] for r in importance(s).collect()}
    assert sum(w.values()) / 9 == pytest.approx(1.0) and w[8] / w[0] == pytest.approx(6.0)


def test_neighbourhood_views_come_from_the_graph(spark, sf):
    from graphsparse.graph import build
    from graphsparse.workloads import neighborhoods as nb

    e = nb.interaction_graph(spark, sf)
    near = {}
    for s, d, f in e.join(nb.features(spark, sf), F.col("code") == F.col("dst")).select("src", "dst", "fid").collect():
        near.setdefault(s, []).append((d, f))
    v = {r["key"]: r for r in nb.views(spark, sf, build.CUSTOMER, ("two_layers", "typed", "visited", "meta_paths", "paths_and_far")).collect()}
    bought = [k for k in v if len(near.get(k, ())) > 3]
    assert len(bought) > 50
    for k in bought:
        own = {f for _, f in near[k]}
        assert set(v[k]["near"]) <= own and len(v[k]["near"]) == min(nb.FANOUT, len(near[k]))
        assert len(v[k]["near2"]) == nb.FAN2 * len(v[k]["near"])
        assert set(v[k]["near0"]) <= {f for d, f in near[k] if d >> 48 == build.PART} and len(v[k]["near1"]) == 1
        assert len(v[k]["visited"]) == len(v[k]["visited_w"]) <= nb.FANOUT and 0 < sum(v[k]["visited_w"]) <= 1 + 1e-9
        assert set(v[k]["path0"]) <= own and all(nb.BALANCE - 2 <= x < nb.BALANCE + 20 for x in v[k]["path1"])
        assert len(v[k]["far"]) > 0


def test_joint_training_ranks_best(spark):
    """On planted clicks: the graph trained together with the fields, before fields with or without given vectors."""
    from graphsparse.workloads.training import ranking_ablation

    auc = {r["model"]: r["auc"] for r in ranking_ablation(spark, "/root/testdata/sf0.01").collect()}
    assert auc["graph_deep_fm"] > max(auc["deep_fm"], auc["given_vectors"]) + 0.01


def test_weighted_negatives_follow_their_weights(spark):
    from graphsparse.sample.negative import negatives_weighted

    pool = spark.createDataFrame([(k, float(w)) for k, w in enumerate((1, 2, 3, 10))], "rid long, w double")
    pairs = spark.range(4000).select(F.col("id").alias("u"), F.col("id").alias("i"))
    n = {r[0]: r[1] for r in negatives_weighted(pairs, pool, 2, 5, alpha=1.0).groupBy("neg").count().collect()}
    assert sum(n.values()) == 8000 and all(abs(n[k] / 8000 - w / 16) < 0.02 for k, w in enumerate((1, 2, 3, 10)))


def test_serving_store_and_overlap(spark):
    from graphsparse.serve.kv import KVStore, topk_overlap

    log = spark.createDataFrame([(1, [1.0, 0.0], 0), (2, [0.0, 1.0], 0), (3, [2.0, 0.0], 0), (2, [3.0, 0.0], 1)], "rid long, vec array<double>, ver long")
    store = KVStore()
    store.load(log.where("ver = 0"))
    assert store.rank(1, [2, 3, 9], 5) == [(3, 2.0), (2, 0.0)] and store.rank(7, [1], 1) == []
    store.load(log)
    assert store.version == 1 and store.rank(1, [2, 3], 1) == [(2, 3.0)]
    a, b = (spark.createDataFrame(x, "q long, rid long") for x in ([(0, 1), (0, 2), (1, 5)], [(0, 2), (0, 3), (1, 6)]))
    assert {r["q"]: r["overlap"] for r in topk_overlap(a, b).collect()} == {0: 0.5, 1: 0.0}


def test_walks_with_restart_visit_near_nodes(spark):
    e = edges(spark, ring(40))
    adj, begin = build_adjacency(e), walks.starts(e.select(F.col("src").alias("nid")).distinct(), 8)
    far = {}
    for r in (0.0, 0.5):
        v = walks.visit_counts(walks.walk_first_order(adj, begin, 12, 3, restart=r))
        d = F.least(F.pmod(F.col("x") - F.col("start"), F.lit(40)), F.pmod(F.col("start") - F.col("x"), F.lit(40)))
        far[r] = v.agg(F.sum(d * F.col("cnt")) / F.sum("cnt")).first()[0]
    assert far[0.5] < 0.7 * far[0.0]


def _part(sizes, seed=3):
    """A part's samples with lists of these sizes, and the rows that they name."""
    import pyarrow as pa

    rand = np.random.default_rng(seed)
    f0 = [rand.integers(0, 500, n) for n in sizes]
    n = len(sizes)
    samples = pa.table({"part": np.zeros(n, np.int64), "sid": np.arange(n), "y": np.arange(n) % 2, "f0": pa.array(f0, pa.list_(pa.int64())), "f1": pa.array([[k % 3] for k in range(n)], pa.list_(pa.int64()))})
    rows = pa.table({"tbl": np.repeat([0, 1], [500, 3]), "rid": np.concatenate([np.arange(500), np.arange(3)]), "vec": pa.array([None] * 503, pa.list_(pa.float64()))})
    return samples, rows


def test_a_long_list_does_not_widen_the_others():
    """3,000 samples of 2 ids and one of 20,000: padded to the longest, each copy of the ids alone would take 480 MB."""
    import tracemalloc

    from graphsparse.train.loop import _train_part

    samples, rows = _part([2] * 3000 + [20_000])
    model, cfg = Ranker(dim=4), Config(mode="sync", epochs=1)
    dense = model.init(np.random.default_rng(0))
    tracemalloc.start()
    out = _train_part(model, dense, cfg, 0, 1, ())(samples, rows)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert out.num_rows > 100 and most < 50e6


def test_runs_of_a_batch_add_up_to_its_gradient(monkeypatch):
    from graphsparse.train import loop

    samples, rows = _part([1, 0, 7, 30, 2] * 40)
    model, cfg = Ranker(dim=4), Config(mode="sync", epochs=1)
    dense = model.init(np.random.default_rng(0))
    got = []
    for ids in (1 << 18, 100):
        monkeypatch.setattr(loop, "STEP_IDS", ids)
        t = loop._train_part(model, dense, cfg, 0, 1, ())(samples, rows)
        got.append({(r["tbl"], r["rid"]): (r["vec"], r["n"]) for r in t.to_pylist()})
    assert got[0].keys() == got[1].keys()
    assert all(np.allclose(got[0][k][0], got[1][k][0]) and got[0][k][1] == got[1][k][1] for k in got[0])


def test_parts_grow_with_the_ids(spark):
    from graphsparse.train.loop import _need, _parts

    s = _field_samples(spark)
    assert _parts(Ranker(dim=4), s, Config(parts=2, part_ids=100)) == (400, 8)
    need = _need(Ranker(dim=4), s.withColumn("part", F.lit(0).cast("long")))
    assert sorted(map(tuple, need.collect())) == [(0, 0, k) for k in range(4)] + [(0, 1, k) for k in range(3)]


def test_distinct_draws_take_no_pair_of_all(spark):
    """20,000 users and 100,000 items of one stratum are 2 * 10^9 pairs; a stratum of 5 gives all its items."""
    from graphsparse.sample.negative import distinct_uniform

    users = spark.range(20_000).select(F.col("id").alias("u"), (F.col("id") < 10).cast("int").alias("s"))
    pool = spark.range(100_005).select(F.col("id").alias("rid"), (F.col("id") >= 100_000).cast("int").alias("s"))
    got = distinct_uniform(users, pool, 12, 5, ["s"])
    per = got.groupBy("u").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("rid").alias("d"), F.max("r").alias("r"), F.min("rid").alias("lo"), F.max("rid").alias("hi"))
    r = per.groupBy("n", "d", "r").agg(F.count(F.lit(1)).alias("users"), F.min("lo").alias("lo"), F.max("hi").alias("hi")).orderBy("n").collect()
    assert [(x["n"], x["d"], x["r"], x["users"]) for x in r] == [(5, 5, 5, 10), (12, 12, 12, 19_990)]
    assert r[0]["lo"] == 100_000 and r[1]["hi"] < 100_000
    tenth = got.where("r = 1 and rid < 100000").groupBy(F.expr("rid div 10000").alias("t")).count().collect()
    assert len(tenth) == 10 and all(abs(x["count"] - 1999) < 200 for x in tenth)


def test_nearest_breaks_ties_by_id(spark):
    from graphsparse.params.ops import nearest

    table = spark.createDataFrame([(k, [float(k // 4 % 3), 1.0]) for k in range(60)], "rid long, vec array<double>")
    got = nearest(table, table, 7, exclude_self=True, block=16).collect()
    score = {k: k // 4 % 3 for k in range(60)}
    for q in range(60):
        want = sorted((-(score[q] * score[k] + 1), k) for k in range(60) if k != q)[:7]
        assert sorted((-r["score"], r["rid"]) for r in got if r["q"] == q) == want


def test_parts_run_in_tasks_of_their_own(spark):
    """Small parts are long to compute; by their bytes Spark puts all eight into one task."""
    from graphsparse.train.loop import SPREAD, _by_part

    def where(left: pa.Table, rows: pa.Table) -> pa.Table:
        from pyspark import TaskContext

        return pa.table({"part": left.column("part")[:1], "task": pa.array([TaskContext.get().partitionId()]), "n": pa.array([left.num_rows]), "m": pa.array([rows.num_rows])})

    ids = spark.range(800).select("id", (F.col("id") % 8).alias("part"))
    got = _by_part(ids, ids.limit(80).select(F.col("part").alias("pt"), "id"), 8).applyInArrow(where, "part long, task long, n long, m long").collect()
    assert sorted(r["part"] for r in got) == list(range(8)) and {r["n"] for r in got} == {100} and sum(r["m"] for r in got) == 80
    assert len({r["task"] for r in got}) >= 5 and SPREAD > 1


def test_sums_without_a_first_sum_are_the_same(spark):
    from graphsparse.params.table import vector_sum

    rows = spark.range(3000).select((F.col("id") % 7).alias("k"), F.array(F.col("id").cast("double"), F.lit(1.0)).alias("v"), F.lit(2.0).alias("n"))
    a, b = (sorted(map(tuple, vector_sum(rows, ["k"], "v", "n", 3, partial=p).collect())) for p in (True, False))
    assert a == b and len(a) == 7 and sum(x[1][1] for x in a) == 3000 and sum(x[2] for x in a) == 6000


def test_pair_ids_differ_for_a_million_items_and_more(spark):
    from graphsparse.workloads.samples import pair_id

    rows = [(u, i) for u in (0, 1, 2, 900_000) for i in (0, 1, (1 << 20) - 1, 1 << 20, (1 << 20) + 1, 3 << 20)]
    got = spark.createDataFrame(rows, "u long, i long").select("u", "i", pair_id().alias("sid")).collect()
    assert len({r["sid"] for r in got}) == len(rows) and min(r["sid"] for r in got) >= 0
    assert all(r["sid"] == (r["u"] << 20) + r["i"] for r in got if r["i"] < 1 << 20)


def test_models_without_a_graph_sample_no_neighbours(spark, sf):
    from graphsparse.workloads import samples

    lean, wide = (samples.retrieval_samples(spark, sf, graph=g)[0] for g in (False, True))
    assert not [c for c in lean.columns if "near" in c] and "u_near2" in wide.columns
    read = ["sid", "uf", "if", "nf"]
    assert sorted(map(tuple, lean.select(read).collect())) == sorted(map(tuple, wide.select(read).collect()))


def test_equal_users_share_their_best_items(spark, sf):
    """Vectors are made for users that the model can tell apart; everybody gets what comparing all users gives."""
    from graphsparse.models.core import TwoTower
    from graphsparse.params.ops import nearest
    from graphsparse.serve.embed import side_vectors
    from graphsparse.train.loop import Config, Trained
    from graphsparse.workloads import samples
    from graphsparse.workloads.training import _best

    model = TwoTower(dim=4, per_item=3)
    t = Trained(model, None, model.init(np.random.default_rng(2)), Config(parts=2))
    users, items = samples.everything(spark, sf, graph=False)
    top, of = _best(t, users, items, 20)
    got = sorted(map(tuple, of.join(top, "q").select("u", "i").collect()))
    want = sorted(map(tuple, nearest(side_vectors(t, users, "u"), side_vectors(t, items, "i"), 20).select("q", "rid").collect()))
    assert got == want and len(got) == 20 * users.count() and top.count() < len(got)


def test_views_of_both_sides_share_one_graph_and_small_ids(spark, sf, monkeypatch):
    """The click samples make the graph once, and are the same as those of the views asked for one by one."""
    from graphsparse.graph import build
    from graphsparse.workloads import neighborhoods as nb
    from graphsparse.workloads import samples

    made = []
    real = nb.interaction_graph
    monkeypatch.setattr(nb, "interaction_graph", lambda *a: made.append(1) or real(*a))
    s = samples.click_samples(spark, sf)
    assert len(made) == 1
    assert {t for c, t in s.dtypes if c in ("u_near", "u_near2", "u_path", "u_far", "i_near", "i_near2")} == {"array<int>"}
    rows = s.select("u", "i", "u_near", "u_near2", "i_near", "i_near2", "u_path", "u_far").collect()
    assert len(rows) == build.pairs(spark, sf).count() > 1000
    u = {r["key"]: r for r in nb.views(spark, sf, build.CUSTOMER, ("two_layers", "paths_and_far")).collect()}
    i = {r["key"]: r for r in nb.views(spark, sf, build.PART, ("two_layers",)).collect()}
    for r in rows:
        assert all(r[f"u_{c}"] == u[r["u"]][c] for c in ("near", "near2", "path", "far")) and all(r[f"i_{c}"] == i[r["i"]][c] for c in ("near", "near2"))


def test_samples_of_whole_batches_equal_those_by_expressions(spark):
    from graphsparse.sample.neighbor import sample_list

    e = edges(spark, [*[(0, k, 1.0) for k in range(1, 60)], *[(k, 0, 2.0) for k in range(1, 60)], *[(5, (3 << 48) + k, 1.0) for k in range(9)]])
    adj = build_adjacency(e)
    nodes = spark.createDataFrame([(k,) for k in (0, 1, 5, 99)], "nid long")
    got = {r["nid"]: r["nbr"] for r in sample_neighbors(adj, nodes, 4, 7).collect()}
    want = {r["nid"]: r["nbr"] for r in adj.select("nid", sample_list(F.col("nbr"), 4, 7, F.col("nid")).alias("nbr")).collect()}
    assert got == {k: want.get(k, []) for k in (0, 1, 5, 99)}


def test_needed_rows_are_distinct_for_ids_of_any_size(spark):
    from graphsparse.models.core import Ranker
    from graphsparse.train import loop

    rows = [(k, k % 3, [k % 5, -1, k % 2], None if k % 4 == 0 else [1 << 45, k % 7]) for k in range(60)]
    s = spark.createDataFrame(rows, "sid long, part long, f0 array<int>, f1 array<long>")
    want = {(p, 0, x) for _, p, a, _ in rows for x in a if x >= 0} | {(p, 1, x) for _, p, _, b in rows for x in b or []}
    got = [tuple(r) for r in loop._need(Ranker(dim=4), s).collect()]
    assert len(got) == len(want) and set(got) == want
    plan = loop._need(Ranker(dim=4), s)._jdf.queryExecution().toString()
    assert "Generate" not in plan


def test_structural_pairs_of_some_nodes_are_those_of_all(spark):
    from graphsparse.graph.structure import structural_layers

    e = edges(spark, [(a, b, 1.0) for k in range(40) for a, b in ((k, k * 7 % 40), (k * 7 % 40, k), (k, (k + 3) % 40), ((k + 3) % 40, k)) if a != b])
    of = lambda x: x < 12
    every = {tuple(r) for r in structural_layers(e, 1).collect()}
    some = [tuple(r) for r in structural_layers(e, 1, of=of).collect()]
    assert len(some) == len(set(some)) and set(some) == {r for r in every if r[1] < 12} and len(some) < len(every)


def test_kept_samples_are_not_written_once_more(spark, monkeypatch):
    from graphsparse.models.core import Ranker
    from graphsparse.train import loop

    s = loop.keep(_field_samples(spark, 60))
    wrote, real = [], loop.keep
    monkeypatch.setattr(loop, "keep", lambda df: wrote.append(df.columns) or real(df))
    cfg, model = loop.Config(epochs=1, parts=2, batch=16), Ranker(dim=4, fields=("f0",))
    losses = [loop.fit(model, s, cfg, kept=k).losses for k in (False, True)]
    assert losses[0] == pytest.approx(losses[1]) and sum("sid" in c for c in wrote) == 1


def test_draws_beside_the_pairs_are_those_by_joins(spark):
    from graphsparse.sample.negative import id_runs
    from graphsparse.workloads.samples import _with_negatives

    t = 1 << 48
    ids = [*range(3, 40), *range(65_530, 65_550), *range(t, t + 9), t + 20, 2 * t + 7]
    nodes = spark.createDataFrame([(n,) for n in ids], "nid long")
    lo, before = id_runs(nodes.union(nodes).withColumnRenamed("nid", "rid"))
    assert lo.tolist() == [3, 65_530, 65_536, t, t + 20, 2 * t + 7] and before.tolist() == [0, 37, 43, 57, 66, 67, 68]
    assert id_runs(nodes.withColumnRenamed("nid", "rid"), limit=5) is None
    pairs = spark.createDataFrame([(a, b, a + b) for a in range(20) for b in (5, 65_540, t + 3, 2 * t + 7, 3 * t)], "a long, b long, more long")
    rows = [{r["sid"]: r for r in _with_negatives(pairs, nodes, 3, 5, limit=x).collect()} for x in (100, 5)]
    assert rows[0] == rows[1] and len(rows[0]) == 80  # no node is of the type of the last


def test_typed_adjacency_gives_the_same_walks(spark):
    from graphsparse.graph.store import build_adjacency
    from graphsparse.sample.walk import starts, typed_adjacency, walk_first_order

    t = 1 << 48
    one = [(u, t + (u * k) % 11) for u in range(30) for k in (1, 2, 5)] + [(t + i, 2 * t + i % 3) for i in range(11)] + [(u, 3 * t + u % 2) for u in range(30)]
    e = spark.createDataFrame(one + [(b, a) for a, b in one], "src long, dst long").distinct()
    begin, path = starts(spark.range(40).withColumnRenamed("id", "nid"), 2), [0, 1, 2, 1]
    got = [sorted(map(tuple, walk_first_order(a, begin, 8, 4, path_types=path).collect())) for a in (build_adjacency(e, weight=None), typed_adjacency(e, path))]
    assert got[0] == got[1] and max(len(x[2]) for x in got[0]) == 8 and min(len(x[2]) for x in got[0]) == 1


def test_a_pick_by_weight_computes_its_goal_once(spark):
    """A list of some thousand neighbours is passed over twice, and not once for each of its elements."""
    import time

    nbr = F.transform(F.sequence(F.lit(1), F.lit(20_000)), lambda x: F.struct(x.cast("long").alias("code"), F.lit(1.0).alias("w")))
    rows = spark.range(4, numPartitions=1).select((F.col("id") / 4).alias("u"), nbr.alias("nbr"))
    began = time.perf_counter()
    assert sorted(r[0] for r in rows.select(its_pick(F.col("nbr"), F.col("u"))).collect()) == [1, 5001, 10001, 15001]
    assert time.perf_counter() - began < 20  # 1.6 billion steps otherwise


def test_skip_gram_pairs_of_whole_batches(spark):
    from graphsparse.sample.walk import skip_gram_pairs

    w = spark.createDataFrame([([1, 2, 3, 1],), ([7],), (None,), ([4, 4],)], "path array<long>")
    want = [(p[i], p[j]) for p in ([1, 2, 3, 1], [4, 4]) for i in range(len(p)) for j in range(max(0, i - 2), min(len(p), i + 3)) if i != j]
    assert sorted(map(tuple, skip_gram_pairs(w, 2).collect())) == sorted(want)


def test_layers_sampled_from_edges_are_those_of_whole_neighbourhoods(spark, monkeypatch):
    from graphsparse.sample import neighbor

    rows = [(a, b) for k in range(3000) for a, b in (((1 << 48) + k % 211, k), (k, (1 << 48) + k % 211))] + [((5 << 48), k) for k in range(900)] + [(k, 5 << 48) for k in range(900)]
    e = edges(spark, [(a, b, 1.0) for a, b in rows]).repartition(3)
    adj = build_adjacency(e, weight=None)
    blocks = neighbor.sample_blocks(adj, adj, [8, 3], 61)
    want = {(r["layer"], r["nid"]): [x["code"] for x in r["nbr"]] for r in blocks.collect()}
    for n in (1 << 20, 100):
        monkeypatch.setattr(neighbor, "CUT_ROWS", n)
        got = neighbor.sample_layers(e, [8, 3], 61)
        assert {(k, r["nid"]): r[f"l{k}"] for r in got.collect() for k in (1, 2)} == want


def test_samples_by_key_bring_and_learn_what_whole_ones_do(spark, sf, monkeypatch):
    """Samples that name users and items carry no neighbours, and give the same rows, negatives and losses."""
    from graphsparse.train import loop
    from graphsparse.workloads import samples
    from graphsparse.workloads.training import _model

    narrow, sides, clicks = samples.retrieval_by_key(spark, sf)
    narrow = loop.keep(narrow)
    assert set(narrow.columns) == {"sid", "u", "i", "neg", "y"}
    whole, held = samples.retrieval_samples(spark, sf)
    whole = loop.keep(whole)
    assert sorted(map(tuple, clicks.collect())) == sorted(map(tuple, held.collect()))
    users, items = {r["u"]: r for r in sides.users.collect()}, {r["i"]: r for r in sides.items.collect()}
    want = {r["sid"]: r for r in whole.collect()}
    for r in narrow.collect():
        x = want.pop(r["sid"])
        assert all(x[c] == users[r["u"]][c] for c in ("uf", "u_node", "u_near", "u_near2")) and all(x[c] == items[r["i"]][c] for c in ("if", "i_node", "i_near", "i_near2"))
        for c, n in (("if", "nf"), ("i_node", "n_node"), ("i_near", "n_near"), ("i_near2", "n_near2")):
            drawn = [v for k in r["neg"] for v in items[k][c]]
            assert x[n] == drawn + [-1] * (len(x[n]) - len(drawn))
    assert not want
    model, cfg = _model("graph_two_tower"), loop.Config(epochs=2, parts=1, lr=0.05)
    losses = loop.fit(model, whole, cfg).losses
    for few in (loop.FEW, 0):
        monkeypatch.setattr(loop, "FEW", few)
        assert loop.fit(model, narrow, cfg, sides=sides).losses == pytest.approx(losses)


def test_negatives_of_users_are_those_by_joins(spark):
    from graphsparse.sample.negative import negatives_of_users

    rows = spark.createDataFrame([(u, (u * 7 + 3 * k) % 20, k > 0) for u in range(200) for k in range(6)], "u long, i long, ask boolean")
    pool = spark.range(20).select(F.col("id").alias("rid"))
    got, want = ({(r["u"], r["i"]): r["neg"] for r in negatives_of_users(rows, pool, 4, 5, 3, limit).collect()} for limit in (1000, 0))
    assert got == want and len(got) == 1000 and len({len(x) for x in got.values()}) > 1
