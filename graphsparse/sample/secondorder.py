"""Second-order steps: from v, having come from t, a neighbour x is taken with probability in proportion to
weight(v, x) times 1/p if x = t, 1 if x is a neighbour of t, else 1/q.

Besides the law itself and full-scan pickers there are two rejection samplers that look only at the edges they draw:

* plain rejection under an envelope of constant height, and
* rejection with dynamic bars: a drawn edge that is refused is never drawn from the lower part again; its whole area
  is put on top, where a dart that lands there takes it at once. Every refusal therefore removes refusal area, so no
  step takes more trials than v has edges, plus one.

The state of the dynamic sampler is kept as areas: ``open`` weight W, envelope height Q, and the settled edges with
their areas, summing to A. A dart is a uniform number on W*Q + A; when W is 0 only settled edges are left.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def envelope(p: float, q: float) -> float:
    return max(1 / p, 1.0, 1 / q)


def bias(x: int, t: int | None, near_t: set[int] | frozenset[int], p: float, q: float) -> float:
    """The dynamic part of an edge's probability."""
    return 1.0 if t is None else 1 / p if x == t else 1.0 if x in near_t else 1 / q


def transition_probs(edges: DataFrame, p: float, q: float) -> DataFrame:
    """(t, v, x, prob) for every arc (t, v) and every edge (v, x): the exact law, by two joins."""
    e = edges.select("src", "dst", F.col("weight").cast("double").alias("weight"))
    first = e.select(F.col("src").alias("t"), F.col("dst").alias("v"))
    second = e.select(F.col("src").alias("v"), F.col("dst").alias("x"), F.col("weight").alias("w"))
    near = e.select(F.col("src").alias("t"), F.col("dst").alias("x"), F.lit(True).alias("near"))
    step = first.join(second, "v").join(near, ["t", "x"], "left")
    pd = F.when(F.col("x") == F.col("t"), 1 / p).when(F.col("near"), 1.0).otherwise(1 / q)
    step = step.select("t", "v", "x", (F.col("w") * pd).alias("a"))
    total = step.groupBy("t", "v").agg(F.sum("a").alias("z"))
    return step.join(total, ["t", "v"]).select("t", "v", "x", (F.col("a") / F.col("z")).alias("prob"))


def class_counts(edges: DataFrame) -> DataFrame:
    """(t, v, n0, n1, n2): how many edges of v return to t, lead to its neighbours, and lead away."""
    first = edges.select(F.col("src").alias("t"), F.col("dst").alias("v"))
    second = edges.select(F.col("src").alias("v"), F.col("dst").alias("x"))
    near = edges.select(F.col("src").alias("t"), F.col("dst").alias("x"), F.lit(1).alias("near"))
    step = first.join(second, "v").join(near, ["t", "x"], "left")
    n0 = F.sum(F.when(F.col("x") == F.col("t"), 1).otherwise(0))
    n1 = F.sum(F.when((F.col("x") != F.col("t")) & (F.col("near") == 1), 1).otherwise(0))
    return step.groupBy("t", "v").agg(n0.alias("n0"), n1.alias("n1"), (F.count(F.lit(1)) - n0 - n1).alias("n2"))


def expected_trials_plain(counts: DataFrame, p: float, q: float) -> DataFrame:
    """Closed form for unit weights: envelope area over target area."""
    n = F.col("n0") + F.col("n1") + F.col("n2")
    return counts.withColumn("trials", envelope(p, q) * n / (F.col("n0") / p + F.col("n1") + F.col("n2") / q))


@lru_cache(maxsize=100_000)
def expected_dynamic(n0: int, n1: int, n2: int, p: float, q: float) -> float:
    """Expected trials of dynamic rejection with unit weights: the probability of reaching each set of open edges,
    summed, for a trial is thrown in each."""
    n, height, top = np.array([n0, n1, n2]), np.array([1 / p, 1.0, 1 / q]), envelope(p, q)
    reach = {(n0, n1, n2): 1.0}
    total = 0.0
    while reach:
        following: dict[tuple[int, int, int], float] = {}
        for state, chance in reach.items():
            total += chance
            left = np.array(state)
            area = top * left.sum() + float(((n - left) * height).sum())
            for k in range(3):
                lose = left[k] * (top - height[k])
                if lose > 0:
                    to = tuple(int(x) - (j == k) for j, x in enumerate(state))
                    following[to] = following.get(to, 0.0) + chance * lose / area
        reach = following
    return total


def expected_trials_dynamic(counts: DataFrame, p: float, q: float) -> DataFrame:
    """``trials`` of dynamic rejection for each row of class counts; equal counts are worked out once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            t = [expected_dynamic(*x, p, q) for x in zip(*(b.column(c).to_pylist() for c in ("n0", "n1", "n2")), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(t, pa.float64())], [*b.schema.names, "trials"])

    kinds = counts.select("n0", "n1", "n2").distinct().mapInArrow(run, "n0 long, n1 long, n2 long, trials double")
    return counts.join(kinds, ["n0", "n1", "n2"])


Draws = Iterator[float]


def pick_plain(codes: np.ndarray, weights: np.ndarray | None, height: Callable[[int], float], top: float, draws: Draws) -> tuple[int, int]:
    """A place by plain rejection, and its trials."""
    prefix = None if weights is None else np.cumsum(weights)
    trials = 0
    while True:
        trials += 1
        u = next(draws)
        k = min(int(u * len(codes)), len(codes) - 1) if prefix is None else min(int(np.searchsorted(prefix, u * prefix[-1], "right")), len(codes) - 1)
        if next(draws) * top <= height(int(codes[k])):
            return k, trials


def pick_dynamic(codes: np.ndarray, weights: np.ndarray | None, height: Callable[[int], float], top: float, draws: Draws) -> tuple[int, int]:
    """A place by rejection with dynamic bars, and its trials."""
    n = len(codes)
    prefix = None if weights is None else np.cumsum(weights)
    open_weight = float(n) if prefix is None else float(prefix[-1])
    closed: dict[int, float] = {}  # settled place -> area
    swapped: dict[int, int] = {}  # unit weights: open places are 0 .. n - len(closed) - 1 through this map
    settled = 0.0
    trials = 0
    while True:
        trials += 1
        dart = next(draws) * (open_weight * top + settled)
        if closed and (dart >= open_weight * top or open_weight <= 0):
            dart -= open_weight * top
            for k, area in closed.items():
                dart -= area
                if dart < 0:
                    break
            return k, trials
        x = dart / top
        if prefix is None:
            slot = min(int(x), n - len(closed) - 1)
            k = swapped.get(slot, slot)
            y = (x - int(x)) * top if int(x) == slot else top
            w = 1.0
        else:
            for gone in sorted(closed):  # skip the weight of settled edges on the way
                if x >= (prefix[gone - 1] if gone else 0.0):
                    x += weights[gone]
            k = min(int(np.searchsorted(prefix, x, "right")), n - 1)
            w = float(weights[k])
            y = (x - (prefix[k - 1] if k else 0.0)) / w * top if w else top
        h = height(int(codes[k]))
        if y <= h:
            return k, trials
        closed[k] = w * h
        settled += w * h
        open_weight -= w
        if prefix is None:
            last = n - len(closed)
            swapped[slot] = swapped.get(last, last)


def pick_scan(codes: np.ndarray, weights: np.ndarray | None, height: Callable[[int], float], top: float, draws: Draws) -> tuple[int, int]:
    """Inverse transform over the whole second-order law: one trial, every edge looked at."""
    a = np.array([height(int(c)) for c in codes]) * (1.0 if weights is None else weights)
    prefix = np.cumsum(a)
    return min(int(np.searchsorted(prefix, next(draws) * prefix[-1], "right")), len(codes) - 1), 1


def pick_alias(codes: np.ndarray, weights: np.ndarray | None, height: Callable[[int], float], top: float, draws: Draws) -> tuple[int, int]:
    """Alias table over the whole second-order law, made for this step."""
    from graphsparse.sample.static import alias_arrays

    prob, alias = alias_arrays(np.array([height(int(c)) for c in codes]) * (1.0 if weights is None else weights))
    k = min(int(next(draws) * len(codes)), len(codes) - 1)
    return (k if next(draws) < prob[k] else int(alias[k])), 1


PICKERS = {"drj": pick_dynamic, "reject": pick_plain, "its": pick_scan, "alias": pick_alias}
