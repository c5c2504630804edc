"""Training rounds over a parameter table: pull, compute, push, update.

Samples are dealt to parts. A part pulls the rows that its samples name (distinct ids only), computes over its batches
in NumPy, and pushes one vector for each row that it touched; pushes are summed by row in the shuffle and applied.

* ``sync``: one batch of every part is one round, and the next begins when the updated table is written (what waiting
  for the answers to all pushes is to a parameter server). The table's optimizer makes the step.
* ``async``: a part runs through ``staleness`` batches (all of the epoch, if None) on the version it pulled, with steps of
  its own optimizer, and parts see each other's updates a round later. A push may be lost (``loss_rate``) and nobody
  waits or sends again.

Rows of ``frozen`` tables are given and never move. ``save`` writes a trained model with the state of its optimizer, so
that ``fit(start=restore(...))`` goes on from there.
"""

from __future__ import annotations

import json
import time
from collections.abc import Iterator
from dataclasses import asdict, dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphsparse.models.autodiff import Bag, Tensor
from graphsparse.models.core import Model, Rows
from graphsparse.params.optim import OPTIMIZERS, SGD
from graphsparse.params.table import surviving, vector_sum
from graphsparse.plans.lineage import keep, release
from graphsparse.rng import draw, mixed, mixed_np

PUSH = "part long, tbl long, rid long, vec array<double>, n double"
TABLE = "tbl long, rid long, vec array<double>, state array<double>"
DENSE, LOSS = -1, -2


@dataclass
class Config:
    epochs: int = 3
    parts: int = 8
    batch: int = 256
    lr: float = 0.1
    mode: str = "async"
    rounds: int = 4  # of an epoch, when synchronous
    staleness: int | None = None  # batches on one version, when asynchronous
    loss_rate: float = 0.0
    shard_parallelism: int = 1
    shards: int = 8
    seed: int = 1
    scale: float = 0.1
    optimizer: str = "adagrad"
    part_samples: int = 200_000  # a part holds about so many at most: there are more parts where that takes more
    part_ids: int = 4_000_000  # and about so many ids in all its columns

    @property
    def rule(self) -> SGD:
        return OPTIMIZERS[self.optimizer](self.lr)


@dataclass
class Trained:
    """A model with its table (tbl, rid, vec, state) and dense parameters with theirs."""

    model: Model
    table: DataFrame
    dense: dict[str, np.ndarray]
    config: Config
    losses: list[float] = field(default_factory=list)
    seconds: dict[str, float] = field(default_factory=dict)
    examples: int = 0
    jobs: int = 0
    dense_state: dict[str, np.ndarray] = field(default_factory=dict)


def tables_of(model: Model) -> list[str]:
    return sorted(set(model.columns.values()))


def _initial(tbl: int, rid: np.ndarray, dim: int, cfg: Config) -> np.ndarray:
    h = mixed_np(cfg.seed, tbl, rid[:, None], rid[:, None] >> 32, np.arange(dim)[None, :])
    return (h / 2.0**32 * 2 - 1) * cfg.scale


def _flat(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """A column of lists of one width as a matrix, and which of its rows are there."""
    there = column.is_valid().to_numpy(zero_copy_only=False)
    out = np.zeros((len(column), width))
    if width and there.any():
        out[there] = column.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)
    return out, there


def _lists(matrix: np.ndarray) -> pa.Array:
    n, width = matrix.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * width, pa.int32()), pa.array(np.ascontiguousarray(matrix).ravel(), pa.float64()))


def _ragged(column: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The values of a list column one after another, and where each row's begin; the last bound is their end."""
    a = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    size = pc.list_value_length(a).fill_null(0).to_numpy(zero_copy_only=False)
    bounds = np.zeros(len(a) + 1, np.int64)
    np.cumsum(size, out=bounds[1:])
    return a.flatten().to_numpy(zero_copy_only=False), bounds


def _stretches(flat: np.ndarray, bounds: np.ndarray, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of the picked rows one after another, and how many each has."""
    size = bounds[pick + 1] - bounds[pick]
    if len(size) and (size == size[0]).all():
        return flat[(bounds[pick][:, None] + np.arange(size[0])).ravel()], size
    ends = np.cumsum(size)
    return flat[np.repeat(bounds[pick] - (ends - size), size) + np.arange(ends[-1] if len(ends) else 0)], size


def _padded(flat: np.ndarray, size: np.ndarray, fill: float) -> np.ndarray:
    if len(size) and size[0] and (size == size[0]).all():
        return flat.reshape(len(size), -1)
    out = np.full((len(size), max(1, int(size.max(initial=0)))), fill, flat.dtype)
    row = np.repeat(np.arange(len(size)), size)
    out[row, np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)] = flat
    return out


@dataclass
class Sides:
    """Users (u, uf, u_node, ...) and items (i, if, i_node, ...) that samples (u, i, and neg, a list of items) name by their
    keys, so that a part reads what a user or an item brings once and no sample carries it."""

    users: DataFrame
    items: DataFrame
    n_neg: int = 0

    def of(self, c: str) -> tuple[str, str] | None:
        """The side that brings a model's column (u, i or the drawn items, n), and its name there."""
        side, own = c[0], "i" + c[1:] if c[0] == "n" else c
        there = c[1:2] in ("f", "_") and own in (self.users if side == "u" else self.items).columns
        return (side, own) if side in "uin" and there else None


#: Rows of a side among a part's rows: their table, and a part has about so many samples that name them at most.
USERS, ITEMS, KEYED = -1, -2, 500_000


def _pack(rows: DataFrame, key: str, columns: list[str], short: bool) -> DataFrame:
    """(key, ids): the lists of some columns in one value of 16- or 32-bit numbers: their lengths, and then their ids."""
    kind = np.dtype(np.int16 if short else np.int32)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = [_ragged(b.column(c)) for c in columns]
            size = np.stack([np.diff(bounds) for _, bounds in lists], 1)
            ends = np.concatenate([[0], np.cumsum(size.sum(1) + len(columns))])
            out = np.zeros(ends[-1], kind)
            out[ends[:-1, None] + np.arange(len(columns))] = size
            begin = ends[:-1] + len(columns)
            for j, (flat, bounds) in enumerate(lists):
                out[np.repeat(begin - bounds[:-1], size[:, j]) + np.arange(len(flat))] = flat
                begin = begin + size[:, j]
            ids = pa.Array.from_buffers(pa.binary(), b.num_rows, [None, pa.py_buffer((ends * kind.itemsize).astype(np.int32)), pa.py_buffer(out)])
            yield pa.RecordBatch.from_arrays([b.column("key"), ids], ["key", "ids"])

    return rows.select(F.col(key).cast("long").alias("key"), *columns).mapInArrow(run, "key long, ids binary")


class Packed:
    """Rows of ``_pack``, found by key: the ids of one of their columns."""

    def __init__(self, rows: pa.Table, columns: list[str], short: bool):
        key, ids = rows.column("rid").to_numpy(), rows.column("ids").combine_chunks()
        kind = np.dtype(np.int16 if short else np.int32)
        off = np.frombuffer(ids.buffers()[1], np.int32)[ids.offset : ids.offset + len(ids) + 1].astype(np.int64) if len(ids) else np.zeros(1, np.int64)
        self.flat = np.frombuffer(ids.buffers()[2], kind, int(off[-1]) // kind.itemsize) if len(ids) and off[-1] else np.zeros(1, kind)
        order = np.argsort(key)
        self.key, begin = key[order], off[:-1][order] // kind.itemsize
        self.columns = columns
        self.size = self.flat[begin[:, None] + np.arange(len(columns))].astype(np.int32) if len(ids) else np.zeros((0, len(columns)), np.int32)
        self.begin = begin[:, None] + len(columns) + np.cumsum(self.size, 1) - self.size
        self.width = [int(x) for x in self.size.max(0, initial=0)]

    def places(self, key: np.ndarray) -> np.ndarray:
        """Where the rows of some keys are, -1 where there is none."""
        at = np.minimum(np.searchsorted(self.key, key), max(0, len(self.key) - 1))
        return np.where(self.key[at] == key, at, -1).astype(np.int32) if len(self.key) else np.full(key.shape, -1, np.int32)

    def ids(self, column: str, at: np.ndarray, whole: bool = False) -> np.ndarray:
        """The ids of a column of the rows at some places, as a matrix that is as wide as the longest of them or, if asked
        for, of all; -1 is no id."""
        j = self.columns.index(column)
        size = np.where(at >= 0, self.size[at, j], 0) if len(self.key) else np.zeros(len(at), np.int32)
        n = max(1, self.width[j] if whole else int(size.max(initial=0)))
        if not len(self.key):
            return np.full((len(at), n), -1)
        place = self.begin[at, j][:, None] + np.arange(n)
        if (size == n).all():
            return self.flat[place]
        return np.where(np.arange(n) < size[:, None], self.flat[np.minimum(place, len(self.flat) - 1)], -1)


#: Ids that a part computes on at once, so that its memory doesn't grow with the batch.
STEP_IDS = 1 << 18


@dataclass
class Named:
    """What a part's tasks know of ``Sides``: the columns of users and items as they are packed, and whose is which."""

    of: dict[str, tuple[str, str]]
    columns: dict[str, list[str]]
    short: bool
    n_neg: int


class Local:
    """A part's samples and the rows that they name. Lists of ids stay as long as they are: a batch is padded to its own
    longest list, or not at all where the model only takes means."""

    def __init__(self, model: Model, samples: pa.Table, rows: pa.Table, dense: dict[str, np.ndarray], cfg: Config, named: Named | None = None):
        self.model, self.cfg, self.named = model, cfg, named
        names = tables_of(model)
        if named:
            sides = [rows.filter(pc.equal(rows.column("tbl"), pa.scalar(k))) for k in (USERS, ITEMS)]
            rows = rows.filter(pc.greater_equal(rows.column("tbl"), pa.scalar(0)))
            self.sides = {x: Packed(side, named.columns[x], named.short) for x, side in zip("ui", sides, strict=True)}
            self.places = {"u": self.sides["u"].places(samples.column("u").to_numpy()), "i": self.sides["i"].places(samples.column("i").to_numpy())}
            if named.n_neg:
                drawn, bounds = _ragged(samples.column("neg"))
                neg = np.full((len(bounds) - 1, named.n_neg), -1, np.int32)
                size = np.diff(bounds)
                neg[np.repeat(np.arange(len(size)), size), np.arange(len(drawn)) - np.repeat(bounds[:-1], size)] = self.sides["i"].places(drawn)
                self.places["n"] = neg
        tbl, rid = rows.column("tbl").to_numpy(), rows.column("rid").to_numpy()
        given, there = _flat(rows.column("vec").combine_chunks(), model.dim)
        self.rid, self.vec = {}, {}
        for k, name in enumerate(names):
            at = np.flatnonzero(tbl == k)
            at = at[np.argsort(rid[at], kind="stable")]
            self.rid[name] = rid[at]
            self.vec[name] = _initial(k, rid[at], model.dim, cfg)
            self.vec[name][there[at]] = given[at][there[at]]
        #: for each id column the place of each id's row in its table, -1 if it names none, and the samples' bounds
        self.at: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        for c, t in model.columns.items():
            if named and c in named.of:
                continue
            ids, bounds = _ragged(samples.column(c))
            self.at[c] = np.where(ids >= 0, np.searchsorted(self.rid[t], ids), -1).astype(np.int32), bounds
        self.extra: dict[str, tuple[np.ndarray, np.ndarray] | np.ndarray] = {}
        for n in ("y", "y2", "weight", "age", *model.numbers):
            if n in samples.column_names:
                a = samples.column(n).combine_chunks()
                self.extra[n] = _ragged(a) if pa.types.is_list(a.type) else a.to_numpy(zero_copy_only=False).astype(np.float64)
        self.sid = samples.column("sid").to_numpy()
        self.dense = {k: v.copy() for k, v in dense.items()}
        self.lut: dict[str, np.ndarray | None] = {}
        n_ids = sum(int(bounds[-1]) for _, bounds in self.at.values())
        for side, own in named.of.values() if named else ():
            of = self.sides["u" if side == "u" else "i"]
            n_ids += self.places[side].size * of.width[of.columns.index(own)]
        self.step = max(32, STEP_IDS * max(1, len(self.sid)) // max(1, n_ids))

    def rows(self, pick: np.ndarray) -> tuple[Rows, dict[str, Tensor], dict[str, np.ndarray]]:
        """What some samples' columns look up, with tensors of the rows that they name alone, and which rows those are."""
        found = {c: _stretches(*x, pick) for c, x in self.at.items()}
        wide: dict[str, np.ndarray] = {}
        for c, (side, own) in self.named.of.items() if self.named else ():
            at = self.places[side][pick]
            ids = self.sides["u" if side == "u" else "i"].ids(own, at.ravel(), whole=side == "n").reshape(len(pick), -1)
            wide[c] = self.place(self.model.columns[c], ids)
        tables, used, shown = {}, {}, {}
        for t, vec in self.vec.items():
            mine = [wide[c].ravel() if c in wide else found[c][0] for c, of in self.model.columns.items() if of == t]
            if len(vec) <= 4 * sum(map(len, mine)):  # flags are found without an order; the last stands for no row
                hit = np.zeros(len(vec) + 1, bool)
                for x in mine:
                    hit[x] = True
                used[t] = np.flatnonzero(hit[:-1])
                nth = np.zeros(len(vec) + 1, np.int64)
                nth[used[t]] = np.arange(len(used[t]))
                shown[t] = nth.__getitem__
            else:
                live = np.unique(np.concatenate(mine))
                used[t] = live[live >= 0]
                shown[t] = lambda m, of=used[t]: np.where(m >= 0, np.searchsorted(of, m), 0)
            tables[t] = Tensor(vec[used[t]] if len(used[t]) else np.zeros((1, self.model.dim)))
        cache: dict[str, tuple[Tensor | Bag, np.ndarray | None]] = {}

        def rows(c: str) -> tuple[Tensor | Bag, np.ndarray | None]:
            if c not in cache:
                t = self.model.columns[c]
                if c in self.model.bags:
                    at, size = (wide[c].ravel(), np.full(len(pick), wide[c].shape[1])) if c in wide else found[c]
                    owner = np.repeat(np.arange(len(size)), size)[at >= 0]
                    cache[c] = Bag(tables[t], shown[t](at[at >= 0]), owner, len(size)), None
                else:
                    m = wide[c] if c in wide else _padded(*found[c], -1)
                    cache[c] = tables[t].take(shown[t](m)), (m >= 0).astype(np.float64)
            return cache[c]

        return rows, tables, used

    def place(self, table: str, ids: np.ndarray) -> np.ndarray:
        """The places of ids in their table, -1 for no id."""
        if table not in self.lut:
            rid = self.rid[table]
            self.lut[table] = np.full(int(rid[-1]) + 2 if len(rid) else 1, -1, np.int32) if not len(rid) or rid[-1] < FLAGS else None
            if self.lut[table] is not None:
                self.lut[table][rid] = np.arange(len(rid))
        lut = self.lut[table]
        return lut[ids] if lut is not None else np.where(ids >= 0, np.searchsorted(self.rid[table], ids), -1)

    def numbers(self, pick: np.ndarray) -> dict[str, np.ndarray]:
        return {n: _padded(*_stretches(*v, pick), 0.0) if isinstance(v, tuple) else v[pick] for n, v in self.extra.items()}

    def run(self, pick: np.ndarray, score: bool = False):
        """Gradients (of a table: which rows, and theirs) and loss of some samples, or their scores."""
        rows, tables, used = self.rows(pick)
        dense = {n: Tensor(v) for n, v in self.dense.items()}
        out = (self.model.score if score else self.model.loss)(rows, dense, self.numbers(pick))
        if score:
            return out.data
        out.backward()
        grads = {n: (used[n], t.grad[: len(used[n])]) for n, t in tables.items() if t.grad is not None}
        return float(out.data), grads, {n: t.grad for n, t in dense.items() if t.grad is not None}

    def steps(self, pick: np.ndarray) -> Iterator[np.ndarray]:
        """The samples in runs of bounded size."""
        for lo in range(0, len(pick), self.step):
            yield pick[lo : lo + self.step]


#: Flags that mark the ids which a batch's parts name; ids of a wider range are sorted instead.
FLAGS = 1 << 24


def _distinct(part: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct pairs of a part and an id."""
    parts, p = np.unique(part, return_inverse=True)
    span = int(ids.max(initial=0)) + 1
    if span * len(parts) <= FLAGS:
        flags = np.zeros(span * len(parts), bool)
        flags[p * span + ids] = True
        at = np.flatnonzero(flags)
        return parts[at // span], at % span
    known, k = np.unique(ids, return_inverse=True)
    at = np.unique(p * len(known) + k)
    return parts[at // len(known)], known[at % len(known)]


def _need(model: Model, samples: DataFrame, columns: dict[str, str] | None = None) -> DataFrame:
    """(part, tbl, rid): the distinct rows that each part's samples name, in all or some columns."""
    of = columns or model.columns
    per = [(k, [c for c, x in of.items() if x == t]) for k, t in enumerate(tables_of(model))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            part = b.column("part").to_numpy()
            for k, cols in per:
                if not cols or not len(part):
                    continue
                lists = [_ragged(b.column(c)) for c in cols]
                ids = np.concatenate([np.asarray(x, np.int64) for x, _ in lists])
                owner = np.concatenate([np.repeat(part, np.diff(bounds)) for _, bounds in lists])
                own, rid = _distinct(owner[ids >= 0], ids[ids >= 0])
                yield pa.RecordBatch.from_arrays([pa.array(own, pa.int64()), pa.array(np.full(len(rid), k), pa.int64()), pa.array(rid, pa.int64())], ["part", "tbl", "rid"])

    return samples.select("part", *of).mapInArrow(run, "part long, tbl long, rid long").distinct()


def _parts(model: Model, samples: DataFrame, cfg: Config, columns: dict[str, str] | None = None) -> tuple[int, int]:
    """Rows, and how many parts they are dealt to: more than asked for where a part would hold too many rows or ids."""
    ids = sum((F.coalesce(F.greatest(F.size(c), F.lit(0)), F.lit(0)).cast("long") for c in (columns or model.columns)), F.lit(0).cast("long"))
    n, all_ids = samples.agg(F.count(F.lit(1)), F.coalesce(F.sum(ids), F.lit(0))).first()
    return n, max(cfg.parts, -(-n // cfg.part_samples), -(-all_ids // cfg.part_ids))


def _with_part(samples: DataFrame, parts: int, seed: int) -> DataFrame:
    return samples.withColumn("part", (mixed(seed, "sid", F.shiftright("sid", 32)) % parts).cast("long"))


#: Partitions for each part: parts are dealt by a hash, and what takes a part long is not its bytes, by which Spark would
#: put many into one task.
SPREAD = 3


def _by_part(samples: DataFrame, rows: DataFrame, parts: int):
    """The samples (part) and the rows that they name (pt), of a part together and of most parts in a task of their own."""
    n = SPREAD * parts
    return samples.repartition(n, "part").groupBy("part").cogroup(rows.repartition(n, "pt").groupBy("pt"))


def read_by(samples: DataFrame, *models: Model, also: tuple[str, ...] = ()) -> DataFrame:
    """The columns that the models read, and others."""
    of = {"sid", "y", "y2", "weight", "age", *also}.union(*({*m.numbers, *m.columns} for m in models))
    return samples.select(*[c for c in samples.columns if c in of])


def _pull(need: DataFrame, table: DataFrame | None) -> DataFrame:
    if table is None:
        return need.select(F.col("part").alias("pt"), "tbl", "rid", F.lit(None).cast("array<double>").alias("vec"))
    return need.join(table.select("tbl", "rid", "vec"), ["tbl", "rid"], "left").select(F.col("part").alias("pt"), "tbl", "rid", "vec")


def _train_part(model: Model, dense: dict[str, np.ndarray], cfg: Config, round_: int, of: int, frozen: tuple[str, ...], named: Named | None = None):
    def run(samples: pa.Table, rows: pa.Table) -> pa.Table:
        if samples.num_rows == 0:
            return pa.Table.from_pylist([], pa.schema([("part", pa.int64()), ("tbl", pa.int64()), ("rid", pa.int64()), ("vec", pa.list_(pa.float64())), ("n", pa.float64())]))
        part = samples.column("part")[0].as_py()
        p = Local(model, samples, rows, dense, cfg, named)
        n, turn = samples.num_rows, round_ % of
        order = np.argsort(mixed_np(cfg.seed + 1 + (round_ // of if cfg.mode == "async" else 0), p.sid), kind="stable")
        live = [t for t in p.vec if t not in frozen]
        touched = {t: np.zeros(len(v)) for t, v in p.vec.items()}
        before = {t: v.copy() for t, v in p.vec.items()}, {k: v.copy() for k, v in p.dense.items()}
        total = 0.0
        if cfg.mode == "sync":
            mine = order[turn::of]
            # losses are means over samples, so the gradient of all is a sum over runs of them
            for pick in [mine] if model.coupled and len(mine) else p.steps(mine):
                loss, g, gd = p.run(pick)
                total += loss * len(pick)
                for t in live:
                    if t in g:
                        at, x = g[t]
                        before[0][t][at] += x * len(pick)
                        touched[t][at[np.abs(x).sum(1) > 0]] = 1.0
                for k, x in gd.items():
                    before[1][k] += x * len(pick)
            weight = float(len(mine))
        else:
            rule = cfg.rule
            state = {t: rule.start(len(v), model.dim) for t, v in p.vec.items()}, {k: rule.start(v.size, 1) for k, v in p.dense.items()}
            mine = order if cfg.staleness is None else order[turn * cfg.staleness * cfg.batch : (turn + 1) * cfg.staleness * cfg.batch]
            for lo in range(0, len(mine), cfg.batch):
                pick = mine[lo : lo + cfg.batch]
                loss, g, gd = p.run(pick)
                total += loss * len(pick)
                for t in live:
                    if t not in g:
                        continue
                    at, x = g[t]
                    moved = (x != 0).any(1)
                    hit, x = at[moved], x[moved] * len(pick)  # rows of a table are few samples' own: their step doesn't shrink with the batch
                    touched[t][hit] += 1
                    p.vec[t][hit], state[0][t][hit] = rule.step(p.vec[t][hit], state[0][t][hit], x)
                for k, x in gd.items():
                    new, state[1][k] = rule.step(p.dense[k].reshape(-1, 1), state[1][k], x.reshape(-1, 1))
                    p.dense[k] = new.reshape(x.shape)
            weight = float(len(mine))
        if not weight:
            return pa.Table.from_pylist([], pa.schema([("part", pa.int64()), ("tbl", pa.int64()), ("rid", pa.int64()), ("vec", pa.list_(pa.float64())), ("n", pa.float64())]))
        out = [(np.array([LOSS]), np.array([0]), np.array([[total, weight]]), np.ones(1))]
        for k, t in enumerate(tables_of(model)):
            hit = np.flatnonzero(touched[t])
            delta, w = (p.vec[t] - before[0][t])[hit], touched[t][hit]
            out.append((np.full(len(hit), k), p.rid[t][hit], delta * w[:, None] if cfg.mode == "async" else -delta, w))
        for k, name in enumerate(sorted(p.dense)):
            d = (p.dense[name] - before[1][name]).reshape(1, -1)
            out.append((np.array([DENSE]), np.array([k]), d * weight if cfg.mode == "async" else -d, np.array([weight])))
        tbl, rid, n_ = (np.concatenate([x[j] for x in out]) for j in (0, 1, 3))
        vec = pa.concat_arrays([_lists(x[2]) for x in out])
        return pa.table({"part": pa.array(np.full(len(tbl), part), pa.int64()), "tbl": pa.array(tbl, pa.int64()), "rid": pa.array(rid, pa.int64()), "vec": vec, "n": pa.array(n_, pa.float64())})

    return run


#: Rows that go to all parts, if users and items name no more of them.
FEW = 1 << 14


def _sides(model: Model, dealt: DataFrame, sides: Sides, parts: int) -> tuple[DataFrame, DataFrame, Named]:
    """Rows of users and items that each part's samples name, as (pt, tbl, rid, vec, ids); the rows (part, tbl, rid) of the
    model's tables that the parts need; and how the first are packed."""
    of = {c: x for c in model.columns if (x := sides.of(c))}
    columns = {x: list(dict.fromkeys(own for side, own in of.values() if (side == "u") == (x == "u"))) for x in "ui"}
    table = {own: model.columns[c] for c, (_, own) in of.items()}
    rows = {"u": sides.users.join(dealt.select("u").distinct(), "u", "left_semi"), "i": sides.items}
    all_ids = keep(_one_need(model, rows, columns, table))
    top, n = all_ids.agg(F.coalesce(F.max("rid"), F.lit(0)), F.count(F.lit(1))).first()
    if top >= 1 << 31:
        raise ValueError("ids of users and items must be below 2^31")
    named = Named(of, columns, top < 1 << 15, sides.n_neg)

    def refs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The distinct items that each of a task's parts names."""
        part, item = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for b in batches:
            mine = b.column("part").to_numpy()
            part.append(mine)
            item.append(b.column("i").to_numpy())
            if named.n_neg:
                drawn, bounds = _ragged(b.column("neg"))
                part.append(np.repeat(mine, np.diff(bounds)))
                item.append(drawn)
        part, item = np.concatenate(part), np.concatenate(item)
        for k in np.unique(part):
            own = np.unique(item[part == k])
            for lo in range(0, len(own), 10_000):
                x = own[lo : lo + 10_000]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), k)), pa.array(x)], ["part", "key"])

    reads = ["part", "i", *(["neg"] if sides.n_neg else [])]
    users = _pack(rows["u"], "u", columns["u"], named.short).withColumn("part", _part_of(parts, "key"))
    items = dealt.select(*reads).repartition(SPREAD * parts, "part").mapInArrow(refs, "part long, key long").join(_pack(rows["i"], "i", columns["i"], named.short), "key")
    side = lambda df, k: df.select(F.col("part").alias("pt"), F.lit(k).cast("long").alias("tbl"), F.col("key").alias("rid"), F.lit(None).cast("array<double>").alias("vec"), "ids")
    if n <= FEW:
        need = all_ids.crossJoin(F.broadcast(dealt.sparkSession.range(parts).select(F.col("id").alias("part")))).select("part", "tbl", "rid")  # few rows
    else:
        part = {"u": rows["u"].withColumn("part", _part_of(parts, "u")), "i": sides.items.join(items.select(F.col("key").alias("i"), "part"), "i")}
        need = _one_need(model, part, columns, table)
    own = {c: t for c, t in model.columns.items() if c not in of}
    return side(users, USERS).unionByName(side(items, ITEMS)), need.unionByName(_need(model, dealt, own)).distinct() if own else need, named


def _one_need(model: Model, rows: dict[str, DataFrame], columns: dict[str, list[str]], table: dict[str, str]) -> DataFrame:
    out = None
    for x, df in rows.items():
        got = _need(model, df if "part" in df.columns else df.withColumn("part", F.lit(0).cast("long")), {c: table[c] for c in columns[x]})
        got = got if "part" in df.columns else got.select("tbl", "rid")
        out = got if out is None else out.unionByName(got)
    return out.distinct()


def _part_of(parts: int, user: str):
    """The part of a user's samples."""
    return (mixed(1, user, F.shiftright(user, 32)) % parts).cast("long")


def fit(model: Model, samples: DataFrame, cfg: Config = Config(), start: Trained | None = None, given: dict[str, DataFrame] | None = None, frozen: tuple[str, ...] = (), kept: bool = False, sides: Sides | None = None) -> Trained:  # noqa: B008
    """Trains on samples (sid, y, ..., id columns as arrays). ``given``: first vectors (rid, vec) of some tables.
    ``kept``: the samples are kept rows, which aren't written once more. ``sides``: what the samples' users and items bring;
    a user's samples then are in one part."""
    rng = np.random.default_rng(cfg.seed)
    rule = cfg.rule
    dense = {k: v.copy() for k, v in start.dense.items()} if start else model.init(rng)
    state = {k: start.dense_state[k] if start and k in start.dense_state else rule.start(v.size, 1) for k, v in dense.items()}
    table = start.table if start else None
    for name, first in (given or {}).items():
        rows = first.select(F.lit(tables_of(model).index(name)).cast("long").alias("tbl"), F.col("rid").cast("long").alias("rid"), F.col("vec").cast("array<double>").alias("vec"), F.lit(None).cast("array<double>").alias("state"))
        table = rows if table is None else table.unionByName(rows)
    table = keep(table) if given else table
    out = Trained(model, table, dense, cfg, dense_state=state)
    if sides:
        out.examples = samples.count()
        parts = max(cfg.parts, -(-out.examples // KEYED))
        dealt = read_by(samples, model, also=("u", "i", "neg")).withColumn("part", _part_of(parts, "u"))
        dealt = dealt if kept else keep(dealt)
        brought, need, named = _sides(model, dealt, sides, parts)
        need = keep(need)
    else:
        out.examples, parts = _parts(model, samples, cfg)
        dealt = _with_part(read_by(samples, model), parts, cfg.seed)
        dealt = dealt if kept else keep(dealt)
        need, named = keep(_need(model, dealt)), None
    began = time.perf_counter()
    of = cfg.rounds if cfg.mode == "sync" else 1
    if cfg.mode == "async" and cfg.staleness:
        most = dealt.groupBy("part").count().agg(F.max("count")).first()[0] or 0
        of = max(1, -(-most // (cfg.batch * cfg.staleness)))
    for r in range(cfg.epochs * of):
        pulled = _pull(need, table)
        if sides:
            pulled = pulled.withColumn("ids", F.lit(None).cast("binary")).unionByName(brought)
        pushed = _by_part(dealt, pulled, parts).applyInArrow(_train_part(model, dense, cfg, r, of, frozen, named), PUSH)
        pushed = surviving(pushed.withColumn("batch", F.col("part") + F.lit(r * parts)), cfg.loss_rate, cfg.seed + 3)
        # a part pushes a row once, so there is little to sum before the shuffle
        sums = keep(vector_sum(pushed.select("tbl", "rid", "vec", "n"), ["tbl", "rid"], "vec", "n", cfg.shards * cfg.shard_parallelism, partial=False))
        # what is small comes to the driver: dense parameters and the loss
        for tbl, rid, vec, n in sums.where("tbl < 0").select("tbl", "rid", "vec", "n").collect():
            if tbl == LOSS:
                out.losses.append(vec[0] / max(vec[1], 1.0))
                continue
            name = sorted(dense)[rid]
            g = np.array(vec).reshape(dense[name].shape) / max(n, 1.0)
            if cfg.mode == "async":
                dense[name] = dense[name] + g
            else:
                new, state[name] = rule.step(dense[name].reshape(-1, 1), state[name], g.reshape(-1, 1))
                dense[name] = new.reshape(g.shape)
        change = sums.where("tbl >= 0").select("tbl", "rid", F.col("vec").alias("g"), F.col("n").alias("w"))
        table = keep(apply_change(table, change, model.dim, cfg))
        del pulled, pushed, sums, change
        release(table.sparkSession)
        out.jobs += 1
    out.seconds["train"] = time.perf_counter() - began
    out.table, out.dense = table, dense
    return out


def apply_change(table: DataFrame | None, change: DataFrame, dim: int, cfg: Config) -> DataFrame:
    """The table with pushes (tbl, rid, g, w) applied: gradients by the optimizer, or mean differences when asynchronous.
    Rows that it lacks start from their initial vector; only touched rows move."""
    old = table if table is not None else change.sparkSession.createDataFrame([], TABLE)
    j = change.join(old, ["tbl", "rid"], "full").select("tbl", "rid", "vec", "state", "g", "w")
    rule = cfg.rule

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            tbl, rid = b.column("tbl").to_numpy(), b.column("rid").to_numpy()
            vec, there = _flat(b.column("vec"), dim)
            for k in np.unique(tbl[~there]).tolist():
                new = ~there & (tbl == k)
                vec[new] = _initial(k, rid[new], dim, cfg)
            state, known = _flat(b.column("state"), rule.width(dim))
            state[~known] = rule.start(int((~known).sum()), dim)
            g, hit = _flat(b.column("g"), dim)
            if cfg.mode == "async":
                vec[hit] += g[hit] / np.maximum(b.column("w").fill_null(1.0).to_numpy(zero_copy_only=False)[hit], 1.0)[:, None]
            else:
                vec[hit], state[hit] = rule.step(vec[hit], state[hit], g[hit])
            yield pa.RecordBatch.from_arrays([b.column("tbl"), b.column("rid"), _lists(vec), _lists(state)], ["tbl", "rid", "vec", "state"])

    return j.mapInArrow(run, TABLE)


def save(trained: Trained, path: str) -> None:
    """Writes the table, the dense parameters and the states of their optimizer."""
    trained.table.write.mode("overwrite").parquet(f"{path}/table")
    spark = trained.table.sparkSession
    rows = [(k, [int(n) for n in v.shape], v.ravel().tolist(), trained.dense_state[k].ravel().tolist()) for k, v in sorted(trained.dense.items())]
    dense = spark.createDataFrame(rows, "name string, shape array<int>, vec array<double>, state array<double>")
    dense.coalesce(1).write.mode("overwrite").parquet(f"{path}/dense")
    facts = [(json.dumps(asdict(trained.config)), trained.examples, [float(x) for x in trained.losses])]
    spark.createDataFrame(facts, "config string, examples long, losses array<double>").coalesce(1).write.mode("overwrite").parquet(f"{path}/facts")


def restore(spark: SparkSession, path: str, model: Model) -> Trained:
    """What ``save`` wrote."""
    facts = spark.read.parquet(f"{path}/facts").first()
    dense, state = {}, {}
    for name, shape, vec, s in spark.read.parquet(f"{path}/dense").select("name", "shape", "vec", "state").collect():
        dense[name] = np.array(vec).reshape(shape)
        state[name] = np.array(s).reshape(len(vec), -1)
    return Trained(model, spark.read.schema(TABLE).parquet(f"{path}/table"), dense, Config(**json.loads(facts["config"])), list(facts["losses"]), examples=facts["examples"], dense_state=state)


def predict(trained: Trained, samples: DataFrame) -> DataFrame:
    """(sid, score) of samples."""
    model, dense, cfg = trained.model, trained.dense, trained.config
    parts = _parts(model, samples, cfg)[1]
    dealt = _with_part(read_by(samples, model), parts, cfg.seed)

    def run(left: pa.Table, rows: pa.Table) -> pa.Table:
        if left.num_rows == 0:
            return pa.table({"sid": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})
        p = Local(model, left, rows, dense, cfg)
        s = np.concatenate([p.run(pick, score=True) for pick in p.steps(np.arange(left.num_rows))])
        return pa.table({"sid": left.column("sid"), "score": pa.array(s, pa.float64())})

    return _by_part(dealt, _pull(_need(model, dealt), trained.table), parts).applyInArrow(run, "sid long, score double")


def split(samples: DataFrame, share: float = 0.9, seed: int = 9) -> tuple[DataFrame, DataFrame]:
    """Training and test samples by a keyed draw."""
    d = draw(seed, "sid", F.shiftright("sid", 32))
    return samples.where(d < share), samples.where(d >= share)


def self_train(model: Model, labelled: DataFrame, unlabelled: DataFrame, cfg: Config, rounds: int = 2, hi: float = 0.9, lo: float | None = 0.1, share: float | None = None) -> tuple[Trained, list[int]]:
    """Fits, labels what the model is sure of, and fits again with it; also how many labels each round made. Sure is a
    score of ``hi`` or more or ``lo`` or less (None: no such label); with ``share``, both are the scores that this share of
    all reach or don't exceed."""
    got, made = fit(model, labelled, cfg), []
    for _ in range(rounds - 1):
        scored = keep(unlabelled.join(predict(got, unlabelled), "sid"))
        at = (lo, hi) if share is None else scored.agg(F.percentile_approx("score", [share, 1 - share], 10_000)).first()[0] or (0.0, 1.0)
        is_top = F.col("score") >= F.lit(float(at[1]))
        sure = scored.where(is_top | (F.lit(False) if lo is None else F.col("score") <= F.lit(float(at[0])))).withColumn("y", is_top.cast("int")).drop("score")
        made.append(sure.count())
        got = fit(model, labelled.unionByName(sure.select(labelled.columns)), cfg)
    return got, made


def vectors(trained: Trained, table: str) -> DataFrame:
    """(rid, vec) of a trained table."""
    k = tables_of(trained.model).index(table)
    return trained.table.where(F.col("tbl") == k).select("rid", "vec")
