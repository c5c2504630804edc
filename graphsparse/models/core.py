"""Encoders that the models are put together from, and the models as configurations of them.

A batch is a dict of arrays: ids as padded integer matrices (-1 is no id), numbers as floats. A model names the id
columns it reads and their tables; ``rows`` gives the vectors of such a column as a tensor with its mask.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np

from graphsparse.models import autodiff as ad
from graphsparse.models.autodiff import Bag, Tensor

Rows = Callable[[str], tuple[Tensor | Bag, np.ndarray | None]]
Dense = dict[str, Tensor]
Batch = dict[str, np.ndarray]


def pooled(vecs: Tensor | Bag, mask: np.ndarray | None, weight: np.ndarray | None = None) -> Tensor:
    """(Weighted) mean of the vectors that are there."""
    if isinstance(vecs, Bag):
        return vecs.mean()
    if weight is None and mask.all():
        return vecs.sum(-2) / mask.shape[-1]
    w = mask if weight is None else mask * weight
    return (vecs * w[..., None]).sum(-2) / np.maximum(w.sum(-1, keepdims=True), 1e-9)


@dataclass
class Model:
    """``columns``: id column -> table. ``numbers``: numeric columns that a batch needs."""

    dim: int = 16
    columns: dict[str, str] = field(default_factory=dict)
    numbers: tuple[str, ...] = ()
    hidden: int = 32

    @property
    def bags(self) -> frozenset[str]:
        """Id columns of which only means are taken."""
        return frozenset()

    @property
    def coupled(self) -> bool:
        """Whether the loss compares the samples of a batch, so that it isn't the mean of the losses of its runs."""
        return False

    def init(self, rng: np.random.Generator) -> dict[str, np.ndarray]:
        return {}

    def loss(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        raise NotImplementedError

    def score(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        raise NotImplementedError


@dataclass
class Graph:
    """How a node's neighbourhood enters: ``kind`` of aggregation over columns of sampled neighbours.

    ``sage``: mean of neighbours beside the node itself; ``sum``/``max`` pooling; ``gat``: attention weights;
    ``weighted``: mean by a weight column (walk visits); ``meta``: one mean for each column (path or type), averaged;
    ``types``: one mean for each column, weighted by self-attention between them. With ``second``, a column of ``fan``
    neighbours for each of the first column's, these pass a layer of their own before.
    """

    kind: str = "sage"
    neighbors: tuple[str, ...] = ("near",)
    own: str = "node"
    weight: str | None = None
    second: str | None = None
    fan: int = 4

    @property
    def reads(self) -> tuple[str, ...]:
        """The id columns of a node."""
        return (self.own, *self.neighbors, *([self.second] if self.second else []))

    def init(self, rng: np.random.Generator, name: str, dim: int) -> dict[str, np.ndarray]:
        out = ad.mlp_init(rng, f"{name}.agg", [2 * dim, dim])
        if self.second:
            out |= ad.mlp_init(rng, f"{name}.agg2", [2 * dim, dim])
        if self.kind == "gat":
            out |= {f"{name}.att": rng.normal(0, 0.3, (2 * dim, 1)), f"{name}.proj": rng.normal(0, dim**-0.5, (dim, dim))}
        if self.kind == "types":
            out |= {f"{name}.q": rng.normal(0, dim**-0.5, (dim, dim)), f"{name}.k": rng.normal(0, dim**-0.5, (dim, dim))}
        return out

    def encode(self, rows: Rows, dense: Dense, batch: Batch, name: str, prefix: str = "") -> Tensor:
        own, own_mask = rows(prefix + self.own)
        own = pooled(own, own_mask)
        parts = [rows(prefix + c) for c in self.neighbors]
        if self.second:
            (v1, m1), (v2, m2) = parts[0], rows(prefix + self.second)
            v2, m2 = v2.reshape(*v1.shape[:-1], -1, v1.shape[-1]), m2.reshape(*m1.shape, -1)
            parts[0] = (ad.relu(ad.mlp(ad.concat([v1, pooled(v2, m2)]), dense, f"{name}.agg2", 1)) + v1, m1)
        if self.kind == "gat":
            vecs, mask = parts[0]
            v = vecs @ dense[f"{name}.proj"]
            me = own @ dense[f"{name}.proj"]
            both = ad.concat([v, me.reshape(me.shape[0], 1, -1) + v * 0.0])
            e = ad.leaky((both @ dense[f"{name}.att"]).reshape(*mask.shape))
            a = ad.softmax(e + np.where(mask > 0, 0.0, -1e9))
            got = (v * (a * (mask.sum(-1, keepdims=True) > 0)).reshape(*mask.shape, 1)).sum(-2)
            return ad.relu(got + me)
        if self.kind == "types":
            means = [pooled(v, m) for v, m in parts]
            there = np.stack([(m.sum(-1) > 0).astype(float) for _, m in parts], -1)
            queries, keys = [x @ dense[f"{name}.q"] for x in means], [x @ dense[f"{name}.k"] for x in means]
            got = None
            for q in queries:
                s = ad.concat([(q * k).sum(-1, keepdims=True) for k in keys]) * (q.shape[-1] ** -0.5)
                a = ad.softmax(s + np.where(there > 0, 0.0, -1e9))
                for j, x in enumerate(means):
                    pick = np.zeros((len(means), 1))
                    pick[j] = 1.0
                    term = x * (a @ Tensor(pick)) * (1.0 / len(means))
                    got = term if got is None else got + term
        elif self.kind == "max":
            vecs, mask = parts[0]
            at = np.where(mask[..., None] > 0, vecs.data, -1e9).argmax(-2)
            pick = np.zeros_like(vecs.data)
            np.put_along_axis(pick, at[..., None, :], 1.0, -2)
            got = (vecs * (pick * mask[..., None])).sum(-2)
        elif self.kind == "sum":
            vecs, mask = parts[0]
            got = (vecs * mask[..., None]).sum(-2)
        else:
            got = None
            for v, m in parts:
                x = pooled(v, m, batch[prefix + self.weight] if self.kind == "weighted" else None) * (1.0 / len(parts))
                got = x if got is None else got + x
        return ad.relu(ad.mlp(ad.concat([own, got]), dense, f"{name}.agg", 1)) + own


@dataclass
class SkipGram(Model):
    """Walk context prediction with negatives: columns ``center``, ``context`` and ``neg``. With ``side`` columns the
    center is a mixture of its own and side-information vectors, by weights learned for each center."""

    side: tuple[str, ...] = ()

    def __post_init__(self):
        self.columns = {"center": "node", "context": "out", "neg": "out", **{c: c for c in self.side}}
        if self.side:
            self.columns["mix"] = "mix"

    def vectors(self, rows: Rows) -> Tensor:
        h = pooled(*rows("center"))
        if not self.side:
            return h
        a = pooled(*rows("mix"))
        pick = np.eye(a.shape[-1])[:, : len(self.side) + 1]
        w = ad.softmax(a @ Tensor(pick))
        out = None
        for j, x in enumerate([h, *(pooled(*rows(c)) for c in self.side)]):
            one = np.zeros((len(self.side) + 1, 1))
            one[j] = 1.0
            term = x * (w @ Tensor(one))
            out = term if out is None else out + term
        return out

    def loss(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        h = self.vectors(rows)
        pos, _ = rows("context")
        neg, mask = rows("neg")
        h1 = h.reshape(h.shape[0], 1, -1)
        return (ad.softplus(-(h1 * pos).sum(-1)).sum(-1) + (ad.softplus((h1 * neg).sum(-1)) * mask).sum(-1)).mean()

    def score(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        return (self.vectors(rows) * pooled(*rows("context"))).sum(-1)


@dataclass
class TwoTower(Model):
    """Retrieval: user and item vectors compared by cosine, a smoothed softmax over the positive and its negatives.

    Columns: ``uf`` (user features), ``if`` (the positive's features, one row), ``nf`` (negatives' features, ``n_neg``
    groups of ``per_item``); with a graph ``u_node``, ``u_near`` and ``i_*``, ``n_*`` alike. ``view_drop`` adds a
    contrastive loss between two views of each user made by leaving out fields.
    """

    n_neg: int = 4
    gamma: float = 5.0
    per_item: int = 1
    graph: Graph | None = None
    view_drop: float = 0.0
    temp: float = 0.2
    lam: float = 0.1
    frozen: bool = False  # node vectors are given and not learned

    def __post_init__(self):
        self.columns = {"uf": "user", "if": "item", "nf": "item"}
        if self.graph:
            for side in "uin":
                self.columns |= {f"{side}_{c}": "pre" if self.frozen else "node" for c in self.graph.reads}

    @property
    def coupled(self) -> bool:
        return self.view_drop > 0

    def init(self, rng: np.random.Generator) -> dict[str, np.ndarray]:
        wide = self.dim * (2 if self.graph else 1)
        out = ad.mlp_init(rng, "u", [wide, self.hidden, self.dim]) | ad.mlp_init(rng, "i", [wide, self.hidden, self.dim])
        return out | (self.graph.init(rng, "gu", self.dim) | self.graph.init(rng, "gi", self.dim) if self.graph else {})

    def user(self, rows: Rows, dense: Dense, batch: Batch, mask: np.ndarray | None = None) -> Tensor:
        v, m = rows("uf")
        h = pooled(v, m if mask is None else m * mask)
        if self.graph:
            h = ad.concat([self.graph.encode(rows, dense, batch, "gu", "u_"), h])
        return ad.unit(ad.mlp(h, dense, "u", 2))

    def item(self, rows: Rows, dense: Dense, batch: Batch, which: str = "i") -> Tensor:
        v, m = rows("if" if which == "i" else "nf")
        if which == "n":
            v, m = v.reshape(-1, self.per_item, self.dim), m.reshape(-1, self.per_item)
        h = pooled(v, m)
        if self.graph:
            if which == "n":
                grouped = lambda c: (lambda x: (x[0].reshape(len(x[1]) * self.n_neg, -1, self.dim), x[1].reshape(len(x[1]) * self.n_neg, -1)))(rows(c))
                h = ad.concat([self.graph.encode(grouped, dense, batch, "gi", "n_"), h])
            else:
                h = ad.concat([self.graph.encode(rows, dense, batch, "gi", "i_"), h])
        return ad.unit(ad.mlp(h, dense, "i", 2))

    def loss(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        u, p, n = self.user(rows, dense, batch), self.item(rows, dense, batch), self.item(rows, dense, batch, "n")
        size = u.shape[0]
        pos = (u * p).sum(-1, keepdims=True)
        neg = (u.reshape(size, 1, -1) * n.reshape(size, self.n_neg, -1)).sum(-1)
        s = ad.concat([pos, neg]) * self.gamma
        each = ad.logsumexp(s) - (pos * self.gamma).reshape(size)
        total = (each * batch["weight"]).mean() if "weight" in batch else each.mean()
        if self.view_drop:
            rng = np.random.default_rng(size)
            views = [self.user(rows, dense, batch, rng.random(rows("uf")[1].shape) >= self.view_drop) for _ in range(2)]
            s = views[0] @ views[1].swap() * (1 / self.temp)
            diag = (s * np.eye(size)).sum(-1)
            total = total + (ad.logsumexp(s) - diag).mean() * self.lam
        return total

    def score(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        return (self.user(rows, dense, batch) * self.item(rows, dense, batch)).sum(-1)


@dataclass
class HistorySoftmax(TwoTower):
    """Retrieval from what a user has seen: the mean of the items' vectors, with an age of the sample, to a user vector;
    a softmax over the next item and its negatives by inner products."""

    def init(self, rng: np.random.Generator) -> dict[str, np.ndarray]:
        return ad.mlp_init(rng, "u", [self.dim + 1, self.hidden, self.dim])

    def user(self, rows: Rows, dense: Dense, batch: Batch, mask: np.ndarray | None = None) -> Tensor:
        age = batch.get("age", np.zeros(len(rows("uf")[1])))
        return ad.mlp(ad.concat([pooled(*rows("uf")), Tensor(age[:, None])]), dense, "u", 2)

    def item(self, rows: Rows, dense: Dense, batch: Batch, which: str = "i") -> Tensor:
        v, m = rows("if" if which == "i" else "nf")
        return pooled(v, m) if which == "i" else pooled(v.reshape(-1, self.per_item, self.dim), m.reshape(-1, self.per_item))


@dataclass
class Ranker(Model):
    """Click prediction: sigmoid of second-order interactions plus an MLP over field vectors (columns in ``fields``).

    With a graph, the node vectors of user and item are two more fields, and ``path_weight`` times the loss of walk
    paths (``u_path``, against negatives ``u_far``) is added. ``pretrained``: node vectors are a table of their own, to be
    given and frozen. ``multitask``: a second tower
    predicts conversion after a click, both learned over all samples. ``mlp_embedding``: fields pass an MLP first.
    """

    fields: tuple[str, ...] = ("f0", "f1")
    parts: str = "both"
    graph: Graph | None = None
    item_graph: Graph | None = None
    path_weight: float = 0.0
    pretrained: bool = False
    multitask: bool = False
    mlp_embedding: bool = False

    def __post_init__(self):
        self.columns = {f: f for f in self.fields}
        if self.graph:
            table = "pre" if self.pretrained else "node"
            self.columns |= {f"u_{c}": table for c in self.graph.reads} | {f"i_{c}": table for c in (self.item_graph or self.graph).reads}
            if self.path_weight:
                self.columns |= {"u_path": table, "u_far": table}

    @property
    def bags(self) -> frozenset[str]:
        return frozenset(self.fields)

    def init(self, rng: np.random.Generator) -> dict[str, np.ndarray]:
        n = len(self.fields) + (2 if self.graph else 0)
        out = ad.mlp_init(rng, "deep", [n * self.dim, self.hidden, 1]) | ad.mlp_init(rng, "wide", [n * self.dim, 1])
        if self.multitask:
            out |= ad.mlp_init(rng, "deep2", [n * self.dim, self.hidden, 1])
        if self.mlp_embedding:
            out |= ad.mlp_init(rng, "emb", [self.dim, self.hidden, self.dim])
        return out | (self.graph.init(rng, "gu", self.dim) | (self.item_graph or self.graph).init(rng, "gi", self.dim) if self.graph else {})

    def vectors(self, rows: Rows, dense: Dense, batch: Batch) -> tuple[list[Tensor], Tensor | None]:
        out = [pooled(*rows(f)) for f in self.fields]
        if self.mlp_embedding:
            out = [ad.mlp(x, dense, "emb", 2) + x for x in out]
        if not self.graph:
            return out, None
        u = self.graph.encode(rows, dense, batch, "gu", "u_")
        return [u, (self.item_graph or self.graph).encode(rows, dense, batch, "gi", "i_"), *out], u

    def logits(self, vectors: list[Tensor], dense: Dense, deep: str = "deep") -> Tensor:
        size = vectors[0].shape[0]
        flat = ad.concat(vectors)
        z = ad.mlp(flat, dense, "wide", 1).reshape(size)
        if self.parts in ("fm", "both"):
            s, q = None, None
            for v in vectors:
                s, q = (v, v * v) if s is None else (s + v, q + v * v)
            z = z + (s * s - q).sum(-1) * 0.5
        if self.parts in ("mlp", "both"):
            z = z + ad.mlp(flat, dense, deep, 2).reshape(size)
        return z

    def loss(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        vectors, u = self.vectors(rows, dense, batch)
        z = self.logits(vectors, dense)
        if self.multitask:
            p1, p2 = ad.sigmoid(z), ad.sigmoid(self.logits(vectors, dense, "deep2"))
            both = p1 * p2 * (1 - 2e-6) + 1e-6
            y2 = batch["y"] * batch["y2"]
            total = ad.bce(z, batch["y"]) - (ad.log(both) * y2 + ad.log(1.0 - both) * (1 - y2)).mean()
        else:
            total = ad.bce(z, batch["y"], batch.get("weight"))
        if self.path_weight and u is not None:
            (v, m), (n, k) = rows("u_path"), rows("u_far")
            h = u.reshape(u.shape[0], 1, -1)
            total = total + ((ad.softplus(-(h * v).sum(-1)) * m).sum(-1).mean() + (ad.softplus((h * n).sum(-1)) * k).sum(-1).mean()) * self.path_weight
        return total

    def score(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        return ad.sigmoid(self.logits(self.vectors(rows, dense, batch)[0], dense))


@dataclass
class NodeClassifier(Model):
    """A graph encoder with a logistic head; ``structure`` times a walk loss keeps near nodes alike. Features of the
    node itself (``f``) join its learned row."""

    graph: Graph = field(default_factory=Graph)
    structure: float = 0.0
    second: Graph | None = None  # another neighbourhood, of structurally similar nodes

    def __post_init__(self):
        self.columns = {c: "node" for c in self.graph.reads}
        if self.second:
            self.columns |= {c: "node" for c in self.second.neighbors}
        if self.structure:
            self.columns |= {"path": "node", "neg": "node"}

    @property
    def bags(self) -> frozenset[str]:
        g = self.graph
        return frozenset(g.neighbors) if g.kind in ("sage", "meta") and not g.second else frozenset()

    def init(self, rng: np.random.Generator) -> dict[str, np.ndarray]:
        out = self.graph.init(rng, "g", self.dim) | ad.mlp_init(rng, "head", [self.dim * (2 if self.second else 1), self.hidden, 1])
        return out | (self.second.init(rng, "s", self.dim) if self.second else {})

    def encode(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        h = self.graph.encode(rows, dense, batch, "g")
        return ad.concat([h, self.second.encode(rows, dense, batch, "s")]) if self.second else h

    def loss(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        h = self.encode(rows, dense, batch)
        total = ad.bce(ad.mlp(h, dense, "head", 2).reshape(h.shape[0]), batch["y"], batch.get("weight"))
        if self.structure:
            (v, m), (n, k) = rows("path"), rows("neg")
            h1 = self.graph.encode(rows, dense, batch, "g").reshape(h.shape[0], 1, -1)
            total = total + ((ad.softplus(-(h1 * v).sum(-1)) * m).sum(-1).mean() + (ad.softplus((h1 * n).sum(-1)) * k).sum(-1).mean()) * self.structure
        return total

    def score(self, rows: Rows, dense: Dense, batch: Batch) -> Tensor:
        h = self.encode(rows, dense, batch)
        return ad.sigmoid(ad.mlp(h, dense, "head", 2).reshape(h.shape[0]))


def catalogue(dim: int = 16) -> dict[str, Model]:
    """Every model of the reference's table as a configuration; the self-training and online ones differ from their
    base by how they are fitted (``train.loop.self_train``, ``streaming.feeds.OnlineTrainer``)."""
    sage = Graph("sage", second="near2")
    typed = tuple(f"near{t}" for t in range(2))
    paths = tuple(f"path{t}" for t in range(2))
    return {
        "history_softmax": HistorySoftmax(dim=dim),
        "two_tower": TwoTower(dim=dim),
        "deep_fm": Ranker(dim=dim),
        "self_training_two_tower": TwoTower(dim=dim),
        "online_two_tower": TwoTower(dim=dim, numbers=("weight",)),
        "submodel_two_tower": TwoTower(dim=dim, view_drop=0.3),
        "deep_walk": SkipGram(dim=dim),
        "node2vec": SkipGram(dim=dim),
        "struc2vec": SkipGram(dim=dim),
        "metapath2vec": SkipGram(dim=dim),
        "side_information_walks": SkipGram(dim=dim, side=("brand", "kind")),
        "graph_sage": NodeClassifier(dim=dim, graph=sage),
        "graph_attention": NodeClassifier(dim=dim, graph=Graph("gat")),
        "visit_weighted_sage": NodeClassifier(dim=dim, graph=Graph("weighted", neighbors=("visited",), weight="visited_w"), numbers=("visited_w",)),
        "structural_sage": NodeClassifier(dim=dim, graph=sage, second=Graph("sage", neighbors=("alike",))),
        "metapath_sage": NodeClassifier(dim=dim, graph=Graph("meta", neighbors=paths)),
        "self_training_sage": NodeClassifier(dim=dim, graph=sage),
        "joint_training_sage": NodeClassifier(dim=dim, graph=sage, structure=0.5),
        "graph_two_tower": TwoTower(dim=dim, graph=sage),
        "graph_deep_fm": Ranker(dim=dim, graph=sage, path_weight=0.1),
        "bipartite_graph_deep_fm": Ranker(dim=dim, graph=sage, item_graph=Graph("sum", second="near2"), path_weight=0.1),
        "type_attention_deep_fm": Ranker(dim=dim, graph=Graph("types", neighbors=typed)),
        "entire_space_deep_fm": Ranker(dim=dim, graph=sage, multitask=True, path_weight=0.1, numbers=("y2",)),
        "graph_embedding_ranker": Ranker(dim=dim, graph=sage, mlp_embedding=True),
    }
