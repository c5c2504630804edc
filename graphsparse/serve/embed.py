"""Vectors of users and items by a trained two-tower model, computed ahead of serving."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from graphsparse.models import autodiff as ad
from graphsparse.train.loop import Local, Trained, _by_part, _lists, _need, _parts, _pull, _with_part


def side_vectors(trained: Trained, entities: DataFrame, side: str) -> DataFrame:
    """(rid, vec): the vectors of users (``u``) or items (``i``); ``entities`` has sid and the side's columns."""
    model, dense, cfg = trained.model, trained.dense, trained.config
    columns = {c: t for c, t in model.columns.items() if c == f"{side}f" or c.startswith(f"{side}_")}
    parts = _parts(model, entities, cfg, columns)[1]
    dealt = _with_part(entities.select("sid", *columns), parts, cfg.seed)

    full = dict(model.columns)

    def run(left: pa.Table, rows: pa.Table) -> pa.Table:
        if left.num_rows == 0:
            return pa.table({"rid": pa.array([], pa.int64()), "vec": pa.array([], pa.list_(pa.float64()))})
        for c in full:
            if c not in left.column_names:
                left = left.append_column(c, pa.array([[]] * left.num_rows, pa.list_(pa.int64())))
        p = Local(model, left, rows, dense, cfg)
        params = {n: ad.Tensor(v) for n, v in p.dense.items()}
        encode = model.user if side == "u" else model.item
        h = [encode(p.rows(pick)[0], params, p.numbers(pick)).data for pick in p.steps(np.arange(left.num_rows))]
        return pa.table({"rid": left.column("sid"), "vec": _lists(np.concatenate(h))})

    need = _need(model, dealt, columns)
    return _by_part(dealt, _pull(need, trained.table), parts).applyInArrow(run, "rid long, vec array<double>")

