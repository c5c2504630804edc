"""Stateless draws: the same key gives the same number on any partitioning, retry or engine.

``portable`` draws use 32-bit integer mixing on longs, so another SQL engine can repeat them (``draw_sql``); ``fast``
ones use xxhash64.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# Fixed values of the mixer.
MASK = 0xFFFFFFFF
MULTIPLIER = 73244475
KEY_STEP = 31


def _c(x: Column | str | int) -> Column:
    return F.lit(x) if isinstance(x, int) else F.col(x) if isinstance(x, str) else x


def _fold(h: Column) -> Column:
    return (h.bitwiseXOR(F.shiftright(h, 16)) * MULTIPLIER).bitwiseAND(F.lit(MASK))


def mixed(seed: int, *keys: Column | str | int) -> Column:
    """32-bit hash (as long) of the keys' low 32 bits."""
    values = F.array(*[_c(k).cast("long") for k in keys])
    return F.aggregate(
        values,
        F.lit(seed).cast("long"),
        lambda h, k: _fold(_fold((h * KEY_STEP + k.bitwiseAND(F.lit(MASK))).bitwiseAND(F.lit(MASK)))),
        lambda h: h.bitwiseXOR(F.shiftright(h, 16)),
    )


def draw(seed: int, *keys: Column | str | int) -> Column:
    """Uniform double in [0, 1)."""
    return mixed(seed, *keys) / F.lit(float(MASK + 1))


def fast_draw(seed: int, *keys: Column | str | int) -> Column:
    """Uniform double in [0, 1) from xxhash64; Spark only."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), *[_c(k) for k in keys]), 11) / F.lit(float(1 << 53))


def mixed_np(seed: int, *keys: np.ndarray | int) -> np.ndarray:
    """``mixed`` over arrays."""
    h = np.int64(seed)
    m = np.int64(MASK)
    for k in keys:
        h = (h * KEY_STEP + (np.asarray(k, np.int64) & m)) & m
        for _ in range(2):
            h = ((h ^ (h >> 16)) * MULTIPLIER) & m
    return h ^ (h >> 16)


def draw_np(seed: int, *keys: np.ndarray | int) -> np.ndarray:
    return mixed_np(seed, *keys) / float(MASK + 1)


def mixed_sql(seed: int, *keys: str) -> str:
    """``mixed`` as DuckDB SQL."""
    step = f"((h * {KEY_STEP} + (k & {MASK})) & {MASK})"
    for _ in range(2):
        step = f"((xor({step}, {step} >> 16) * {MULTIPLIER}) & {MASK})"
    values = ", ".join([f"{seed}::BIGINT", *(f"({k})::BIGINT" for k in keys)])
    return f"list_transform([list_reduce([{values}], lambda h, k: {step})], lambda h: xor(h, h >> 16))[1]"


def draw_sql(seed: int, *keys: str) -> str:
    return f"({mixed_sql(seed, *keys)} / {float(MASK + 1)!r}::DOUBLE)"
