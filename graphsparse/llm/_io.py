"""Places for intermediate results that survive a lost executor, and size-checked joins."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of (id, flag) that may be broadcast; a larger side is joined by a shuffle.
BROADCAST_ROWS = 500_000


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder. Where none is named, one of this machine if all of Spark runs on it (tests)."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if not named and not sc.getCheckpointDir():
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("name a folder that all machines share in spark.checkpoint.dir")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="graphsparse-"))
    return named or sc.getCheckpointDir()


def keep(df: DataFrame) -> DataFrame:
    """The rows, computed now and kept in the shared folder until nothing refers to them."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_dir(spark).rstrip('/')}/graphsparse-{uuid.uuid4().hex}/{name}"


def beside(side: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """The side of a join, marked for broadcast if its counted rows are few; it should be cheap to count (kept)."""
    return F.broadcast(side) if side.limit(limit + 1).count() <= limit else side


def col(name: str) -> Column:
    """A column of this very name, dots and all."""
    return F.col("`" + name.replace("`", "``") + "`")


def fresh(df: DataFrame, name: str) -> str:
    """A name that no column has, in any case of letters."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def numbered(df: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """The rows under the names c0, c1, ..., as functions over Arrow batches can't take every name, and which name is
    which column's. ``toDF(*df.columns)`` gives the names back."""
    names = {c: f"c{k}" for k, c in enumerate(df.columns)}
    return df.toDF(*names.values()), names


_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


@contextmanager
def small_batches(spark: SparkSession, rows: int = 1_000) -> Iterator[None]:
    """What is computed meanwhile passes rows to Python in batches of fewer rows, where a row may be large."""
    before = spark.conf.get(_BATCH)
    spark.conf.set(_BATCH, str(min(rows, int(before)) if int(before) > 0 else rows))
    try:
        yield
    finally:
        spark.conf.set(_BATCH, before)
