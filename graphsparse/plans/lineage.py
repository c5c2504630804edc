"""Cutting lineage in a place that survives a lost executor, and size-checked broadcasts."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BROADCAST_ROWS = 500_000


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder. Where none is named, one of this machine if all of Spark runs on it (tests)."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir")
    if not sc.getCheckpointDir():
        if not named and not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("name a folder that all machines share in spark.checkpoint.dir")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="graphsparse-"))
    return (named or sc.getCheckpointDir()).rstrip("/")


def keep(df: DataFrame) -> DataFrame:
    """The rows, computed now and kept in the cluster's checkpoint folder while they are referred to."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def release(spark: SparkSession) -> None:
    """Lets Spark delete the shuffles and kept rows that nothing refers to any more. It learns of them when the driver
    collects its garbage, which a driver with little to do but many rounds hardly ever does by itself."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def small(side: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """The side of a join, marked for broadcast if its counted rows are few."""
    return F.broadcast(side) if side.limit(limit + 1).count() <= limit else side


def shared_path(spark: SparkSession, name: str) -> str:
    """A new folder in the cluster's checkpoint folder."""
    return f"{shared_dir(spark)}/graphsparse-{uuid.uuid4().hex}/{name}"
