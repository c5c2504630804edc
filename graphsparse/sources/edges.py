"""Edge lists and sample logs in common formats, with declared schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE = "src long, dst long, etype int, weight double"


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", sep: str = "\t", schema: str = EDGE) -> DataFrame:
    """Edges from Parquet, ORC, JSON or CSV files, or from ``text`` lines of src, dst and an optional weight."""
    if fmt == "text":
        f = F.split("value", sep)
        t = spark.read.text(path).where(~F.col("value").startswith("#"))
        return t.select(f[0].cast("long").alias("src"), f[1].cast("long").alias("dst"), F.lit(0).alias("etype"), F.coalesce(F.get(f, F.lit(2)).cast("double"), F.lit(1.0)).alias("weight"))
    r = spark.read.schema(schema)
    return r.option("sep", sep).csv(path) if fmt == "csv" else r.format(fmt).load(path)


def write_edges(edges: DataFrame, table: str, buckets: int = 64) -> None:
    """Edges as a bucketed table sorted by (src, dst): later joins on src need no exchange of this side, and a range of
    types is a range of codes that row groups can be skipped by."""
    edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst").saveAsTable(table)
