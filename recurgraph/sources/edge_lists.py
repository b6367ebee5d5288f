"""Temporal edges from and to files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurgraph.model import EDGES, check_edges

#: Snapshots per directory: one per day of ten years would be thousands of small files.
BUCKET = 64


def read_edge_list(spark: SparkSession, path: str, columns: tuple[str, str, str] = ("u", "v", "t")) -> DataFrame:
    """Edge lists in public text form: three white-space separated integers a line, # for
    comments.  Lines of another form are left out."""
    parts = F.split(F.trim("value"), r"\s+")
    lines = spark.read.text(path).where(~F.col("value").startswith("#"))
    at = {c: i for i, c in enumerate(columns)}
    get = lambda c, kind: F.get(parts, at[c]).try_cast(kind).alias(c)
    return check_edges(lines.select(get("t", "int"), get("u", "long"), get("v", "long")))


def read_json_edges(spark: SparkSession, path: str) -> DataFrame:
    """JSON lines with t, u and v."""
    return check_edges(spark.read.schema(EDGES).json(path))


def read_csv_edges(spark: SparkSession, path: str, header: bool = True) -> DataFrame:
    """CSV with columns t, u, v."""
    return check_edges(spark.read.schema(EDGES).csv(path, header=header))


def write_edges(edges: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet in directories of ``BUCKET`` snapshots, sorted by snapshot and vertex."""
    e = edges.select("t", "u", "v", F.floor(F.col("t") / BUCKET).cast("int").alias("t_bucket"))
    e.repartition("t_bucket").sortWithinPartitions("t_bucket", "t", "u").write.mode(mode).partitionBy("t_bucket").parquet(path)


def read_edges(spark: SparkSession, path: str, first: int | None = None, last: int | None = None) -> DataFrame:
    """Edges of a range of snapshots; directories and row groups outside it are not read."""
    e = spark.read.parquet(path)
    if first is not None:
        e = e.where((F.col("t_bucket") >= first // BUCKET) & (F.col("t") >= first))
    if last is not None:
        e = e.where((F.col("t_bucket") <= last // BUCKET) & (F.col("t") <= last))
    return e.select("t", "u", "v")
