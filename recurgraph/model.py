"""Data model: schemas, and the checks at the API boundary."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

EDGES = T.StructType([T.StructField("t", T.IntegerType()), T.StructField("u", T.LongType()), T.StructField("v", T.LongType())])
QUERIES = T.StructType([T.StructField("query_id", T.IntegerType()), T.StructField("q", T.LongType()), T.StructField("k", T.IntegerType())])
ANSWERS = T.StructType(
    [
        T.StructField("query_id", T.IntegerType()),
        T.StructField("q", T.LongType()),
        T.StructField("k", T.IntegerType()),
        T.StructField("score", T.DoubleType()),
        T.StructField("period", T.IntegerType()),
        T.StructField("run_start", T.IntegerType()),
        T.StructField("blocks", T.IntegerType()),
        T.StructField("members", T.ArrayType(T.LongType())),
        T.StructField("series", T.ArrayType(T.IntegerType())),
        T.StructField("rank", T.IntegerType()),
        T.StructField("status", T.StringType()),
        T.StructField("candidates", T.LongType()),
        T.StructField("core_calls", T.LongType()),
        T.StructField("sublists", T.LongType()),
        T.StructField("seconds", T.DoubleType()),
    ]
)
OBJECTIVES = ("local", "global", "emergent")
CONNECTIVITY = ("definition", "query_component")


def check_edges(edges: DataFrame) -> DataFrame:
    """Canonical temporal edges: u < v, distinct, no self loop, no null."""
    u, v = F.col("u").cast("long"), F.col("v").cast("long")
    return edges.where("t is not null and u is not null and v is not null and u != v").select(F.col("t").cast("int").alias("t"), F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).distinct()


def arcs(edges: DataFrame) -> DataFrame:
    """Both directions of every edge."""
    return edges.select("t", "u", "v").union(edges.select("t", F.col("v").alias("u"), F.col("u").alias("v")))


def check_options(eps: float, gamma: float, objective: str, connectivity: str) -> None:
    """Ranges of the parameters that the definitions allow."""
    if not 0 < eps <= 1:
        raise ValueError("eps lies in (0, 1]")
    if not 0 < gamma < 1:
        raise ValueError("gamma lies in (0, 1)")
    if objective not in OBJECTIVES or connectivity not in CONNECTIVITY:
        raise ValueError(f"objective is one of {OBJECTIVES}, connectivity one of {CONNECTIVITY}")
