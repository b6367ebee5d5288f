"""Which physical form a query takes, by the size of what it has to hold."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurgraph.operators.peeling import snapshot_core

#: Edges that one worker may hold as neighbour masks.
LOCAL_EDGES = 5_000_000


def peel_strategy(edges: DataFrame, budget: int = LOCAL_EDGES) -> str:
    """``local`` if the largest snapshot fits a worker, else ``distributed``."""
    largest = edges.groupBy("t").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    return "local" if largest <= budget else "distributed"


def search_strategy(edges: DataFrame, k: int, budget: int = LOCAL_EDGES) -> str:
    """``local`` if all snapshots' k-cores together fit a worker, else ``distributed``."""
    core = snapshot_core(edges, k, peel_strategy(edges, budget))
    n = edges.join(core, ["t", "u"], "left_semi").join(core.withColumnRenamed("u", "v"), ["t", "v"], "left_semi").count()
    return "local" if n <= budget else "distributed"
