"""SQL surface: Arrow functions and table functions over series."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

RUN = T.ArrayType(T.StructType([T.StructField(n, T.IntegerType()) for n in ("p", "start", "blocks", "first_active")]))


def _found(ts, length, detector, rank="literal", band="hull"):
    from recurgraph.functions import periodicity as per

    return per.periods(tuple(int(t) for t in ts), int(length), detector, rank, band)


@F.udf(RUN, useArrow=True)
def runs_udf(ts, length, eps, detector):
    """Recurring runs (p, start, blocks, first_active) of a series."""
    from recurgraph.functions import periodicity as per

    if ts is None:
        return None
    return [dict(zip(("p", "start", "blocks", "first_active"), r, strict=True)) for r in per.recurring_runs(tuple(int(t) for t in ts), int(length), float(eps), _found(ts, length, detector))]


@F.udf(T.DoubleType(), useArrow=True)
def score_udf(ts, length, eps, objective, gamma):
    """Score of a series, over all periods."""
    from recurgraph.functions import periodicity as per

    if ts is None:
        return None
    return per.score(per.recurring_runs(tuple(int(t) for t in ts), int(length), float(eps), _found(ts, length, "all")), int(length), objective, float(gamma))


@F.udf(T.ArrayType(T.IntegerType()), useArrow=True)
def periods_udf(ts, length, detector, rank, band):
    """Periods of a series."""
    return None if ts is None else list(_found(ts, length, detector, rank, band))


def theta_frame(spark: SparkSession, length: int) -> DataFrame:
    """(ones, literal, confidence): the power cut for every number of ones."""

    def cuts(batches):
        import pandas as pd

        from recurgraph.functions.periodicity import theta

        for pdf in batches:
            yield pd.DataFrame({"ones": pdf["id"].astype("int32"), "literal": [round(theta(length, int(i)), 6) for i in pdf["id"]], "confidence": [round(theta(length, int(i), "confidence"), 6) for i in pdf["id"]]})

    return spark.range(1, length).mapInPandas(cuts, "ones int, literal double, confidence double")


class _Runs:
    def eval(self, ts, length, eps):
        from recurgraph.functions import periodicity as per

        s = tuple(int(t) for t in ts or ())
        yield from per.recurring_runs(s, int(length), float(eps), per.periods(s, int(length), "all"))


class _Sublists:
    def eval(self, ts, least):
        from itertools import combinations

        ts = [int(t) for t in ts or ()]
        for n in range(max(0, int(least)), len(ts) + 1):
            for c in combinations(ts, n):
                yield (list(c),)


class _Progressions:
    def eval(self, ts, sigma, tolerance):
        from recurgraph.functions.progressions import exact_progressions, loose_progressions

        ts = [int(t) for t in ts or ()]
        for p in exact_progressions(ts, int(sigma)) if not tolerance else loose_progressions(ts, int(sigma), float(tolerance)):
            yield (list(p),)


def register(spark: SparkSession) -> None:
    """Table functions ``recurring_runs``, ``sublists`` and ``progressions``, and scalar
    functions ``series_runs``, ``series_score`` and ``series_periods``."""
    spark.udtf.register("recurring_runs", F.udtf(_Runs, returnType="p int, start int, blocks int, first_active int"))
    spark.udtf.register("sublists", F.udtf(_Sublists, returnType="sl array<int>"))
    spark.udtf.register("progressions", F.udtf(_Progressions, returnType="progression array<int>"))
    for name, f in (("series_runs", runs_udf), ("series_score", score_udf), ("series_periods", periods_udf)):
        spark.udf.register(name, f)
