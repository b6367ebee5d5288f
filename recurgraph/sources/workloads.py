"""Workload graphs on the given tables; see FIXTURES.md.

Each builder returns canonical ``temporal_edges(t, u, v)``.  Members of a group (an order,
a clock hour of one event type) are made distinct before they are paired, and pairs come
from an equi-join on the group, so its size is the only square in the plan.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from recurgraph.model import EDGES
from recurgraph.runtime import load

WEEKS, MONTHS, DAYS_2024, DAYS_1995, YEARS = 344, 80, 30, 2405, 7
#: Calendar length of each workload.
LENGTH = {"supplier_week": WEEKS, "nation_week": WEEKS, "part_month": MONTHS, "user_day": DAYS_2024, "customer_supplier_month": MONTHS, "nation_day": DAYS_1995, "supplier_month": MONTHS, "planted": WEEKS, "worked": 10, "brand_year": YEARS}


def week(date: Column) -> Column:
    return (F.floor(F.datediff(date, F.lit("1995-01-01")) / 7) + 1).cast("int")


def month(date: Column) -> Column:
    return ((F.year(date) - 1995) * 12 + F.month(date)).cast("int")


def day(date: Column, first: str) -> Column:
    return (F.datediff(date, F.lit(first)) + 1).cast("int")


def _pairs(members: DataFrame, group: list[str]) -> DataFrame:
    """Distinct (t, u, v) of members ``x`` that share a group; t is one of its columns."""
    a, b = members.withColumnRenamed("x", "u"), members.withColumnRenamed("x", "v")
    return a.join(b, group).where("u < v").select("t", "u", "v").distinct()


def _orders(spark: SparkSession, d: str, when) -> DataFrame:
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    return o.select("o_orderkey", "o_custkey", when(F.col("o_orderdate")).alias("t"))


def _lines(spark: SparkSession, d: str, member: str, when) -> DataFrame:
    li = load(spark, d, "lineitem", "l_orderkey", member)
    o = _orders(spark, d, when)
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).select("t", "l_orderkey", F.col(member).cast("long").alias("x")).distinct()


def supplier_week(spark: SparkSession, d: str) -> DataFrame:
    """Suppliers that serve one order, by week."""
    return _pairs(_lines(spark, d, "l_suppkey", week), ["t", "l_orderkey"])


def supplier_month(spark: SparkSession, d: str) -> DataFrame:
    """Suppliers that serve one order, by month."""
    return _pairs(_lines(spark, d, "l_suppkey", month), ["t", "l_orderkey"])


def part_month(spark: SparkSession, d: str) -> DataFrame:
    """Parts on one order, by month."""
    return _pairs(_lines(spark, d, "l_partkey", month), ["t", "l_orderkey"])


def _nations(spark: SparkSession, d: str, when) -> DataFrame:
    li = load(spark, d, "lineitem", "l_orderkey", "l_suppkey")
    c, s = load(spark, d, "customer", "c_custkey", "c_nationkey"), load(spark, d, "supplier", "s_suppkey", "s_nationkey")
    o = _orders(spark, d, when)
    j = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    a, b = F.col("c_nationkey").cast("long"), F.col("s_nationkey").cast("long")
    return j.where(a != b).select("t", F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).distinct()


def nation_week(spark: SparkSession, d: str) -> DataFrame:
    """Nations of the two ends of an order line, by week."""
    return _nations(spark, d, week)


def nation_day(spark: SparkSession, d: str) -> DataFrame:
    """Nations of the two ends of an order line, by day."""
    return _nations(spark, d, lambda x: day(x, "1995-01-01"))


def _user_hours(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events", "ts", "user_id", "event_type")
    return e.where("user_id is not null").select(day(F.col("ts"), "2024-01-01").alias("t"), F.date_trunc("hour", "ts").alias("hour"), "event_type", F.col("user_id").cast("long").alias("x")).distinct()


def user_day(spark: SparkSession, d: str) -> DataFrame:
    """Users with the same event type in the same clock hour, by day."""
    return _pairs(_user_hours(spark, d), ["t", "hour", "event_type"])


def user_day_groups(spark: SparkSession, d: str) -> DataFrame:
    """groups(t, members): the groups whose pairs are the edges of ``user_day``, which are
    as many as the square of a group's size."""
    m = _user_hours(spark, d).where("t is not null and hour is not null and event_type is not null")
    return m.groupBy("t", "hour", "event_type").agg(F.collect_list("x").alias("members")).select("t", "members")


def customer_supplier_month(spark: SparkSession, d: str) -> DataFrame:
    """Customers (even ids) and the suppliers (odd ids) they bought from, by month."""
    li, o = load(spark, d, "lineitem", "l_orderkey", "l_suppkey"), _orders(spark, d, month)
    a, b = (2 * F.col("o_custkey")).cast("long"), (2 * F.col("l_suppkey") + 1).cast("long")
    return li.join(o, li["l_orderkey"] == o["o_orderkey"]).select("t", F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).distinct()


def brand_year(spark: SparkSession, d: str) -> DataFrame:
    """Brands that share more orders in a year than the year's pairs of brands do on average.

    A small graph at every size: some 25 vertices (a brand's number) over seven snapshots.
    """
    li, o = load(spark, d, "lineitem", "l_orderkey", "l_partkey"), _orders(spark, d, lambda x: (F.year(x) - 1994).cast("int"))
    p = load(spark, d, "part", "p_partkey", F.substring("p_brand", 7, 20).cast("long").alias("x"))
    j = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(p, F.col("l_partkey") == F.col("p_partkey"))
    sets = j.groupBy("t", "l_orderkey").agg(F.array_sort(F.collect_set("x")).alias("xs"))
    each = sets.select("t", "xs", F.explode("xs").alias("u")).select("t", "u", F.explode(F.expr("filter(xs, x -> x > u)")).alias("v"))
    n = each.groupBy("t", "u", "v").agg(F.count(F.lit(1)).alias("n"))
    whole = n.groupBy("t").agg(F.sum("n").alias("sum"), F.count(F.lit(1)).alias("pairs"))
    return n.join(whole, "t").where("n * pairs > sum").select("t", "u", "v")


def token_turn(spark: SparkSession, d: str) -> DataFrame:
    """Neighbouring tokens of conversation turns, by turn; a token is the number of its
    md5's first 32 bits."""
    c = load(spark, d, "conversations", "turn", "text").where("turn is not null and text is not null")
    words = F.filter(F.split(F.lower("text"), " "), lambda x: x != "")
    number = lambda x: F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long")
    at = c.select((F.col("turn") + 1).cast("int").alias("t"), F.transform(words, number).alias("w"))
    pairs = at.select("t", F.explode(F.arrays_zip(F.slice("w", 1, F.greatest(F.lit(0), F.size("w") - 1)).alias("a"), F.slice("w", 2, F.size("w")).alias("b"))).alias("p"))
    return pairs.where("p.a != p.b").select("t", F.least("p.a", "p.b").alias("u"), F.greatest("p.a", "p.b").alias("v")).distinct()


#: Planted communities: members and timestamps (fixed values).
PLANTED = {
    "A": (list(range(0, 6)), [t for t in range(71, 141) if t % 7 == 2]),
    "B": (list(range(3, 9)), [t for t in range(1, 281) if t % 28 in (0, 1, 2)]),
    "C": (list(range(1, 7)), [*range(150, 171, 5), *range(301, 317, 5)]),
}


def planted_edges(spark: SparkSession, dropout: int = 0) -> DataFrame:
    """The planted cliques; ``dropout`` per cent of their timestamps are left out."""
    rows = [(n, t, m) for n, (members, ts) in PLANTED.items() for t in ts if (7919 * t + 13) % 100 >= dropout for m in members]
    p = spark.createDataFrame(rows, "name string, t int, x long")
    return _pairs(p, ["name", "t"])


def planted(spark: SparkSession, d: str, dropout: int = 0) -> DataFrame:
    """``supplier_week`` with the planted communities."""
    return supplier_week(spark, d).union(planted_edges(spark, dropout)).distinct()


#: Worked example: edges by timestamp, ab for the edge a-b (fixed values).
_K, _R, _M = "12 13 14 23 24 34", "45 46 56", "12 13 23 14 24"
WORKED = {1: f"{_K} {_R}", 2: f"{_K} 38 78 17", 3: _R, 4: f"{_M} {_R} 38 78 17", 5: _R, 6: _K, 7: f"{_K} {_R}", 8: "12 13 23 78 17 28", 9: "27 28 78", 10: f"{_M} {_R} 78 17 28"}
#: Four vertices where a vertex set that is no joint core recurs more often (fixed values).
COUNTER = {1: "12 13 14 23 24 34", 2: "12 24 34 13", 3: "12 13 14 23 24 34", 5: "12 13 14 23 24 34"}


def from_text(spark: SparkSession, snapshots: dict[int, str]) -> DataFrame:
    return spark.createDataFrame([(t, int(e[0]), int(e[1])) for t, es in snapshots.items() for e in es.split()], EDGES)


def worked(spark: SparkSession) -> DataFrame:
    """Eight vertices over ten snapshots."""
    return from_text(spark, WORKED)


def counter(spark: SparkSession) -> DataFrame:
    """Four vertices over six snapshots."""
    return from_text(spark, COUNTER)


def sample_vertices(edges: DataFrame, percent: int) -> DataFrame:
    """Induced subgraph of a repeatable share of the vertices."""
    keep = lambda c: F.pmod(F.xxhash64(c), F.lit(100)) < percent
    return edges.where(keep("u") & keep("v"))


def sample_times(edges: DataFrame, percent: int, length: int) -> DataFrame:
    """The first share of the timestamps."""
    return edges.where(F.col("t") <= length * percent // 100)


def sample_queries(edges: DataFrame, k: int, n: int) -> DataFrame:
    """n query vertices with at least two snapshots in the k-core, in hashed order, cyclically.

    ``edges`` may be ``groups(t, members)`` instead.
    """
    from recurgraph.operators.core_series import snapshot_core_of_groups
    from recurgraph.operators.peeling import snapshot_core

    spark = edges.sparkSession
    core = snapshot_core_of_groups if "members" in edges.columns else snapshot_core
    able = core(edges, k).groupBy("u").agg(F.count(F.lit(1)).alias("c")).where("c >= 2")
    order = F.pmod(F.col("u") * F.lit(2654435761), F.lit(2**32))
    got = [r["u"] for r in able.orderBy(order, "u").limit(n).collect()]  # n rows at most
    rows = [(i, got[i % len(got)], k) for i in range(n)] if got else []
    return spark.createDataFrame(rows, "query_id int, q long, k int")


WORKLOADS = {"supplier_week": supplier_week, "nation_week": nation_week, "part_month": part_month, "user_day": user_day, "customer_supplier_month": customer_supplier_month, "nation_day": nation_day, "planted": planted}
