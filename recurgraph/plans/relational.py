"""Relational operators that users of the graph methods need around them, on the given tables.

Each entry is a plan and the DuckDB SQL for the same rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurgraph.runtime import load

PLANS: dict = {}
SQL: dict[str, str] = {}


def plan(sql: str):
    def keep(f):
        PLANS[f.__name__] = f
        SQL[f.__name__] = sql
        return f

    return keep


@plan("SELECT c_custkey, c_mktsegment FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderdate >= TIMESTAMP '2001-07-01')")
def semi_join_recent_customers(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders", "o_custkey", "o_orderdate").where("o_orderdate >= timestamp'2001-07-01'")
    return load(spark, d, "customer", "c_custkey", "c_mktsegment").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@plan("SELECT p_partkey, p_brand FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")
def anti_join_small_parts(spark: SparkSession, d: str) -> DataFrame:
    li = load(spark, d, "lineitem", "l_partkey", "l_quantity").where("l_quantity > 45").select("l_partkey")
    return load(spark, d, "part", "p_partkey", "p_brand").join(li, F.col("p_partkey") == F.col("l_partkey"), "left_anti")


@plan("""SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS lines, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN supplier ON l_suppkey = s_suppkey
JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name""")
def star_join_revenue(spark: SparkSession, d: str) -> DataFrame:
    li = load(spark, d, "lineitem", "l_suppkey", "l_extendedprice", "l_discount")
    # suppliers grow with the data and join by key; nations and regions are 25 and 5 rows
    j = li.join(load(spark, d, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(load(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@plan("""SELECT a.event_id, CAST(count(*) AS BIGINT) AS near FROM events a JOIN events b ON a.event_type = b.event_type AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE AND a.event_id <> b.event_id GROUP BY a.event_id""")
def interval_join_events(spark: SparkSession, d: str) -> DataFrame:
    """Events of one type at most ten minutes later: buckets of ten minutes, then the exact test."""
    e = load(spark, d, "events", "event_id", "ts", "event_type").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("b", F.floor(F.unix_micros("ts") / 600_000_000))
    right = e.select(F.col("event_id").alias("id2"), F.col("ts").alias("ts2"), "event_type", F.col("b").alias("b"))
    left = e.select("event_id", "ts", "event_type", F.explode(F.array("b", F.col("b") + 1)).alias("b"))
    j = left.join(right, ["event_type", "b"]).where((F.col("ts2") > F.col("ts")) & (F.col("ts2") <= F.col("ts") + F.expr("interval 10 minutes")) & (F.col("event_id") != F.col("id2")))
    return j.groupBy("event_id").agg(F.count(F.lit(1)).alias("near"))


@plan("""SELECT e.event_id, (SELECT max(s.event_id) FROM events s WHERE s.user_id = e.user_id AND s.ts = (SELECT max(x.ts) FROM events x WHERE x.user_id = e.user_id AND x.ts < e.ts)) AS before_id FROM events e WHERE e.user_id IS NOT NULL""")
def as_of_previous_event(spark: SparkSession, d: str) -> DataFrame:
    """The user's latest earlier event (largest id among equals), by a range window."""
    e = load(spark, d, "events", "event_id", "ts", "user_id").where("user_id is not null")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    return e.select("event_id", F.max(F.struct("ts", "event_id")).over(w)["event_id"].alias("before_id"))


@plan("""SELECT user_id, CAST(count(*) AS BIGINT) AS bursts, CAST(max(n) AS BIGINT) AS longest FROM (SELECT user_id, grp, count(*) AS n FROM (SELECT user_id, d - row_number() OVER (PARTITION BY user_id ORDER BY d) AS grp
FROM (SELECT DISTINCT user_id, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS d FROM events WHERE user_id IS NOT NULL)) GROUP BY user_id, grp) GROUP BY user_id""")
def islands_of_active_days(spark: SparkSession, d: str) -> DataFrame:
    days = load(spark, d, "events", "user_id", "ts").where("user_id is not null").select("user_id", F.datediff("ts", F.lit("2024-01-01")).alias("d")).distinct()
    grp = F.col("d") - F.row_number().over(Window.partitionBy("user_id").orderBy("d"))
    runs = days.withColumn("grp", grp).groupBy("user_id", "grp").agg(F.count(F.lit(1)).alias("n"))
    return runs.groupBy("user_id").agg(F.count(F.lit(1)).alias("bursts"), F.max("n").alias("longest"))


@plan("""SELECT o_orderkey, o_custkey, CAST(date_diff('day', lag(CAST(o_orderdate AS DATE)) OVER w, CAST(o_orderdate AS DATE)) AS INTEGER) AS gap, CAST(row_number() OVER w AS INTEGER) AS rn,
round(sum(o_totalprice) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS last3 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)""")
def window_order_gaps(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    return o.select("o_orderkey", "o_custkey", F.datediff("o_orderdate", F.lag("o_orderdate").over(w)).alias("gap"), F.row_number().over(w).alias("rn"), F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("last3"))


@plan("SELECT o_orderstatus, o_orderpriority, CAST(count(*) AS BIGINT) AS n, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube_orders(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders", "o_orderstatus", "o_orderpriority", "o_totalprice").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@plan("SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY ROLLUP (1, 2, 3)")
def rollup_calendar(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders", "o_orderdate").select(F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.month("o_orderdate").alias("m"))
    return o.rollup("y", "q", "m").agg(F.count(F.lit(1)).alias("n"))


@plan("SELECT l_returnflag, l_linestatus, CAST(count(*) AS BIGINT) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), (l_returnflag, l_linestatus))")
def grouping_sets_lines(spark: SparkSession, d: str) -> DataFrame:
    load(spark, d, "lineitem", "l_returnflag", "l_linestatus").createOrReplaceTempView("recurgraph_lines")
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM recurgraph_lines GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), (l_returnflag, l_linestatus))")


@plan("""SELECT c_nationkey, c_custkey, c_acctbal, rk FROM (SELECT c_nationkey, c_custkey, c_acctbal, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS INTEGER) AS rk FROM customer) WHERE rk <= 3""")
def top_three_per_nation(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(spark, d, "customer", "c_nationkey", "c_custkey", "c_acctbal").withColumn("rk", F.row_number().over(w)).where("rk <= 3")


@plan("SELECT l_suppkey AS k FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT s_suppkey FROM supplier WHERE s_acctbal > 0")
def intersect_suppliers(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem", "l_suppkey", "l_returnflag").where("l_returnflag = 'R'").select(F.col("l_suppkey").alias("k")).intersect(load(spark, d, "supplier", "s_suppkey", "s_acctbal").where("s_acctbal > 0").select("s_suppkey"))


@plan("SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'O' EXCEPT ALL SELECT c_custkey FROM customer")
def except_all_customers(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders", "o_custkey", "o_orderstatus").where("o_orderstatus = 'O'").select(F.col("o_custkey").alias("k")).exceptAll(load(spark, d, "customer", "c_custkey"))


@plan("""SELECT c_mktsegment, CAST(sum(CASE WHEN r_name = 'AFRICA' THEN 1 ELSE 0 END) AS BIGINT) AS africa, CAST(sum(CASE WHEN r_name = 'ASIA' THEN 1 ELSE 0 END) AS BIGINT) AS asia
FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY c_mktsegment""")
def pivot_segments(spark: SparkSession, d: str) -> DataFrame:
    j = load(spark, d, "customer", "c_mktsegment", "c_nationkey").join(F.broadcast(load(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    got = j.groupBy("c_mktsegment").pivot("r_name", ["AFRICA", "ASIA"]).agg(F.count(F.lit(1)))
    return got.select("c_mktsegment", F.coalesce("AFRICA", F.lit(0)).alias("africa"), F.coalesce("ASIA", F.lit(0)).alias("asia"))


@plan("SELECT event_type, CAST(count(DISTINCT user_id) AS BIGINT) AS users, min(event_id) AS first_id, max_by(event_id, value) AS top_id, round(avg(value), 6) AS mean FROM events GROUP BY event_type")
def aggregate_events(spark: SparkSession, d: str) -> DataFrame:
    e = load(spark, d, "events", "event_id", "user_id", "event_type", "value")
    return e.groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.min("event_id").alias("first_id"), F.max_by("event_id", "value").alias("top_id"), F.round(F.avg("value"), 6).alias("mean"))


@plan("SELECT event_id, CAST(len(json_keys(props)) AS INTEGER) AS keys FROM events WHERE props IS NOT NULL")
def json_props(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events", "event_id", "props").where("props is not null").select("event_id", F.size(F.json_object_keys("props")).alias("keys"))


@plan("SELECT conv_id, CAST(count(*) AS INTEGER) AS turns, string_agg(role, '>' ORDER BY turn) AS roles, CAST(sum(length(text)) AS BIGINT) AS chars FROM conversations GROUP BY conv_id")
def conversation_roles(spark: SparkSession, d: str) -> DataFrame:
    c = load(spark, d, "conversations", "conv_id", "turn", "role", "text")
    in_order = F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"])
    return c.groupBy("conv_id").agg(F.count(F.lit(1)).cast("int").alias("turns"), F.array_join(in_order, ">").alias("roles"), F.sum(F.length("text")).alias("chars"))


@plan("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, CAST(length(html) AS INTEGER) AS size FROM pages")
def page_hosts(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "pages", "page_id", "url", "html").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.length("html").alias("size"))


@plan("SELECT vec_id, CAST(len(embedding) AS INTEGER) AS dims, round(sqrt(list_sum([CAST(x AS DOUBLE) * x FOR x IN embedding])), 4) AS norm FROM embeddings")
def embedding_norms(spark: SparkSession, d: str) -> DataFrame:
    sq = F.aggregate(F.col("embedding").cast("array<double>"), F.lit(0.0), lambda a, x: a + x * x)
    return load(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", F.size("embedding").alias("dims"), F.round(F.sqrt(sq), 4).alias("norm"))


@plan("""SELECT d.lang, CAST(count(*) AS BIGINT) AS docs, CAST(sum(CASE WHEN quality = 1 THEN 1 ELSE 0 END) AS BIGINT) AS good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY d.lang""")
def outer_join_labels(spark: SparkSession, d: str) -> DataFrame:
    j = load(spark, d, "documents", "doc_id", "lang").join(load(spark, d, "labels", "doc_id", "quality"), "doc_id", "left")
    return j.groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.sum(F.when(F.col("quality") == 1, 1).otherwise(0)).alias("good"))


@plan("SELECT item_id, CAST(len(string_split(text, ' ')) AS INTEGER) AS words, md5(text) AS digest FROM benchmark")
def benchmark_digests(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "benchmark", "item_id", "text").select("item_id", F.size(F.split("text", " ", -1)).alias("words"), F.md5("text").alias("digest"))


@plan("""WITH RECURSIVE e AS (SELECT DISTINCT c_nationkey AS a, s_nationkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE l_quantity > 49 AND o_orderdate < TIMESTAMP '1995-06-01'),
r(n) AS (SELECT 0 UNION SELECT e.b FROM r JOIN e ON e.a = r.n) SELECT CAST(n AS INTEGER) AS n FROM r""")
def recursive_reach(spark: SparkSession, d: str) -> DataFrame:
    """Nations reachable from nation 0 over large early purchases: a recursive query."""
    li = load(spark, d, "lineitem", "l_orderkey", "l_suppkey", "l_quantity").where("l_quantity > 49")
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate").where("o_orderdate < timestamp'1995-06-01'")
    j = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(load(spark, d, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(load(spark, d, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    e = j.select(F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b")).distinct()
    seen = spark.createDataFrame([(0,)], "n int")
    front = seen
    from recurgraph.runtime import cut

    e = cut(e)
    while not front.isEmpty():
        front = cut(front.join(e, F.col("n") == F.col("a")).select(F.col("b").alias("n")).distinct().join(seen, "n", "left_anti"))
        seen = seen.union(front)
    return seen
