"""Registered queries of the graph engine, and their SQL.

Lists leave as comma-joined text and doubles rounded, so that results compare across
engines.  Everything runs on the whole of its workload graph.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from recurgraph.functions import series as sr
from recurgraph.operators import core_series as cs
from recurgraph.operators import pair_index as pi
from recurgraph.operators import peeling as pe
from recurgraph.operators import progression_mining as pm
from recurgraph.operators import quality as ql
from recurgraph.operators import searches as se
from recurgraph.plans import oracles as ora
from recurgraph.plans import relational
from recurgraph.plans.experiments import EXPERIMENTS
from recurgraph.runtime import cut, ship_package
from recurgraph.sources import workloads as w

Query = Callable[[SparkSession, str], DataFrame]
PLANS: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, f: Query, sql: str | None = None) -> None:
    def run(spark: SparkSession, d: str) -> DataFrame:
        ship_package(spark)
        return f(spark, d)

    run.__name__, run.__doc__ = name, f.__doc__
    PLANS[name] = run
    if sql:
        SQL[name] = sql


def named(sql: str | None = None):
    def keep(f: Query) -> Query:
        add(f.__name__, f, sql)
        return f

    return keep


def joined(c) -> F.Column:
    return F.array_join(F.col(c) if isinstance(c, str) else c, ",")


# workload graphs

for _n, _f in w.WORKLOADS.items():
    add(f"edges_{_n}", _f, f"SELECT t, u, v FROM {ora.EDGES[_n]}")
add("edges_supplier_month", w.supplier_month, f"SELECT t, u, v FROM {ora.EDGES['supplier_month']}")
add("edges_token_turn", w.token_turn, f"SELECT t, u, v FROM {ora.EDGES['token_turn']}")
add("edges_worked", w.brand_year, f"SELECT t, u, v FROM {ora.EDGES['brand_year']}")


# degrees and cores

_CORE4 = f"SELECT t, u FROM {ora.core('supplier_week', 4)}"
add("snapshot_degree", lambda s, d: pe.snapshot_degree(w.supplier_week(s, d)), f"SELECT t, u, count(*) AS degree FROM {ora.arcs('supplier_week')} GROUP BY t, u")
add("snapshot_core_k4", lambda s, d: pe.snapshot_core(w.supplier_week(s, d), 4), _CORE4)
add("snapshot_core_k4_distributed", lambda s, d: pe.snapshot_core(w.supplier_week(s, d), 4, "distributed"), _CORE4)
_NUMBERS = f"""WITH RECURSIVE ks AS (SELECT UNNEST(range(1, 25)) AS k), p(r, k, t, u, v) AS (SELECT 0, k, t, u, v FROM ks, {ora.arcs('nation_day')} a
  UNION ALL SELECT r + 1, k, t, u, v FROM (SELECT *, count(*) OVER (PARTITION BY k, t, u) AS du, count(*) OVER (PARTITION BY k, t, v) AS dv FROM p) x WHERE du >= k AND dv >= k AND r < 12)
SELECT t, u, CAST(max(k) AS INTEGER) AS core FROM p WHERE r = 12 GROUP BY t, u"""
add("core_numbers", lambda s, d: pe.core_numbers(w.nation_day(s, d)), _NUMBERS)
add("core_numbers_distributed", lambda s, d: pe.core_numbers(w.nation_day(s, d), "distributed"), _NUMBERS)


def _asked(spark: SparkSession, *rows) -> DataFrame:
    return spark.createDataFrame([(i, q, k) for i, (q, k) in enumerate(rows)], "query_id int, q long, k int")


add("query_times", lambda s, d: pe.query_times(pe.core_numbers(w.nation_day(s, d)), _asked(s, (3, 2), (7, 3))), f"""SELECT CAST(0 AS INTEGER) AS query_id, t FROM {ora.core('nation_day', 2)} WHERE u = 3
UNION ALL SELECT 1, t FROM {ora.core('nation_day', 3)} WHERE u = 7""")
add("query_component", lambda s, d: pe.query_component(w.user_day_groups(s, d), _asked(s, (5, 2))), f"""WITH RECURSIVE a AS (SELECT * FROM {ora.arcs('user_day')}), r(t, u) AS (SELECT DISTINCT t, u FROM a WHERE u = 5 UNION SELECT a.t, a.v FROM r JOIN a ON a.t = r.t AND a.u = r.u)
SELECT CAST(0 AS INTEGER) AS query_id, t, u FROM r""")
add("core_test", lambda s, d: pe.is_core(w.planted(s, d), s.range(0, 6).select(F.col("id").alias("u")), 5), f"""SELECT t, min(c) >= 5 AND count(*) = 6 AS is_core FROM (SELECT t, u, count(*) AS c FROM {ora.arcs('planted')} WHERE u < 6 AND v < 6 GROUP BY t, u) GROUP BY t""")


# series

_SETS = list(w.PLANTED.items())


@named("WITH s(set_id, u) AS (VALUES " + ", ".join(f"('{n}', {x})" for n, (m, _) in _SETS for x in m) + f"""), z AS (SELECT set_id, count(*) AS n FROM s GROUP BY set_id),
d AS (SELECT a.set_id, e.t, e.u, count(*) AS c FROM {ora.arcs('planted')} e JOIN s a ON e.u = a.u JOIN s b ON e.v = b.u AND a.set_id = b.set_id GROUP BY a.set_id, e.t, e.u HAVING count(*) >= 4),
f AS (SELECT set_id, t FROM d JOIN z USING (set_id) GROUP BY set_id, t, n HAVING count(*) = n) SELECT set_id, {ora.text('t', 't')} AS series FROM f GROUP BY set_id""")
def core_series_sets(spark: SparkSession, d: str) -> DataFrame:
    """Core series of the planted members at k = 4."""
    sets = spark.createDataFrame([(n, m) for n, (m, _) in _SETS], "set_id string, members array<long>")
    return cs.core_series(w.planted(spark, d), sets, 4).select("set_id", joined("series").alias("series"))


def nation_series(spark: SparkSession, d: str) -> DataFrame:
    """(u, ts): weeks in which a nation has at least nine partners."""
    deg = pe.snapshot_degree(w.nation_week(spark, d)).where("degree >= 9")
    return deg.groupBy("u").agg(F.array_sort(F.collect_list("t")).alias("ts"))


_NS = f"(SELECT u, list(t ORDER BY t) AS ts FROM (SELECT t, u FROM {ora.arcs('nation_week')} GROUP BY t, u HAVING count(*) >= 9) GROUP BY u)"
_PAIRED = f"(WITH s AS (SELECT * FROM {_NS}) SELECT a.u AS a, b.u AS b, a.ts AS x, b.ts AS y FROM s a JOIN s b ON a.u < b.u)"


def _series_pairs(spark: SparkSession, d: str) -> DataFrame:
    s = cut(nation_series(spark, d)).withColumn("one", F.lit(1))  # 25 rows
    return s.select(F.col("u").alias("a"), F.col("ts").alias("x"), "one").join(s.select(F.col("u").alias("b"), F.col("ts").alias("y"), "one"), "one").where("a < b")


add("series_text", lambda s, d: nation_series(s, d).select("u", sr.series_count(F.col("ts")).alias("ones"), sr.series_text(F.col("ts"), 344).alias("bits")), f"SELECT u, CAST(len(ts) AS INTEGER) AS ones, array_to_string([CASE WHEN list_contains(ts, i) THEN '1' ELSE '0' END FOR i IN range(1, 345)], '') AS bits FROM {_NS}")
add("series_prefix", lambda s, d: nation_series(s, d).select("u", joined(sr.series_prefix(F.col("ts"), 5)).alias("head")), f"SELECT u, array_to_string(ts[1:5], ',') AS head FROM {_NS}")
add("series_or", lambda s, d: _series_pairs(s, d).select("a", "b", joined(sr.series_or(F.col("x"), F.col("y"))).alias("either")), f"SELECT a, b, array_to_string(list_sort(list_distinct(list_concat(x, y))), ',') AS either FROM {_PAIRED}")
add("series_includes", lambda s, d: _series_pairs(s, d).select("a", "b", sr.series_includes(sr.series_prefix(F.col("x"), 3), F.col("y")).alias("inside")), f"SELECT a, b, list_has_all(y, x[1:3]) AS inside FROM {_PAIRED}")
add("series_jaccard", lambda s, d: _series_pairs(s, d).select("a", "b", F.round(sr.series_jaccard(F.col("x"), F.col("y")), 9).alias("jaccard"), sr.series_similar(F.col("x"), F.col("y"), 0.2).alias("similar")), f"SELECT a, b, round(j, 9) AS jaccard, j >= 0.2 AS similar FROM (SELECT a, b, len(list_intersect(x, y)) / len(list_distinct(list_concat(x, y))) AS j FROM {_PAIRED})")
add("series_words", lambda s, d: _series_pairs(s, d).select("a", "b", sr.words_count(sr.words_and(sr.series_words(F.col("x"), 344), sr.series_words(F.col("y"), 344))).alias("both"), sr.words_count(sr.words_or(sr.series_words(F.col("x"), 344), sr.series_words(F.col("y"), 344))).alias("either")), f"SELECT a, b, CAST(len(list_intersect(x, y)) AS INTEGER) AS both, CAST(len(list_distinct(list_concat(x, y))) AS INTEGER) AS either FROM {_PAIRED}")


# periods and runs

_LAGS = f"(SELECT u, ts, UNNEST(range(1, 173)) AS p FROM {_NS})"
add("autocorrelation", lambda s, d: nation_series(s, d).withColumn("p", F.explode(F.sequence(F.lit(1), F.lit(172)))).select("u", "p", sr.autocorrelation_at(F.col("ts"), 344, F.col("p")).alias("ac")), f"SELECT u, CAST(p AS INTEGER) AS p, CAST(len([t FOR t IN ts IF list_contains(ts, (t - 1 + p) % 344 + 1)]) AS INTEGER) AS ac FROM {_LAGS}")
add("periodogram", lambda s, d: nation_series(s, d).withColumn("c", F.explode(F.sequence(F.lit(1), F.lit(172)))).select("u", "c", F.round(sr.periodogram_at(F.col("ts"), 344, F.col("c")), 6).alias("power")), f"SELECT u, CAST(p AS INTEGER) AS c, round(pow(list_sum([cos(2 * pi() * p * t / 344) FOR t IN ts]), 2) + pow(list_sum([sin(2 * pi() * p * t / 344) FOR t IN ts]), 2), 6) AS power FROM {_LAGS}")


@named(f"""SELECT u, CAST(p AS INTEGER) AS c, round(344 / (p + 1.0), 6) AS low, CASE WHEN p > 1 THEN round(344 / (p - 1.0), 6) END AS high FROM {_LAGS}
WHERE pow(list_sum([cos(2 * pi() * p * t / 344) FOR t IN ts]), 2) + pow(list_sum([sin(2 * pi() * p * t / 344) FOR t IN ts]), 2) > 4.0 * len(ts)""")
def candidate_bands(spark: SparkSession, d: str) -> DataFrame:
    """Bands of the cycles whose power is over 4 times the number of ones."""
    p = nation_series(spark, d).withColumn("c", F.explode(F.sequence(F.lit(1), F.lit(172))))
    p = p.where(sr.periodogram_at(F.col("ts"), 344, F.col("c")) > 4.0 * F.size("ts"))
    return p.select("u", "c", F.round(344 / (F.col("c") + 1.0), 6).alias("low"), F.when(F.col("c") > 1, F.round(344 / (F.col("c") - 1.0), 6)).alias("high"))


#: Series with known runs (fixed values).
FIXTURES = {"a": (12, "010101000100"), "b": (14, "10101000001010"), "c": (10, "1001001001"), "d": (16, "0101010100010101"), "e": (15, "110001100011000"), "f": (10, "0101000101"), "g": (6, "101010"), "h": (6, "111010"), "i": (8, "00000000"), "j": (30, "100" * 10)}
_FX = "SELECT sid, len, [i FOR i IN range(1, len + 1) IF bits[i] = '1'] AS ts FROM (VALUES " + ", ".join(f"('{k}', {n}, '{b}')" for k, (n, b) in FIXTURES.items()) + ") f(sid, len, bits)"


def _fixture_runs(spark: SparkSession, eps: float = 0.8) -> DataFrame:
    from recurgraph.sqlfuncs import runs_udf

    f = spark.createDataFrame([(k, n, b) for k, (n, b) in FIXTURES.items()], "sid string, len int, bits string")
    return f.select("sid", "len", F.explode(runs_udf(sr.series_of_text(F.col("bits")), F.col("len"), F.lit(eps), F.lit("all"))).alias("r")).select("sid", "len", "r.*")


def _user_series(spark: SparkSession, d: str) -> DataFrame:
    """(u, ts): days of the month on which a user bought something."""
    e = w.load(spark, d, "events", "ts", "user_id", "event_type").where("user_id is not null and event_type = 'purchase'")
    return e.groupBy(F.col("user_id").cast("long").alias("u")).agg(F.array_sort(F.collect_set(w.day(F.col("ts"), "2024-01-01"))).alias("ts"))


_US = "(SELECT CAST(user_id AS BIGINT) AS u, list(DISTINCT CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER) ORDER BY CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER)) AS ts FROM events WHERE user_id IS NOT NULL AND event_type = 'purchase' GROUP BY user_id)"
_USERS = f"SELECT u AS sid, {w.DAYS_2024} AS len, ts FROM {_US}"


def _user_runs(spark: SparkSession, d: str, eps: float = 0.8) -> DataFrame:
    from recurgraph.sqlfuncs import runs_udf

    s = _user_series(spark, d).select(F.col("u").alias("sid"), F.lit(w.DAYS_2024).alias("len"), "ts")
    return s.select("sid", "len", F.explode(runs_udf("ts", F.col("len"), F.lit(eps), F.lit("all"))).alias("r")).select("sid", "len", "r.*")


add("recurring_runs", lambda s, d: _user_runs(s, d).select("sid", "p", "start", "blocks", "first_active"), f"SELECT * FROM {ora.runs(_USERS, 0.8)}")
add("recurring_runs_loose", lambda s, d: _user_runs(s, d, 0.4).select("sid", "p", "start", "blocks", "first_active"), f"SELECT * FROM {ora.runs(_USERS, 0.4)}")
add("score_local", lambda s, d: _fixture_runs(s).groupBy("sid").agg(F.max("blocks").alias("score")), f"SELECT sid, max(blocks) AS score FROM {ora.runs(_FX, 0.8)} GROUP BY sid")
add("score_global_all_runs", lambda s, d: _user_runs(s, d).groupBy("sid").agg(F.sum("blocks").alias("score")), f"SELECT sid, CAST(sum(blocks) AS BIGINT) AS score FROM {ora.runs(_USERS, 0.8)} GROUP BY sid")
add("score_emergent", lambda s, d: _user_runs(s, d).groupBy("sid").agg(F.round(F.max(F.pow(F.lit(0.9), F.col("len") - F.col("first_active")) * F.col("blocks")), 9).alias("score")), f"WITH f AS ({_USERS}) SELECT sid, round(max(pow(0.9, f.len - first_active) * blocks), 9) AS score FROM {ora.runs(_USERS, 0.8)} r JOIN f USING (sid) GROUP BY sid")
add("score_span", lambda s, d: _fixture_runs(s).groupBy("sid").agg(F.max(F.col("p") * F.col("blocks")).alias("score")), f"SELECT sid, max(p * blocks) AS score FROM {ora.runs(_FX, 0.8)} GROUP BY sid")


@named()
def score_global_disjoint(spark: SparkSession, d: str) -> DataFrame:
    """Blocks of the best disjoint runs of one period, of each user's days with a purchase."""
    from recurgraph.sqlfuncs import score_udf

    return _user_series(spark, d).select(F.col("u").alias("sid"), score_udf("ts", F.lit(w.DAYS_2024), F.lit(0.8), F.lit("global"), F.lit(0.9)).alias("score"))


@named()
def spectral_periods(spark: SparkSession, d: str) -> DataFrame:
    """Spectral periods of the nation series, under both readings of the cut."""
    from recurgraph.sqlfuncs import periods_udf

    s = nation_series(spark, d)
    p = lambda rank: joined(periods_udf(F.col("ts"), F.lit(344), F.lit("spectral"), F.lit(rank), F.lit("hull")))
    return s.select("u", p("literal").alias("literal"), p("confidence").alias("confidence"))


@named()
def theta_table(spark: SparkSession, d: str) -> DataFrame:
    """The power cut for every number of ones in a series of 80."""
    from recurgraph.sqlfuncs import theta_frame

    return theta_frame(spark, 80)


@named()
def period_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """Spectral periods against all periods with a run, of each user's days with a purchase."""
    return ql.period_accuracy(_user_series(spark, d).select(F.col("ts").alias("series")), w.DAYS_2024)


# joint cores

_AT = f"SELECT DISTINCT t FROM {ora.core('user_day', 4)} WHERE u = 2"
_PAIR_CANDS = f"SELECT ta * 1000 + tb AS cand, 2 AS n, 3 AS k, UNNEST([ta, tb]) AS t FROM (SELECT a.t AS ta, b.t AS tb FROM ({_AT}) a JOIN ({_AT}) b ON a.t < b.t)"
_THREE_CANDS = f"SELECT (ta * 1000 + tb) * 1000 + tc AS cand, 3 AS n, 3 AS k, UNNEST([ta, tb, tc]) AS t FROM (SELECT a.t AS ta, b.t AS tb, c.t AS tc FROM ({_AT}) a JOIN ({_AT}) b ON a.t < b.t JOIN ({_AT}) c ON b.t < c.t)"
_LEVEL2 = f"""WITH j AS (SELECT * FROM {ora.joint('user_day', _PAIR_CANDS, rounds=45)}) SELECT CAST(cand // 1000 AS VARCHAR) || ',' || CAST(cand % 1000 AS VARCHAR) AS ts, {ora.text('u', 'u')} AS members FROM j GROUP BY cand HAVING bool_or(u = 2)"""
_LEVEL3 = f"""WITH j AS (SELECT * FROM {ora.joint('user_day', _THREE_CANDS, rounds=45)}) SELECT CAST(cand // 1000000 AS VARCHAR) || ',' || CAST(cand // 1000 % 1000 AS VARCHAR) || ',' || CAST(cand % 1000 AS VARCHAR) AS ts, {ora.text('u', 'u')} AS members FROM j GROUP BY cand HAVING bool_or(u = 2)"""


def _weeks(spark: SparkSession, d: str) -> DataFrame:
    return cut(w.nation_week(spark, d))


def _day_groups(spark: SparkSession, d: str) -> DataFrame:
    """The groups whose pairs are the edges of a workload graph of 30 snapshots, which SQL can peel for every pair and triple."""
    return cut(w.user_day_groups(spark, d))


def _day_index(spark: SparkSession, d: str) -> DataFrame:
    """The pair-core index of the same graph, from its groups."""
    return pi.build_pair_index(w.user_day_groups(spark, d))


def _listed(df: DataFrame) -> DataFrame:
    return df.select(joined("ts").alias("ts"), joined("members").alias("members"))


add("time_level2", lambda s, d: _listed(se.seed_pairs(_day_groups(s, d), _asked(s, (2, 3)), 3)), _LEVEL2)
add("time_level2_indexed", lambda s, d: _listed(se.indexed_pairs(cut(_day_index(s, d)), _asked(s, (2, 3)), 3)), _LEVEL2)
add("time_level3", lambda s, d: _listed(se.grow_level(e := _day_groups(s, d), se.seed_pairs(e, _asked(s, (2, 3)), 3), 3)), _LEVEL3)


@named("SELECT CAST(0 AS BIGINT) AS violations")
def monotone_violations(spark: SparkSession, d: str) -> DataFrame:
    """More timestamps never give a vertex outside the smaller set's joint core."""
    e = _day_groups(spark, d)
    two = se.seed_pairs(e, _asked(spark, (2, 3)), 3)
    both = two.union(se.grow_level(e, two, 3)).select("q", "ts", "members").withColumn("cand_id", F.array_join("ts", ","))
    return cs.monotone_violations(both).agg(F.count(F.lit(1)).alias("violations"))


add("candidate_record", lambda s, d: se.record_candidates(se.time_levels(cut(w.brand_year(s, d)), _asked(s, (2, 5)), 5)).select(joined("members").alias("members"), joined("series").alias("series")), f"SELECT members, array_to_string(ts, ',') AS series FROM {ora.brand_record(2, 5)}")


# searches: the worked example has an SQL answer for every method and objective

def _answers(df: DataFrame) -> DataFrame:
    return df.select(F.round("score", 9).alias("score"), joined("members").alias("members"), joined("series").alias("series"))


def _worked(method: str, objective: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        mode = {"global_mode": "all_runs"} if objective == "global" else {}
        return _answers(se.search(w.worked(spark), _asked(spark, (2, 2)), 10, method, eps=0.8, objective=objective, detector="all", tau=3, **mode))

    run.__doc__ = f"Worked example by {method}, {objective} objective."
    return run


for _m in ("time", "i_time", "vertex", "i_vertex", "b_vertex", "ib_vertex", "closed", "exhaustive"):
    for _o in ("local", "global", "emergent"):
        add(f"search_{_m}_{_o}", _worked(_m, _o), ora.worked_search(_o))
add("search_vertex_distributed", lambda s, d: _answers(se.search_vertex_distributed(w.worked(s), _asked(s, (2, 2)), 2, 10, eps=0.8, detector="all")), ora.worked_search("local"))
add("search_time_distributed", lambda s, d: _answers(se.search_time_distributed(w.worked(s), _asked(s, (2, 2)), 2, 10, eps=0.8, detector="all")), ora.worked_search("local"))
add("search_exhaustive_all_sets", lambda s, d: _answers(se.search(w.counter(s), _asked(s, (1, 2)), 6, "exhaustive_all", eps=0.8, detector="all")))


def _planted_search(method: str, objective: str = "local") -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        q = _asked(spark, (0, 5), (3, 5), (6, 5), (8, 5))
        return se.search(w.planted(spark, d), q, w.WEEKS, method, eps=0.8, objective=objective, detector="spectral", budget=150_000).select("query_id", F.round("score", 9).alias("score"), "period", "blocks", joined("members").alias("members"), joined("series").alias("series"), "rank", "status")

    return run


for _m in ("i_time", "ib_vertex", "closed"):
    add(f"planted_{_m}", _planted_search(_m))
add("planted_global", _planted_search("ib_vertex", "global"))
add("planted_emergent", _planted_search("ib_vertex", "emergent"))


_FOUR = "('closed', 'i_time'), ('closed', 'ib_vertex'), ('closed', 'time'), ('i_time', 'ib_vertex'), ('i_time', 'time'), ('ib_vertex', 'time')"


@named(f"SELECT a, b, CAST(6 AS BIGINT) AS queries, CAST(1.0 AS DOUBLE) AS equal FROM (VALUES {_FOUR}) v(a, b)")
def agreement(spark: SparkSession, d: str) -> DataFrame:
    """Share of queries for which methods find one best score: all of them."""
    e = _day_groups(spark, d)
    q, index = w.sample_queries(e, 5, 6), cut(pi.build_pair_index(e))
    return ql.agreement({m: cut(se.search(e, q, w.LENGTH["user_day"], m, eps=0.2, detector="spectral", index=index)) for m in ("time", "i_time", "ib_vertex", "closed")})


# pair-core index

_PAIRK = """SELECT k * 1000000 + ta * 1000 + tb AS cand, 2 AS n, k, UNNEST([ta, tb]) AS t FROM (SELECT a.t AS ta, b.t AS tb FROM (SELECT DISTINCT t FROM {e}) a JOIN (SELECT DISTINCT t FROM {e}) b ON a.t < b.t), (SELECT UNNEST(range(2, {top})) AS k)"""


def _index_sql(name: str, where: str, top: int) -> str:
    e = f"(SELECT * FROM {ora.EDGES[name]} WHERE {where})"
    return f"(SELECT u, CAST(max(cand // 1000000) AS INTEGER) AS k, CAST(cand // 1000 % 1000 AS INTEGER) AS ts, CAST(cand % 1000 AS INTEGER) AS te FROM {ora.joint(name, _PAIRK.format(e=e, top=top), where=where, rounds=45)} GROUP BY u, cand % 1000000, cand // 1000 % 1000, cand % 1000)"


_DAYS = _index_sql("user_day", "TRUE", 6)
_DAY_LISTS = f"(SELECT u, k, ts, list(te ORDER BY te) AS tes FROM {_DAYS} GROUP BY u, k, ts)"
add("pair_index", _day_index, f"SELECT u, k, ts, te FROM {_DAYS}")
add("pair_index_compressed", lambda s, d: pi.compress_pair_index(_day_index(s, d)).select("u", "k", "ts", joined("te_list").alias("te_list")), f"SELECT u, k, ts, array_to_string(tes, ',') AS te_list FROM {_DAY_LISTS}")
add("pair_index_lookup", lambda s, d: pi.pairs_at_least(pi.compress_pair_index(_day_index(s, d)), 90, 2), f"SELECT u, ts, te FROM {_DAYS} WHERE u = 90 AND k >= 2")
add("pair_index_roundtrip", lambda s, d: pi.expand_pair_index(pi.compress_pair_index(_day_index(s, d))), f"SELECT u, k, ts, te FROM {_DAYS}")
add("pair_index_weeks", lambda s, d: pi.build_pair_index(_weeks(s, d)))  # 59 thousand pairs: no SQL


@named(f"SELECT u, k, ts, te FROM {_DAYS}")
def pair_index_extended(spark: SparkSession, d: str) -> DataFrame:
    """The index of the first 20 days, extended by the other ten."""
    e = cut(w.user_day_groups(spark, d))
    new = e.where("t > 20").select("t").distinct()
    return pi.extend_pair_index(cut(pi.build_pair_index(e.where("t <= 20"))), e, new)


_BRANDS = _index_sql("brand_year", "TRUE", 25)
add("pair_index_worked", lambda s, d: pi.build_pair_index(cut(w.brand_year(s, d)), blocks=3), f"SELECT u, k, ts, te FROM {_BRANDS}")
add("pair_coreness", lambda s, d: pi.pair_coreness_of(cut(w.brand_year(s, d)), s.createDataFrame([(1, 2), (4, 7), (2, 6)], "ts int, te int")), f"SELECT u, k, ts, te FROM {_BRANDS} WHERE (ts = 1 AND te = 2) OR (ts = 4 AND te = 7) OR (ts = 2 AND te = 6)")
add("index_stats", lambda s, d: pi.index_stats(x := cut(_day_index(s, d)), pi.compress_pair_index(x)), f"""SELECT a.pairs, a.vertices, b.lists, b.alpha, a.pairs * 20 AS plain_bytes, b.lists * 16 + b.ends * 4 AS compressed_bytes
FROM (SELECT count(*) AS pairs, count(DISTINCT u) AS vertices FROM {_DAYS}) a, (SELECT count(*) AS lists, CAST(max(len(tes)) AS INTEGER) AS alpha, CAST(sum(len(tes)) AS BIGINT) AS ends FROM {_DAY_LISTS}) b""")


# presence lists and their sublists

add("presence_lists", lambda s, d: cs.presence_lists(w.nation_week(s, d), _asked(s, (3, 6)), 6).select("u", joined("series").alias("series")), f"WITH c AS (SELECT * FROM {ora.core('nation_week', 6)}) SELECT u, {ora.text('t', 't')} AS series FROM c WHERE t IN (SELECT t FROM c WHERE u = 3) GROUP BY u")
_SUBS = "(SELECT m, [l[i] FOR i IN range(1, 6) IF (m >> (i - 1)) & 1 = 1] AS sl FROM (SELECT UNNEST(range(0, 32)) AS m, [2, 4, 8, 9, 10] AS l))"


@named(f"SELECT array_to_string(sl, ',') AS sl FROM {_SUBS} WHERE len(sl) >= 2")
def sublists(spark: SparkSession, d: str) -> DataFrame:
    """Sublists of at least two timestamps of one presence list, by the SQL function."""
    from recurgraph.sqlfuncs import register

    register(spark)
    return spark.sql("SELECT array_join(sl, ',') AS sl FROM sublists(array(2, 4, 8, 9, 10), 2)")


add("parent_lists", lambda s, d: _user_series(s, d).select("u", F.slice("ts", 1, 2).alias("sl"), F.explode(F.array_except("ts", F.slice("ts", 1, 2))).alias("x")).select("u", joined("sl").alias("sl"), joined(F.array_sort(F.array_append("sl", F.col("x")))).alias("parent")), f"SELECT u, array_to_string(ts[1:2], ',') AS sl, array_to_string(list_sort(list_append(ts[1:2], x)), ',') AS parent FROM (SELECT u, ts, UNNEST(ts[3:]) AS x FROM {_US})")


# competitors and measures

add("time_support", lambda s, d: pm.time_support(w.worked(s), s.createDataFrame([(1, 4, 5), (1, 5, 6), (2, 1, 2), (2, 2, 3), (3, 7, 8)], "sub_id int, u long, v long")).select("sub_id", joined("series").alias("series")), f"""WITH s(sub_id, u, v) AS (VALUES (1, 4, 5), (1, 5, 6), (2, 1, 2), (2, 2, 3), (3, 7, 8)), n AS (SELECT sub_id, count(*) AS n FROM s GROUP BY sub_id),
a AS (SELECT s.sub_id, e.t FROM {ora.EDGES['worked']} e JOIN s ON e.u = s.u AND e.v = s.v JOIN n ON n.sub_id = s.sub_id GROUP BY s.sub_id, e.t, n.n HAVING count(*) = n.n) SELECT sub_id, {ora.text('t', 't')} AS series FROM a GROUP BY sub_id""")
add("longest_progression", lambda s, d: pm.progression_pairs(nation_series(s, d).select(F.col("u").alias("set_id"), F.col("ts").alias("series"))), f"""WITH s AS (SELECT * FROM {_NS}), ad AS (SELECT a.u, a.ts, a.t, b.t - a.t AS d FROM (SELECT u, ts, UNNEST(ts) AS t FROM s) a JOIN (SELECT u, UNNEST(ts) AS t FROM s) b ON a.u = b.u AND a.t < b.t),
r AS (SELECT u, t, d, list_min([k FOR k IN range(2, 346) IF NOT list_contains(ts, t + k * d)]) AS n FROM ad) SELECT s.u AS set_id, CAST(greatest(least(len(s.ts), 1), coalesce(max(r.n), 0)) AS INTEGER) AS longest FROM s LEFT JOIN r ON s.u = r.u GROUP BY s.u, s.ts""")
add("search_progression_exact", lambda s, d: pm.search_progression(w.planted(s, d), _asked(s, (0, 5), (3, 5)), 0.0).select("query_id", "sigma", joined("progression").alias("progression"), joined("members").alias("members"), joined("series").alias("series")))
add("search_progression_loose", lambda s, d: pm.search_progression(w.user_day_groups(s, d), _asked(s, (5, 3), (7, 3)), 0.1).select("query_id", "sigma", joined("progression").alias("progression"), joined("members").alias("members"), joined("series").alias("series")))


def _planted_comms(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i, m, ts) for i, (m, ts) in enumerate(w.PLANTED.values())], "comm_id int, members array<long>, series array<int>")


_COMM = "WITH m(comm_id, x) AS (VALUES " + ", ".join(f"({i}, {x})" for i, (m, _) in enumerate(w.PLANTED.values()) for x in m) + "), a(comm_id, t) AS (VALUES " + ", ".join(f"({i}, {t})" for i, (_, ts) in enumerate(w.PLANTED.values()) for t in ts) + f"""),
c AS (SELECT a.comm_id, a.t, count(*) FILTER (WHERE iu AND iv) AS inside, count(*) FILTER (WHERE iu <> iv) AS crossing, count(*) FILTER (WHERE NOT iu AND NOT iv) AS outside FROM a JOIN (SELECT q.comm_id, e.t, e.u, e.v, e.u IN (SELECT x FROM m WHERE m.comm_id = q.comm_id) AS iu, e.v IN (SELECT x FROM m WHERE m.comm_id = q.comm_id) AS iv
  FROM {ora.EDGES['planted']} e, (SELECT DISTINCT comm_id FROM m) q) z ON z.comm_id = a.comm_id AND z.t = a.t GROUP BY a.comm_id, a.t)"""
add("temporal_separability", lambda s, d: ql.temporal_separability(w.planted(s, d), _planted_comms(s)).select("comm_id", F.round("separability", 9).alias("separability"), "silent"), _COMM + " SELECT comm_id, round(avg(CASE WHEN crossing > 0 THEN inside / 6.0 / crossing END), 9) AS separability, CAST(count(*) FILTER (WHERE crossing = 0) AS BIGINT) AS silent FROM c GROUP BY comm_id")
add("temporal_conductance", lambda s, d: ql.temporal_conductance(w.planted(s, d), _planted_comms(s)).select("comm_id", F.round("conductance", 9).alias("conductance")), _COMM + " SELECT comm_id, round(sum(crossing) / least(sum(inside) + sum(crossing), sum(outside)), 9) AS conductance FROM c GROUP BY comm_id")


@named()
def member_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """Planted members against what the search finds, by dropout of their timestamps."""
    out = None
    for drop in (0, 10):
        e = cut(w.planted(spark, d, drop))
        q = _asked(spark, (0, 5), (3, 5), (6, 5))
        found = se.search(e, q, w.WEEKS, "ib_vertex", eps=0.2, detector="spectral").where("rank = 1").select(F.col("query_id").alias("comm_id"), "members")
        got = ql.member_accuracy(found, _planted_comms(spark)).select(F.lit(drop).alias("dropout"), "*")
        out = got if out is None else out.union(got)
    return out


for _n, _f in relational.PLANS.items():
    add(_n, _f, relational.SQL[_n])
for _n, _f in EXPERIMENTS.items():
    add(_n, _f)


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Most recurring communities around a few suppliers, by month."""
    ship_package(spark)
    e = cut(w.supplier_month(spark, d))
    q = w.sample_queries(e, 7, 3)
    return se.search(e, q, w.MONTHS, "ib_vertex", eps=0.2, detector="spectral", budget=30_000).select("query_id", "q", "score", "period", "blocks", joined("members").alias("members"), joined("series").alias("series"), "rank", "status")


def queries() -> dict[str, Query]:
    return dict(PLANS)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
