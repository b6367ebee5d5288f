"""DuckDB SQL for the registered queries: the same definitions, written a second time."""

from __future__ import annotations

from recurgraph.sources.workloads import PLANTED, WORKED

_DATE = "CAST(o_orderdate AS DATE)"
_WEEK = f"CAST(floor(date_diff('day', DATE '1995-01-01', {_DATE}) / 7) + 1 AS INTEGER)"
_MONTH = f"CAST((year({_DATE}) - 1995) * 12 + month({_DATE}) AS INTEGER)"
_DAY = f"CAST(date_diff('day', DATE '1995-01-01', {_DATE}) + 1 AS INTEGER)"


def _paired(members: str) -> str:
    return f"(WITH m AS ({members}) SELECT DISTINCT a.t, a.x AS u, b.x AS v FROM m a JOIN m b ON a.t = b.t AND a.g = b.g AND a.x < b.x)"


def _lines(member: str, when: str) -> str:
    return _paired(f"SELECT DISTINCT {when} AS t, l_orderkey AS g, CAST({member} AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey")


def _nations(when: str) -> str:
    return f"""(SELECT DISTINCT {when} AS t, CAST(least(c_nationkey, s_nationkey) AS BIGINT) AS u, CAST(greatest(c_nationkey, s_nationkey) AS BIGINT) AS v
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey)"""


def _planted() -> str:
    rows = ", ".join(f"({t}, '{n}', {x})" for n, (members, ts) in PLANTED.items() for t in ts for x in members)
    return f"(SELECT * FROM {_lines('l_suppkey', _WEEK)} UNION SELECT * FROM {_paired(f'SELECT CAST(t AS INTEGER) AS t, g, CAST(x AS BIGINT) AS x FROM (VALUES {rows}) p(t, g, x)')})"


EDGES = {
    "supplier_week": _lines("l_suppkey", _WEEK),
    "supplier_month": _lines("l_suppkey", _MONTH),
    "part_month": _lines("l_partkey", _MONTH),
    "nation_week": _nations(_WEEK),
    "nation_day": _nations(_DAY),
    "customer_supplier_month": f"(SELECT DISTINCT {_MONTH} AS t, least(2 * o_custkey, 2 * l_suppkey + 1) AS u, greatest(2 * o_custkey, 2 * l_suppkey + 1) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey)",
    "user_day": _paired("SELECT DISTINCT CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) + 1 AS INTEGER) AS t, event_type || date_trunc('hour', ts)::VARCHAR AS g, CAST(user_id AS BIGINT) AS x FROM events WHERE user_id IS NOT NULL"),
    "planted": _planted(),
    "token_turn": """(WITH w AS (SELECT CAST(turn + 1 AS INTEGER) AS t, [('0x' || substr(md5(x), 1, 8))::BIGINT FOR x IN string_split(lower(text), ' ') IF x <> ''] AS w FROM conversations WHERE turn IS NOT NULL AND text IS NOT NULL),
    p AS (SELECT t, w, UNNEST(range(1, len(w))) AS i FROM w) SELECT DISTINCT t, least(w[i], w[i + 1]) AS u, greatest(w[i], w[i + 1]) AS v FROM p WHERE w[i] <> w[i + 1])""",
    "brand_year": """(WITH m AS (SELECT DISTINCT CAST(year(o_orderdate) - 1994 AS INTEGER) AS t, l_orderkey AS g, CAST(substr(p_brand, 7) AS BIGINT) AS x FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey),
    c AS (SELECT a.t, a.x AS u, b.x AS v, count(*) AS n FROM m a JOIN m b ON a.t = b.t AND a.g = b.g AND a.x < b.x GROUP BY a.t, a.x, b.x)
    SELECT t, u, v FROM (SELECT *, n * count(*) OVER (PARTITION BY t) > sum(n) OVER (PARTITION BY t) AS much FROM c) WHERE much)""",
    "worked": "(SELECT CAST(t AS INTEGER) AS t, CAST(u AS BIGINT) AS u, CAST(v AS BIGINT) AS v FROM (VALUES " + ", ".join(f"({t}, {e[0]}, {e[1]})" for t, es in WORKED.items() for e in es.split()) + ") w(t, u, v))",
}


def arcs(name: str, where: str = "TRUE") -> str:
    e = EDGES[name]
    return f"(WITH e AS (SELECT * FROM {e} WHERE {where}) SELECT t, u, v FROM e UNION ALL SELECT t, v, u FROM e)"


def core(name: str, k: int, where: str = "TRUE", rounds: int = 25) -> str:
    """(t, u) of the k-cores: arcs lose ends of small degree, a fixed number of rounds."""
    return f"""(WITH RECURSIVE p(r, t, u, v) AS (SELECT 0, t, u, v FROM {arcs(name, where)}
      UNION ALL SELECT r + 1, t, u, v FROM (SELECT r, t, u, v, count(*) OVER (PARTITION BY t, u) AS du, count(*) OVER (PARTITION BY t, v) AS dv FROM p) WHERE du >= {k} AND dv >= {k} AND r < {rounds})
    SELECT DISTINCT t, u FROM p WHERE r = {rounds})"""


def joint(name: str, cands: str, k: str = "k", where: str = "TRUE", rounds: int = 25) -> str:
    """(cand, u) of the joint cores of ``cands(cand, n, k, t)``.

    Arcs are kept while both ends reach degree k at all n timestamps; a sum of 1 / degree
    over the arcs of a vertex counts its timestamps.
    """
    return f"""(WITH RECURSIVE c AS ({cands}), p(r, cand, n, k, t, u, v) AS (SELECT 0, c.cand, c.n, c.k, a.t, a.u, a.v FROM c JOIN {arcs(name, where)} a ON a.t = c.t
      UNION ALL SELECT r + 1, cand, n, k, t, u, v FROM (SELECT *, round(sum(CASE WHEN du >= k THEN 1.0 / du ELSE 0 END) OVER (PARTITION BY cand, u)) AS nu, round(sum(CASE WHEN dv >= k THEN 1.0 / dv ELSE 0 END) OVER (PARTITION BY cand, v)) AS nv
        FROM (SELECT *, count(*) OVER (PARTITION BY cand, t, u) AS du, count(*) OVER (PARTITION BY cand, t, v) AS dv FROM p) x) y WHERE nu = n AND nv = n AND r < {rounds})
    SELECT DISTINCT cand, u FROM p WHERE r = {rounds})"""


def runs(series: str, eps: float) -> str:
    """(sid, p, start, blocks, first_active) of ``series(sid, len, ts)``, all periods: maximal
    windows of blocks whose pairs are all similar."""
    return f"""(WITH s AS ({series}), grid AS (
      SELECT sid, ts, p, ph, i, [t - 1 - ph - i * p FOR t IN ts IF t - 1 - ph - i * p >= 0 AND t - 1 - ph - i * p < p] AS off
      FROM (SELECT sid, ts, p, ph, UNNEST(range(0, CAST(floor((len - ph) / p) AS BIGINT))) AS i FROM (SELECT sid, len, ts, p, UNNEST(range(0, p)) AS ph FROM (SELECT sid, len, ts, UNNEST(range(2, CAST(floor(len / 2) AS BIGINT) + 1)) AS p FROM s)))),
    pair AS (SELECT a.sid, a.p, a.ph, a.i, b.i AS j FROM grid a JOIN grid b ON a.sid = b.sid AND a.p = b.p AND a.ph = b.ph AND a.i < b.i
      WHERE len(a.off) > 0 AND len(b.off) > 0 AND len(list_intersect(a.off, b.off)) >= {eps} * len(list_distinct(list_concat(a.off, b.off))) - 1e-12),
    win AS (SELECT w.sid, w.p, w.ph, w.i AS lo, w.j AS hi FROM pair w JOIN pair q ON w.sid = q.sid AND w.p = q.p AND w.ph = q.ph AND q.i >= w.i AND q.j <= w.j
      GROUP BY w.sid, w.p, w.ph, w.i, w.j HAVING count(*) = (w.j - w.i + 1) * (w.j - w.i) / 2),
    top AS (SELECT * FROM win a WHERE NOT EXISTS (SELECT 1 FROM win b WHERE a.sid = b.sid AND a.p = b.p AND a.ph = b.ph AND b.lo <= a.lo AND b.hi >= a.hi AND (b.lo < a.lo OR b.hi > a.hi)))
    SELECT top.sid, CAST(top.p AS INTEGER) AS p, CAST(top.ph + top.lo * top.p + 1 AS INTEGER) AS start, CAST(top.hi - top.lo + 1 AS INTEGER) AS blocks, CAST(top.ph + top.lo * top.p + 1 + list_min(g.off) AS INTEGER) AS first_active
    FROM top JOIN grid g ON g.sid = top.sid AND g.p = top.p AND g.ph = top.ph AND g.i = top.lo)"""


def text(values: str, order: str) -> str:
    return f"array_to_string(list({values} ORDER BY {order}), ',')"


#: Candidates of the worked example: every set of at least two timestamps.
_MASKS = "SELECT m AS cand, bit_count(m) AS n, 2 AS k, CAST(t AS INTEGER) AS t FROM (SELECT UNNEST(range(3, 1024)) AS m) JOIN (SELECT UNNEST(range(1, 11)) AS t) ON (m >> (t - 1)) & 1 = 1 WHERE bit_count(m) >= 2"


def worked_record(q: int = 2) -> str:
    """(members, series list) of the joint cores around q of the worked example."""
    return f"""(WITH c AS ({_MASKS}), j AS (SELECT * FROM {joint('worked', _MASKS)}), g AS (SELECT cand, {text('u', 'u')} AS members FROM j GROUP BY cand HAVING bool_or(u = {q}))
    SELECT members, list(DISTINCT t ORDER BY t) AS ts FROM g JOIN c USING (cand) GROUP BY members)"""


def brand_record(q: int, k: int) -> str:
    """(members, series list) of the joint cores around q of the brands by year."""
    masks = f"SELECT m AS cand, bit_count(m) AS n, {k} AS k, CAST(t AS INTEGER) AS t FROM (SELECT UNNEST(range(3, 128)) AS m) JOIN (SELECT UNNEST(range(1, 8)) AS t) ON (m >> (t - 1)) & 1 = 1 WHERE bit_count(m) >= 2"
    return f"""(WITH c AS ({masks}), j AS (SELECT * FROM {joint('brand_year', masks)}), g AS (SELECT cand, {text('u', 'u')} AS members FROM j GROUP BY cand HAVING bool_or(u = {q}))
    SELECT members, list(DISTINCT t ORDER BY t) AS ts FROM g JOIN c USING (cand) GROUP BY members)"""


def worked_search(objective: str, eps: float = 0.8, gamma: float = 0.9) -> str:
    """Best sets of the worked example, all periods."""
    value = {"local": "max(blocks)", "global": "sum(blocks)", "emergent": f"max(pow({gamma}, 10 - first_active) * blocks)"}[objective]
    rec = worked_record()
    return f"""WITH rec AS (SELECT members, ts FROM {rec}), r AS (SELECT * FROM {runs('SELECT members AS sid, 10 AS len, ts FROM rec', eps)}),
    sc AS (SELECT sid AS members, CAST({value} AS DOUBLE) AS score FROM r GROUP BY sid), best AS (SELECT members, score FROM sc WHERE score >= (SELECT max(score) FROM sc) - 1e-12)
    SELECT round(b.score, 9) AS score, b.members, array_to_string(rec.ts, ',') AS series FROM best b JOIN rec USING (members)
    WHERE NOT EXISTS (SELECT 1 FROM best o WHERE o.members <> b.members AND len(list_intersect(string_split(o.members, ','), string_split(b.members, ','))) = len(string_split(b.members, ',')))"""
