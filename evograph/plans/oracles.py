"""DuckDB SQL: the shared derivation as common table expressions, made independently of the Spark path (a recursive closure for each
threshold instead of the single pass)."""

from __future__ import annotations

import re

from evograph.functions import text
from evograph.plans.fixture import BETAS, LEAST_BIGRAM, LEAST_NPMI

_BETAS = ", ".join(f"({i}, {b}::DOUBLE)" for i, b in enumerate(BETAS))

DOCS = "d AS MATERIALIZED (SELECT doc_id, text, lang, source, CAST(1998 + (doc_id + doc_id // 20) % 20 AS INTEGER) AS pub_year FROM documents)"

_ALL_STOPS = ", ".join(f"'{w}'" for w in text.ALL_STOP_WORDS)
_STEMMED = " ".join(f"WHEN lang = '{k}' THEN list_transform(raw, lambda t: regexp_replace(t, '^(.{{{text.LEAST_STEM},}}?)(?:{'|'.join(v)})$', '\\1'))" for k, v in text.ENDINGS.items())

PREPARED = f"""{DOCS},
tk AS MATERIALIZED (SELECT doc_id, pub_year, source, lang, list_filter(regexp_extract_all(lower(text), '[a-zà-ÿ]{{3,}}'), lambda t: t NOT IN ({_ALL_STOPS})) AS raw FROM d),
st AS MATERIALIZED (SELECT doc_id, pub_year, source, CASE {_STEMMED} ELSE raw END AS w FROM tk),
uni AS MATERIALIZED (SELECT term, count(*) AS n FROM (SELECT unnest(w) AS term FROM st) GROUP BY 1),
nbr AS MATERIALIZED (SELECT doc_id, pub_year, source, w[i] AS a, w[i + 1] AS b FROM st, unnest(range(1, len(w))) AS r(i)),
col AS MATERIALIZED (SELECT a || '_' || b AS bigram, n, round(ln(share / ((na / (SELECT sum(n) FROM uni)) * (nb / (SELECT sum(n) FROM uni)))) / -ln(share), 6) AS npmi FROM
    (SELECT a, b, p.n, x.n AS na, y.n AS nb, p.n / (SELECT count(*) FROM nbr) AS share FROM (SELECT a, b, count(*) AS n FROM nbr GROUP BY ALL HAVING count(*) >= {LEAST_BIGRAM}) p JOIN uni x ON x.term = a JOIN uni y ON y.term = b)),
colloc AS MATERIALIZED (SELECT * FROM col WHERE npmi >= {LEAST_NPMI})"""

CHAIN = f"""WITH RECURSIVE {PREPARED},
tok AS (SELECT doc_id, pub_year, source, unnest(w) AS term FROM st UNION ALL SELECT doc_id, pub_year, source, a || '_' || b FROM nbr SEMI JOIN colloc ON colloc.bigram = a || '_' || b),
dt AS MATERIALIZED (SELECT doc_id, pub_year, source, term, count(*) AS tf FROM tok GROUP BY ALL),
vocab AS MATERIALIZED (SELECT term, count(*) AS df, sum(tf)::BIGINT AS cf FROM dt GROUP BY term HAVING count(*) >= 4 AND count(*) <= 0.25 * (SELECT count(*) FROM documents)),
pt AS (SELECT period::INTEGER AS period, dt.* FROM dt SEMI JOIN vocab USING (term) JOIN range(10) AS r(period) ON pub_year >= 1998 + 2 * period AND pub_year < 2001 + 2 * period),
tt AS MATERIALIZED (SELECT topic_id, term, weight FROM (SELECT *, row_number() OVER (PARTITION BY topic_id ORDER BY weight DESC, term) AS r FROM
    (SELECT period * 4294967296 + CAST(substr(source, 4) AS BIGINT) AS topic_id, term, sum(tf)::BIGINT AS weight FROM pt GROUP BY ALL)) WHERE r <= 30),
nrm AS (SELECT topic_id, sqrt(sum(weight * weight)) AS norm FROM tt GROUP BY topic_id),
met AS (SELECT a.topic_id AS t1, b.topic_id AS t2, sum(a.weight * b.weight) AS dot, count(*) AS shared FROM tt a JOIN tt b ON a.term = b.term AND a.topic_id < b.topic_id GROUP BY ALL),
cos AS MATERIALIZED (SELECT t1, t2, round(dot / (n1.norm * n2.norm), 6) AS sim, shared FROM met JOIN nrm n1 ON n1.topic_id = t1 JOIN nrm n2 ON n2.topic_id = t2),
sim AS MATERIALIZED (SELECT t1, t2, sim FROM cos WHERE t1 >> 32 < t2 >> 32),
graph AS MATERIALIZED (SELECT t1, t2, sim FROM sim WHERE sim > 0 AND (t2 >> 32) = (t1 >> 32) + 1),
beta AS (SELECT * FROM (VALUES {_BETAS}) AS b(beta_idx, beta)),
tc AS (SELECT t1, t2, beta_idx FROM graph JOIN beta ON sim >= beta
    UNION SELECT tc.t1, g.t2, tc.beta_idx FROM tc JOIN graph g ON tc.t2 = g.t1 JOIN beta b ON b.beta_idx = tc.beta_idx WHERE g.sim >= b.beta),
fut AS MATERIALIZED (SELECT e.*, coalesce(s.sim, 0) AS ps, ((y >> 32) - ("pivot" >> 32))::INTEGER AS d FROM (
    SELECT t1 AS pivot, t1 AS x, t2 AS y, sim AS rs, beta_idx FROM graph JOIN beta ON sim >= beta
    UNION ALL SELECT tc.t1, g.t1, g.t2, g.sim, b.beta_idx FROM tc JOIN graph g ON tc.t2 = g.t1 JOIN beta b ON b.beta_idx = tc.beta_idx WHERE g.sim >= b.beta) e
    LEFT JOIN sim s ON s.t1 = e.pivot AND s.t2 = e.y),
past AS MATERIALIZED (SELECT e.*, coalesce(s.sim, 0) AS ps, (("pivot" >> 32) - (x >> 32))::INTEGER AS d FROM (
    SELECT t2 AS pivot, t1 AS x, t2 AS y, sim AS rs, beta_idx FROM graph JOIN beta ON sim >= beta
    UNION ALL SELECT tc.t2, g.t1, g.t2, g.sim, b.beta_idx FROM tc JOIN graph g ON tc.t1 = g.t2 JOIN beta b ON b.beta_idx = tc.beta_idx WHERE g.sim >= b.beta) e
    LEFT JOIN sim s ON s.t1 = e.x AND s.t2 = e.pivot)"""


def _metrics(name: str, edges: str, other: str, hub: str, split: str, conv: str) -> str:
    m = lambda c: f"CAST(round({c} * 1000000) AS BIGINT)"
    gap = lambda total, n: f"(2 * (1000000 * {n} - {total}) + {n}) // (2 * {n}) / 1000000"
    return f"""{name} AS MATERIALIZED (SELECT a.pivot, a.beta_idx, live, {gap("rs", "n_edges")} AS revol, {gap("pe", "n_edges")} AS pevol_edge,
    {gap("pt", "n_topics")} AS pevol_topic, {gap("(1000000 + pt)", "(n_topics + 1)")} AS pevol_incl, round(n_edges / {split}, 6) AS split, round(n_edges / {conv}, 6) AS conv, n_edges, n_topics
    FROM (SELECT pivot, beta_idx, max(d) AS live, sum({m("rs")}) AS rs, sum({m("ps")}) AS pe, count(*) AS n_edges, count(DISTINCT {other}) AS n_topics, count(DISTINCT {hub}) AS n_hubs FROM {edges} GROUP BY ALL) a
    JOIN (SELECT pivot, beta_idx, sum({m("ps")}) AS pt FROM (SELECT DISTINCT pivot, beta_idx, {other}, ps FROM {edges}) GROUP BY ALL) b USING (pivot, beta_idx))"""


MEASURES = CHAIN + ",\n" + _metrics("mf", "fut", "y", "x", "n_hubs", "n_topics") + ",\n" + _metrics("mp", "past", "x", "y", "n_topics", "n_hubs")

LABELS = MEASURES + """,
lab AS MATERIALIZED (SELECT topic_id, list(term ORDER BY weight DESC, term) AS labels FROM (SELECT *, row_number() OVER (PARTITION BY topic_id ORDER BY weight DESC, term) AS r FROM tt) WHERE r <= 10 GROUP BY topic_id),
lf AS MATERIALIZED (SELECT DISTINCT pivot, beta_idx, unnest(labels) AS l FROM (SELECT DISTINCT pivot, beta_idx, y FROM fut) JOIN lab ON topic_id = y),
lp AS MATERIALIZED (SELECT DISTINCT pivot, beta_idx, unnest(labels) AS l FROM (SELECT DISTINCT pivot, beta_idx, x FROM past) JOIN lab ON topic_id = x),
keys AS MATERIALIZED (SELECT DISTINCT pivot, beta_idx FROM fut UNION SELECT DISTINCT pivot, beta_idx FROM past),
fl AS MATERIALIZED (SELECT o.*, lf.l IS NOT NULL AS f, lp.l IS NOT NULL AS p FROM (SELECT k.pivot, k.beta_idx, unnest(labels) AS l FROM keys k JOIN lab ON topic_id = k.pivot) o
    LEFT JOIN lf ON lf.pivot = o.pivot AND lf.beta_idx = o.beta_idx AND lf.l = o.l LEFT JOIN lp ON lp.pivot = o.pivot AND lp.beta_idx = o.beta_idx AND lp.l = o.l),
cls AS MATERIALIZED (SELECT pivot, beta_idx, coalesce(string_agg(l, '|' ORDER BY l) FILTER (f AND p), '') AS stable, coalesce(string_agg(l, '|' ORDER BY l) FILTER (f AND NOT p), '') AS emerging,
    coalesce(string_agg(l, '|' ORDER BY l) FILTER (p AND NOT f), '') AS decaying, coalesce(string_agg(l, '|' ORDER BY l) FILTER (NOT f AND NOT p), '') AS specific FROM fl GROUP BY ALL),
pv AS MATERIALIZED (SELECT k.pivot, k.beta_idx, (k."pivot" >> 32)::INTEGER AS period, coalesce(mf.live, 0) AS live_future, coalesce(mp.live, 0) AS live_past,
    mf.revol AS revol_future, mp.revol AS revol_past, mf.pevol_edge AS pevol_future, mp.pevol_edge AS pevol_past, mf.split AS split_future, mp.split AS split_past, mf.conv AS conv_future, mp.conv AS conv_past,
    string_split(stable, '|') AS stable, string_split(emerging, '|') AS emerging, string_split(decaying, '|') AS decaying, string_split(specific, '|') AS specific, labels
    FROM keys k LEFT JOIN mf USING (pivot, beta_idx) LEFT JOIN mp USING (pivot, beta_idx) JOIN cls USING (pivot, beta_idx) JOIN lab ON lab.topic_id = k.pivot)"""


def _named(sql: str) -> str:
    """DuckDB takes a bare `pivot` for its statement of that name."""
    return re.sub(r'(?<![\w"])pivot(?![\w"])', '"pivot"', sql)


def docs(tail: str) -> str:
    return f"WITH {DOCS}\n{tail}"


def prepared(tail: str) -> str:
    return f"WITH {PREPARED}\n{tail}"


def values(rows: list[tuple], columns: str) -> str:
    """Literal rows."""
    show = lambda x: f"'{x}'" if isinstance(x, str) else str(x).lower() if isinstance(x, bool) else str(x)
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(show, r)) + ')' for r in rows)}) AS t({columns})"


def chain(tail: str) -> str:
    return _named(f"{CHAIN}\n{tail}")


def measures(tail: str) -> str:
    return _named(f"{MEASURES}\n{tail}")


def labels(tail: str) -> str:
    return _named(f"{LABELS}\n{tail}")


def pivots_where(predicate: str) -> str:
    return labels(f"SELECT pivot, beta_idx FROM pv WHERE {predicate}")


def reaching(predicate: str, side: str) -> str:
    """The pivots with a topic on that side for which the predicate holds at the same threshold."""
    own, other = ("t1", "t2") if side == "future" else ("t2", "t1")
    return f"(pivot, beta_idx) IN (SELECT tc.{own}, tc.beta_idx FROM tc JOIN pv q ON q.pivot = tc.{other} AND q.beta_idx = tc.beta_idx WHERE {predicate})"
