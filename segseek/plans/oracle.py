"""SQL twins (for DuckDB) of the session's stages, as one chain of common table expressions."""

from __future__ import annotations

from segseek.functions import lexer
from segseek.sources import star


def random_rank(seed: int = 7) -> str:
    return f"row_number() OVER (ORDER BY md5('{seed}:' || CAST(site AS VARCHAR)), site)"


EVERY = "SELECT site, row_number() OVER (ORDER BY site) AS rank FROM sites"


def searched(keywords: str, k: int = 100) -> str:
    """The k best sites by BM25 over the descriptions of their root and order pages."""
    return f"""
SELECT site, rank FROM (
  SELECT p.site, row_number() OVER (ORDER BY round(sum(ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * length / mean))), 6) DESC, p.site) AS rank
  FROM sp p JOIN (SELECT term, count(*) AS df FROM sp GROUP BY term) d ON d.term = p.term JOIN sl l ON l.site = p.site CROSS JOIN (SELECT count(*) AS n, avg(length) AS mean FROM sl)
  WHERE p.term IN {tuple(keywords.split()) if " " in keywords else f"('{keywords}')"} GROUP BY p.site) WHERE rank <= {k}"""


POSTINGS = f"""
sp AS MATERIALIZED (SELECT term, site, count(*) AS tf FROM (SELECT site, unnest({lexer.nav_terms_sql('description', stem=False)}) AS term FROM star_elements WHERE page_id % 4 <> 2) GROUP BY ALL),
sl AS MATERIALIZED (SELECT site, sum(tf) AS length FROM sp GROUP BY site),"""
#: Where the true segments of each requirement lie: price tables, shipping lists of returned lines, promotional parts.
TRUTH = {
    "qr1": "SELECT * FROM star_truth",
    "qr2": "SELECT site, o_orderkey * 4 + 1 AS page_id, 3 AS element_id, 2 AS level, CAST(k AS BIGINT) AS k FROM goal WHERE returned = 1",
    "qr3": "SELECT DISTINCT l.site, p_partkey * 4 + 2 AS page_id, 1 AS element_id, 3 AS level, CAST(p_partkey AS BIGINT) AS k FROM line l JOIN part ON p_partkey = l_partkey JOIN ord o ON o.o_orderkey = l.o_orderkey WHERE p_type LIKE 'PROMO%' AND status = 'F'",
}


def session(select: str, mode: str = "both", agg: str = "max", cap: int | None = 10, n: int = 9, strategy: str = "sequential", top: float = 0.5, scope: str = "all_other", oov: str = "smooth", hits: str = EVERY, target: str = "qr1") -> str:
    keys = "site, page_id, element_id"
    chosen = "rank" if strategy == "sequential" else random_rank()
    same = "e.site = {0}.site AND e.page_id = {0}.page_id"
    links = {
        "both": "SELECT site, page_id, -round(w, 9) AS r, 1 AS t, element_id AS n, dst_page AS dst, NULL::INT AS el FROM ew WHERE kind = 'link' AND dst_page IS NOT NULL AND w > 0",
        "dfs": "SELECT site, page_id, CAST(0 AS DOUBLE) AS r, 1 AS t, element_id AS n, dst_page AS dst, NULL::INT AS el FROM ew WHERE kind = 'link' AND dst_page IS NOT NULL",
        "segments_only": "SELECT site, page_id, CAST(0 AS DOUBLE) AS r, 1 AS t, element_id AS n, dst_page AS dst, NULL::INT AS el FROM ew WHERE 1 = 0",
        "bayes_only": "SELECT e.site, e.page_id, -round(o.odds, 9) AS r, 1 AS t, e.element_id AS n, e.dst_page AS dst, NULL::INT AS el FROM ew e JOIN lodds o ON o.site = e.site AND o.page_id = e.page_id AND o.element_id = e.element_id WHERE e.kind = 'link' AND o.odds > 0",
    }
    links |= {"links_only": links["both"], "nav_only": links["both"], "bfs": links["dfs"]}
    rank = {"both": "-seg", "nav_only": "-seg", "links_only": "1.0"}.get(mode, "-1e300")
    tested = "best" if mode in ("both", "nav_only", "links_only") else "(SELECT DISTINCT site, page_id, NULL::INT AS top, 0.0 AS seg FROM el)"
    answer = "b.top" if mode == "nav_only" else "a.el"
    push = "list_concat(stack[2:], coalesce(agenda, []))" if mode == "bfs" else "list_concat(coalesce(agenda, []), stack[2:])"
    room = "true" if cap is None else f"len(visited) < {cap}"
    disjoint = "AND (m.element_id = e.element_id OR NOT ((e.lft < o.lft AND e.rgt > o.rgt) OR (e.lft > o.lft AND e.rgt < o.rgt)))" if scope == "disjoint" else ""

    known = "WHERE p.feature IS NOT NULL OR q.feature IS NOT NULL" if oov == "drop" else ""

    def odds(name: str, kind: str, text: str) -> str:
        return f"""
{name}_bag AS MATERIALIZED (SELECT {keys}, f.feature AS feature, count(*) AS times FROM (SELECT {keys}, unnest({lexer.features_sql(text)}) AS f FROM el WHERE kind = '{kind}') GROUP BY ALL),
{name}_sum AS MATERIALIZED (
  SELECT b.site, b.page_id, b.element_id, sum(times * (ln((1 + coalesce(p.n, 0)) / (v + m1)) - ln((1 + coalesce(q.n, 0)) / (v + m0)))) AS s
  FROM {name}_bag b CROSS JOIN mass LEFT JOIN cls p ON p.feature = b.feature AND p.class = 1 LEFT JOIN cls q ON q.feature = b.feature AND q.class = 0 {known} GROUP BY ALL),
{name} AS MATERIALIZED (SELECT e.site, e.page_id, e.element_id, e.lft, e.rgt, ln(m1) - ln(m0) + coalesce(s, 0) AS odds FROM el e CROSS JOIN mass
  LEFT JOIN {name}_sum b ON {same.format('b')} AND e.element_id = b.element_id WHERE e.kind = '{kind}')"""

    return f"""
WITH RECURSIVE {star.duck()},{POSTINGS if hits != EVERY else ''}
hits AS MATERIALIZED (SELECT site, rank, {chosen} AS pick FROM ({hits})),
el AS MATERIALIZED (SELECT e.*, h.pick FROM star_elements e JOIN hits h ON h.site = e.site),
tr AS MATERIALIZED (SELECT t.*, h.pick FROM ({TRUTH[target]}) t JOIN hits h ON h.site = t.site),
goal1 AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY site ORDER BY level, k, page_id, element_id) AS r FROM tr) WHERE r = 1 AND pick <= {n}),
up1 AS MATERIALIZED (SELECT * FROM (
  SELECT g.site, g.level, l.page_id, l.element_id, row_number() OVER (PARTITION BY g.site ORDER BY l.page_id, l.element_id) AS r
  FROM goal1 g JOIN el l ON l.site = g.site AND l.kind = 'link' AND l.dst_page = g.page_id WHERE g.level > 1) WHERE r = 1),
steps AS (
  SELECT site, level AS i, level AS d, page_id, element_id FROM goal1 UNION ALL
  SELECT site, level - 1, level, page_id, element_id FROM up1 UNION ALL
  SELECT site, 1, 3, page_id, element_id FROM (
    SELECT u.site, l.page_id, l.element_id, row_number() OVER (PARTITION BY u.site ORDER BY l.page_id, l.element_id) AS r
    FROM up1 u JOIN el l ON l.site = u.site AND l.kind = 'link' AND l.dst_page = u.page_id WHERE u.level = 3) WHERE r = 1),
comp AS MATERIALIZED (
  SELECT s.site, s.i, s.d, e.page_id, e.element_id, e.description, row_number() OVER (PARTITION BY s.site, s.i ORDER BY e.lft, e.rgt DESC) AS j, count(*) OVER (PARTITION BY s.site, s.i) AS n_i
  FROM steps s JOIN el o ON o.site = s.site AND o.page_id = s.page_id AND o.element_id = s.element_id
  JOIN el e ON {same.format('s')} AND e.lft <= o.lft AND e.rgt >= o.rgt AND (e.kind = 'segment' OR (e.lft = o.lft AND e.rgt = o.rgt))),
weighted AS (SELECT *, (i - 1.0) / d + j * 1.0 / (d * n_i) AS w FROM comp),
script AS (SELECT unnest(t) AS term, w / len(t) AS w FROM (SELECT {lexer.nav_terms_sql('description')} AS t, w FROM weighted)),
nav AS MATERIALIZED (SELECT term, sum(w) AS weight, count(*) AS n_obs FROM script GROUP BY term),
navtop AS MATERIALIZED (SELECT term, weight FROM (SELECT *, rank() OVER (ORDER BY round(weight, 9) DESC) AS r, count(*) OVER () AS c FROM nav) WHERE r <= ceil({top} * c)),
et AS (SELECT DISTINCT {keys}, unnest({lexer.nav_terms_sql('description')}) AS term FROM el),
hit AS (SELECT {keys}, {agg}(weight) AS w FROM et JOIN navtop USING (term) GROUP BY ALL),
ew AS MATERIALIZED (SELECT e.site, e.page_id, e.element_id, e.kind, e.lft, e.rgt, e.dst_page, e.pick, coalesce(h.w, 0) AS w FROM el e LEFT JOIN hit h ON {same.format('h')} AND e.element_id = h.element_id),
smp AS (SELECT e.content, CASE WHEN m.element_id = e.element_id THEN 1 ELSE 0 END AS label FROM el e JOIN goal1 m ON {same.format('m')}
  JOIN el o ON o.site = m.site AND o.page_id = m.page_id AND o.element_id = m.element_id WHERE e.kind = 'segment' {disjoint}),
cls AS MATERIALIZED (SELECT f.feature AS feature, label AS class, count(*) AS n FROM (SELECT label, unnest({lexer.features_sql('content')}) AS f FROM smp) GROUP BY ALL),
mass AS MATERIALIZED (SELECT count(DISTINCT feature) AS v, sum(n) FILTER (class = 1) AS m1, sum(n) FILTER (class = 0) AS m0 FROM cls),
{odds('odds', 'segment', 'content')},
{odds('lodds', 'link', 'description')},
ans AS MATERIALIZED (SELECT site, page_id, element_id AS el, odds FROM (SELECT *, row_number() OVER (PARTITION BY site, page_id ORDER BY round(odds, 9) DESC, rgt - lft, lft, element_id) AS r FROM odds WHERE odds > 0) WHERE r = 1),
best AS MATERIALIZED (SELECT site, page_id, element_id AS top, round(w, 9) AS seg FROM (SELECT *, row_number() OVER (PARTITION BY site, page_id ORDER BY round(w, 9) DESC, element_id) AS r FROM ew WHERE kind = 'segment' AND w > 0) WHERE r = 1),
ops AS ({links[mode]} UNION ALL
  SELECT b.site, b.page_id, {rank}, 0, -1, b.page_id, {answer} FROM {tested} b LEFT JOIN ans a ON a.site = b.site AND a.page_id = b.page_id),
agenda AS MATERIALIZED (SELECT site, page_id, list({{'t': t, 'dst': dst, 'el': el}} ORDER BY r, t, n) AS agenda FROM ops GROUP BY site, page_id),
walk(site, stack, visited, page_id, element_id) AS (
  SELECT site, [{{'t': 1, 'dst': site * 4, 'el': NULL::INT}}], []::BIGINT[], NULL::BIGINT, NULL::INT FROM hits WHERE pick > {n}
  UNION ALL
  SELECT w.site,
    CASE WHEN stack[1].t = 1 AND go THEN {push} ELSE stack[2:] END,
    CASE WHEN stack[1].t = 1 AND go THEN list_append(visited, stack[1].dst) ELSE visited END,
    CASE WHEN stack[1].t = 0 AND stack[1].el IS NOT NULL THEN stack[1].dst END, CASE WHEN stack[1].t = 0 THEN stack[1].el END
  FROM (SELECT *, NOT list_contains(visited, stack[1].dst) AND {room} AS go FROM walk WHERE len(stack) > 0 AND element_id IS NULL) w
  LEFT JOIN agenda a ON a.site = w.site AND a.page_id = w.stack[1].dst AND w.stack[1].t = 1),
results AS MATERIALIZED (SELECT site, CASE WHEN element_id IS NULL THEN 'Not Found' ELSE 'Found' END AS outcome, page_id, element_id, CAST(len(visited) AS INT) AS visited FROM walk WHERE len(stack) = 0 OR element_id IS NOT NULL),
judged AS MATERIALIZED (
  SELECT r.*, g.level, CASE WHEN outcome = 'Found' AND EXISTS (SELECT 1 FROM tr t WHERE t.site = r.site AND t.page_id = r.page_id AND t.element_id = r.element_id) THEN 'RF'
    WHEN outcome = 'Found' THEN 'WF' WHEN g.level IS NULL THEN 'RN' ELSE 'WN' END AS verdict
  FROM results r LEFT JOIN (SELECT site, min(level) AS level FROM tr GROUP BY site) g ON g.site = r.site)
{select}"""
