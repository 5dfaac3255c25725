"""DuckDB building blocks: graph views, cores of all pairs, frontiers, components."""

from __future__ import annotations

_LINES = "orders JOIN lineitem ON o_orderkey = l_orderkey"
_DOMESTIC = f"{_LINES} JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey AND c_nationkey = s_nationkey"
_HOUR = "CAST(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) * 24 + hour(ts) AS BIGINT)"
PAGE_LINKS = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS key FROM pages"
DOC_WORDS = "SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '([a-z]+)', 1)) AS key FROM documents"


def _coded(pairs: str, id_col: str) -> str:
    return f"SELECT DISTINCT {id_col} AS u, CAST(dense_rank() OVER (ORDER BY key) - 1 AS BIGINT) AS v FROM ({pairs})"


VIEWS = {
    "cust_part": f"SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM {_LINES}",
    "cust_part_returned": f"SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM {_LINES} WHERE l_returnflag = 'R'",
    "part_supp": "SELECT DISTINCT l_partkey AS u, l_suppkey AS v FROM lineitem",
    "cust_supp_domestic": f"SELECT DISTINCT o_custkey AS u, l_suppkey AS v FROM {_DOMESTIC}",
    "cust_part_domestic": f"SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM {_DOMESTIC}",
    "user_prop": "SELECT DISTINCT user_id AS u, CAST(props->>'$.k' AS BIGINT) AS v FROM events",
    "user_hour": f"SELECT DISTINCT user_id AS u, {_HOUR} AS v FROM events WHERE event_type = 'purchase'",
    "page_link": _coded(PAGE_LINKS, "page_id"),
    "order_part": "SELECT DISTINCT l_orderkey AS u, l_partkey AS v FROM lineitem",
    "doc_word": _coded(DOC_WORDS, "doc_id"),
}
G = dict(zip((f"g{i}" for i in range(1, 11)), VIEWS.values()))


def edges(view: str) -> str:
    return G.get(view) or VIEWS[view]


def arcs(view: str) -> str:
    column = "l_partkey" if view == "d1" else "l_suppkey"
    both = "AND a.l_returnflag = 'R' AND b.l_returnflag = 'R'" if view == "d3" else ""
    return f"SELECT DISTINCT a.{column} AS src, b.{column} AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 WHERE a.{column} != b.{column} {both}"


def core(source: str, alpha: int, beta: int, name: str = "core") -> str:
    """CTEs ending in ``name``(u, v): one bi-core by rounds that drop all violators."""
    bad = f"CAST(count(*) OVER (PARTITION BY r, u) < {alpha} OR count(*) OVER (PARTITION BY r, v) < {beta} AS INT) AS bad"
    judged = f"SELECT *, max(bad) OVER (PARTITION BY r) AS worst FROM (SELECT *, {bad} FROM {name}_peel)"
    return f"""
    {name}_peel AS (
      SELECT 0 AS r, u, v FROM ({source})
      UNION ALL
      SELECT r + 1, u, v FROM ({judged}) WHERE bad = 0 AND worst = 1
    ),
    {name} AS (SELECT u, v FROM ({judged}) WHERE worst = 0)"""


def all_cores(source: str) -> str:
    """CTEs ending in core(a, b, u, v): edges of every non-empty bi-core."""
    return f"""
    e AS ({source}),
    peel AS (
      SELECT 0 AS r, a, 1 AS b, u, v FROM (SELECT u, v, count(*) OVER (PARTITION BY u) AS du FROM e), range(1, (SELECT max(c) + 1 FROM (SELECT count(*) AS c FROM e GROUP BY u))) t(a) WHERE du >= a
      UNION ALL
      SELECT r + 1, a, CASE WHEN worst = 0 THEN b + 1 ELSE b END, u, v FROM (
        SELECT *, max(bad) OVER (PARTITION BY a) AS worst FROM (
          SELECT *, CAST(count(*) OVER (PARTITION BY a, u) < a OR count(*) OVER (PARTITION BY a, v) < b AS INT) AS bad FROM peel)) WHERE bad = 0
    ),
    judged AS (SELECT *, CAST(count(*) OVER (PARTITION BY r, a, u) < a OR count(*) OVER (PARTITION BY r, a, v) < b AS INT) AS bad FROM peel),
    core AS (SELECT CAST(a AS INT) AS a, CAST(b AS INT) AS b, u, v FROM (SELECT *, max(bad) OVER (PARTITION BY r, a) AS worst FROM judged) WHERE worst = 0)"""


LEVELS = """
    lev AS (
      SELECT a, 2 * u AS vid, max(b) AS b FROM core GROUP BY a, u
      UNION ALL SELECT a, 2 * v + 1, max(b) FROM core GROUP BY a, v
    )"""

FRONTIER = (
    LEVELS
    + """,
    front AS (SELECT vid, a, b, CAST(row_number() OVER (PARTITION BY vid ORDER BY a) AS INT) AS pos FROM (SELECT *, coalesce(lead(b) OVER (PARTITION BY vid ORDER BY a), 0) AS nb FROM lev) WHERE b > nb),
    dl AS (SELECT max(least(a, b)) AS delta FROM core)"""
)

GAMMA = {
    "alpha": "pred AS (SELECT vid, a, b, pos, coalesce(lag(a) OVER w, 0) AS gamma, 0 AS bar FROM front WINDOW w AS (PARTITION BY vid ORDER BY a))",
    "threshold": "pred AS (SELECT vid, a, b, pos, CASE WHEN a <= delta THEN coalesce(lag(a) OVER w, 0) ELSE coalesce(lead(b) OVER w, 0) END AS gamma, 0 AS bar FROM front, dl WINDOW w AS (PARTITION BY vid ORDER BY a))",
    "bridged": """pred AS (SELECT vid, a, b, pos, CASE WHEN a <= delta THEN coalesce(lag(a) OVER w, 0) ELSE coalesce(lead(b) OVER w, 0) END AS gamma,
      CASE WHEN a > delta THEN coalesce(max(CASE WHEN a <= delta THEN a END) OVER (PARTITION BY vid), 0) ELSE 0 END AS bar FROM front, dl WINDOW w AS (PARTITION BY vid ORDER BY a))""",
}

COMPONENTS = """
    used AS (SELECT DISTINCT a, b FROM front),
    near AS (
      SELECT a, b, 2 * u AS x, 2 * v + 1 AS y FROM core SEMI JOIN used USING (a, b)
      UNION ALL SELECT a, b, 2 * v + 1, 2 * u FROM core SEMI JOIN used USING (a, b)
    ),
    label(a, b, x, l) USING KEY (a, b, x) AS (
      SELECT DISTINCT a, b, x, x FROM near
      UNION
      SELECT n.a, n.b, n.y, min(s.l) FROM label s JOIN near n ON s.a = n.a AND s.b = n.b AND s.x = n.x
      JOIN recurring.label c ON c.a = n.a AND c.b = n.b AND c.x = n.y WHERE s.l < c.l GROUP BY n.a, n.b, n.y
    ),
    placed AS (SELECT f.*, l.l AS comp, concat_ws('|', f.a, f.b, l.l) AS node_id FROM front f JOIN label l ON f.a = l.a AND f.b = l.b AND f.vid = l.x)"""


def labelled(name: str, source: str = "core") -> str:
    """CTEs ending in ``name``(vid, comp) for the edges of a CTE."""
    return f"""
    {name}_near AS (SELECT 2 * u AS x, 2 * v + 1 AS y FROM {source} UNION ALL SELECT 2 * v + 1, 2 * u FROM {source}),
    {name}_label(x, l) USING KEY (x) AS (
      SELECT DISTINCT x, x FROM {name}_near
      UNION
      SELECT n.y, min(s.l) FROM {name}_label s JOIN {name}_near n ON s.x = n.x JOIN recurring.{name}_label c ON c.x = n.y WHERE s.l < c.l GROUP BY n.y
    ),
    {name} AS (SELECT x AS vid, l AS comp FROM {name}_label)"""


def with_(*parts: str) -> str:
    return "WITH RECURSIVE " + ",".join(parts)


def index(view: str, mode: str = "bridged") -> str:
    """CTEs up to members(vid, a, b, pos, comp, node_id, gamma, bar)."""
    gamma = GAMMA[mode].replace("FROM front", "FROM placed").replace("SELECT vid, a, b, pos,", "SELECT vid, a, b, pos, comp, node_id,")
    return ",".join([all_cores(edges(view)), FRONTIER, COMPONENTS, gamma.replace("pred AS", "members AS")])


SIDE = "CASE WHEN vid % 2 = 0 THEN 'U' ELSE 'V' END AS side, vid // 2 AS key"


def dicore(source: str, k: int, l: int) -> str:
    """CTEs ending in core(src, dst): arcs of the (k, l)-core of a directed graph."""
    ends = "SELECT r, x, sum(o) AS o, sum(i) AS i FROM (SELECT r, src AS x, 1 AS o, 0 AS i FROM p UNION ALL SELECT r, dst, 0, 1 FROM p) GROUP BY r, x"
    bad = f"CAST(s.o < {l} OR s.i < {k} OR t.o < {l} OR t.i < {k} AS INT)"
    judged = f"SELECT *, max(bad) OVER (PARTITION BY r) AS worst FROM (SELECT p.r, p.src, p.dst, {bad} AS bad FROM p JOIN ({ends}) s ON s.r = p.r AND s.x = p.src JOIN ({ends}) t ON t.r = p.r AND t.x = p.dst)"
    return f"""p AS (SELECT 0 AS r, src, dst FROM ({source}) UNION ALL SELECT r + 1, src, dst FROM ({judged}) WHERE bad = 0 AND worst = 1),
    core AS (SELECT src, dst FROM ({judged}) WHERE worst = 0)"""


def triangles(source: str) -> str:
    """CTEs ending in tri: each 3-cycle (flow 0) and transitive triangle (flow 1) once, with its arcs."""
    return f"""arc AS MATERIALIZED ({source}),
    tri AS MATERIALIZED (
      SELECT 0 AS flow, a.src AS s1, a.dst AS t1, b.src AS s2, b.dst AS t2, c.src AS s3, c.dst AS t3 FROM arc a JOIN arc b ON b.src = a.dst JOIN arc c ON c.src = b.dst AND c.dst = a.src WHERE a.src < b.src AND a.src < c.src
      UNION ALL SELECT 1, a.src, a.dst, b.src, b.dst, c.src, c.dst FROM arc a JOIN arc b ON b.src = a.dst JOIN arc c ON c.src = a.src AND c.dst = b.dst)"""


def ditruss(kc: int, kf: int, name: str = "truss") -> str:
    """CTEs ending in ``name``(src, dst), after ``triangles``: the (kc, kf)-truss by rounds that drop all violators."""
    alive = " ".join(f"JOIN {{p}} p{i} ON p{i}.src = t.s{i} AND p{i}.dst = t.t{i}" for i in (1, 2, 3))
    sides = " UNION ALL ".join(f"SELECT flow, s{i} AS s, t{i} AS t FROM a" for i in (1, 2, 3))
    judged = f"""SELECT *, max(bad) OVER () AS worst FROM (
      WITH a AS (SELECT t.* FROM tri t {alive}), n AS (SELECT s, t, count(*) FILTER (flow = 0) AS c, count(*) FILTER (flow = 1) AS f FROM ({sides}) GROUP BY s, t)
      SELECT p.r, p.src, p.dst, CAST(coalesce(n.c, 0) < {kc} OR coalesce(n.f, 0) < {kf} AS INT) AS bad FROM {{p}} p LEFT JOIN n ON n.s = p.src AND n.t = p.dst)"""
    last = f"(SELECT * FROM {name}_p WHERE r = (SELECT max(r) FROM {name}_p))"
    return f"""{name}_p AS (SELECT 0 AS r, src, dst FROM arc UNION ALL SELECT r + 1, src, dst FROM ({judged.format(p=f"{name}_p")}) WHERE bad = 0 AND worst = 1),
    {name} AS (SELECT src, dst FROM ({judged.format(p=last)}) WHERE worst = 0)"""


def weakly_labelled(name: str, source: str) -> str:
    """CTEs ending in ``name``(x, comp): least vertex of the weak component of each end of the arcs of a CTE."""
    return f"""
    {name}_near AS (SELECT src AS x, dst AS y FROM {source} UNION ALL SELECT dst, src FROM {source}),
    {name}_label(x, l) USING KEY (x) AS (
      SELECT DISTINCT x, x FROM {name}_near
      UNION
      SELECT n.y, min(s.l) FROM {name}_label s JOIN {name}_near n ON s.x = n.x JOIN recurring.{name}_label c ON c.x = n.y WHERE s.l < c.l GROUP BY n.y
    ),
    {name} AS (SELECT x, l AS comp FROM {name}_label)"""
