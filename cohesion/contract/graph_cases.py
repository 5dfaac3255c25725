"""Cases for graph preparation, online methods, levels, frontiers, index, search, baselines and maintenance."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cohesion.contract import sql as S
from cohesion.contract.case import Case
from cohesion.functions.columns import sample_key, takes_member
from cohesion.operators import frontier as fr
from cohesion.operators import levels as lv
from cohesion.operators import links as ln
from cohesion.operators import peel
from cohesion.plans import baselines as bl
from cohesion.plans import maintain as mt
from cohesion.plans import models as md
from cohesion.plans.index import CohesionIndex, build_index, membership
from cohesion.plans.planar import PlanarIndex, undominated_nodes
from cohesion.session import fresh_path, materialise, simple_edges
from cohesion.sources import graphs as gr

_KEPT: dict = {}


def kept(spark: SparkSession, key: tuple, make):
    """One value for each session and key; the queries of a run share graphs and indexes."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def edges(spark: SparkSession, d: str, view: str) -> DataFrame:
    return kept(spark, ("edges", d, view), lambda: simple_edges(gr.graph_view(spark, d, view)))


def levels(spark: SparkSession, d: str, view: str):
    return kept(spark, ("levels", d, view), lambda: lv.core_levels(edges(spark, d, view)))


def index(spark: SparkSession, d: str, view: str, mode: str = "bridged", prune: str = "per_level") -> CohesionIndex:
    return kept(spark, ("index", d, view, mode, prune), lambda: build_index(edges(spark, d, view), mode, prune))


def pred(spark: SparkSession, d: str, view: str, mode: str) -> DataFrame:
    by_alpha, by_beta, delta = levels(spark, d, view)
    return fr.predecessors(fr.frontier(by_alpha, by_beta, delta), mode, delta)


def _one(spark: SparkSession, row: tuple, schema: str) -> DataFrame:
    return spark.createDataFrame([row], schema)


def _query_vertices(df: DataFrame, n: int) -> list[int]:
    """The n vertices of a frame (vid) whose sample key is least."""
    return [r.vid for r in df.select("vid").distinct().orderBy(sample_key(F.col("vid")), "vid").limit(n).collect()]


CASES: dict[str, Case] = {}

# -- graph preparation -----------------------------------------------------------------

for _name in S.VIEWS:
    CASES[f"g_{_name}"] = Case(lambda s, d, n=_name: gr.graph_view(s, d, n), "u v", f"SELECT * FROM ({S.edges(_name)})")
for _name in ("d1", "d2", "d3"):
    CASES[f"arcs_{_name}"] = Case(lambda s, d, n=_name: gr.arc_view(s, d, n), "src dst", S.arcs(_name))
CASES["vertices_cust_part"] = Case(
    lambda s, d: gr.encode(edges(s, d, "g1"))[0], "vid side* key",
    f"WITH e AS ({S.edges('g1')}) SELECT DISTINCT 2 * u AS vid, 'U' AS side, u AS key FROM e UNION ALL SELECT DISTINCT 2 * v + 1, 'V', v FROM e",
)
CASES["degrees_g2"] = Case(lambda s, d: gr.degrees(edges(s, d, "g2")), "side* key degree", f"WITH e AS ({S.edges('g2')}) SELECT 'U' AS side, u AS key, count(*) AS degree FROM e GROUP BY u UNION ALL SELECT 'V', v, count(*) FROM e GROUP BY v")
CASES["sample_edges_60pct"] = Case(lambda s, d: gr.sample_edges(edges(s, d, "g1"), 6), "u v", f"SELECT * FROM ({S.edges('g1')}) WHERE (u * 7919 + v * 104729) % 10 < 6")
CASES["edge_quality"] = Case(
    lambda s, d: gr.check_edges(gr._events(s, d).select(F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("long").alias("v"))), "rows null_rows repeated_rows",
    "WITH p AS (SELECT user_id AS u, CAST(props->>'$.k' AS BIGINT) AS v, count(*) AS n FROM events GROUP BY 1, 2) SELECT sum(n) AS rows, sum(CASE WHEN u IS NULL OR v IS NULL THEN n ELSE 0 END) AS null_rows, sum(CASE WHEN u IS NOT NULL AND v IS NOT NULL THEN n - 1 ELSE 0 END) AS repeated_rows FROM p",
)

# -- online methods ------------------------------------------------------------------

for _view, _a, _b in (("g1", 20, 20), ("g2", 5, 5)):
    CASES[f"bicore_{_view}_{_a}_{_b}"] = Case(lambda s, d, v=_view, a=_a, b=_b: peel.bicore(edges(s, d, v), a, b), "u v", S.with_(S.core(S.edges(_view), _a, _b)) + " SELECT u, v FROM core")
_G4_23 = S.with_(S.core(S.edges("g4"), 2, 3), S.labelled("lab"))
CASES["bicomponents_g4_2_3"] = Case(lambda s, d: peel.bicomponents(edges(s, d, "g4"), 2, 3), "comp vid side* key", f"{_G4_23} SELECT comp, vid, {S.SIDE} FROM lab")
CASES["core_search_online_g4"] = Case(
    lambda s, d: peel.core_search_online(edges(s, d, "g4"), 2, 2), "comp n_u n_v n_edges",
    S.with_(S.core(S.edges("g4"), 2, 2), S.labelled("lab"))
    + " SELECT comp, count(*) FILTER (vid % 2 = 0) AS n_u, count(*) FILTER (vid % 2 = 1) AS n_v, (SELECT count(*) FROM core JOIN lab l ON l.vid = 2 * core.u WHERE l.comp = lab.comp) AS n_edges FROM lab GROUP BY comp",
)
_FIRST = "(SELECT comp FROM lab WHERE vid = (SELECT min(vid) FROM lab))"
_COMMUNITY = f"{_G4_23} SELECT vid, {S.SIDE} FROM lab WHERE comp = {_FIRST}"


def _least_vertex(spark: SparkSession, d: str, view: str, a: int, b: int) -> int:
    """Least vertex of a core: the query vertex of the community cases."""
    row = kept(spark, ("least", d, view, a, b), lambda: gr.encode(peel.bicore(edges(spark, d, view), a, b))[0].agg(F.min("vid").alias("v")).first())
    return -1 if row.v is None else row.v


CASES["community_online_g4"] = Case(lambda s, d: peel.community_online(edges(s, d, "g4"), _least_vertex(s, d, "g4", 2, 3), 2, 3), "vid side* key", _COMMUNITY)
CASES["community_local_g4"] = Case(lambda s, d: peel.community_local(edges(s, d, "g4"), _least_vertex(s, d, "g4", 2, 3), 2, 3), "vid side* key", _COMMUNITY)
CASES["overlap_g2"] = Case(
    lambda s, d: peel.overlap(edges(s, d, "g2"), (3, 8), (8, 3)), "in_both first_only second_only",
    S.with_(S.core(S.edges("g2"), 3, 8, "c1"), S.core(S.edges("g2"), 8, 3, "c2"), "x AS (SELECT 2 * u AS vid FROM c1 UNION SELECT 2 * v + 1 FROM c1)", "y AS (SELECT 2 * u AS vid FROM c2 UNION SELECT 2 * v + 1 FROM c2)")
    + " SELECT count(*) FILTER (x.vid IS NOT NULL AND y.vid IS NOT NULL) AS in_both, count(*) FILTER (y.vid IS NULL) AS first_only, count(*) FILTER (x.vid IS NULL) AS second_only FROM x FULL JOIN y ON x.vid = y.vid",
)

# -- levels, catalog, frontier ----------------------------------------------------------

_LEV = S.with_(S.all_cores(S.edges("g2")), S.FRONTIER)
_LEV4 = S.with_(S.all_cores(S.edges("g4")), S.FRONTIER)
CASES["delta_g2"] = Case(lambda s, d: _one(s, (lv.degeneracy(edges(s, d, "g2")),), "delta long"), "delta", f"{_LEV} SELECT delta FROM dl")


CASES["beta_levels_g2"] = Case(lambda s, d: levels(s, d, "g2")[0], "k side* key level", f"{_LEV} SELECT a AS k, {S.SIDE}, b AS level FROM lev WHERE a <= (SELECT delta FROM dl)")
CASES["alpha_levels_g2"] = Case(
    lambda s, d: levels(s, d, "g2")[1], "k side* key level",
    f"{_LEV} SELECT b AS k, {S.SIDE}, level FROM (SELECT b, vid, max(a) AS level FROM (SELECT b, a, 2 * u AS vid FROM core UNION ALL SELECT b, a, 2 * v + 1 FROM core) GROUP BY b, vid) WHERE b <= (SELECT delta FROM dl)",
)
CASES["beta_levels_peel_g2"] = Case(lambda s, d: lv.beta_levels_peel(edges(s, d, "g2"), 3), "side* key level", f"{_LEV} SELECT {S.SIDE}, b AS level FROM lev WHERE a = 3")
_CATALOG = "SELECT a AS alpha, b AS beta, count(DISTINCT u) AS n_u, count(DISTINCT v) AS n_v, any_value(n_comp) AS n_comp FROM core JOIN (SELECT a, b, count(DISTINCT l) AS n_comp FROM label GROUP BY a, b) USING (a, b) GROUP BY a, b"
CASES["core_catalog_g2"] = Case(lambda s, d: lv.core_catalog(*levels(s, d, "g2"), edges(s, d, "g2")), "alpha beta n_u n_v n_comp", f"{_LEV}, {S.COMPONENTS.replace('FROM front)', 'FROM core)')} {_CATALOG}")


def _direct_nested(spark: SparkSession, d: str) -> DataFrame:
    cat = lv.core_catalog(*levels(spark, d, "g2")).select("alpha", "beta")
    inner = cat.select(F.col("alpha").alias("in_alpha"), F.col("beta").alias("in_beta"))
    step = ((F.col("in_alpha") - F.col("alpha") == 1) & (F.col("in_beta") == F.col("beta"))) | ((F.col("in_alpha") == F.col("alpha")) & (F.col("in_beta") - F.col("beta") == 1))
    return cat.join(F.broadcast(inner), step)


CASES["direct_nested_g2"] = Case(
    _direct_nested, "alpha beta in_alpha in_beta",
    f"{_LEV}, cat AS (SELECT DISTINCT a AS alpha, b AS beta FROM core) SELECT x.alpha, x.beta, y.alpha AS in_alpha, y.beta AS in_beta FROM cat x JOIN cat y ON (y.alpha - x.alpha = 1 AND y.beta = x.beta) OR (y.alpha = x.alpha AND y.beta - x.beta = 1)",
)
CASES["frontier_g2"] = Case(lambda s, d: fr.frontier(*levels(s, d, "g2")), "vid alpha beta pos", f"{_LEV} SELECT vid, a AS alpha, b AS beta, pos FROM front")
for _mode in fr.MODES:
    CASES[f"pred_{_mode}_g2"] = Case(lambda s, d, m=_mode: pred(s, d, "g2", m), "vid alpha beta gamma bar", f"{_LEV}, {S.GAMMA[_mode]} SELECT vid, a AS alpha, b AS beta, gamma, bar FROM pred")
CASES["clusters_g2"] = Case(lambda s, d: fr.clusters(pred(s, d, "g2", "alpha")), "alpha beta gamma n members*", f"{_LEV}, {S.GAMMA['alpha']} SELECT a AS alpha, b AS beta, gamma, count(*) AS n, list(vid ORDER BY vid) AS members FROM pred GROUP BY a, b, gamma")
_CORE55 = S.with_(S.core(S.edges("g2"), 5, 5)) + " SELECT DISTINCT 2 * u AS vid FROM core UNION ALL SELECT DISTINCT 2 * v + 1 FROM core"
CASES["core_from_clusters_g2"] = Case(lambda s, d: fr.core_from_clusters(pred(s, d, "g2", "alpha"), 5, 5), "vid", _CORE55)
CASES["core_from_clusters_bridged_g2"] = Case(lambda s, d: fr.core_from_clusters(pred(s, d, "g2", "bridged"), 5, 5, "bridged", levels(s, d, "g2")[2]), "vid", _CORE55)

# -- nodes, groups, links -----------------------------------------------------------------

_IX4 = S.with_(S.index("g4"))
_NODES = "SELECT node_id, a AS alpha, b AS beta, comp, count(*) AS n_members FROM members GROUP BY ALL"
CASES["nodes_g4"] = Case(lambda s, d: index(s, d, "g4").nodes(), "node_id* alpha beta comp n_members", f"{_IX4} {_NODES}")
CASES["index_nodes_g4"] = Case(lambda s, d: index(s, d, "g4").members, "vid alpha beta pos comp node_id* gamma bar", f"{_IX4} SELECT vid, a AS alpha, b AS beta, pos, comp, node_id, gamma, bar FROM members")
CASES["groups_g4"] = Case(lambda s, d: index(s, d, "g4").groups(), "node_id* gamma bar n", f"{_IX4} SELECT node_id, gamma, bar, count(*) AS n FROM members GROUP BY ALL")


def _from_groups(spark: SparkSession, d: str, view: str, a: int, b: int) -> DataFrame:
    ix = index(spark, d, view)
    labels = peel.bicomponents(edges(spark, d, view), a, b).select("vid", "comp")
    return gr.decode(fr.component_from_groups(ix.members, labels, a, b, ix.gamma_mode, ix.delta))


CASES["component_from_groups_g4"] = Case(lambda s, d: _from_groups(s, d, "g4", 2, 3), "comp vid side* key", CASES["bicomponents_g4_2_3"].sql)
CASES["group_counts_threshold_g2"] = Case(
    lambda s, d: fr.group_counts(index(s, d, "g2", "threshold").members, index(s, d, "g2", "threshold").delta), "node_id* alpha beta n_groups bound",
    S.with_(S.index("g2", "threshold")) + " SELECT node_id, a AS alpha, b AS beta, count(DISTINCT gamma) AS n_groups, CASE WHEN a <= (SELECT delta FROM dl) THEN a ELSE b END AS bound FROM members GROUP BY node_id, a, b",
)
for _view in ("g2", "g4"):
    CASES[f"group_counts_{_view}"] = Case(
        lambda s, d, v=_view: fr.group_counts(index(s, d, v, "alpha").members, 10**9), "node_id* alpha beta n_groups bound",
        S.with_(S.index(_view, "alpha")) + " SELECT node_id, a AS alpha, b AS beta, count(DISTINCT gamma) AS n_groups, a AS bound FROM members GROUP BY node_id, a, b",
    )
_NAMED = "SELECT least(n, m) AS src, greatest(n, m) AS dst, least(na, ma) AS mq_alpha, least(nb, mb) AS mq_beta, CASE WHEN (na >= ma AND nb >= mb) OR (na <= ma AND nb <= mb) THEN 'direct' ELSE 'co' END AS relation FROM"
_SAME = f"same AS (SELECT DISTINCT * FROM ({_NAMED} (SELECT node_id AS n, a AS na, b AS nb, lead(node_id) OVER w AS m, lead(a) OVER w AS ma, lead(b) OVER w AS mb FROM members WINDOW w AS (PARTITION BY vid ORDER BY a)) WHERE m IS NOT NULL AND n != m))"
_PAIRS = """ends AS (SELECT 2 * u AS x, 2 * v + 1 AS y FROM e),
    mins AS (SELECT x, y, p.node_id AS n, p.a AS na, p.b AS nb, q.node_id AS m, q.a AS ma, q.b AS mb, least(p.a, q.a) AS la, least(p.b, q.b) AS lb FROM ends JOIN members p ON p.vid = x JOIN members q ON q.vid = y),
    best AS (SELECT * FROM mins i WHERE NOT EXISTS (SELECT 1 FROM mins j WHERE j.x = i.x AND j.y = i.y AND j.la >= i.la AND j.lb >= i.lb AND (j.la > i.la OR j.lb > i.lb)))"""
#: Several pairs of entries can have the same minimum; the merge takes the first entry beyond the cut on both sides.
_FIRST_PAIR = "firsts AS (SELECT * FROM best QUALIFY row_number() OVER (PARTITION BY x, y, la, lb ORDER BY na, ma) = 1)"
_EDGE = f"edge AS (SELECT DISTINCT * FROM ({_NAMED} firsts WHERE n != m))"
_LINK = "src* dst* mq_alpha mq_beta relation*"
CASES["links_same_vertex_g4"] = Case(lambda s, d: ln.links_same_vertex(index(s, d, "g4").members), _LINK, f"{_IX4}, {_SAME} SELECT * FROM same")
CASES["links_edges_g4"] = Case(lambda s, d: ln.links_edges(edges(s, d, "g4"), index(s, d, "g4").members), _LINK, f"{_IX4}, {_PAIRS}, {_FIRST_PAIR}, {_EDGE} SELECT * FROM edge")
CASES["link_relation_g4"] = Case(
    lambda s, d: index(s, d, "g4").links.groupBy("relation").agg(F.count("*").alias("n")), "relation* n", f"{_IX4}, {_SAME}, {_PAIRS}, {_FIRST_PAIR}, {_EDGE} SELECT relation, count(*) AS n FROM (SELECT * FROM same UNION SELECT * FROM edge) GROUP BY relation"
)
for _mode in ("none", "global", "per_level"):
    CASES[f"prune_{_mode}_g4"] = Case(lambda s, d, m=_mode: ln.prune(index(s, d, "g4").links.drop("kept"), m), "src* dst* mq_alpha mq_beta kind* relation* kept?")


def _least_of_core(spark: SparkSession, d: str, view: str, a: int, b: int) -> int:
    """As ``_least_vertex``, from the index that the query searches."""
    row = kept(spark, ("least", d, view, a, b), lambda: index(spark, d, view).core(a, b).agg(F.min("vid").alias("v")).first())
    return -1 if row.v is None else row.v


def _roundtrip(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "index")
    index(spark, d, "g4").save(path)
    return CohesionIndex.load(spark, path).members


CASES["index_roundtrip"] = Case(_roundtrip, "vid alpha beta gamma bar node_id*", f"{_IX4} SELECT vid, a AS alpha, b AS beta, gamma, bar, node_id FROM members")
CASES["index_stats_g4"] = Case(
    lambda s, d: index(s, d, "g4").stats(), "vertices entries nodes groups links delta",
    f"{_IX4}, {_SAME}, {_PAIRS}, {_FIRST_PAIR}, {_EDGE} SELECT count(DISTINCT vid) AS vertices, count(*) AS entries, count(DISTINCT node_id) AS nodes, count(DISTINCT (node_id, gamma, bar)) AS groups, (SELECT count(*) FROM (SELECT * FROM same UNION SELECT * FROM edge)) AS links, (SELECT delta FROM dl) AS delta FROM members",
)

# -- search ------------------------------------------------------------------------

CASES["community_g4_2_3"] = Case(lambda s, d: index(s, d, "g4").community(_least_vertex(s, d, "g4", 2, 3), 2, 3), "vid side* key", _COMMUNITY)
_G2_55 = S.with_(S.core(S.edges("g2"), 5, 5), S.labelled("lab"))
CASES["community_g2_5_5"] = Case(lambda s, d: index(s, d, "g2").community(_least_of_core(s, d, "g2", 5, 5), 5, 5), "vid side* key", f"{_G2_55} SELECT vid, {S.SIDE} FROM lab WHERE comp = {_FIRST}")
CASES["community_empty"] = Case(lambda s, d: index(s, d, "g4").community(0, 999, 999), "vid side* key", "SELECT 0 AS vid, '' AS side, 0 AS key WHERE false")
CASES["core_search_g4"] = Case(lambda s, d: index(s, d, "g4").core_search(2, 3), "comp vid side* key", CASES["bicomponents_g4_2_3"].sql)
CASES["core_search_planar_g4"] = Case(lambda s, d: _planar(s, d, "g4").core_search(2, 3), "comp vid side* key", CASES["bicomponents_g4_2_3"].sql)
CASES["undominated_g4"] = Case(
    lambda s, d: undominated_nodes(index(s, d, "g4")), "node_id* alpha beta comp",
    f"""{_IX4}, {_SAME}, {_PAIRS}, {_FIRST_PAIR}, {_EDGE}, nd AS (SELECT DISTINCT node_id, a AS alpha, b AS beta, comp FROM members),
    lk AS (SELECT src, dst FROM same WHERE relation = 'direct' UNION SELECT src, dst FROM edge WHERE relation = 'direct'), way AS (SELECT src AS low, dst AS high FROM lk UNION SELECT dst, src FROM lk)
    SELECT * FROM nd WHERE node_id NOT IN (SELECT low FROM way JOIN nd l ON l.node_id = low JOIN nd h ON h.node_id = high WHERE h.alpha >= l.alpha AND h.beta >= l.beta AND (h.alpha > l.alpha OR h.beta > l.beta))""",
)
CASES["community_edges_g4"] = Case(
    lambda s, d: peel.induced(edges(s, d, "g4"), index(s, d, "g4").community(_least_vertex(s, d, "g4", 2, 3), 2, 3)), "u v",
    f"{_G4_23}, ans AS (SELECT vid FROM lab WHERE comp = {_FIRST}) SELECT u, v FROM ({S.edges('g4')}) WHERE 2 * u IN (SELECT vid FROM ans) AND 2 * v + 1 IN (SELECT vid FROM ans)",
)
CASES["profile_g2"] = Case(
    lambda s, d: index(s, d, "g2").profile(_least_of_core(s, d, "g2", 5, 5)), "alpha beta gamma bar",
    f"{_LEV}, {S.GAMMA['bridged']} SELECT a AS alpha, b AS beta, gamma, bar FROM pred WHERE vid = (SELECT min(2 * u) FROM core WHERE a = 5 AND b = 5)",
)

_SAMPLE = "SELECT CAST(row_number() OVER (ORDER BY (vid * 48271) % 2147483647, vid) AS BIGINT) AS qid, vid AS q, comp FROM lab ORDER BY (vid * 48271) % 2147483647, vid LIMIT {n}"


def _batch(spark: SparkSession, d: str, view: str, a: int, b: int, n: int) -> DataFrame:
    """Answers (qid, vid) for the n query vertices with the least sample keys in the core."""
    core = index(spark, d, view).core(a, b)
    rows = [(i + 1, q, a, b) for i, q in enumerate(_query_vertices(core, n))]
    if not rows:
        return spark.createDataFrame([], "qid long, vid long")
    return index(spark, d, view).communities(spark.createDataFrame(rows, "qid long, q long, alpha int, beta int"))


CASES["community_batch_g4"] = Case(lambda s, d: _batch(s, d, "g4", 2, 3, 20), "qid vid", f"{_G4_23}, qs AS ({_SAMPLE.format(n=20)}) SELECT qid, lab.vid FROM qs JOIN lab USING (comp)")


def _access(spark: SparkSession, d: str, view: str, a: int, b: int) -> DataFrame:
    q = _least_of_core(spark, d, view, a, b)
    rows = [(mode, *[int(x[k]) for k in ("fetched", "answer")]) for mode in fr.MODES for x in [index(spark, d, view, mode).access(q, a, b)]]
    return spark.createDataFrame(rows, "mode string, fetched long, answer long")


_SIZE = f"(SELECT count(*) FROM lab WHERE comp = {_FIRST})"
_FETCHED = "(SELECT count(*) FROM thr JOIN (SELECT vid FROM lab WHERE comp = {first}) USING (vid) WHERE a >= {a} AND b >= {b} AND ((a <= delta AND gamma < {a}) OR (a > delta AND gamma < {b})))"
for _view in ("g2", "g4"):
    CASES[f"access_counts_{_view}"] = Case(
        lambda s, d, v=_view: _access(s, d, v, 2, 3), "mode* fetched answer",
        S.with_(S.all_cores(S.edges(_view)), S.FRONTIER, S.GAMMA["threshold"].replace("pred AS", "thr0 AS"), "thr AS (SELECT * FROM thr0, dl)", S.core(S.edges(_view), 2, 3, "c23"), S.labelled("lab", "c23"))
        + f" SELECT mode, CASE WHEN mode = 'threshold' THEN {_FETCHED.format(first=_FIRST, a=2, b=3)} ELSE {_SIZE} END AS fetched, {_SIZE} AS answer FROM (VALUES ('alpha'), ('threshold'), ('bridged')) t(mode)",
    )

# -- baselines ---------------------------------------------------------------------

for _key, _make in (("levellist", bl.LevelListIndex), ("leveltree", bl.LevelTreeIndex), ("frontier", bl.FrontierIndex), ("nestedtree", bl.NestedTreeIndex)):
    CASES[f"b_{_key}_g4"] = Case(
        lambda s, d, k=_key, m=_make: kept(s, ("base", d, k), lambda: m(edges(s, d, "g4"))).core_search(2, 3), "comp vid side* key", CASES["bicomponents_g4_2_3"].sql
    )

# -- maintenance --------------------------------------------------------------------

_DELETES = "(u * 31 + v * 17) % 97 = 5"
_NEW = "(u * 13 + v * 7) % 389 = 11"


def _inserts(spark: SparkSession, d: str) -> DataFrame:
    """Absent pairs between vertices of the graph, chosen by a hash; pairs meet by the residue that ``_NEW`` asks for."""
    e = edges(spark, d, "g4")
    upper = e.select("u", F.pmod(F.lit(11) - F.col("u") % 389 * 13, F.lit(389)).alias("rest")).distinct()
    lower = e.select("v", F.pmod(F.col("v") % 389 * 7, F.lit(389)).alias("rest")).distinct()
    pairs = upper.join(lower, "rest").where(_NEW).select("u", "v")
    return pairs.join(e, ["u", "v"], "left_anti")


def _deletes(spark: SparkSession, d: str) -> DataFrame:
    return edges(spark, d, "g4").where(_DELETES)


def _maintained(spark: SparkSession, d: str, kind: str) -> mt.Change:
    args = {"inserts": _inserts(spark, d)} if kind == "insert" else {"deletes": _deletes(spark, d)}
    return kept(spark, ("maintained", d, kind), lambda: mt.maintain(index(spark, d, "g4"), **args))


_ABSENT = f"SELECT a.u, b.v FROM (SELECT DISTINCT u FROM g) a, (SELECT DISTINCT v FROM g) b WHERE {_NEW.replace('u *', 'a.u *').replace('v *', 'b.v *')}"
_AFTER = {
    "insert": f"WITH g AS ({S.edges('g4')}) SELECT u, v FROM g UNION {_ABSENT}",
    "delete": f"SELECT * FROM ({S.edges('g4')}) WHERE NOT ({_DELETES})",
}
for _kind, _after in _AFTER.items():
    _sql = ",".join([S.all_cores(_after), S.FRONTIER, S.COMPONENTS, S.GAMMA["bridged"].replace("FROM front", "FROM placed").replace("SELECT vid, a, b, pos,", "SELECT vid, a, b, pos, comp, node_id,")])
    CASES[f"maintain_{_kind}_g4"] = Case(lambda s, d, k=_kind: _maintained(s, d, k).index.members, "vid alpha beta node_id* gamma bar", S.with_(_sql) + " SELECT vid, a AS alpha, b AS beta, node_id, gamma, bar FROM pred")
    CASES[f"exp10_{_kind}_g4"] = Case(
        lambda s, d, k=_kind: _maintained(s, d, k).index.core_search(2, 3), "comp vid side* key", S.with_(S.core(_after, 2, 3), S.labelled("lab")) + f" SELECT comp, vid, {S.SIDE} FROM lab"
    )


def _placed(edges_sql: str, tag: str) -> str:
    text = ",".join([S.all_cores(edges_sql), S.FRONTIER, S.COMPONENTS])
    return f"{tag} AS (WITH RECURSIVE {text} SELECT vid, a, b, node_id FROM placed)"


_BOTH = f"WITH {_placed(S.edges('g4'), 'old')}, {_placed(_AFTER['delete'], 'new')}"
CASES["moves_g4"] = Case(lambda s, d: _maintained(s, d, "delete").moved, "vid from_node* to_node*", f"{_BOTH} SELECT coalesce(old.vid, new.vid) AS vid, old.node_id AS from_node, new.node_id AS to_node FROM old FULL JOIN new ON old.vid = new.vid AND old.node_id = new.node_id WHERE old.node_id IS DISTINCT FROM new.node_id")
CASES["node_changes_g4"] = Case(
    lambda s, d: mt.node_changes(index(s, d, "g4").members, _maintained(s, d, "delete").index.members), "node_id* state*",
    f"{_BOTH}, o AS (SELECT node_id, count(*) AS n FROM old GROUP BY 1), w AS (SELECT node_id, count(*) AS n FROM new GROUP BY 1) SELECT coalesce(o.node_id, w.node_id) AS node_id, CASE WHEN o.n IS NULL THEN 'new' WHEN w.n IS NULL THEN 'emptied' WHEN o.n = w.n THEN 'same' ELSE 'resized' END AS state FROM o FULL JOIN w ON o.node_id = w.node_id",
)
_WITHOUT = f"SELECT * FROM ({S.edges('g4')}) WHERE u != (SELECT min(u) FROM ({S.edges('g4')}))"


def _without_first(spark: SparkSession, d: str) -> DataFrame:
    row = edges(spark, d, "g4").agg(F.min("u").alias("u")).first()
    return mt.maintain_vertex(index(spark, d, "g4"), 2 * (row.u or 0)).index.core_search(1, 2)


CASES["maintain_vertex_g4"] = Case(_without_first, "comp vid side* key", S.with_(S.core(_WITHOUT, 1, 2), S.labelled("lab")) + f" SELECT comp, vid, {S.SIDE} FROM lab")

# -- directed models ------------------------------------------------------------------

_TRI = """arc AS ({arcs}),
    cyc AS (SELECT a.src, a.dst, count(*) AS n FROM arc a JOIN arc b ON b.src = a.dst JOIN arc c ON c.src = b.dst AND c.dst = a.src GROUP BY 1, 2),
    flow AS (SELECT z.s AS s, z.t AS t, count(*) AS n FROM (SELECT unnest([{{'s': a.src, 't': a.dst}}, {{'s': b.src, 't': b.dst}}, {{'s': c.src, 't': c.dst}}]) AS z FROM arc a JOIN arc b ON b.src = a.dst JOIN arc c ON c.src = a.src AND c.dst = b.dst) GROUP BY 1, 2)"""
CASES["arc_support_d3"] = Case(
    lambda s, d: md.arc_support(gr.arc_view(s, d, "d3")), "src dst cyclic flow",
    f"WITH {_TRI.format(arcs=S.arcs('d3'))} SELECT arc.src, arc.dst, coalesce(cyc.n, 0) AS cyclic, coalesce(flow.n, 0) AS flow FROM arc LEFT JOIN cyc ON cyc.src = arc.src AND cyc.dst = arc.dst LEFT JOIN flow ON flow.s = arc.src AND flow.t = arc.dst",
)
CASES["ditruss_d3"] = Case(lambda s, d: md.ditruss(gr.arc_view(s, d, "d3"), 2, 8), "src dst", S.with_(S.triangles(S.arcs("d3")), S.ditruss(2, 8)) + " SELECT src, dst FROM truss")
for _view, _k in (("d3", 18), ("d1", 8)):
    CASES[f"dicore_{_view}"] = Case(lambda s, d, v=_view, k=_k: peel.dicore(gr.arc_view(s, d, v), k, k), "src dst", S.with_(S.dicore(S.arcs(_view), _k, _k)) + " SELECT src, dst FROM core")
#: A truss of each directed view that is a proper part of it: (k_c, k_f).
_TRUSS = {"d1": (1, 0), "d3": (3, 10)}


def _trusses(spark: SparkSession, d: str, view: str) -> md.ArcFrontierIndex:
    return kept(spark, ("trusses", d, view), lambda: md.ArcFrontierIndex(gr.arc_view(spark, d, view, repeats=True)))


def _truss_summary(spark: SparkSession, d: str, view: str) -> md.TrussIndex:
    return kept(spark, ("truss-summary", d, view), lambda: md.truss_index(_trusses(spark, d, view)))


def _truss_vertex(spark: SparkSession, d: str, view: str) -> int:
    row = _trusses(spark, d, view).core(*_TRUSS[view]).agg(F.min("src").alias("x")).first()
    return -1 if row.x is None else row.x


_SEARCH = {
    "b_arcfrontier": lambda s, d, v: _trusses(s, d, v),
    "b_arcclass": lambda s, d, v: kept(s, ("truss-classes", d, v), lambda: md.ArcClassIndex(_trusses(s, d, v))),
    "truss_community": _truss_summary,
}
for _view, _pair in _TRUSS.items():
    _tsql = S.with_(S.triangles(S.arcs(_view)), S.ditruss(*_pair), S.weakly_labelled("lab", "truss"))
    for _key, _make in _SEARCH.items():
        CASES[f"{_key}_{_view}"] = Case(
            lambda s, d, v=_view, m=_make, p=_pair: m(s, d, v).community(_truss_vertex(s, d, v), *p), "src dst", f"{_tsql} SELECT truss.src, truss.dst FROM truss JOIN lab ON lab.x = truss.src WHERE lab.comp = (SELECT comp FROM lab WHERE x = (SELECT min(src) FROM truss))"
        )
    CASES[f"exp11_truss_pieces_{_view}"] = Case(
        lambda s, d, v=_view, p=_pair: _truss_summary(s, d, v).pieces(*p).groupBy("piece").agg(F.min("src").alias("first"), F.count("*").alias("n_arcs")), "first n_arcs", f"{_tsql} SELECT min(truss.src) AS first, count(*) AS n_arcs FROM truss JOIN lab ON lab.x = truss.src GROUP BY lab.comp"
    )
_GRID12 = {"kc": [(k, 4) for k in (0, 1, 2, 3, 4)], "kf": [(2, k) for k in (2, 4, 6, 8, 10)]}


def _truss_sizes(spark: SparkSession, d: str, pairs: list[tuple[int, int]]) -> DataFrame:
    """Arcs of the trusses of a parameter sweep, by the gamma test over the summary."""
    ix = _truss_summary(spark, d, "d3").index
    grid = spark.createDataFrame([(kc, kf, kc + 1, kf + 1) for kc, kf in pairs], "kc int, kf int, qa int, qb int")
    rows = ix.members.where(F.col("vid").bitwiseAND(1) == 0).join(F.broadcast(grid), (F.col("alpha") >= F.col("qa")) & (F.col("beta") >= F.col("qb")))
    return grid.select("kc", "kf").join(ix._taken(rows).groupBy("kc", "kf").agg(F.count("*").alias("n_arcs")), ["kc", "kf"], "left").fillna(0)


for _key, _pairs in _GRID12.items():
    CASES[f"exp12_truss_vary_{_key}_d3"] = Case(
        lambda s, d, p=_pairs: _truss_sizes(s, d, p), "kc kf n_arcs",
        S.with_(S.triangles(S.arcs("d3")), *[S.ditruss(kc, kf, f"t{kc}_{kf}") for kc, kf in _pairs]) + " " + " UNION ALL ".join(f"SELECT {kc} AS kc, {kf} AS kf, (SELECT count(*) FROM t{kc}_{kf}) AS n_arcs" for kc, kf in _pairs),
    )
CASES["exp12_truss_sizes_d3"] = Case(lambda s, d: _trusses(s, d, "d3").levels.groupBy("kc", "kf").agg(F.count("*").alias("n_arcs")), "kc kf n_arcs")

# -- experiments ----------------------------------------------------------------------

_COUNTS = "SELECT {i} AS step, (SELECT count(DISTINCT u) FROM {c}) + (SELECT count(DISTINCT v) FROM {c}) AS vertices, (SELECT count(*) FROM {c}) AS edges"


def _sweep(view: str, pairs: list[tuple[int, int]]):
    """Sizes of cores along a parameter sweep: vertices by the gamma test over the entries of the index, and edges inside.

    Each vertex carries the steps that take it as bits, so an edge is joined once for all steps.
    """

    def counted(frame: DataFrame, name: str) -> DataFrame:
        each = F.array(*[F.count_if(F.col("steps").bitwiseAND(1 << i) != 0) for i in range(len(pairs))])
        return frame.agg(each.alias("n")).select(F.posexplode("n").alias("step", name))

    def run(spark: SparkSession, d: str) -> DataFrame:
        e = edges(spark, d, view)
        members, delta = membership(e)
        grid = F.broadcast(spark.createDataFrame([(i, a, b) for i, (a, b) in enumerate(pairs)], "step int, qa int, qb int"))
        rows = members.join(grid, (F.col("alpha") >= F.col("qa")) & (F.col("beta") >= F.col("qb")))
        rows = rows.where(takes_member("bridged", F.col("qa"), F.col("qb"), delta)).groupBy("vid").agg(F.bit_or(F.expr("shiftleft(1L, step)")).alias("steps"))
        rows = materialise(rows, "sweep")
        upper = gr.decode(rows).where("side = 'U'").select(F.col("key").alias("u"), F.col("steps").alias("su"))
        lower = gr.decode(rows).where("side = 'V'").select(F.col("key").alias("v"), F.col("steps").alias("sv"))
        inner = e.join(upper, "u").join(lower, "v").select(F.col("su").bitwiseAND(F.col("sv")).alias("steps"))
        return counted(rows, "vertices").join(F.broadcast(counted(inner, "edges")), "step")

    return run


def _sweep_sql(view: str, pairs: list[tuple[int, int]]) -> str:
    return S.with_(*[S.core(S.edges(view), a, b, f"c{i}") for i, (a, b) in enumerate(pairs)]) + " " + " UNION ALL ".join(_COUNTS.format(i=i, c=f"c{i}") for i in range(len(pairs)))


for _key, _view, _grid in (
    ("exp4_vary_alpha_g1", "g1", [(a, 10) for a in (2, 4, 6, 8, 10)]), ("exp5_vary_beta_g1", "g1", [(10, b) for b in (2, 4, 6, 8, 10)]),
    ("exp4_vary_alpha_g4", "g4", [(a, 3) for a in (1, 2, 3, 4)]), ("exp4_vary_alpha_g6", "g6", [(a, 30) for a in (6, 12, 18, 24, 30)]),
    ("exp8_core_vary_alpha_g3", "g3", [(a, 30) for a in (6, 12, 18, 24, 30)]), ("exp9_core_vary_beta_g3", "g3", [(30, b) for b in (6, 12, 18, 24, 30)]),
):
    CASES[_key] = Case(_sweep(_view, _grid), "step vertices edges", _sweep_sql(_view, _grid))
CASES["exp3_community_g4"] = Case(lambda s, d: _batch(s, d, "g4", 2, 3, 100).groupBy("qid").agg(F.count("*").alias("n")), "qid n", f"{_G4_23}, qs AS ({_SAMPLE.format(n=100)}) SELECT qid, count(*) AS n FROM qs JOIN lab USING (comp) GROUP BY qid")
CASES["exp3_community_g2"] = Case(lambda s, d: _batch(s, d, "g2", 5, 5, 100).groupBy("qid").agg(F.count("*").alias("n")), "qid n", f"{_G2_55}, qs AS ({_SAMPLE.format(n=100)}) SELECT qid, count(*) AS n FROM qs JOIN lab USING (comp) GROUP BY qid")


def _vary_edges(spark: SparkSession, d: str) -> DataFrame:
    """Core sizes on growing shares of the edges, through an index of each share."""
    out = None
    for tenths in (2, 4, 6, 8, 10):
        ix = index(spark, d, "g2") if tenths == 10 else build_index(gr.sample_edges(edges(spark, d, "g2"), tenths))
        core = peel.induced(ix.edges, ix.core_search(2, 2).select("side", "key"))
        row = core.agg(F.lit(tenths).alias("step"), (F.countDistinct("u") + F.countDistinct("v")).alias("vertices"), F.count("*").alias("edges"))
        out = row if out is None else out.unionByName(row)
    return out


CASES["exp6_vary_edges_g2"] = Case(
    _vary_edges, "step vertices edges",
    S.with_(*[S.core(f"SELECT * FROM ({S.edges('g2')}) WHERE (u * 7919 + v * 104729) % 10 < {t}", 2, 2, f"c{t}") for t in (2, 4, 6, 8, 10)]) + " " + " UNION ALL ".join(_COUNTS.format(i=t, c=f"c{t}") for t in (2, 4, 6, 8, 10)),
)
#: Parameters of core search by view, near half of their maxima where the core is not empty.
_HALF = {"g2": (5, 5), "g4": (2, 2), "g5": (2, 2), "g6": (30, 30), "g7": (3, 3), "g8": (3, 4)}


def _planar(spark: SparkSession, d: str, view: str) -> PlanarIndex:
    return kept(spark, ("planar", d, view), lambda: PlanarIndex.build(index(spark, d, view)))


def _nested(spark: SparkSession, d: str, view: str) -> bl.NestedTreeIndex:
    return kept(spark, ("base", d, "nestedtree") if view == "g4" else ("base", d, view, "nestedtree"), lambda: bl.NestedTreeIndex(edges(spark, d, view)))


for _view, (_a, _b) in _HALF.items():
    _parts = S.with_(S.core(S.edges(_view), _a, _b), S.labelled("lab")) + " SELECT comp, count(*) AS n FROM lab GROUP BY comp"
    CASES[f"exp7_core_search_{_view}"] = Case(lambda s, d, v=_view, a=_a, b=_b: _planar(s, d, v).core_search(a, b).groupBy("comp").agg(F.count("*").alias("n")), "comp n", _parts)
    CASES[f"exp7_nested_tree_{_view}"] = Case(lambda s, d, v=_view, a=_a, b=_b: _nested(s, d, v).core_search(a, b).groupBy("comp").agg(F.count("*").alias("n")), "comp n", _parts)
    if _view not in ("g2", "g4"):
        CASES[f"exp3_community_{_view}"] = Case(
            lambda s, d, v=_view, a=_a, b=_b: _batch(s, d, v, a, b, 100).groupBy("qid").agg(F.count("*").alias("n")), "qid n",
            S.with_(S.core(S.edges(_view), _a, _b), S.labelled("lab"), f"qs AS ({_SAMPLE.format(n=100)})") + " SELECT qid, count(*) AS n FROM qs JOIN lab USING (comp) GROUP BY qid",
        )


_SIZED = {"levellist": bl.LevelListIndex, "frontier": bl.FrontierIndex, "nestedtree": bl.NestedTreeIndex}


def _index_sizes(spark: SparkSession, d: str, view: str, kinds: dict) -> DataFrame:
    """Stored vertex entries of each index on the same graph."""
    e = edges(spark, d, view)
    made = {k: kept(spark, ("base", d, k) if view == "g4" else ("base", d, view, k), lambda m=m: m(e)) for k, m in kinds.items()}
    rows = [(k, int(x.stored())) for k, x in made.items()] + [("summary", index(spark, d, view).members.count())]
    return spark.createDataFrame(rows, "name string, stored long")


_STORED = (
    ", n AS (SELECT count(*) AS entries FROM front), l AS (SELECT count(*) AS c FROM lev, dl WHERE a <= delta), r AS (SELECT count(*) AS c FROM (SELECT DISTINCT b, 2 * u AS vid FROM core UNION SELECT DISTINCT b, 2 * v + 1 FROM core), dl WHERE b <= delta) "
    "SELECT 'levellist' AS name, (SELECT c FROM l) + (SELECT c FROM r) AS stored UNION ALL SELECT x, (SELECT entries FROM n) FROM (VALUES ('frontier'), ('nestedtree'), ('summary')) t(x)"
)
CASES["exp2_index_size_g4"] = Case(lambda s, d: _index_sizes(s, d, "g4", _SIZED), "name* stored", f"{_LEV4}{_STORED}")
CASES["exp2_index_size_g2"] = Case(
    lambda s, d: _index_sizes(s, d, "g2", _SIZED | {"leveltree": bl.LevelTreeIndex}), "name* stored", f"{_LEV}{_STORED} UNION ALL SELECT 'leveltree', (SELECT c FROM l) + (SELECT c FROM r)"
)

# -- applications ---------------------------------------------------------------------


def _fraud(spark: SparkSession, d: str) -> DataFrame:
    """Users of dense components with few properties each and many users per property, with their purchases."""
    core = index(spark, d, "g6").core_search(20, 60).where("side = 'U'").select(F.col("key").alias("user_id"))
    events = gr._events(spark, d).where("event_type = 'purchase'").groupBy("user_id").agg(F.count("*").alias("purchases"))
    return core.join(events, "user_id", "left").fillna(0)


CASES["app_fraud_g6"] = Case(
    _fraud, "user_id purchases", S.with_(S.core(S.edges("g6"), 20, 60)) + " SELECT user_id, coalesce(n, 0) AS purchases FROM (SELECT DISTINCT u AS user_id FROM core) LEFT JOIN (SELECT user_id, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1) USING (user_id)"
)


def _reco(spark: SparkSession, d: str) -> DataFrame:
    """For each component the suppliers of its members, ranked by how many members buy there."""
    found = index(spark, d, "g4").core_search(2, 2)
    users = found.where("side = 'U'").select("comp", F.col("key").alias("u"))
    return edges(spark, d, "g4").join(users, "u").groupBy("comp", "v").agg(F.count("*").alias("members"))


CASES["app_group_reco_g4"] = Case(_reco, "comp v members", S.with_(S.core(S.edges("g4"), 2, 2), S.labelled("lab")) + f" SELECT comp, e.v, count(*) AS members FROM lab JOIN ({S.edges('g4')}) e ON 2 * e.u = lab.vid GROUP BY comp, e.v")


def _butterflies(spark: SparkSession, d: str) -> DataFrame:
    """Butterflies inside a core: pairs of lower vertices with their common upper ones."""
    core = peel.bicore(edges(spark, d, "g2"), 5, 5)
    pairs = core.select("u", F.col("v").alias("x")).join(core.select("u", F.col("v").alias("y")), "u").where("x < y").groupBy("x", "y").agg(F.count("*").alias("c"))
    return pairs.agg(F.coalesce(F.sum(F.col("c") * (F.col("c") - 1) / 2), F.lit(0)).cast("long").alias("butterflies"))


CASES["butterflies_g2"] = Case(_butterflies, "butterflies", S.with_(S.core(S.edges("g2"), 5, 5)) + " SELECT coalesce(sum(c * (c - 1) // 2), 0) AS butterflies FROM (SELECT count(*) AS c FROM core a JOIN core b ON a.u = b.u AND a.v < b.v GROUP BY a.v, b.v)")
