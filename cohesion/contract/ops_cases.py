"""Cases for the operators around the methods: sources, joins, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cohesion.contract import sql as S
from cohesion.contract.case import Case
from cohesion.contract.graph_cases import _LEV, edges, index, levels
from cohesion.functions import udfs
from cohesion.functions.columns import dominates, sample_key, strictly_dominates, zorder
from cohesion.operators import frontier as fr
from cohesion.operators import levels as lv
from cohesion.operators import relational as rl
from cohesion.operators.peel import bicore
from cohesion.session import fresh_path
from cohesion.sources import formats as fm
from cohesion.sources import graphs as gr
from cohesion.sources.tables import read_table

CASES: dict[str, Case] = {}
_E2 = S.edges("g2")
_E4 = S.edges("g4")


def _case(key: str, columns: str, sql: str | None):
    def keep(query):
        CASES[key] = Case(query, columns, sql)
        return query

    return keep


def _t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return read_table(spark, d, name)


def _events(spark: SparkSession, d: str) -> DataFrame:
    """Events with integer seconds ``at`` since 2024-01-01 (session time zone plays no part)."""
    seconds = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")) * 86400 + F.hour("ts") * 3600 + F.minute("ts") * 60 + F.floor(F.second("ts"))
    return _t(spark, d, "events").withColumn("at", seconds.cast("long"))


_AT = "(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) * 86400 + hour(ts) * 3600 + minute(ts) * 60 + second(ts))"
_DEG = f"SELECT u, count(*) AS d FROM ({_E2}) GROUP BY u"


def _deg(spark: SparkSession, d: str) -> DataFrame:
    return edges(spark, d, "g2").groupBy("u").agg(F.count("*").alias("d"))


def _cores(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    one, two = (gr.encode(bicore(edges(spark, d, "g2"), *p))[0].select("vid") for p in ((3, 8), (8, 3)))
    return one, two


_CORES = S.with_(S.core(_E2, 3, 8, "c1"), S.core(_E2, 8, 3, "c2"), "x AS (SELECT 2 * u AS vid FROM c1 UNION SELECT 2 * v + 1 FROM c1)", "y AS (SELECT 2 * u AS vid FROM c2 UNION SELECT 2 * v + 1 FROM c2)")

# -- sources -----------------------------------------------------------------------

_case("io_parquet_scan", "o_orderkey o_custkey", "SELECT o_orderkey, o_custkey FROM orders WHERE o_custkey < 50")(lambda s, d: _t(s, d, "orders").where("o_custkey < 50").select("o_orderkey", "o_custkey"))
_case("io_parquet_scan_whole", "o_orderkey o_custkey", "SELECT o_orderkey, o_custkey FROM orders")(lambda s, d: _t(s, d, "orders").select("o_orderkey", "o_custkey"))


def _roundtrip(fmt: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        path = fresh_path(spark, f"edges-{fmt}")
        fm.write_edges(edges(spark, d, "g4"), fmt, path)
        return fm.read_edges(spark, fmt, path)

    return run


for _fmt in ("csv", "json", "orc"):
    CASES[f"io_{_fmt}_roundtrip"] = Case(_roundtrip(_fmt), "u v", f"SELECT * FROM ({_E4})")


@_case("io_edge_text", "u v", f"SELECT * FROM ({_E4})")
def _edge_text(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "edges-text")
    fm.write_edge_text(edges(spark, d, "g4"), path)
    return fm.read_edge_text(spark, path)


@_case("io_partitioned", "alpha n", S.with_(S.index("g4")) + " SELECT a AS alpha, count(*) AS n FROM members WHERE a >= 2 GROUP BY a")
def _partitioned(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "partitioned")
    fm.write_partitioned(index(spark, d, "g4").members, path)
    return spark.read.parquet(path).where("alpha >= 2").groupBy("alpha").agg(F.count("*").alias("n"))


# -- projection and filter ----------------------------------------------------------

_case("op_project_cast", "vid name*", f"SELECT 2 * u AS vid, 'u' || u AS name FROM ({_E4})")(lambda s, d: edges(s, d, "g4").select((F.col("u") * 2).alias("vid"), F.concat(F.lit("u"), F.col("u").cast("string")).alias("name")))
_case("op_dominance_filter", "alpha beta", f"{_LEV} SELECT DISTINCT a AS alpha, b AS beta FROM core WHERE a >= 3 AND b >= 4")(lambda s, d: lv.core_catalog(*levels(s, d, "g2")).where(dominates(F.col("alpha"), F.col("beta"), 3, 4)))
_case("op_between_in_like", "p_partkey", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#2', 'Brand#17') AND (p_name LIKE '%ring%' OR regexp_matches(p_name, '^(red|blue) '))")(
    lambda s, d: _t(s, d, "part").where(F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#2", "Brand#17") & (F.col("p_name").like("%ring%") | F.col("p_name").rlike("^(red|blue) "))).select("p_partkey")
)
_case("op_nullsafe", "vid in_a in_b", f"{_CORES} SELECT coalesce(x.vid, y.vid) AS vid, CAST(x.vid IS NOT NULL AS INT) AS in_a, CAST(y.vid IS NOT NULL AS INT) AS in_b FROM x FULL JOIN y ON x.vid = y.vid WHERE x.vid IS DISTINCT FROM y.vid")(
    lambda s, d: (lambda p: p[0].withColumn("a", F.col("vid")).join(p[1].withColumn("b", F.col("vid")), "vid", "full_outer").where(~F.col("a").eqNullSafe(F.col("b"))).select("vid", F.col("a").isNotNull().cast("int").alias("in_a"), F.col("b").isNotNull().cast("int").alias("in_b")))(_cores(s, d))
)
_case("op_case_coalesce", "u band* d0", f"SELECT u, CASE WHEN d >= 20 THEN 'high' WHEN d >= 10 THEN 'mid' ELSE 'low' END AS band, coalesce(nullif(d, 1), 0) AS d0 FROM ({_DEG})")(
    lambda s, d: _deg(s, d).select("u", F.when(F.col("d") >= 20, "high").when(F.col("d") >= 10, "mid").otherwise("low").alias("band"), F.coalesce(F.nullif("d", F.lit(1)), F.lit(0)).alias("d0"))
)

# -- joins ---------------------------------------------------------------------------

_case("join_broadcast", "u c_name*", f"SELECT u, c_name FROM (SELECT DISTINCT u FROM ({_E4})) JOIN customer ON u = c_custkey")(
    lambda s, d: edges(s, d, "g4").select("u").distinct().join(_t(s, d, "customer").select(F.col("c_custkey").alias("u"), "c_name"), "u")  # small enough: Spark broadcasts by size
)
_LV = f"SELECT u, v, du, dv FROM ({_E2}) JOIN (SELECT u, count(*) AS du FROM ({_E2}) GROUP BY u) USING (u) JOIN (SELECT v, count(*) AS dv FROM ({_E2}) GROUP BY v) USING (v)"


def _ends(hint: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        e = edges(spark, d, "g2")
        du, dv = e.groupBy("u").agg(F.count("*").alias("du")), e.groupBy("v").agg(F.count("*").alias("dv"))
        return e.join(du.hint(hint), "u").join(dv.hint(hint), "v")

    return run


for _key, _hint in (("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    CASES[_key] = Case(_ends(_hint), "u v du dv", _LV)
for _how, _text in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    CASES[f"join_{_how}_outer"] = Case(
        lambda s, d, h=_how: (lambda p: p[0].withColumn("a", F.lit(1)).join(p[1].withColumn("b", F.lit(2)), "vid", h).fillna(0))(_cores(s, d)), "vid a b",
        f"{_CORES} SELECT coalesce(x.vid, y.vid) AS vid, CASE WHEN x.vid IS NULL THEN 0 ELSE 1 END AS a, CASE WHEN y.vid IS NULL THEN 0 ELSE 2 END AS b FROM x {_text} JOIN y ON x.vid = y.vid",
    )
for _how, _text in (("semi", "SEMI"), ("anti", "ANTI")):
    CASES[f"join_{_how}"] = Case(lambda s, d, h=_how: (lambda p: p[0].join(p[1], "vid", f"left_{h}"))(_cores(s, d)), "vid", f"{_CORES} SELECT vid FROM x {_text} JOIN y USING (vid)")


@_case("join_theta", "alpha beta a b", f"{_LEV}, cat AS (SELECT DISTINCT a, b FROM core) SELECT p.a AS alpha, p.b AS beta, q.a, q.b FROM cat p JOIN cat q ON p.a >= q.a AND p.b >= q.b AND (p.a > q.a OR p.b > q.b)")
def _theta(spark: SparkSession, d: str) -> DataFrame:
    cat = lv.core_catalog(*levels(spark, d, "g2")).select("alpha", "beta")
    return cat.join(F.broadcast(cat.select(F.col("alpha").alias("a"), F.col("beta").alias("b"))), strictly_dominates(F.col("alpha"), F.col("beta"), F.col("a"), F.col("b")))


@_case("join_band", "alpha beta next_u", f"{_LEV}, cat AS (SELECT a, b, count(DISTINCT u) AS n_u FROM core GROUP BY a, b) SELECT p.a AS alpha, p.b AS beta, q.n_u AS next_u FROM cat p JOIN cat q ON q.a = p.a + 1 AND q.b = p.b")
def _band(spark: SparkSession, d: str) -> DataFrame:
    cat = lv.core_catalog(*levels(spark, d, "g2"))
    return cat.select("alpha", "beta").join(cat.select((F.col("alpha") - 1).alias("alpha"), "beta", F.col("n_u").alias("next_u")), ["alpha", "beta"])


@_case("join_range_interval", "user_id day n", f"WITH e AS (SELECT user_id, {_AT} AS at FROM events WHERE event_type = 'purchase'), b AS (SELECT i AS day, i * 86400 AS lo, (i + 2) * 86400 AS hi FROM range(0, 30) t(i)) SELECT user_id, day, count(*) AS n FROM e JOIN b ON e.at >= b.lo AND e.at < b.hi GROUP BY 1, 2")
def _range_join(spark: SparkSession, d: str) -> DataFrame:
    """Points in overlapping intervals: each point goes to the buckets it can lie in, then equality."""
    spans = spark.range(30).select(F.col("id").alias("day"), (F.col("id") * 86400).alias("lo"), ((F.col("id") + 2) * 86400).alias("hi")).withColumn("bucket", F.explode(F.sequence(F.col("day"), F.col("day") + 1)))
    points = _events(spark, d).where("event_type = 'purchase'").select("user_id", "at", F.floor(F.col("at") / 86400).alias("bucket"))
    return points.join(spans, "bucket").where("at >= lo AND at < hi").groupBy("user_id", "day").agg(F.count("*").alias("n"))


@_case("join_asof", "event_id latest*", f"WITH e AS (SELECT event_id, user_id, event_type, {_AT} AS at FROM events) SELECT event_id, (SELECT arg_max(h.event_type, (h.at, h.event_id)) FROM e h WHERE h.user_id = e.user_id AND h.at <= e.at AND h.event_type IN ('signup', 'error')) AS latest FROM e WHERE event_type = 'purchase'")
def _asof(spark: SparkSession, d: str) -> DataFrame:
    e = _events(spark, d).select("event_id", "user_id", "event_type", "at")
    history = e.where("event_type IN ('signup', 'error')").groupBy("user_id", "at").agg(F.max_by("event_type", "event_id").alias("latest"))
    return rl.asof_join(e.where("event_type = 'purchase'").select("event_id", "user_id", "at"), history, "user_id", "at", "latest")


@_case("join_interval", "event_id n", f"WITH e AS (SELECT event_id, user_id, event_type, {_AT} AS at FROM events) SELECT p.event_id, count(*) AS n FROM e p JOIN e q ON p.user_id = q.user_id AND p.event_type = 'click' AND q.event_type = 'purchase' AND q.at >= p.at AND q.at - p.at <= 7200 GROUP BY p.event_id")
def _interval(spark: SparkSession, d: str) -> DataFrame:
    e = _events(spark, d).select("event_id", "user_id", "event_type", "at")
    return rl.interval_join(e.where("event_type = 'click'"), e.where("event_type = 'purchase'"), "user_id", "at", 7200).groupBy("event_id").agg(F.count("*").alias("n"))


_case("join_self_wedge", "x y common", f"SELECT p.v AS x, q.v AS y, count(*) AS common FROM ({_E4}) p JOIN ({_E4}) q ON p.u = q.u AND p.v < q.v GROUP BY 1, 2")(lambda s, d: rl.wedges(edges(s, d, "g4")))
_case("join_cross_grid", "a b", "SELECT a, b FROM range(1, 6) x(a), range(2, 5) y(b)")(lambda s, d: s.range(1, 6).select(F.col("id").alias("a")).crossJoin(F.broadcast(s.range(2, 5).select(F.col("id").alias("b")))))  # a parameter grid of fixed size
_case("join_salted", "u v d", f"SELECT u, v, d FROM ({_E2}) JOIN ({_DEG}) USING (u)")(lambda s, d: rl.salted_join(edges(s, d, "g2"), _deg(s, d), ["u"]))

# -- aggregates ------------------------------------------------------------------------

_case("agg_degree", "u d", _DEG)(_deg)
_case("agg_distinct", "users", "SELECT count(DISTINCT user_id) AS users FROM events")(lambda s, d: _t(s, d, "events").agg(F.countDistinct("user_id").alias("users")))
_LINES = "orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey"


def _lines(spark: SparkSession, d: str) -> DataFrame:
    return gr._order_lines(spark, d).join(_t(spark, d, "customer"), F.col("c_custkey") == F.col("o_custkey"))


_case("agg_multi_distinct", "c_nationkey parts supps", f"SELECT c_nationkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS supps FROM {_LINES} GROUP BY 1")(
    lambda s, d: _lines(s, d).groupBy("c_nationkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("supps"))
)
_case("agg_sum_avg_minmax_std", "o_custkey total. mean. lo. hi. sd.", "SELECT o_custkey, sum(o_totalprice) AS total, avg(o_totalprice) AS mean, min(o_totalprice) AS lo, max(o_totalprice) AS hi, coalesce(stddev_samp(o_totalprice), 0) AS sd FROM orders GROUP BY 1")(
    lambda s, d: _t(s, d, "orders").groupBy("o_custkey").agg(F.sum("o_totalprice").alias("total"), F.avg("o_totalprice").alias("mean"), F.min("o_totalprice").alias("lo"), F.max("o_totalprice").alias("hi"), F.coalesce(F.stddev_samp("o_totalprice"), F.lit(0.0)).alias("sd"))
)
_KEY = "coalesce(l_returnflag, '*') AS flag, coalesce(l_linestatus, '*') AS status, count(*) AS n"
for _key, _group in (("cube", "CUBE (l_returnflag, l_linestatus)"), ("rollup", "ROLLUP (l_returnflag, l_linestatus)"), ("grouping_sets", "GROUPING SETS ((l_returnflag), (l_linestatus), ())")):
    CASES[f"agg_{_key}"] = Case(
        lambda s, d, g=_group: (_t(s, d, "lineitem").createOrReplaceTempView("cohesion_lines"), s.sql(f"SELECT {_KEY} FROM cohesion_lines GROUP BY {g}"))[1], "flag* status* n", f"SELECT {_KEY} FROM lineitem GROUP BY {_group}"
    )
_case("agg_pivot", "filled? a n r", "SELECT l_linestatus = 'F' AS filled, count(*) FILTER (l_returnflag = 'A') AS a, count(*) FILTER (l_returnflag = 'N') AS n, count(*) FILTER (l_returnflag = 'R') AS r FROM lineitem GROUP BY 1")(
    lambda s, d: _t(s, d, "lineitem").withColumn("filled", F.col("l_linestatus") == "F").groupBy("filled").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).fillna(0).select("filled", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))
)
_case("agg_filter_having", "user_id buys", "SELECT user_id, count(*) FILTER (event_type = 'purchase') AS buys FROM events GROUP BY 1 HAVING count(*) > 60")(
    lambda s, d: _t(s, d, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "purchase").alias("buys"), F.count("*").alias("n")).where("n > 60").select("user_id", "buys")
)
_case("agg_min_by_max_by", "vid beta_at_low alpha_at_top", f"{_LEV} SELECT vid, arg_min(b, a) AS beta_at_low, arg_max(a, a) AS alpha_at_top FROM front GROUP BY vid")(
    lambda s, d: fr.frontier(*levels(s, d, "g2")).groupBy("vid").agg(F.min_by("beta", "alpha").alias("beta_at_low"), F.max_by("alpha", "alpha").alias("alpha_at_top"))
)
_case("agg_percentile", "med. p90.", f"SELECT quantile_cont(d, 0.5) AS med, quantile_cont(d, 0.9) AS p90 FROM ({_DEG})")(lambda s, d: _deg(s, d).agg(F.percentile("d", F.lit(0.5)).alias("med"), F.percentile("d", F.lit(0.9)).alias("p90")))
_case("agg_approx_distinct", "u near", None)(lambda s, d: edges(s, d, "g4").groupBy("u").agg(F.approx_count_distinct("v", 0.02).alias("near")))
_case("agg_collect", "u vs*", f"SELECT u, string_agg(v, ',' ORDER BY v) AS vs FROM ({_E4}) GROUP BY u")(lambda s, d: edges(s, d, "g4").groupBy("u").agg(F.array_join(F.array_sort(F.collect_set("v")), ",").alias("vs")))
_case("agg_histogram", "d n below", f"SELECT d, n, sum(n) OVER (ORDER BY d) AS below FROM (SELECT d, count(*) AS n FROM ({_DEG}) GROUP BY d)")(
    lambda s, d: _deg(s, d).groupBy("d").agg(F.count("*").alias("n")).withColumn("below", F.sum("n").over(Window.orderBy("d").rowsBetween(Window.unboundedPreceding, 0)))
)

# -- windows -------------------------------------------------------------------------

_case("win_rank_family", "u rn rk dr nt pr. cd.", f"SELECT u, row_number() OVER (ORDER BY d DESC, u) AS rn, rank() OVER (ORDER BY d DESC) AS rk, dense_rank() OVER (ORDER BY d DESC) AS dr, ntile(4) OVER (ORDER BY d DESC, u) AS nt, percent_rank() OVER (ORDER BY d DESC) AS pr, cume_dist() OVER (ORDER BY d DESC) AS cd FROM ({_DEG})")(
    lambda s, d: (lambda w, x: _deg(s, d).select("u", F.row_number().over(x).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(x).alias("nt"), F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd")))(Window.orderBy(F.desc("d")), Window.orderBy(F.desc("d"), "u"))
)
_case("win_lag_lead", "vid alpha before after", f"{_LEV} SELECT vid, a AS alpha, coalesce(lag(a) OVER w, 0) AS before, coalesce(lead(b) OVER w, 0) AS after FROM front WINDOW w AS (PARTITION BY vid ORDER BY a)")(
    lambda s, d: (lambda w: fr.frontier(*levels(s, d, "g2")).select("vid", "alpha", F.coalesce(F.lag("alpha").over(w), F.lit(0)).alias("before"), F.coalesce(F.lead("beta").over(w), F.lit(0)).alias("after")))(Window.partitionBy("vid").orderBy("alpha"))
)
_case("win_running_max", "event_id top.", f"SELECT event_id, max(value) OVER (PARTITION BY user_id ORDER BY {_AT}, event_id ROWS UNBOUNDED PRECEDING) AS top FROM events")(
    lambda s, d: _events(s, d).select("event_id", F.max("value").over(Window.partitionBy("user_id").orderBy("at", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("top"))
)
_case("win_reverse_cumsum", "d n above", f"SELECT d, n, sum(n) OVER (ORDER BY d DESC) AS above FROM (SELECT d, count(*) AS n FROM ({_DEG}) GROUP BY d)")(
    lambda s, d: _deg(s, d).groupBy("d").agg(F.count("*").alias("n")).withColumn("above", F.sum("n").over(Window.orderBy(F.desc("d")).rowsBetween(Window.unboundedPreceding, 0)))
)
_case("win_range_frame", "event_id week", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY {_AT} RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS week FROM events")(
    lambda s, d: _events(s, d).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-604800, 0)).alias("week"))
)
_case("win_first_last_nth", "vid first_b last_b second_b", f"{_LEV} SELECT DISTINCT vid, first_value(b) OVER w AS first_b, last_value(b) OVER w AS last_b, coalesce(nth_value(b, 2) OVER w, 0) AS second_b FROM front WINDOW w AS (PARTITION BY vid ORDER BY a ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")(
    lambda s, d: (lambda w: fr.frontier(*levels(s, d, "g2")).select("vid", F.first("beta").over(w).alias("first_b"), F.last("beta").over(w).alias("last_b"), F.coalesce(F.nth_value("beta", 2).over(w), F.lit(0)).alias("second_b")).distinct())(Window.partitionBy("vid").orderBy("alpha").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
)

# -- order, sets ---------------------------------------------------------------------

_case("sort_topk", "u d", f"SELECT u, d FROM ({_DEG}) ORDER BY d DESC, u LIMIT 10")(lambda s, d: _deg(s, d).orderBy(F.desc("d"), "u").limit(10))
_case("sort_topk_per_group", "c_nationkey c_custkey", "SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) <= 3")(
    lambda s, d: _t(s, d, "customer").withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey"))).where("r <= 3").select("c_nationkey", "c_custkey")
)
_case("sort_limit_offset", "u d", f"SELECT u, d FROM ({_DEG}) ORDER BY d DESC, u LIMIT 10 OFFSET 20")(lambda s, d: _deg(s, d).orderBy(F.desc("d"), "u").offset(20).limit(10))
for _key, _call, _word in (("union_all", "unionAll", "UNION ALL"), ("union", None, "UNION"), ("intersect", "intersect", "INTERSECT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except", "subtract", "EXCEPT"), ("except_all", "exceptAll", "EXCEPT ALL")):
    CASES[f"set_{_key}"] = Case(
        lambda s, d, c=_call: (lambda p: getattr(p[0], c)(p[1]) if c else p[0].union(p[1]).distinct())(_cores(s, d)), "vid", f"{_CORES} SELECT vid FROM x {_word} SELECT vid FROM y"
    )

# -- functions -----------------------------------------------------------------------

_case("fn_string", "p_partkey up* first* rev* padded* spot swapped* n", "SELECT p_partkey, upper(p_name) AS up, substring(p_name, 1, 3) AS first, reverse(p_brand) AS rev, lpad(p_type, 12, '.') AS padded, instr(p_name, 'r') AS spot, replace(p_name, ' ', '_') AS swapped, length(p_name) AS n FROM part")(
    lambda s, d: _t(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.substring("p_name", 1, 3).alias("first"), F.reverse("p_brand").alias("rev"), F.lpad("p_type", 12, ".").alias("padded"), F.instr("p_name", "r").alias("spot"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("swapped"), F.length("p_name").alias("n"))
)
_case("fn_regex_html", "page_id key*", S.PAGE_LINKS)(lambda s, d: gr.page_links(s, d))
_case("fn_url", "page_id host* path*", "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1) AS path FROM pages")(
    lambda s, d: _t(s, d, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"), F.regexp_extract("url", "^[a-z]+://[^/?#]+([^?#]*)", 1).alias("path"))
)
_case("fn_datetime", "o_orderkey y m dow month* days later*", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofweek(o_orderdate) + 1 AS dow, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH, '%Y-%m-%d') AS later FROM orders")(
    lambda s, d: _t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofweek("o_orderdate").alias("dow"), F.date_format(F.trunc(F.to_date("o_orderdate"), "month"), "yyyy-MM-dd").alias("month"), F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).alias("days"), F.date_format(F.add_months(F.to_date("o_orderdate"), 1), "yyyy-MM-dd").alias("later"))
)
_case("fn_math", "u lg. rt. md lo hi bits", f"SELECT u, ln(d) AS lg, sqrt(d) AS rt, d % 7 AS md, floor(d / 3.0) AS lo, ceil(d / 3.0) AS hi, (d & 12) | 1 AS bits FROM ({_DEG})")(
    lambda s, d: _deg(s, d).select("u", F.log("d").alias("lg"), F.sqrt("d").alias("rt"), (F.col("d") % 7).alias("md"), F.floor(F.col("d") / 3).alias("lo"), F.ceil(F.col("d") / 3).alias("hi"), F.col("d").bitwiseAND(12).bitwiseOR(1).alias("bits"))
)
_BITS = " + ".join(f"((a >> {i}) & 1) * {1 << 2 * i} + ((b >> {i}) & 1) * {1 << 2 * i + 1}" for i in range(8))
_case("fn_zorder", "alpha beta z", f"{_LEV} SELECT a AS alpha, b AS beta, {_BITS} AS z FROM (SELECT DISTINCT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b FROM core)")(lambda s, d: lv.core_catalog(*levels(s, d, "g2")).select("alpha", "beta", zorder(F.col("alpha"), F.col("beta"), 8).alias("z")))


def _arrays(spark: SparkSession, d: str) -> DataFrame:
    return fr.frontier(*levels(spark, d, "g2")).groupBy("vid").agg(F.array_sort(F.collect_list(F.struct("alpha", "beta"))).alias("p"))


_case("fn_array_hof", "vid n top total any_mid?", f"{_LEV} SELECT vid, count(*) AS n, max(a) AS top, sum(a * b) AS total, bool_or(a >= 3 AND b >= 3) AS any_mid FROM front GROUP BY vid")(
    lambda s, d: _arrays(s, d).select("vid", F.size("p").alias("n"), F.array_max(F.transform("p", lambda x: x["alpha"])).alias("top"), F.aggregate("p", F.lit(0).cast("long"), lambda t, x: t + x["alpha"] * x["beta"]).alias("total"), F.exists("p", lambda x: (x["alpha"] >= 3) & (x["beta"] >= 3)).alias("any_mid"))
)
_NEAR = f"SELECT u, list(v) AS vs FROM ({_E4}) GROUP BY u"
_case("fn_array_sets", "u a b inter diff", f"WITH n AS ({_NEAR}) SELECT p.u, len(p.vs) AS a, len(q.vs) AS b, len(list_intersect(p.vs, q.vs)) AS inter, len(list_filter(p.vs, lambda x: NOT list_contains(q.vs, x))) AS diff FROM n p JOIN n q ON q.u = p.u + 25")(
    lambda s, d: (lambda n: n.join(n.select((F.col("u") - 25).alias("u"), F.col("vs").alias("ws")), "u").select("u", F.size("vs").alias("a"), F.size("ws").alias("b"), F.size(F.array_intersect("vs", "ws")).alias("inter"), F.size(F.array_except("vs", "ws")).alias("diff")))(edges(s, d, "g4").groupBy("u").agg(F.collect_list("v").alias("vs")))
)
_case("fn_explode", "vid spot alpha", f"{_LEV} SELECT vid, pos - 1 AS spot, a AS alpha FROM front")(lambda s, d: _arrays(s, d).select("vid", F.posexplode("p").alias("spot", "x")).select("vid", "spot", F.col("x.alpha").alias("alpha")))
_case("fn_map", "vid beta_at_1 n high", f"{_LEV} SELECT vid, coalesce(max(CASE WHEN a = 1 THEN b END), 0) AS beta_at_1, count(*) AS n, count(*) FILTER (a > b) AS high FROM front GROUP BY vid")(
    lambda s, d: _arrays(s, d).select("vid", F.map_from_entries("p").alias("m")).select("vid", F.coalesce(F.try_element_at("m", F.lit(1)), F.lit(0)).alias("beta_at_1"), F.size(F.map_keys("m")).alias("n"), F.size(F.map_filter("m", lambda k, v: k > v)).alias("high"))
)
_case("fn_struct", "vid alpha beta", f"{_LEV} SELECT vid, a AS alpha, b AS beta FROM front QUALIFY row_number() OVER (PARTITION BY vid ORDER BY a, b) = 1")(lambda s, d: fr.frontier(*levels(s, d, "g2")).groupBy("vid").agg(F.min(F.struct("alpha", "beta")).alias("s")).select("vid", "s.alpha", "s.beta"))
_case("fn_json", "event_id k js*", "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k, '{\"k\":' || (props->>'$.k') || '}' AS js FROM events")(
    lambda s, d: _t(s, d, "events").select("event_id", F.from_json("props", "k long").alias("x")).select("event_id", F.col("x.k").alias("k"), F.to_json("x").alias("js"))
)
_case("fn_hash_sample", "u", f"SELECT DISTINCT u FROM ({_E2}) WHERE (u * 48271) % 2147483647 % 10 = 3")(lambda s, d: edges(s, d, "g2").select("u").distinct().where(F.pmod(sample_key(F.col("u")), F.lit(10)) == 3))

# -- batch twins of the streaming operators -----------------------------------------------

_case("st_tumbling_degree", "user_id day n", f"SELECT user_id, {_AT} // 86400 AS day, count(*) AS n FROM events GROUP BY 1, 2")(
    lambda s, d: _t(s, d, "events").groupBy("user_id", F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.datediff(F.to_date("w.start"), F.lit("2024-01-01").cast("date")).alias("day"), "n")
)
_case("st_sliding_degree", "user_id half n", f"SELECT user_id, h AS half, count(*) AS n FROM (SELECT user_id, unnest([{_AT} // 43200, {_AT} // 43200 - 1]) AS h FROM events) GROUP BY 1, 2")(
    lambda s, d: _t(s, d, "events").groupBy("user_id", F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count("*").alias("n")).select("user_id", (F.datediff(F.to_date("w.start"), F.lit("2024-01-01").cast("date")) * 2 + F.floor(F.hour("w.start") / 12)).alias("half"), "n")
)
_case("st_session_users", "user_id sessions events", "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM events) SELECT user_id, sum(fresh) AS sessions, count(*) AS events FROM g GROUP BY 1")(
    lambda s, d: _t(s, d, "events").groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))
)

# -- Python and SQL functions ---------------------------------------------------------------

_H = f"SELECT u, max(least(d, r)) AS h FROM (SELECT e.u, x.d, row_number() OVER (PARTITION BY e.u ORDER BY x.d DESC) AS r FROM ({_E2}) e JOIN (SELECT v, count(*) AS d FROM ({_E2}) GROUP BY v) x USING (v)) GROUP BY u"


@_case("udf_hindex", "u h", _H)
def _hindex(spark: SparkSession, d: str) -> DataFrame:
    e = edges(spark, d, "g2")
    near = e.join(e.groupBy("v").agg(F.count("*").alias("d")), "v")
    return near.groupBy("u").agg(udfs.h_index_aggregate()(F.col("d")).alias("h"))


@_case("udf_hindex_native", "u h same?", f"SELECT u, h, true AS same FROM ({_H})")
def _hindex_native(spark: SparkSession, d: str) -> DataFrame:
    e = edges(spark, d, "g2")
    near = e.join(e.groupBy("v").agg(F.count("*").alias("d")), "v").groupBy("u").agg(F.collect_list("d").alias("ds"))
    return near.select("u", rl.h_index(F.col("ds")).alias("h"), (rl.h_index(F.col("ds")) == udfs.h_index_udf()("ds")).alias("same"))


@_case("udf_apply_components", "vid comp", S.with_(f"e AS ({_E4})", S.labelled("lab", "e")) + " SELECT vid, comp FROM lab")
def _apply(spark: SparkSession, d: str) -> DataFrame:
    """Blocks by nation never share an edge, so each is labelled in a task of its own."""
    nation = _t(spark, d, "customer").select(F.col("c_custkey").alias("u"), "c_nationkey")
    return edges(spark, d, "g4").join(nation, "u").groupBy("c_nationkey").applyInPandas(udfs.block_components, "vid long, comp long")


_G4 = S.with_(S.core(_E4, 2, 3), S.labelled("lab"))


@_case("udtf_community", "vid", f"{_G4} SELECT vid FROM lab WHERE comp = (SELECT comp FROM lab WHERE vid = (SELECT min(vid) FROM lab))")
def _udtf(spark: SparkSession, d: str) -> DataFrame:
    ix = index(spark, d, "g4")
    row = ix.core_search(2, 3).agg(F.min("vid").alias("v")).first()
    return udfs.community_function(ix)(F.lit(-1 if row.v is None else row.v).cast("long"), F.lit(2), F.lit(3))


_case("sql_views", "vid", f"{_G4} SELECT vid FROM lab")(lambda s, d: udfs.core_by_sql(index(s, d, "g4"), 2, 3))


@_case("sql_functions", "alpha n", S.with_(S.index("g4")) + " SELECT a AS alpha, count(*) AS n FROM members WHERE a >= 2 AND b >= 2 GROUP BY a")
def _sql_functions(spark: SparkSession, d: str) -> DataFrame:
    udfs.register_sql(index(spark, d, "g4"))
    return spark.sql("SELECT alpha, count(*) AS n FROM bi_members WHERE dominates(alpha, beta, 2, 2) GROUP BY alpha")
