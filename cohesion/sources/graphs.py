"""Graph views over the given tables: simple bipartite edge sets and directed arcs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from cohesion.session import materialise
from cohesion.sources.tables import read_table

EDGE_SCHEMA = "u long, v long"


def _pairs(df: DataFrame, u: str, v: str) -> DataFrame:
    return df.select(F.col(u).cast("long").alias("u"), F.col(v).cast("long").alias("v")).where("u IS NOT NULL AND v IS NOT NULL").distinct()


def _order_lines(spark: SparkSession, d: str) -> DataFrame:
    orders = read_table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return read_table(spark, d, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def _domestic(spark: SparkSession, d: str) -> DataFrame:
    customer = read_table(spark, d, "customer").select("c_custkey", "c_nationkey")
    supplier = read_table(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    lines = _order_lines(spark, d).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return lines.join(supplier, (F.col("l_suppkey") == F.col("s_suppkey")) & (F.col("c_nationkey") == F.col("s_nationkey")))


def _events(spark: SparkSession, d: str) -> DataFrame:
    return read_table(spark, d, "events").select("user_id", "ts", "event_type", "props")


def _hour_number(ts) -> F.Column:
    return (F.datediff(F.to_date(ts), F.lit("1970-01-01").cast("date")) * 24 + F.hour(ts)).cast("long")


def dense_ids(rows: DataFrame, name: str = "id") -> DataFrame:
    """The distinct rows with a number from 0 on, dense in their order.

    Rows are range-partitioned, written with their partition, counted by partition, and
    numbered inside each; only the counts meet, one row a partition, so no task holds all.
    """
    columns = rows.columns
    placed = rows.distinct().repartitionByRange(*columns).select(*columns, F.spark_partition_id().alias("part"))
    placed = materialise(placed, "placed-keys")
    counts = placed.groupBy("part").agg(F.count("*").alias("n"))
    before = counts.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    in_part = Window.partitionBy("part").orderBy(*columns)
    numbered = placed.withColumn("rank", F.row_number().over(in_part)).join(F.broadcast(before), "part")
    return numbered.select(*columns, (F.col("base") + F.col("rank") - 1).cast("long").alias(name))


def string_dictionary(pairs: DataFrame) -> DataFrame:
    """(key, id) of the distinct strings of column ``key``, dense in string order."""
    return dense_ids(pairs.select("key").where("key IS NOT NULL"))


def page_links(spark: SparkSession, d: str) -> DataFrame:
    """(page_id, key) with one row for each distinct link target of a page."""
    pages = read_table(spark, d, "pages").select("page_id", "html")
    return pages.select("page_id", F.explode(F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("key")).distinct()


def document_words(spark: SparkSession, d: str) -> DataFrame:
    """(doc_id, key) with one row for each distinct lower-case ASCII word of a document."""
    docs = read_table(spark, d, "documents").select("doc_id", "text")
    return docs.select("doc_id", F.explode(F.expr("regexp_extract_all(lower(text), '([a-z]+)', 1)")).alias("key")).distinct()


def _by_string(pairs: DataFrame, id_col: str) -> DataFrame:
    return _pairs(pairs.join(string_dictionary(pairs), "key"), id_col, "id")


_VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "cust_part": lambda s, d: _pairs(_order_lines(s, d), "o_custkey", "l_partkey"),
    "cust_part_returned": lambda s, d: _pairs(_order_lines(s, d).where("l_returnflag = 'R'"), "o_custkey", "l_partkey"),
    "part_supp": lambda s, d: _pairs(read_table(s, d, "lineitem"), "l_partkey", "l_suppkey"),
    "cust_supp_domestic": lambda s, d: _pairs(_domestic(s, d), "o_custkey", "l_suppkey"),
    "cust_part_domestic": lambda s, d: _pairs(_domestic(s, d), "o_custkey", "l_partkey"),
    "user_prop": lambda s, d: _pairs(_events(s, d).withColumn("k", F.get_json_object("props", "$.k")), "user_id", "k"),
    "user_hour": lambda s, d: _pairs(_events(s, d).where("event_type = 'purchase'").withColumn("hour", _hour_number(F.col("ts"))), "user_id", "hour"),
    "page_link": lambda s, d: _by_string(page_links(s, d), "page_id"),
    "order_part": lambda s, d: _pairs(read_table(s, d, "lineitem"), "l_orderkey", "l_partkey"),
    "doc_word": lambda s, d: _by_string(document_words(s, d), "doc_id"),
}

#: Short names of the views.
ALIASES = dict(zip((f"g{i}" for i in range(1, 11)), _VIEWS))


def graph_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Simple bipartite edges (u, v) of a named view."""
    return _VIEWS[ALIASES.get(name, name)](spark, sf_dir)


def arc_view(spark: SparkSession, sf_dir: str, name: str, repeats: bool = False) -> DataFrame:
    """Directed arcs (src, dst) between consecutive lines of an order: d1 parts, d2 suppliers, d3 both returned.

    ``repeats`` leaves arcs that several orders have as often as they occur.
    """
    column = "l_partkey" if name == "d1" else "l_suppkey"
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col(column).alias("x"), "l_returnflag")
    if name == "d3":
        lines = lines.where("l_returnflag = 'R'")
    after = lines.select("l_orderkey", (F.col("l_linenumber") - 1).alias("l_linenumber"), F.col("x").alias("dst"))
    arcs = lines.join(after, ["l_orderkey", "l_linenumber"]).select(F.col("x").alias("src"), "dst")
    arcs = arcs.where("src != dst")
    return arcs if repeats else arcs.distinct()


def encode(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vertices(vid, side, key), edges in vids): even vids are upper, odd ones lower."""
    coded = edges.select((F.col("u") * 2).alias("u"), (F.col("v") * 2 + 1).alias("v"))
    return decode(coded.select(F.explode(F.array("u", "v")).alias("vid")).distinct()), coded


def decode(df: DataFrame) -> DataFrame:
    """df with side and key of its column vid added; narrow arithmetic."""
    return df.withColumn("side", F.when(F.col("vid").bitwiseAND(1) == 0, "U").otherwise("V")).withColumn("key", F.shiftright("vid", 1))


def degrees(edges: DataFrame) -> DataFrame:
    """(side, key, degree) of both sides."""
    upper = edges.groupBy(F.col("u").alias("key")).agg(F.count("*").alias("degree")).select(F.lit("U").alias("side"), "key", "degree")
    lower = edges.groupBy(F.col("v").alias("key")).agg(F.count("*").alias("degree")).select(F.lit("V").alias("side"), "key", "degree")
    return upper.unionByName(lower)


def sample_edges(edges: DataFrame, tenths: int) -> DataFrame:
    """Deterministic share of an edge set, nested as the share grows."""
    return edges.where(F.pmod(F.col("u") * 7919 + F.col("v") * 104729, F.lit(10)) < tenths)


def check_edges(raw: DataFrame) -> DataFrame:
    """One row of quality figures of a raw edge table (u, v)."""
    pairs = raw.groupBy("u", "v").agg(F.count("*").alias("n"))
    return pairs.agg(
        F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("rows"),
        F.coalesce(F.sum(F.when(F.col("u").isNull() | F.col("v").isNull(), F.col("n")).otherwise(0)), F.lit(0)).cast("long").alias("null_rows"),
        F.coalesce(F.sum(F.when(F.col("u").isNotNull() & F.col("v").isNotNull(), F.col("n") - 1).otherwise(0)), F.lit(0)).cast("long").alias("repeated_rows"),
    )


def check_positive(**params: int) -> None:
    """Parameters of a core are at least 1."""
    for name, value in params.items():
        if int(value) < 1:
            raise ValueError(f"{name} must be at least 1, not {value}")
