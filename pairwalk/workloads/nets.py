"""The networks of the workloads, once as DataFrames and once as SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import network
from ..sources.tables import table

C = 0.8


def r6(column, digits: int = 6) -> Column:
    """Scores as the SQL rounds them, a hair above halves so that both engines agree."""
    return F.round((F.col(column) if isinstance(column, str) else column) + 1e-9, digits)


def nation_region(spark: SparkSession, sf: str) -> DataFrame:
    return network.edges_from(table(spark, sf, "nation"), "n_nationkey", "n_regionkey", "nation", "region")


def supplier_nation(spark: SparkSession, sf: str) -> DataFrame:
    return network.edges_from(table(spark, sf, "supplier"), "s_suppkey", "s_nationkey", "supplier", "nation")


def user_k(spark: SparkSession, sf: str) -> DataFrame:
    events = table(spark, sf, "events", "user_id", "props").withColumn("k", F.get_json_object("props", "$.k"))
    return network.collapse(network.edges_from(events, "user_id", "k", "user", "k"))


def supplier_part(spark: SparkSession, sf: str, least_discount: float | None = None) -> DataFrame:
    lines = table(spark, sf, "lineitem", "l_suppkey", "l_partkey", "l_discount")
    if least_discount is not None:
        lines = lines.filter(F.col("l_discount") >= least_discount)
    return network.collapse(network.edges_from(lines, "l_suppkey", "l_partkey", "supplier", "part"))


def supplier_part_lines(spark: SparkSession, sf: str) -> DataFrame:
    """``supplier_part`` with an edge for each line."""
    return network.edges_from(table(spark, sf, "lineitem", "l_suppkey", "l_partkey"), "l_suppkey", "l_partkey", "supplier", "part")


def customer_part(spark: SparkSession, sf: str) -> DataFrame:
    return network.collapse(customer_part_lines(spark, sf))


def customer_part_lines(spark: SparkSession, sf: str) -> DataFrame:
    """``customer_part`` with an edge for each line."""
    lines = table(spark, sf, "lineitem", "l_orderkey", "l_partkey").join(table(spark, sf, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    return network.edges_from(lines, "o_custkey", "l_partkey", "customer", "part")


def nation_segment(spark: SparkSession, sf: str) -> DataFrame:
    """Nations and market segments, linked where a nation has at least an even share of customers in the segment: small, with loops between its hubs."""
    customers = table(spark, sf, "customer", "c_nationkey", "c_mktsegment")
    total = customers.count()
    often = customers.groupBy("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n")).filter(F.col("n") * 125 >= total)
    return network.edges_from(often, "c_nationkey", "c_mktsegment", "nation", "segment")


def page_links(spark: SparkSession, sf: str) -> DataFrame:
    pages = table(spark, sf, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).alias("target"))
    return network.collapse(network.edges_from(pages, "page_id", "target", "page", "link"))


def undirected(edges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(edges in both directions, transition, nodes)."""
    both = network.symmetrize(edges)
    return both, network.transition(both), network.nodes_of(both)


E_NATION_REGION = "e AS (SELECT 'nation:' || n_nationkey AS src, 'region:' || n_regionkey AS dst FROM nation)"
E_SUPPLIER_NATION = "e AS (SELECT 'supplier:' || s_suppkey AS src, 'nation:' || s_nationkey AS dst FROM supplier)"
E_USER_K = """e AS (SELECT DISTINCT 'user:' || user_id AS src, 'k:' || regexp_extract(props, '"k": *([0-9]+)', 1) AS dst FROM events)"""
E_SUPPLIER_PART = "e AS (SELECT DISTINCT 'supplier:' || l_suppkey AS src, 'part:' || l_partkey AS dst FROM lineitem)"
E_CUSTOMER_PART = "e AS (SELECT DISTINCT 'customer:' || o_custkey AS src, 'part:' || l_partkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
E_NATION_SEGMENT = "e AS (SELECT 'nation:' || c_nationkey AS src, 'segment:' || c_mktsegment AS dst FROM customer GROUP BY ALL HAVING count(*) * 125 >= (SELECT count(*) FROM customer))"
E_PAGES = """e AS (SELECT DISTINCT 'page:' || page_id AS src, 'link:' || target AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]+)"', 1)) AS target FROM pages))"""
UNDIRECTED = """u AS (SELECT src, dst FROM e WHERE src <> dst UNION SELECT dst, src FROM e WHERE src <> dst),
p AS (SELECT dst, src, 1.0::DOUBLE / count(*) OVER (PARTITION BY dst) AS p FROM u),
nodes AS (SELECT DISTINCT src AS node FROM u)"""


def rounds_sql(rounds: int, pinned: bool = True, name: str = "s", p: str = "p", c: float = C) -> str:
    """A recursive table of (i, a, b, score) over full rows; the round wanted is i = ``rounds``."""
    if pinned:
        step = f"SELECT i + 1, a, b, score FROM whole WHERE a <> b UNION ALL SELECT i + 1, a, a, 1.0::DOUBLE FROM {name} WHERE a = b AND i < {rounds}"
    else:
        step = f"SELECT i + 1, a, b, sum(score) FROM (SELECT * FROM whole UNION ALL SELECT i, a, a, {1 - c}::DOUBLE FROM {name} WHERE a = b AND i < {rounds}) GROUP BY i, a, b"
    return f"""{name}(i, a, b, score) AS (SELECT 0, node, node, {1.0 if pinned else 1 - c}::DOUBLE FROM nodes UNION ALL (
  WITH half AS (SELECT i, {p}.dst AS a, {name}.b, sum({p}.p * score) AS score FROM {name} JOIN {p} ON {p}.src = {name}.a WHERE i < {rounds} GROUP BY ALL),
  whole AS (SELECT i, half.a, {p}.dst AS b, {c}::DOUBLE * sum({p}.p * score) AS score FROM half JOIN {p} ON {p}.src = half.b GROUP BY ALL)
  {step}))"""


def fixpoint_sql(net: str, rounds: int, pinned: bool = True) -> str:
    return f"WITH RECURSIVE {net}, {UNDIRECTED}, {rounds_sql(rounds, pinned)} SELECT a, b, round(score + 1e-9, 6) AS score FROM s WHERE i = {rounds} AND a <= b"


def star_sql(net: str = E_SUPPLIER_NATION, c: float = C) -> str:
    """Closed form of the linear measure on stars, whose hubs are the edges' destinations: (a, b, score), a <= b, pairs not listed are 0."""
    return f"""{net}, hubs AS (SELECT dst AS hub, count(*) AS p, (1 + {c}::DOUBLE / count(*)) / (1 + {c}::DOUBLE) AS h FROM e GROUP BY dst),
closed AS (SELECT hub AS a, hub AS b, h AS score FROM hubs
  UNION ALL SELECT x.src, y.src, {c}::DOUBLE * h + CASE WHEN x.src = y.src THEN 1 - {c}::DOUBLE ELSE 0 END FROM e x JOIN e y ON x.dst = y.dst AND x.src <= y.src JOIN hubs ON hub = x.dst)"""
