"""Queries that prepare networks."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import network
from ..sources.generator import network_from_rows
from ..sources.tables import table
from . import nets


def net_supplier_part(spark, sf):
    return nets.supplier_part(spark, sf).select("src", "dst", "weight")


def net_symmetric(spark, sf):
    return network.symmetrize(nets.supplier_nation(spark, sf)).select("src", "dst", "weight")


def net_pages_directed(spark, sf):
    return nets.page_links(spark, sf).select("src", "dst", "weight")


def net_weighted_collapse(spark, sf):
    lines = network.edges_from(table(spark, sf, "lineitem", "l_suppkey", "l_partkey", "l_quantity"), "l_suppkey", "l_partkey", "supplier", "part", "l_quantity")
    summed = network.collapse(lines, "sum").withColumnRenamed("weight", "total")
    return summed.join(network.collapse(lines, "max").withColumnRenamed("weight", "largest"), ["src", "dst"])


def net_node_ids(spark, sf):
    dense = network.assign_node_ids(network.nodes_of(nets.supplier_part(spark, sf)), "dense")
    hashed = network.assign_node_ids(dense.select(F.col("key").alias("node")), "hash")
    counts = dense.groupBy("kind").agg(F.count("*").alias("n"), F.count_distinct("node_id").alias("dense_ids"))
    return counts.join(hashed.groupBy("kind").agg(F.count_distinct("node_id").alias("hashed_ids")), "kind")


def node_degree(spark, sf):
    edges = nets.supplier_part(spark, sf)
    nodes = network.nodes_of(edges)
    out = nodes
    for side in ("in", "out", "both"):
        out = out.join(network.degrees(edges, side, nodes).withColumnRenamed("degree", f"degree_{side}"), "node")
    return out


def transition_matrix(spark, sf):
    return network.transition(network.symmetrize(nets.supplier_part(spark, sf))).select("dst", "src", nets.r6("p").alias("p"))


def transition_symmetric(spark, sf):
    return network.transition(network.symmetrize(nets.supplier_part(spark, sf)), "symmetric").select("dst", "src", nets.r6("p").alias("p"))


def component_size(spark, sf):
    return network.components(network.symmetrize(nets.supplier_nation(spark, sf)))


def net_top_frequency(spark, sf):
    lines = table(spark, sf, "lineitem", "l_orderkey", "l_partkey")
    return network.keep_top(lines, "l_partkey", 100).groupBy("l_partkey").agg(F.count("*").alias("n"))


def net_embedding_threshold(spark, sf):
    return network.threshold_graph(table(spark, sf, "embeddings", "vec_id", "embedding"), 0.46)


def gen_network(spark, sf):
    """A node for each part and exactly 135,938 undirected edges for 10,000 nodes, drawn by the lines' numbers."""
    n = table(spark, sf, "part", "p_partkey").count()
    lines = table(spark, sf, "lineitem", "l_orderkey", "l_linenumber").dropna()
    return network_from_rows(lines.select((F.col("l_orderkey") * 16 + F.col("l_linenumber")).alias("id")), n, n * 135_938 // 10_000, 42, "scale_free")


def order_steps(spark, sf):
    """Customer-part edges in five steps of 16 months of their orders."""
    orders = table(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate").withColumn("step", network.step_of(F.col("o_orderdate"), "months", 16, "1995-01-01"))
    lines = table(spark, sf, "lineitem", "l_orderkey", "l_partkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return lines.select("step", network.node_key("customer", "o_custkey").alias("src"), network.node_key("part", "l_partkey").alias("dst"))


def net_steps(spark, sf):
    keyed = order_steps(spark, sf)
    counts = network.edge_steps(keyed, False).groupBy("step").agg(F.count("*").alias("isolated"))
    return counts.join(network.edge_steps(keyed, True).groupBy("step").agg(F.count("*").alias("cumulative")), "step")


def event_steps(spark, sf, cumulative=True):
    """User-k edges in five steps of six days."""
    events = table(spark, sf, "events", "ts", "user_id", "props").withColumn("k", F.get_json_object("props", "$.k"))
    keyed = events.select(network.step_of(F.col("ts"), "days", 6, "2024-01-01").alias("step"), network.node_key("user", "user_id").alias("src"), network.node_key("k", "k").alias("dst"))
    return network.edge_steps(keyed, cumulative)


def _two_snapshots(spark, sf):
    steps = event_steps(spark, sf, False)
    cut = lambda t: steps.filter(F.col("step") == t).select("src", "dst", F.when(F.col("dst").endswith("7"), 1.0 + t).otherwise(1.0).alias("weight"))
    return cut(0), cut(1)


def edge_delta(spark, sf):
    return network.edge_delta(*_two_snapshots(spark, sf))


def transition_delta(spark, sf):
    old, new = _two_snapshots(spark, sf)
    return network.transition_delta(old, network.edge_delta(old, new)).select("dst", "src", nets.r6("dp").alias("dp")).filter("dp <> 0")


def changed_nodes(spark, sf):
    return network.changed_nodes(network.edge_delta(*_two_snapshots(spark, sf)))


STEP = "floor(datediff('day', DATE '2024-01-01', ts::DATE) / 6)::INT"
SNAPSHOTS = f"""x AS (SELECT DISTINCT {STEP} AS step, 'user:' || user_id AS src, 'k:' || regexp_extract(props, '"k": *([0-9]+)', 1) AS dst FROM events),
o AS (SELECT src, dst, CASE WHEN dst LIKE '%7' THEN 1.0::DOUBLE ELSE 1.0 END AS weight FROM x WHERE step = 0),
n AS (SELECT src, dst, CASE WHEN dst LIKE '%7' THEN 2.0::DOUBLE ELSE 1.0 END AS weight FROM x WHERE step = 1),
d AS (SELECT coalesce(o.src, n.src) AS src, coalesce(o.dst, n.dst) AS dst, CASE WHEN o.src IS NULL THEN 'add' WHEN n.src IS NULL THEN 'remove' ELSE 'reweigh' END AS op, o.weight AS old_weight, n.weight AS new_weight
  FROM o FULL JOIN n ON o.src = n.src AND o.dst = n.dst WHERE o.weight IS DISTINCT FROM n.weight)"""
ORDER_STEP = "floor((date_diff('month', DATE '1995-01-01', date_trunc('month', o_orderdate)::DATE)) / 16)::INT"

QUERIES = {f.__name__: f for f in (net_supplier_part, net_symmetric, net_pages_directed, net_weighted_collapse, net_node_ids, node_degree, transition_matrix, transition_symmetric, component_size, net_top_frequency, net_embedding_threshold, gen_network, net_steps, edge_delta, transition_delta, changed_nodes)}
ORACLES = {
    "gen_network": """WITH n AS (SELECT count(*) AS n FROM part), h AS (SELECT id, md5('42:' || id) AS h FROM (SELECT DISTINCT l_orderkey * 16 + l_linenumber AS id FROM lineitem) WHERE id IS NOT NULL),
x AS (SELECT id, ('0x' || substr(h, 1, 13))::BIGINT / 4503599627370496.0::DOUBLE AS x, ('0x' || substr(h, 14, 13))::BIGINT / 4503599627370496.0::DOUBLE AS y FROM h),
u AS (SELECT id, floor(pow(x, 2.5) * n)::BIGINT AS u, floor(pow(y, 1.5) * (n - 1))::BIGINT AS v FROM x, n), v AS (SELECT id, u, v + (v >= u)::BIGINT AS v FROM u),
d AS (SELECT least(u, v) AS src, greatest(u, v) AS dst, min(id) AS id FROM v GROUP BY ALL)
SELECT src, dst, 1.0::DOUBLE AS weight FROM (SELECT src, dst, row_number() OVER (ORDER BY id) AS place FROM d), n WHERE place <= n * 135938 // 10000""",
    "net_supplier_part": f"WITH {nets.E_SUPPLIER_PART} SELECT src, dst, 1.0::DOUBLE AS weight FROM e",
    "net_symmetric": f"WITH {nets.E_SUPPLIER_NATION}, {nets.UNDIRECTED} SELECT src, dst, 1.0::DOUBLE AS weight FROM u",
    "net_pages_directed": f"WITH {nets.E_PAGES} SELECT src, dst, 1.0::DOUBLE AS weight FROM e",
    "net_weighted_collapse": "SELECT 'supplier:' || l_suppkey AS src, 'part:' || l_partkey AS dst, sum(l_quantity) AS total, max(l_quantity) AS largest FROM lineitem GROUP BY l_suppkey, l_partkey",
    "net_node_ids": f"WITH {nets.E_SUPPLIER_PART}, v AS (SELECT src AS k FROM e UNION SELECT dst FROM e) SELECT split_part(k, ':', 1) AS kind, count(*) AS n, count(*) AS dense_ids, count(*) AS hashed_ids FROM v GROUP BY 1",
    "node_degree": f"WITH {nets.E_SUPPLIER_PART}, v AS (SELECT src AS node FROM e UNION SELECT dst FROM e), i AS (SELECT dst AS node, count(*) AS n FROM e GROUP BY 1), o AS (SELECT src AS node, count(*) AS n FROM e GROUP BY 1) SELECT node, coalesce(i.n, 0) AS degree_in, coalesce(o.n, 0) AS degree_out, coalesce(i.n, 0) + coalesce(o.n, 0) AS degree_both FROM v LEFT JOIN i USING (node) LEFT JOIN o USING (node)",
    "transition_matrix": f"WITH {nets.E_SUPPLIER_PART}, {nets.UNDIRECTED} SELECT dst, src, round(p + 1e-9, 6) AS p FROM p",
    "transition_symmetric": f"WITH {nets.E_SUPPLIER_PART}, {nets.UNDIRECTED}, g AS (SELECT dst AS node, count(*) AS n FROM u GROUP BY 1) SELECT u.dst, u.src, round(1 / sqrt(x.n * y.n) + 1e-9, 6) AS p FROM u JOIN g x ON x.node = u.dst JOIN g y ON y.node = u.src",
    "component_size": f"WITH RECURSIVE {nets.E_SUPPLIER_NATION}, {nets.UNDIRECTED}, reach(a, b) AS (SELECT node, node FROM nodes UNION SELECT reach.a, u.dst FROM reach JOIN u ON u.src = reach.b), c AS (SELECT a AS node, min(b) AS component FROM reach GROUP BY a) SELECT node, component, count(*) OVER (PARTITION BY component) AS size FROM c",
    "net_top_frequency": "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 100",
    "net_embedding_threshold": "SELECT a.vec_id AS src, b.vec_id AS dst, 1.0::DOUBLE AS weight FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE 1 / (1 + list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[])) >= 0.46",
    "net_steps": f"WITH x AS (SELECT DISTINCT {ORDER_STEP} AS step, o_custkey, l_partkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey), f AS (SELECT min(step) AS first, o_custkey, l_partkey FROM x GROUP BY ALL), t AS (SELECT step, count(*) AS isolated FROM x GROUP BY step) SELECT t.step, isolated, (SELECT count(*) FROM f WHERE first <= t.step) AS cumulative FROM t",
    "edge_delta": f"WITH {SNAPSHOTS} SELECT src, dst, op, old_weight, new_weight FROM d",
    "transition_delta": f"WITH {SNAPSHOTS}, a AS (SELECT dst, src, weight / sum(weight) OVER (PARTITION BY dst) AS p FROM o), b AS (SELECT dst, src, weight / sum(weight) OVER (PARTITION BY dst) AS p FROM n), g AS (SELECT coalesce(a.dst, b.dst) AS dst, coalesce(a.src, b.src) AS src, round(coalesce(b.p, 0) - coalesce(a.p, 0) + 1e-9, 6) AS dp FROM a FULL JOIN b ON a.dst = b.dst AND a.src = b.src) SELECT dst, src, dp FROM g WHERE dp <> 0 AND dst IN (SELECT dst FROM d)",
    "changed_nodes": f"WITH {SNAPSHOTS} SELECT DISTINCT dst AS node FROM d",
}
