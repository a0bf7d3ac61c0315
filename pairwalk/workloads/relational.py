"""Queries of the relational operators and functions that users need around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import scores
from ..operators import network
from ..plans.storage import new_path
from ..sources import tables
from ..sources.tables import table
from ..streaming import changes
from . import nets
from .networks import event_steps

Q, O = {}, {}


def query(sql: str | None = None):
    def keep(f):
        Q[f.__name__] = f
        if sql:
            O[f.__name__] = sql
        return f

    return keep


def t(spark, sf, name, *columns):
    return table(spark, sf, name, *columns)


# scans and files


@query("SELECT s_suppkey, s_nationkey FROM supplier")
def scan_parquet(spark, sf):
    return t(spark, sf, "supplier", "s_suppkey", "s_nationkey")


@query(f"WITH {nets.E_SUPPLIER_NATION} SELECT src, dst, 1.0::DOUBLE AS weight FROM e")
def scan_csv_roundtrip(spark, sf):
    path = new_path(spark, "edges")
    tables.write_edges(nets.supplier_nation(spark, sf), path)
    return tables.read_edges(spark, path)


@query(f"WITH {nets.E_SUPPLIER_NATION} SELECT src, dst, 1.0::DOUBLE AS weight FROM e")
def scan_json_roundtrip(spark, sf):
    path = new_path(spark, "edges")
    tables.write_edges(nets.supplier_nation(spark, sf), path, "json")
    return tables.read_edges(spark, path, "json")


@query(f"WITH {nets.E_SUPPLIER_NATION} SELECT src, dst, 1.0::DOUBLE AS weight FROM e")
def scan_orc_roundtrip(spark, sf):
    path = new_path(spark, "edges")
    tables.write_edges(nets.supplier_nation(spark, sf), path, "orc")
    return tables.read_edges(spark, path, "orc")


@query("""SELECT DISTINCT 'user:' || user_id AS src, 'k:' || regexp_extract(props, '"k": *([0-9]+)', 1) AS dst, 1.0::DOUBLE AS weight FROM events WHERE floor(datediff('day', DATE '2024-01-01', ts::DATE) / 6) = 2""")
def scan_partition_pruned(spark, sf):
    path = new_path(spark, "snapshots")
    tables.write_snapshots(event_steps(spark, sf, False), path)
    return tables.read_snapshot(spark, path, 2)


# projections and filters


@query("SELECT 'order:' || l_orderkey AS src, 'part:' || l_partkey AS dst, l_extendedprice * (1 - l_discount) AS weight FROM lineitem")
def project_edges(spark, sf):
    lines = t(spark, sf, "lineitem", "l_orderkey", "l_partkey", "l_extendedprice", "l_discount")
    return lines.select(network.node_key("order", "l_orderkey").alias("src"), network.node_key("part", "l_partkey").alias("dst"), (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("weight"))


@query("SELECT o_orderkey, o_custkey FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus LIKE 'O%' AND o_custkey IS NOT NULL AND NOT (o_orderstatus = 'F')")
def filter_edges(spark, sf):
    o = t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice", "o_orderstatus")
    return o.filter(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").like("O%") & F.col("o_custkey").isNotNull() & ~F.col("o_orderstatus").eqNullSafe("F")).select("o_orderkey", "o_custkey")


@query(f"WITH {nets.E_USER_K}, {nets.UNDIRECTED} SELECT dst, src, round(p + 1e-9, 6) AS p FROM p WHERE abs(p) >= 0.02")
def filter_scores(spark, sf):
    return nets.undirected(nets.user_k(spark, sf))[1].filter(F.abs("p") >= 0.02).select("dst", "src", nets.r6("p").alias("p"))


@query("SELECT c_custkey, coalesce(n, 0) AS orders, CASE WHEN n IS NULL THEN 'none' WHEN n < 10 THEN 'few' ELSE 'many' END AS class, 1.0::DOUBLE / nullif(coalesce(n, 0), 0) AS share FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey")
def conditional_degree(spark, sf):
    n = t(spark, sf, "orders", "o_custkey").groupBy("o_custkey").agg(F.count("*").alias("n"))
    c = t(spark, sf, "customer", "c_custkey").join(n, F.col("c_custkey") == F.col("o_custkey"), "left")
    zero = F.coalesce("n", F.lit(0))
    return c.select("c_custkey", zero.alias("orders"), F.when(F.col("n").isNull(), "none").when(F.col("n") < 10, "few").otherwise("many").alias("class"), (F.lit(1.0) / F.nullif(zero, F.lit(0))).alias("share"))


@query("SELECT c_custkey AS a, (c_custkey * 7919 + 13) % 2000 + 1 AS b FROM customer WHERE (c_custkey * 104729) % 101 < 20")
def sample_pairs(spark, sf):
    c = F.col("c_custkey")
    return t(spark, sf, "customer", "c_custkey").filter((c * 104729) % 101 < 20).select(c.alias("a"), ((c * 7919 + 13) % 2000 + 1).alias("b"))


# joins

CUSTOMER_PART_COUNT = "SELECT o_custkey, count(*) AS lines, sum(l_quantity) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_custkey"


def _joined(spark, sf, hint):
    lines, orders = t(spark, sf, "lineitem", "l_orderkey", "l_quantity"), t(spark, sf, "orders", "o_orderkey", "o_custkey")
    return lines.join(orders.hint(hint), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("lines"), F.sum("l_quantity").alias("quantity"))


@query(CUSTOMER_PART_COUNT)
def join_hash(spark, sf):
    return _joined(spark, sf, "shuffle_hash")


@query(CUSTOMER_PART_COUNT)
def join_merge(spark, sf):
    return _joined(spark, sf, "merge")


@query("SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def join_broadcast(spark, sf):
    return t(spark, sf, "supplier", "s_suppkey", "s_nationkey").join(F.broadcast(t(spark, sf, "nation", "n_nationkey", "n_name")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey <> b.n_regionkey")
def join_theta_pairs(spark, sf):
    n = t(spark, sf, "nation", "n_nationkey", "n_regionkey")
    a, b = n.toDF("a", "ra"), n.toDF("b", "rb")  # 25 rows each
    return a.join(b, (F.col("a") < F.col("b")) & (F.col("ra") != F.col("rb"))).select("a", "b")


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) <= 100")
def join_range(spark, sf):
    """Balances within 100: rows meet by bucket of 100 and its neighbours, then the distance is tested."""
    s = t(spark, sf, "supplier", "s_suppkey", "s_acctbal").withColumn("cell", F.floor(F.col("s_acctbal") / 100))
    a = s.select(F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("x"), F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1)).alias("cell"))
    return a.join(s.select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("y"), "cell"), "cell").filter((F.col("a") < F.col("b")) & (F.abs(F.col("x") - F.col("y")) <= 100)).select("a", "b")


@query("SELECT e.event_id, (SELECT max(v.event_id) FROM events v WHERE v.user_id = e.user_id AND v.event_type = 'purchase' AND (v.ts < e.ts OR (v.ts = e.ts AND v.event_id <= e.event_id)) AND (v.ts, v.event_id) = (SELECT max((w.ts, w.event_id)) FROM events w WHERE w.user_id = e.user_id AND w.event_type = 'purchase' AND (w.ts, w.event_id) <= (e.ts, e.event_id))) AS last_purchase FROM events e")
def join_asof_state(spark, sf):
    """Each event with its user's latest purchase up to then: one sort by user and time, no join."""
    e = t(spark, sf, "events", "event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select("event_id", F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), True).over(w).alias("last_purchase"))


@query("WITH s AS (SELECT range AS step, TIMESTAMP '2024-01-01' + to_days((range * 6)::INT) AS a, TIMESTAMP '2024-01-01' + to_days((range * 6 + 6)::INT) AS b FROM range(5)) SELECT step, event_type, count(*) AS n FROM events JOIN s ON ts >= a AND ts < b GROUP BY ALL")
def join_interval(spark, sf):
    steps = spark.range(5).select(F.col("id").alias("step"), F.expr("timestamp_ntz '2024-01-01' + make_dt_interval(cast(id * 6 as int))").alias("a"), F.expr("timestamp_ntz '2024-01-01' + make_dt_interval(cast(id * 6 + 6 as int))").alias("b"))
    return t(spark, sf, "events", "ts", "event_type").join(F.broadcast(steps), (F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("b"))).groupBy("step", "event_type").agg(F.count("*").alias("n"))


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000)")
def join_semi(spark, sf):
    big = t(spark, sf, "orders", "o_custkey", "o_totalprice").filter("o_totalprice > 200000")
    return t(spark, sf, "customer", "c_custkey").join(big, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT p_partkey FROM part WHERE p_partkey NOT IN (SELECT l_partkey FROM lineitem WHERE l_discount >= 0.09)")
def join_anti(spark, sf):
    cut = t(spark, sf, "lineitem", "l_partkey", "l_discount").filter("l_discount >= 0.09")
    return t(spark, sf, "part", "p_partkey").join(cut, F.col("p_partkey") == F.col("l_partkey"), "left_anti")


@query("SELECT coalesce(a.k, b.k) AS k, coalesce(a.n, 0) AS customers, coalesce(b.n, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer WHERE c_acctbal < 0 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier WHERE s_acctbal < 0 GROUP BY 1) b ON a.k = b.k")
def join_full_outer(spark, sf):
    a = t(spark, sf, "customer", "c_nationkey", "c_acctbal").filter("c_acctbal < 0").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = t(spark, sf, "supplier", "s_nationkey", "s_acctbal").filter("s_acctbal < 0").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full_outer").select("k", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))


@query(f"WITH {nets.E_SUPPLIER_NATION} SELECT x.src AS a, y.src AS b, count(*) AS common FROM e x JOIN e y ON x.dst = y.dst AND x.src < y.src GROUP BY ALL")
def join_two_hop(spark, sf):
    e = nets.supplier_nation(spark, sf)
    return e.select(F.col("src").alias("a"), "dst").join(e.select(F.col("src").alias("b"), "dst"), "dst").filter("a < b").groupBy("a", "b").agg(F.count("*").alias("common"))


@query("SELECT n_name, s_suppkey, s_acctbal FROM nation, LATERAL (SELECT s_suppkey, s_acctbal FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2)")
def join_lateral_top(spark, sf):
    s = t(spark, sf, "supplier", "s_suppkey", "s_nationkey", "s_acctbal")
    n = t(spark, sf, "nation", "n_nationkey", "n_name")
    return n.lateralJoin(s.filter(F.col("s_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("s_acctbal"), "s_suppkey").limit(2)).select("n_name", "s_suppkey", "s_acctbal")


@query("SELECT l_returnflag, count(*) AS n, sum(w) AS total FROM lineitem JOIN (SELECT 'R' AS f, 1 AS w UNION ALL SELECT 'A', 2 UNION ALL SELECT 'N', 3) ON f = l_returnflag GROUP BY l_returnflag")
def join_salted(spark, sf):
    """A join on three hot keys: the many rows get one of eight salts, the few rows all of them."""
    many = t(spark, sf, "lineitem", "l_returnflag", "l_orderkey").withColumn("salt", F.pmod(F.xxhash64("l_orderkey"), F.lit(8)))
    few = spark.createDataFrame([("R", 1), ("A", 2), ("N", 3)], "l_returnflag string, w int").withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    joined = many.join(few.hint("merge"), ["l_returnflag", "salt"])
    return joined.groupBy("l_returnflag", "salt").agg(F.count("*").alias("n"), F.sum("w").alias("w")).groupBy("l_returnflag").agg(F.sum("n").alias("n"), F.sum("w").alias("total"))


# aggregations


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY ALL")
def agg_sum(spark, sf):
    return t(spark, sf, "lineitem", "l_returnflag", "l_linestatus", "l_quantity").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT s_nationkey, string_agg(s_suppkey::VARCHAR, ',' ORDER BY s_suppkey) AS suppliers FROM supplier GROUP BY s_nationkey")
def agg_collect_neighbors(spark, sf):
    return t(spark, sf, "supplier", "s_suppkey", "s_nationkey").groupBy("s_nationkey").agg(F.array_join(F.array_sort(F.collect_set("s_suppkey")).cast("array<string>"), ",").alias("suppliers"))


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def agg_distinct(spark, sf):
    return t(spark, sf, "lineitem", "l_suppkey", "l_partkey").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@query()
def agg_distinct_approx(spark, sf):
    return t(spark, sf, "lineitem", "l_suppkey", "l_partkey").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


GROUPS = "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY {}"


@query(GROUPS.format("ROLLUP (c_mktsegment, c_nationkey)"))
def agg_rollup(spark, sf):
    return t(spark, sf, "customer", "c_mktsegment", "c_nationkey").rollup("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))


@query(GROUPS.format("CUBE (c_mktsegment, c_nationkey)"))
def agg_cube(spark, sf):
    return t(spark, sf, "customer", "c_mktsegment", "c_nationkey").cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))


@query(GROUPS.format("GROUPING SETS ((c_mktsegment), (c_nationkey), ())"))
def agg_grouping_sets(spark, sf):
    c = t(spark, sf, "customer", "c_mktsegment", "c_nationkey")
    return c.groupingSets([["c_mktsegment"], ["c_nationkey"], []], "c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))


@query("SELECT c_mktsegment, round(avg(c_acctbal), 4) AS mean, round(stddev_samp(c_acctbal), 4) AS spread, min(c_acctbal) AS low, max(c_acctbal) AS high, round(quantile_cont(c_acctbal, 0.5), 4) AS middle FROM customer GROUP BY 1")
def agg_stats(spark, sf):
    c = t(spark, sf, "customer", "c_mktsegment", "c_acctbal")
    return c.groupBy("c_mktsegment").agg(F.round(F.avg("c_acctbal"), 4).alias("mean"), F.round(F.stddev_samp("c_acctbal"), 4).alias("spread"), F.min("c_acctbal").alias("low"), F.max("c_acctbal").alias("high"), F.round(F.percentile("c_acctbal", 0.5), 4).alias("middle"))


@query("SELECT l_suppkey, l_partkey AS best FROM (SELECT l_suppkey, l_partkey, sum(l_quantity) AS q FROM lineitem GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY l_suppkey ORDER BY q DESC, l_partkey) = 1")
def agg_best_partner(spark, sf):
    q = t(spark, sf, "lineitem", "l_suppkey", "l_partkey", "l_quantity").groupBy("l_suppkey", "l_partkey").agg(F.sum("l_quantity").alias("q"))
    return q.groupBy("l_suppkey").agg(F.max_by("l_partkey", F.struct("q", -F.col("l_partkey"))).alias("best"))


@query("SELECT event_type, count(*) FILTER (WHERE d = 0) AS step_0, count(*) FILTER (WHERE d = 1) AS step_1, count(*) FILTER (WHERE d = 2) AS step_2 FROM (SELECT event_type, floor(datediff('day', DATE '2024-01-01', ts::DATE) / 6) AS d FROM events) GROUP BY event_type")
def agg_pivot_steps(spark, sf):
    e = t(spark, sf, "events", "event_type", "ts").withColumn("step", network.step_of(F.col("ts"), "days", 6, "2024-01-01"))
    out = e.groupBy("event_type").pivot("step", [0, 1, 2]).count().na.fill(0)
    return out.select("event_type", *[F.col(str(i)).alias(f"step_{i}") for i in range(3)])


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchases, round(coalesce(sum(value) FILTER (WHERE value > 50), 0), 4) AS high FROM events GROUP BY user_id")
def agg_filtered(spark, sf):
    t(spark, sf, "events", "user_id", "event_type", "value").createOrReplaceTempView("pairwalk_events")
    return spark.sql("SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchases, round(coalesce(sum(value) FILTER (WHERE value > 50), 0), 4) AS high FROM pairwalk_events GROUP BY user_id")


# windows, sorts, sets


@query("SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER v, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey), v AS (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000))")
def win_rank(spark, sf):
    w, v = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"), "s_suppkey"), Window.partitionBy("s_nationkey").orderBy(F.floor(F.col("s_acctbal") / 1000))
    return t(spark, sf, "supplier", "s_suppkey", "s_nationkey", "s_acctbal").select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(v), 6).alias("pr"))


@query("SELECT event_id, lag(value) OVER w AS before, lead(value) OVER w AS after, first_value(value) OVER w AS first, last_value(value) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(spark, sf, "events", "event_id", "user_id", "ts", "value").select("event_id", F.lag("value").over(w).alias("before"), F.lead("value").over(w).alias("after"), F.first("value").over(w).alias("first"), F.last("value").over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS running FROM orders")
def win_rows_frame(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate").select("o_orderkey", F.count("*").over(w).alias("running"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY datediff('day', DATE '1995-01-01', o_orderdate::DATE) RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders")
def win_range_frame(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)
    return t(spark, sf, "orders", "o_orderkey", "o_custkey", "o_orderdate").withColumn("day", F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))).select("o_orderkey", F.count("*").over(w).alias("recent"))


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 5")
def sort_topk(spark, sf):
    return t(spark, sf, "part", "p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(20)


def _sides(spark, sf):
    steps = event_steps(spark, sf, False)
    return [steps.filter(F.col("step") == i).select("src", "dst") for i in (0, 1)]


SIDES = """WITH x AS (SELECT DISTINCT floor(datediff('day', DATE '2024-01-01', ts::DATE) / 6) AS step, 'user:' || user_id AS src, 'k:' || regexp_extract(props, '"k": *([0-9]+)', 1) AS dst FROM events), a AS (SELECT src, dst FROM x WHERE step = 0), b AS (SELECT src, dst FROM x WHERE step = 1) """


@query(SIDES + "SELECT * FROM a UNION SELECT * FROM b")
def set_union(spark, sf):
    a, b = _sides(spark, sf)
    return a.unionByName(b).distinct()


@query(SIDES + "SELECT * FROM a INTERSECT SELECT * FROM b")
def set_intersect(spark, sf):
    a, b = _sides(spark, sf)
    return a.intersect(b)


@query(SIDES + "SELECT * FROM a EXCEPT ALL SELECT * FROM b")
def set_except(spark, sf):
    a, b = _sides(spark, sf)
    return a.exceptAll(b)


# functions


@query("SELECT p_partkey, upper(p_brand) || '-' || lower(p_type) AS label, substr(p_name, 2, 5) AS part_name, length(trim(p_name)) AS n, replace(p_brand, 'Brand', 'B') AS brand FROM part")
def fn_string(spark, sf):
    return t(spark, sf, "part", "p_partkey", "p_brand", "p_type", "p_name").select("p_partkey", F.concat_ws("-", F.upper("p_brand"), F.lower("p_type")).alias("label"), F.substring("p_name", 2, 5).alias("part_name"), F.length(F.trim("p_name")).alias("n"), F.replace("p_brand", F.lit("Brand"), F.lit("B")).alias("brand"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate)::DATE AS first, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS days FROM orders")
def fn_date(spark, sf):
    d = F.col("o_orderdate")
    return t(spark, sf, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year(d).cast("long").alias("y"), F.month(d).cast("long").alias("m"), F.trunc(d.cast("date"), "month").alias("first"), F.datediff(d, F.lit("1995-01-01").cast("date")).cast("long").alias("days"))


@query("SELECT l_orderkey, l_linenumber, round(sqrt(l_quantity) + 1e-9, 6) AS root, round(pow(l_discount, 2) + 1e-9, 6) AS square, round(log2(l_quantity + 1) + 1e-9, 6) AS bits, round(exp(-l_tax) + 1e-9, 6) AS decay, greatest(l_discount, l_tax) AS most FROM lineitem")
def fn_math(spark, sf):
    r = nets.r6
    return t(spark, sf, "lineitem", "l_orderkey", "l_linenumber", "l_quantity", "l_discount", "l_tax").select("l_orderkey", "l_linenumber", r(F.sqrt("l_quantity")).alias("root"), r(F.pow("l_discount", F.lit(2))).alias("square"), r(F.log2(F.col("l_quantity") + 1)).alias("bits"), r(F.exp(-F.col("l_tax"))).alias("decay"), F.greatest("l_discount", "l_tax").alias("most"))


@query("SELECT a.vec_id, b.vec_id AS other, round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) + 1e-9, 6) AS product FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def fn_array_dot(spark, sf):
    e = t(spark, sf, "embeddings", "vec_id", "embedding").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    return e.join(e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("vec_id").alias("other"), F.col("x").alias("y")), "vec_id").select("vec_id", "other", nets.r6(scores.dot("x", "y")).alias("product"))


@query("SELECT l_orderkey, count(DISTINCT l_linenumber) AS n, max_by(q, l_linenumber) AS last FROM (SELECT l_orderkey, l_linenumber, sum(l_quantity) AS q FROM lineitem GROUP BY ALL) GROUP BY l_orderkey")
def fn_map(spark, sf):
    q = t(spark, sf, "lineitem", "l_orderkey", "l_linenumber", "l_quantity").groupBy("l_orderkey", "l_linenumber").agg(F.sum("l_quantity").alias("q"))
    m = q.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_linenumber", "q"))).alias("m"))
    return m.select("l_orderkey", F.size(F.map_keys("m")).cast("long").alias("n"), F.element_at("m", F.array_max(F.map_keys("m"))).alias("last"))


@query("""SELECT event_id, regexp_extract(props, '"k": *([0-9]+)', 1)::BIGINT AS k FROM events""")
def fn_json(spark, sf):
    return t(spark, sf, "events", "event_id", "props").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("SELECT s_nationkey, s_suppkey AS best, s_acctbal AS balance FROM supplier QUALIFY row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey DESC) = 1")
def fn_struct(spark, sf):
    return t(spark, sf, "supplier", "s_nationkey", "s_suppkey", "s_acctbal").groupBy("s_nationkey").agg(F.max(F.struct("s_acctbal", "s_suppkey")).alias("b")).select("s_nationkey", F.col("b.s_suppkey").alias("best"), F.col("b.s_acctbal").alias("balance"))


@query()
def fn_hash(spark, sf):
    return t(spark, sf, "part", "p_partkey").select("p_partkey", F.xxhash64("p_partkey").alias("id"), F.pmod(F.xxhash64("p_partkey"), F.lit(16)).alias("bucket"))


CTE = "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS total FROM {orders} GROUP BY o_custkey) SELECT c_mktsegment, count(*) AS n, round(sum(total), 2) AS total FROM {customer} JOIN big ON o_custkey = c_custkey GROUP BY c_mktsegment"
SUB = "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderpriority = '1-URGENT') AND c_acctbal > (SELECT avg(c_acctbal) FROM {customer}) AND c_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey < 3)"
REACH = "WITH RECURSIVE reach(node, depth) AS (SELECT 'supplier:1' AS node, 0 AS depth UNION ALL SELECT u.dst, depth + 1 FROM reach JOIN {u} u ON u.src = reach.node WHERE depth < 3) SELECT node, min(depth) AS depth FROM reach GROUP BY node"


def _views(spark, sf, *names):
    for n in names:
        t(spark, sf, n).createOrReplaceTempView(f"pairwalk_{n}")
    return {n: f"pairwalk_{n}" for n in names}


@query(CTE.format(orders="orders", customer="customer"))
def sql_cte(spark, sf):
    return spark.sql(CTE.format(**_views(spark, sf, "orders", "customer")))


@query(SUB.format(orders="orders", customer="customer", nation="nation"))
def sql_subquery(spark, sf):
    return spark.sql(SUB.format(**_views(spark, sf, "orders", "customer", "nation")))


@query(f"WITH RECURSIVE {nets.E_SUPPLIER_NATION}, {nets.UNDIRECTED}, {REACH.format(u='u').removeprefix('WITH RECURSIVE ').replace(') SELECT node, min', ') SELECT node, min')}")
def sql_recursive_reach(spark, sf):
    network.symmetrize(nets.supplier_nation(spark, sf)).createOrReplaceTempView("pairwalk_u")
    return spark.sql(REACH.format(u="pairwalk_u"))


# windows over event time, as the batch twins of the streams

EV = """e AS (SELECT ts, 'user:' || user_id AS src FROM events)"""


def _events(spark, sf):
    return changes.event_changes(t(spark, sf, "events", "ts", "user_id", "props"))


def _plain(df):
    return df.select(*[F.col(c).cast("timestamp_ntz").alias(c) if c in ("start", "end") else F.col(c) for c in df.columns])


@query("SELECT time_bucket(INTERVAL 6 DAY, ts, TIMESTAMP '1970-01-01') AS start, count(*) AS edges, count(*)::DOUBLE AS total FROM events GROUP BY 1")
def stream_tumbling(spark, sf):
    return _plain(changes.tumbling(_events(spark, sf)))


@query("SELECT start, count(*) AS edges FROM (SELECT unnest([time_bucket(INTERVAL 6 DAY, ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL 6 DAY, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 DAY]) AS start FROM events) GROUP BY 1")
def win_sliding(spark, sf):
    return _plain(changes.sliding(_events(spark, sf)))


@query("WITH e AS (SELECT 'user:' || user_id AS src, ts FROM events), g AS (SELECT src, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY src ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY src ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS b FROM e), h AS (SELECT src, ts, sum(b) OVER (PARTITION BY src ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM g) SELECT src, min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS \"end\", count(*) AS edges FROM h GROUP BY src, n")
def win_session(spark, sf):
    return _plain(changes.sessions(_events(spark, sf)))


QUERIES, ORACLES = Q, O
