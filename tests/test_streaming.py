from datetime import datetime, timedelta

import numpy as np
import pytest
from pyspark.sql import functions as F

from pairwalk.functions import scores
from pairwalk.operators import network
from pairwalk.operators.index import IndexConfig, SimilarityIndex
from pairwalk.sources import generator, tables
from pairwalk.streaming import changes

DAY = datetime(2024, 1, 1)


def write(spark, rows, path, name):
    data = [(DAY + timedelta(days=d), a, b, w, op) for d, a, b, w, op in rows]
    spark.createDataFrame(data, changes.EVENTS).coalesce(1).write.parquet(f"{path}/{name}")
    part = next(p for p in (path / name).iterdir() if p.name.startswith("part"))
    target = path / "in" / f"{name}.parquet"
    target.parent.mkdir(exist_ok=True)
    part.rename(target)


def drained(df, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", str(tmp_path / f"c-{name}")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return q


def test_windows_of_a_stream_equal_their_batch(spark, tmp_path):
    write(spark, [(0, "a", "x", 1.0, "add"), (1, "b", "x", 2.0, "add"), (7, "a", "y", 1.0, "add")], tmp_path, "one")
    write(spark, [(30, "a", "z", 1.0, "add")], tmp_path, "two")
    write(spark, [(1, "late", "x", 1.0, "add"), (60, "a", "z", 1.0, "add")], tmp_path, "xlate")
    stream = changes.read_changes(spark, str(tmp_path / "in"))
    q = drained(changes.tumbling(stream), tmp_path, "tumbling")
    got = {r.start: (r.edges, r.total) for r in spark.table("tumbling").collect()}
    batch = {r.start: (r.edges, r.total) for r in changes.tumbling(spark.read.schema(changes.EVENTS).parquet(str(tmp_path / "in")).filter("src <> 'late'")).collect()}
    assert got and all(batch[k] == v for k, v in got.items()) and len(got) >= len(batch) - 1
    dropped = sum(int(s["numRowsDroppedByWatermark"]) for p in q.recentProgress for s in p["stateOperators"])
    assert dropped == 1


def test_repeats_and_joins_of_streams(spark, tmp_path):
    write(spark, [(0, "a", "x", 1.0, "add"), (0.1, "a", "x", 1.0, "add"), (0.2, "b", "x", 1.0, "add")], tmp_path, "one")
    write(spark, [(2, "a", "y", 1.0, "add"), (9, "b", "y", 1.0, "add")], tmp_path, "two")
    read = lambda: changes.read_changes(spark, str(tmp_path / "in"))
    drained(changes.without_repeats(read()), tmp_path, "firsts")
    assert spark.table("firsts").filter("dst = 'x'").count() == 2
    drained(changes.matched(read().filter("dst = 'x'"), read().filter("dst = 'y'")), tmp_path, "pairs")
    assert {(r.src, r.second_dst) for r in spark.table("pairs").collect()} == {("a", "y")}
    factors = spark.createDataFrame([("x", 0.5)], "node string, l_0 double")
    drained(changes.with_factors(read(), factors), tmp_path, "factored")
    assert spark.table("factored").filter("dst = 'x' and l_0 = 0.5").count() == 3


def test_state_keeps_transition_rows(spark, tmp_path):
    write(spark, [(0, "a", "x", 1.0, "add"), (0, "b", "x", 3.0, "add")], tmp_path, "one")
    write(spark, [(1, "b", "x", 0.0, "remove"), (1, "c", "x", 1.0, "add")], tmp_path, "two")
    drained(changes.transition_rows(changes.read_changes(spark, str(tmp_path / "in"))), tmp_path, "rows", "update")
    rows = [(r.src, r.p, r.degree) for r in spark.table("rows").collect()]
    assert sorted(rows) == sorted([("a", 0.25, 2), ("b", 0.75, 2), ("a", 0.5, 2), ("c", 0.5, 2)])


def test_stream_updates_equal_replay(spark, tmp_path):
    start = network.symmetrize(spark.createDataFrame([("a", "x", 1.0), ("b", "x", 1.0), ("b", "y", 1.0)], "src string, dst string, weight double"))
    index = SimilarityIndex.build(start, IndexConfig(rank=4))
    write(spark, [(0, "a", "y", 1.0, "add"), (0, "a", "y", 1.0, "add")], tmp_path, "one")
    write(spark, [(1, "c", "y", 1.0, "add"), (1, "b", "x", 0.0, "remove")], tmp_path, "two")
    seen = []
    updates = changes.IndexUpdates(index, start, "refresh", lambda i, n: seen.append(i.nodes))
    changes.stream_updates(changes.read_changes(spark, str(tmp_path / "in")), updates, str(tmp_path / "ck")).awaitTermination(200)
    end = network.symmetrize(spark.createDataFrame([("a", "x", 1.0), ("b", "y", 1.0), ("a", "y", 1.0), ("c", "y", 1.0)], "src string, dst string, weight double"))
    assert {(r.src, r.dst) for r in updates.edges.collect()} == {(r.src, r.dst) for r in end.collect()} and len(seen) == 2
    fresh = SimilarityIndex.build(end, IndexConfig(rank=4))
    assert updates.index.score("a", "b") == pytest.approx(fresh.score("a", "b"))
    before = updates.index
    updates(end.limit(1).select("src", "dst", F.lit("add").alias("op"), F.lit(1.0).alias("weight"), F.current_timestamp().alias("event_time")), updates.done)
    assert updates.index is before  # a batch that comes again changes nothing


def test_functions(spark):
    v = spark.createDataFrame([("a", [1.0, 2.0], [3.0, 4.0]), ("b", [0.0, 1.0], [1.0, 1.0])], "k string, x array<double>, y array<double>")
    got = {r.k: (r.d, r.e, r.f) for r in v.select("k", scores.dot("x", "y").alias("d"), scores.arrow_dot("x", "y").alias("e"), scores.distance("x", "y").alias("f")).collect()}
    assert got["a"] == (11.0, 11.0, pytest.approx(8**0.5)) and got["b"][:2] == (1.0, 1.0)
    assert v.agg(scores.vector_sum("x").alias("s")).first().s == [1.0, 3.0]
    scores.register(spark, np.eye(2), 0.8, {"p": [1.0, 0.0], "q": [1.0, 1.0], "r": [0.0, 1.0]})
    v.createOrReplaceTempView("vectors")
    assert spark.sql("SELECT pair_score(x, y) AS s FROM vectors WHERE k = 'a'").first().s == pytest.approx(0.16 * 11)
    near = spark.sql("SELECT t.node FROM VALUES ('q') AS v(n), LATERAL neighbors_of(v.n, 2) t").collect()
    assert [r.node for r in near] == ["p", "r"]


def test_generated_networks(spark, tmp_path):
    one = generator.random_network(spark, 100, 300, 7)
    assert one.count() == 300 and one.filter("src >= dst or dst >= 100 or src < 0").isEmpty()
    assert one.exceptAll(generator.random_network(spark, 100, 300, 7).repartition(3)).isEmpty()
    assert generator.random_network(spark, 15, 14, model="binary_tree").count() == 14
    assert generator.random_network(spark, 9, 8, model="star").filter("src = 0").count() == 8
    assert generator.random_network(spark, 30, 90, model="circulant").count() == 90
    spark.dataSource.register(generator.RandomNetwork)
    assert spark.read.format("random_network").options(nodes=50, edges=101, parts=4).load().count() == 101
    steps = spark.createDataFrame([("a", "b", 1.0, 0), ("a", "c", 1.0, 1)], "src string, dst string, weight double, step int")
    tables.write_snapshots(steps, str(tmp_path / "s"))
    snapshot = tables.read_snapshot(spark, str(tmp_path / "s"), 1)
    assert [r.dst for r in snapshot.collect()] == ["c"]
    assert "PartitionFilters: [isnotnull(step" in snapshot._jdf.queryExecution().toString()


def test_plans(spark, sf):
    from pairwalk.workloads import relational

    plan = relational.filter_edges(spark, sf)._jdf.queryExecution().toString()
    assert "PushedFilters: [" in plan and "o_orderdate" not in plan.split("ReadSchema")[1]
    assert "CartesianProduct" not in relational.join_range(spark, sf)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in relational.join_broadcast(spark, sf)._jdf.queryExecution().toString()
