import numpy as np
import pytest
from pyspark.sql import functions as F

from pairwalk.operators import apps, centrality, fixpoint, measures, network
from pairwalk.operators.index import IndexConfig, SimilarityIndex
from pairwalk.plans.strategy import choose_strategy, cost_model
from pairwalk.sources.generator import random_network
from pairwalk.sources.tables import read_edges, write_edges


def test_binary_tree_needs_more_than_degree(spark):
    edges = network.symmetrize(random_network(spark, 15, 14, model="binary_tree"))
    nodes = network.nodes_of(edges)
    pairs = fixpoint.fixpoint_similarity(network.transition(edges), nodes, 0.8, 24, cut_every=6)
    found = {r.node: (r.degree, r.centrality) for r in centrality.centrality(centrality.mean_of_pairs(pairs, nodes), edges).collect()}
    levels = [(0,), (1, 2), (3, 4, 5, 6), tuple(range(7, 15))]
    assert found[1][0] == found[3][0] == 3
    for level, expected in zip(levels, (1.696, 2.287, 2.628, 0.784), strict=True):
        assert np.allclose([found[i][1] for i in level], expected, atol=2e-3)


def test_sylvester_form():
    p = fixpoint.dense_transition([(0, 1), (1, 2), (2, 0), (0, 3), (3, 1)], 4, False) + 0.3 * np.eye(4)
    p /= p.sum(1, keepdims=True)
    assert fixpoint.sylvester_residual(fixpoint.dense_series(p, 0.6, 14), p, 0.6) < 1e-9


def test_pinned_error_bound():
    rng = np.random.default_rng(0)
    p = fixpoint.dense_transition([tuple(rng.integers(0, 30, 2)) for _ in range(60)], 30)
    limit = fixpoint.dense_pinned(p, 0.8, 200)
    for k in (5, 10):
        now, more = fixpoint.dense_pinned(p, 0.8, k), fixpoint.dense_pinned(p, 0.8, k + 1)
        assert 0 <= np.abs(limit - now).max() <= 0.8 ** (k + 1) and (more >= now - 1e-12).all()


def test_empty_in_neighbourhoods(spark):
    edges = spark.createDataFrame([("a", "b", 1.0), ("a", "c", 1.0)], "src string, dst string, weight double")
    p, nodes = network.transition(edges), network.nodes_of(edges)
    pinned = {(r.a, r.b): r.score for r in fixpoint.fixpoint_similarity(p, nodes, 0.8, 3).collect()}
    linear = {(r.a, r.b): r.score for r in fixpoint.linear_fixpoint(p, nodes, 0.8, 3).collect()}
    assert pinned == {("a", "a"): 1.0, ("b", "b"): 1.0, ("c", "c"): 1.0, ("b", "c"): 0.8}
    assert linear["a", "a"] == pytest.approx(0.2) and linear["b", "c"] == pytest.approx(0.16) and linear["b", "b"] == pytest.approx(0.36)


def test_several_columns_at_once(spark):
    edges = network.symmetrize(random_network(spark, 20, 40, 3))
    p = network.transition(edges)
    both = {(r["query"], r.node): r.score for r in fixpoint.multi_source(p, [1, 2], 0.8, 6).collect()}
    one = {r.node: r.score for r in fixpoint.single_source(p, 2, 0.8, 6).collect()}
    assert all(both.get((2, n), 0.0) == pytest.approx(s, abs=1e-12) for n, s in one.items())


def test_rank_moves_accuracy(spark):
    edges = network.symmetrize(random_network(spark, 120, 300, 5, "scale_free"))
    p, nodes = network.transition(edges), network.nodes_of(edges)
    queries = [r.node for r in nodes.orderBy("node").limit(10).collect()]
    truth = fixpoint.multi_source(p, queries, 0.8, 30)
    quality = []
    for k in (5, 60):
        index = SimilarityIndex.build(edges, IndexConfig(rank=k))
        asked = spark.createDataFrame([(q,) for q in queries], "node bigint")
        got = index.neighbors_batch(asked, 120).select("query", "node", "score")
        quality.append(measures.ndcg(got.filter("query <> node"), truth.filter("query <> node"), 10).agg(F.avg("ndcg")).first()[0])
    assert quality[1] > quality[0] and quality[1] > 0.9


def test_applications(spark):
    edges = network.symmetrize(spark.createDataFrame([("u:1", "k:1", 1.0), ("u:2", "k:1", 1.0), ("u:2", "k:2", 1.0), ("u:3", "k:3", 1.0)], "src string, dst string, weight double"))
    index = SimilarityIndex.build(edges, IndexConfig(rank=6))
    best = apps.predict_links(edges, lambda pairs: index.score_pairs(pairs), 5).collect()
    assert {(r.a, r.b) for r in best} == {("u:1", "u:2"), ("k:1", "k:2")}
    assert [r.node for r in apps.caption(index, "u:1", "u", 1).collect()] == ["u:2"]
    groups = apps.similarity_groups(index.all_pairs(1e-9), 0.1).collect()
    assert {r.size for r in groups} == {2}
    labels = spark.createDataFrame([("u:1", 0), ("u:2", 0), ("u:3", 1)], "node string, label int")
    ranked = spark.createDataFrame([("u:1", "u:2"), ("u:1", "u:3")], "query string, node string")
    assert measures.label_purity(ranked, labels).first().purity == 0.5


def test_strategies():
    assert choose_strategy(1000, 10_000, 25, 1000).method == "index" and choose_strategy(100, 500, 5, 10_000).method == "fixpoint"
    assert "shuffled" in choose_strategy(10**9, 10**10, 25, 10**9).product
    cost = cost_model(10_000, 270_000, 25, m=100, q=1000)
    assert cost["pairs"] < cost["fixpoint"] and cost["kronecker_build"] > 1e3 * cost["products"]


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_edge_files(spark, tmp_path, kind):
    edges = spark.createDataFrame([("a", "b", 1.5), ("c", "d", 2.0)], "src string, dst string, weight double")
    write_edges(edges, str(tmp_path / kind), kind)
    assert {tuple(r) for r in read_edges(spark, str(tmp_path / kind), kind).collect()} == {("a", "b", 1.5), ("c", "d", 2.0)}


def test_vectors_within_a_threshold(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(90, 6))
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(90, None), (None, x[0].tolist())]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    for groups in (None, [(0, 4, 1.0), (4, 6, 0.5)]):
        y = x if groups is None else np.c_[x[:, :4], 0.5 * x[:, 4:]]
        far = np.sqrt(((y[:, None] - y[None]) ** 2).sum(2))
        want = {(i, j) for i in range(90) for j in range(i + 1, 90) if 1 / (1 + far[i, j]) >= 0.3}
        got = network.threshold_graph(df, 0.3, groups=groups, block=20)
        assert {(r.src, r.dst) for r in got.collect()} == want and got.count() == len(want)


def test_tracking_takes_all_five_steps(spark, sf):
    from pairwalk.workloads import similarity

    five = similarity.track_similar_exact(spark, sf).collect()
    assert sorted((r.step, r.rank) for r in five) == [(t, i) for t in range(5) for i in range(1, 6)]
    assert {r.step for r in similarity.track_central(spark, sf).collect()} == set(range(5))


def test_factors_take_the_whole_network(spark, sf):
    from pairwalk.workloads import similarity

    asked = {(r.network, r.asked) for r in similarity.wl_query_pairs(spark, sf).collect()}
    assert asked == {(n, 10**i) for n in ("generated", "customer_part") for i in range(1, 6)}
    whole = similarity.nets.supplier_part(spark, sf)
    assert similarity.index_stats(spark, sf).first().nodes == network.nodes_of(network.symmetrize(whole)).count()


def test_all_pairs_and_events_are_taken(spark):
    from pairwalk.workloads import relational, similarity

    sf = "/root/testdata/sf0.01"
    got = {(r.a, r.b): r.score for r in similarity.score_pairs(spark, sf).collect()}
    nation = {f"supplier:{r[0]}": r[1] for r in spark.read.parquet(f"{sf}/supplier.parquet").select("s_suppkey", "s_nationkey").collect()}
    size = {n: list(nation.values()).count(n) for n in nation.values()}
    want = {(a, b): (0.8 * (1 + 0.8 / size[nation[a]]) / 1.8 if nation[a] == nation[b] else 0) + 0.2 * (a == b) for a in nation for b in nation if a <= b}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 2e-6 for k in want)
    last, brute = {}, {}
    for r in spark.read.parquet(f"{sf}/events.parquet").orderBy("ts", "event_id").collect():
        if r.event_type == "purchase":
            last[r.user_id] = r.event_id
        brute[r.event_id] = last.get(r.user_id)
    assert {r.event_id: r.last_purchase for r in relational.join_asof_state(spark, sf).collect()} == brute


def test_all_pairs_of_asked_nodes_stand_in_blocks(spark):
    edges = network.symmetrize(spark.createDataFrame([(f"s:{i}", f"n:{i % 3}", 1.0) for i in range(20)], "src string, dst string, weight double"))
    index = SimilarityIndex.build(edges, IndexConfig(rank=6, power_rounds=1))
    asked = spark.createDataFrame([(f"s:{i}",) for i in (*range(20), 4)] + [("none:1",)], "node string")
    got = sorted(map(tuple, index.score_among(asked, 6, block=4).collect()))
    pairs = asked.select(F.col("node").alias("a")).join(asked.select(F.col("node").alias("b")), F.col("a") <= F.col("b"))
    want = sorted(map(tuple, index.score_pairs(pairs).select("a", "b", F.round(F.col("score") + 1e-9, 6)).collect()))
    assert got == want and len(got) == 22 * 23 // 2 + 1  # both rows of the repeated node meet each other both ways
    plan = index.score_among(asked, 6, block=4)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan


def test_network_of_rows_keeps_the_first_pairs(spark):
    from pairwalk.sources.generator import network_from_rows

    rows = spark.createDataFrame([(i * 3,) for i in range(400)], "id bigint")
    whole = {(r.src, r.dst) for r in network_from_rows(rows, 30, 10_000, 1, "scale_free").collect()}
    few = [(r.src, r.dst) for r in network_from_rows(rows, 30, 40, 1, "scale_free").collect()]
    again = network_from_rows(rows.unionByName(rows).repartition(5), 30, 40, 1, "scale_free").collect()
    assert len(few) == len(set(few)) == 40 and set(few) < whole and set(few) == {(r.src, r.dst) for r in again}
    assert all(0 <= a < b < 30 for a, b in whole)
    assert network_from_rows(rows.limit(0), 30, 40).count() == 0
