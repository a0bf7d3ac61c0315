import numpy as np
import pytest
from test_core import dense, edges_of, matrix, random_pairs

from pairwalk.operators import dynamic, fixpoint, network, strips
from pairwalk.operators.index import IndexConfig, SimilarityIndex
from pairwalk.operators.printed import PairFactors
from pairwalk.streaming.changes import IndexUpdates


def test_squares_give_the_direct_solution(spark):
    pairs = random_pairs(12, 26, 3)
    edges, truth = edges_of(spark, pairs), fixpoint.dense_solve(dense(pairs, range(12)), 0.8)
    squares = PairFactors.build(edges, IndexConfig(rank=12, method="dense"))
    assert np.allclose(matrix(squares.all_pairs(), range(12)), truth, atol=1e-9)
    asked = spark.createDataFrame([(0, 1), (3, 3), (0, 1)], "a bigint, b bigint")
    assert {(r.a, r.b): pytest.approx(r.score, abs=1e-9) for r in squares.score_pairs(asked).collect()} == {(0, 1): truth[0, 1], (3, 3): truth[3, 3]}
    kept = squares.kept_entries(0.0)
    assert kept == {"left": 144 * len(squares.values) ** 2, "right": 144 * len(squares.values) ** 2} and squares.kept_entries(0.3)["left"] < kept["left"]
    with pytest.raises(ValueError, match="numbers"):
        PairFactors.build(edges_of(spark, random_pairs(400, 900, 1)), IndexConfig(rank=15, power_rounds=0))


def test_turned_squares_equal_the_projected_core(spark):
    pairs = random_pairs(14, 30, 4)
    old, new = edges_of(spark, pairs[:-3]), edges_of(spark, pairs)
    nodes = network.nodes_of(new)
    delta = network.transition_delta(old, network.edge_delta(old, new))
    squares = PairFactors.build(old, IndexConfig(rank=6, method="dense"), nodes)
    index = SimilarityIndex.from_factors(squares.factors, np.diag(squares.values), 14, IndexConfig(rank=6))
    one = matrix(squares.updated(delta).all_pairs(), range(14))
    two = dynamic.apply_delta(index, delta, "project")
    assert np.allclose(one, matrix(two.score_pairs(squares.pairs.select("a", "b")), range(14)), atol=1e-9)


def test_strips_equal_the_dense_fixpoint(spark, monkeypatch):
    monkeypatch.setattr(strips, "STRIP", 16)
    pairs = random_pairs(50, 90, 5)
    edges = edges_of(spark, pairs)
    nodes, p = network.nodes_of(edges), network.transition(edges)
    names = sorted(r[0] for r in nodes.collect())
    a = dense(pairs, names)
    found = strips.similarity_strips(p, nodes, 0.8, 6, cut_every=2)
    truth = fixpoint.dense_pinned(a, 0.8, 6)
    assert np.allclose(matrix(found.pairs(), names), truth, atol=1e-12)
    assert np.allclose(matrix(strips.similarity_strips(p, nodes, 0.8, 40, False).pairs(), names), fixpoint.dense_series(a, 0.8), atol=1e-4)
    row = found.summary().first()
    assert row.nodes == len(names) and row.positive == (truth > 0).sum() and row["mean"] == pytest.approx(truth.mean())
    monkeypatch.setattr(strips, "MOST_EDGES", 10)
    with pytest.raises(ValueError, match="edges"):
        strips.similarity_strips(p, nodes)


def test_updates_go_on_from_their_folder(spark, tmp_path):
    start = network.symmetrize(spark.createDataFrame([("a", "x", 1.0), ("b", "x", 1.0)], "src string, dst string, weight double"))
    index = SimilarityIndex.build(start, IndexConfig(rank=4))
    batch = spark.sql("SELECT timestamp'2024-01-01' AS event_time, * FROM VALUES ('a', 'y', 1.0D, 'add'), ('y', 'a', 0.0D, 'remove'), ('b', 'y', 2.0D, 'add') AS t(src, dst, weight, op)")
    updates = IndexUpdates(index, start, "refresh", path=str(tmp_path / "state"))
    updates(batch, 0)
    assert {(r.src, r.dst) for r in updates.edges.collect()} == {("a", "x"), ("x", "a"), ("b", "x"), ("x", "b"), ("b", "y"), ("y", "b")}  # the removal is the last of equal times
    again = IndexUpdates(index, start, "refresh", path=str(tmp_path / "state"))
    assert again.done == 0 and again.index.score("a", "b") == pytest.approx(updates.index.score("a", "b"))
    again(batch, 0)
    assert again.done == 0
    one = IndexUpdates(index, start, "refresh", directed=True)
    one(batch, 0)
    assert ("a", "y") in {(r.src, r.dst) for r in one.edges.collect()} and ("y", "b") not in {(r.src, r.dst) for r in one.edges.collect()}


def test_dense_ids_follow_the_keys(spark):
    nodes = spark.createDataFrame([(f"n:{i:05d}",) for i in range(3000)], "node string").repartition(7)
    rows = network.assign_node_ids(nodes, "dense").orderBy("key").collect()
    assert [r.node_id for r in rows] == list(range(3000))
