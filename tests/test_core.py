import numpy as np
import pytest
from pyspark.sql import functions as F

from pairwalk.operators import centrality, dynamic, factor, fixpoint, kernel, measures, network
from pairwalk.operators.index import IndexConfig, SimilarityIndex, kron_storage

STAR_WITH_TAIL = [(7, 1), (7, 2), (7, 3), (7, 4), (7, 6), (4, 5)]


def edges_of(spark, pairs):
    return network.symmetrize(spark.createDataFrame([(a, b, 1.0) for a, b in pairs], "src bigint, dst bigint, weight double"))


def dense(pairs, names):
    at = {n: i for i, n in enumerate(names)}
    return fixpoint.dense_transition([(at[a], at[b]) for a, b in pairs], len(names))


def matrix(pairs, names):
    at = {n: i for i, n in enumerate(names)}
    out = np.zeros((len(names), len(names)))
    for a, b, s in pairs.select("a", "b", "score").collect():
        out[at[a], at[b]] = out[at[b], at[a]] = s
    return out


@pytest.fixture(scope="module")
def seven(spark):
    edges = edges_of(spark, STAR_WITH_TAIL)
    return edges, network.transition(edges), network.nodes_of(edges), dense(STAR_WITH_TAIL, range(1, 8))


def random_pairs(n, m, seed=0):
    rng = np.random.default_rng(seed)
    found = set()
    while len(found) < m:
        a, b = rng.integers(0, n, 2)
        if a != b:
            found.add((int(min(a, b)), int(max(a, b))))
    return sorted(found)


def test_worked_example(spark, seven):
    edges, p, nodes, truth = seven
    s = matrix(fixpoint.fixpoint_similarity(p, nodes, 0.9, 24, cut_every=6), range(1, 8))
    expected = {(1, 2): 0.90, (1, 4): 0.79, (5, 7): 0.75, (1, 7): 0.0, (4, 6): 0.79}
    assert all(round(s[a - 1, b - 1], 2) == v for (a, b), v in expected.items())
    assert np.round(s.mean(1), 2).tolist() == [0.64, 0.64, 0.64, 0.59, 0.25, 0.64, 0.25]
    pairs = spark.createDataFrame([(a + 1, b + 1, float(s[a, b])) for a in range(7) for b in range(a, 7)], "a bigint, b bigint, score double")
    found = {r.node: r.centrality for r in centrality.centrality(centrality.mean_of_pairs(pairs, nodes), edges).collect()}
    assert max(found, key=found.get) == 7
    assert np.allclose([found[i] for i in (1, 4, 5, 7)], [0.3592, 0.8166, 0.7506, 3.7532], atol=2e-3)


def test_linear_forms_agree(spark, seven):
    edges, p, nodes, truth = seven
    s = fixpoint.dense_series(truth, 0.8)
    assert np.allclose(s, fixpoint.dense_solve(truth, 0.8), atol=1e-12)
    assert np.allclose([s[0, 0], s[0, 1], s[0, 3], s[3, 3], s[4, 4], s[4, 6], s[6, 6]], [0.6532, 0.4532, 0.3538, 0.5720, 0.6576, 0.3179, 0.5665], atol=1e-4)
    pairs = fixpoint.linear_fixpoint(p, nodes, 0.8, 12)
    assert np.abs(matrix(pairs, range(1, 8)) - s).max() < 0.8**12
    walk = fixpoint.pair_graph_walk(p, nodes, 0.8, 12)
    assert np.allclose(matrix(walk, range(1, 8)), matrix(pairs, range(1, 8)), atol=1e-12)
    column = {r.node: r.score for r in fixpoint.single_source(p, 1, 0.8, 30).collect()}
    assert np.allclose([column.get(i, 0.0) for i in range(1, 8)], s[0], atol=0.8**30)
    most, mean = fixpoint.equation_residual(pairs, p, 0.8)
    assert most < 0.8**12 and mean <= most


def test_index_is_exact_at_full_rank(spark, seven):
    edges, p, nodes, truth = seven
    s = fixpoint.dense_series(truth, 0.8)
    index = SimilarityIndex.build(edges, IndexConfig(rank=7, oversample=4))
    assert index.k_left == np.linalg.matrix_rank(truth) == 4
    assert np.allclose(matrix(index.all_pairs(-1.0), range(1, 8)), s, atol=1e-10)
    assert index.score(4, 4) == pytest.approx(s[3, 3]) and index.score(5, 7) == pytest.approx(s[4, 6])
    assert [r.node for r in index.neighbors(1, 7, include_self=True, digits=9).orderBy("rank").collect()] == [1, 2, 3, 6, 4, 5, 7]
    means = {r.node: r.mean for r in index.mean_similarity().collect()}
    assert np.allclose([means[i] for i in range(1, 8)], s.mean(1), atol=1e-12)
    batch = index.neighbors_batch(nodes, 3, digits=9).filter("query = 1").orderBy("rank").collect()
    assert [r.node for r in batch] == [1, 2, 3]
    asked = spark.createDataFrame([(1, 2), (5, 7), (1, 99), (99, 99)], "a bigint, b bigint")
    got = {(r.a, r.b): r.score for r in index.score_pairs(asked).collect()}
    assert got[1, 2] == pytest.approx(s[0, 1]) and got[1, 99] == 0 and got[99, 99] == pytest.approx(0.2)


@pytest.mark.parametrize("method", ["dense", "randomized", "krylov", "sampled"])
def test_methods_agree_on_a_random_network(spark, method):
    pairs = random_pairs(24, 70)
    edges = edges_of(spark, pairs)
    names = sorted({x for e in pairs for x in e})
    truth = dense(pairs, names)
    s = fixpoint.dense_series(truth, 0.8)
    index = SimilarityIndex.build(edges, IndexConfig(rank=24, method=method, oversample=4))
    tolerance = 0.02 if method == "krylov" else 1e-8
    assert np.abs(matrix(index.all_pairs(-1.0), names) - s).max() < tolerance
    if method == "dense":
        a, u, v = np.linalg.svd(truth)
        assert np.allclose(kernel.printed_core(a, u, v, 0.8), s, atol=1e-8)


def test_symmetric_error_formula(spark):
    n, c = 30, 0.8
    pairs = [(i, (i + d) % n) for i in range(n) for d in (1, 3, 7)]
    truth = dense(pairs, range(n))
    value, vector = np.linalg.eigh(truth)
    order = np.argsort(-np.abs(value))
    exact = fixpoint.dense_series(truth, c)
    for k, expected in ((3, 0.533676), (10, 0.110051), (20, 0.004738)):
        low = vector[:, order[:k]] * value[order[:k]] @ vector[:, order[:k]].T
        gap = kernel.nuclear_gap(exact, fixpoint.dense_series(low, c))
        assert gap == pytest.approx(kernel.spectral_error(value, k, c), abs=1e-9) == pytest.approx(expected, abs=1e-6)
    edges = edges_of(spark, pairs)
    index = SimilarityIndex.build(edges, IndexConfig(rank=30, symmetric=True, normalization="symmetric"))
    assert np.abs(matrix(index.all_pairs(-1.0), range(n)) - exact).max() < 1e-8


def test_changes(spark):
    pairs = random_pairs(16, 48, 3)
    edges, later = edges_of(spark, pairs[:-4]), edges_of(spark, pairs[2:])
    names = list(range(16))
    nodes = spark.range(16).select(F.col("id").alias("node"))
    full = SimilarityIndex.build(edges, IndexConfig(rank=16, oversample=2, method="dense"), nodes)
    changes = network.edge_delta(edges, later)
    exact = fixpoint.dense_series(dense(pairs[2:], names), 0.8)
    refreshed, after = dynamic.fold(full, edges, changes, "refresh")
    assert {(r.src, r.dst) for r in after.collect()} == {(r.src, r.dst) for r in later.collect()}
    assert np.abs(matrix(refreshed.all_pairs(-1.0), names) - exact).max() < 1e-8
    projected, _ = dynamic.fold(full, edges, changes, "project")
    if full.k_left == 16:  # lossless factors on both sides: the projection loses nothing
        assert np.abs(matrix(projected.all_pairs(-1.0), names) - exact).max() < 1e-8
    assert np.allclose(matrix(projected.rotated().all_pairs(-1.0), names), matrix(projected.all_pairs(-1.0), names), atol=1e-9)
    back, _ = dynamic.fold(projected, after, network.edge_delta(later, edges), "project")
    assert np.allclose(back.core, full.core, atol=1e-9)
    small = SimilarityIndex.build(edges, IndexConfig(rank=6), nodes)
    gaps = {m: np.abs(matrix(dynamic.fold(small, edges, changes, m)[0].all_pairs(-1.0), names) - exact).mean() for m in ("project", "expand", "refresh")}
    assert all(np.isfinite(x) for x in gaps.values())
    whole, lost = dynamic.drift(small, network.transition_delta(edges, changes))
    assert 0 <= lost <= whole


def test_split_of_a_difference(spark):
    old = spark.createDataFrame([], "src bigint, dst bigint, weight double")
    changes = spark.createDataFrame([(2, 1, "add", None, 1.0), (1, 3, "add", None, 1.0)], "src bigint, dst bigint, op string, old_weight double, new_weight double")
    found = {(r.dst, r.src): r.dp for r in network.transition_delta(old, changes).collect()}
    assert found == {(1, 2): 1.0, (3, 1): 1.0} and network.changed_nodes(changes).count() == 2


def test_storage_and_thresholds(spark, seven):
    edges, *_ = seven
    index = SimilarityIndex.build(edges, IndexConfig(rank=4))
    cut, counts = index.sparsify(1e-6)
    assert np.allclose(matrix(cut.all_pairs(-1.0), range(1, 8)), matrix(index.all_pairs(-1.0), range(1, 8)), atol=1e-5)
    assert counts["left"] == index.sparse_rows(1e-6).agg(F.sum(F.size("left"))).first()[0] <= 28
    left = np.array([list(r) for r in index.factors.select(*factor.columns("l", 4)).collect()])
    assert kron_storage(left, left, 1e-6) == 2 * int((np.abs(np.kron(left, left)) >= 1e-6).sum())
    assert index.storage_cost()["factors"] == 2 * 7 * 4 + 48


def test_saved_index(spark, seven, tmp_path):
    edges, *_ = seven
    index = SimilarityIndex.build(edges, IndexConfig(rank=4))
    index.save(str(tmp_path / "index"))
    again = SimilarityIndex.load(spark, str(tmp_path / "index"))
    assert again.config == index.config and again.score(1, 4) == pytest.approx(index.score(1, 4))


def test_rounds_and_ranking_measures(spark):
    assert fixpoint.rounds_for(0.8**6, 0.8) == 5
    rank = lambda rows: spark.createDataFrame(rows, "query bigint, node bigint, score double")
    a, b = rank([(1, 1, 1.0), (1, 2, 0.5), (1, 3, 0.4)]), rank([(1, 1, 0.9), (1, 2, 0.3), (1, 3, 0.31)])
    worth = lambda xs: sum((2**x - 1) / np.log2(i + 2) for i, x in enumerate(xs))
    assert measures.ndcg(b, a, 3).first().ndcg == pytest.approx(worth([1, 0.4, 0.5]) / worth([1, 0.5, 0.4]))
    assert measures.ndcg(a, a, 2).first().ndcg == pytest.approx(1.0)
    assert not measures.same_order(a, b) and measures.same_order(a, a)


def test_edge_cases(spark):
    none = spark.createDataFrame([], "src bigint, dst bigint, weight double")
    assert network.symmetrize(none).count() == 0 and network.components(none).count() == 0
    odd = network.symmetrize(spark.createDataFrame([(1, 1, 1.0), (1, 2, 1.0), (2, 1, 3.0), (3, 4, 1.0)], "src bigint, dst bigint, weight double"))
    assert {(r.src, r.dst) for r in odd.collect()} == {(1, 2), (2, 1), (3, 4), (4, 3)}
    nodes = spark.range(1, 6).select(F.col("id").alias("node"))
    assert {(r.node, r.component, r.size) for r in network.components(odd, nodes).collect()} == {(1, 1, 2), (2, 1, 2), (3, 3, 2), (4, 3, 2), (5, 5, 1)}
    index = SimilarityIndex.build(odd, IndexConfig(rank=10), nodes)
    assert index.nodes == 5 and index.score(5, 5) == pytest.approx(0.2) and index.score(1, 3) == pytest.approx(0)
