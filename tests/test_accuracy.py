import numpy as np

from pairwalk.operators import factor, fixpoint, network
from pairwalk.operators.index import IndexConfig, SimilarityIndex
from pairwalk.workloads import nets


def ndcg(approximate, truth, p, own):
    """Mean over nodes; gains are the truth's scores of the nodes in the approximation's order."""
    a, t = approximate.copy(), truth.copy()
    if not own:
        np.fill_diagonal(a, -1)
        np.fill_diagonal(t, -1)
    a, t = np.round(a, 9), np.round(t, 9)
    worth = 1 / np.log2(np.arange(2, p + 2))
    got = np.take_along_axis(t, np.argsort(-a, axis=1, kind="stable")[:, :p], 1)
    best = np.take_along_axis(t, np.argsort(-t, axis=1, kind="stable")[:, :p], 1)
    return float(((2**got - 1) @ worth / ((2**best - 1) @ worth)).mean())


def test_ranking_quality_grows_with_rank(spark):
    """The sparse supplier-part network at sf0.01 against ten rounds of the pinned fixpoint: quality near the reported 94 and 92 percent at rank 25."""
    edges = network.symmetrize(nets.supplier_part(spark, "/root/testdata/sf0.01", 0.09))
    p, names = factor.to_dense(network.transition(edges), network.nodes_of(edges))
    assert len(names) == 2077 and int((p > 0).sum()) == 2 * 8665
    truth = fixpoint.dense_pinned(p, 0.8, 10)
    found = {}
    for k in (5, 25):
        index = SimilarityIndex.build(edges, IndexConfig(rank=k))
        rows = {r[0]: r[1:] for r in index.embedding().collect()}
        e = np.array([rows[n] for n in names])
        scores = e @ e.T + 0.2 * np.eye(len(names))
        found[k] = [ndcg(scores, truth, n, own) for own in (True, False) for n in (5, 10)]
        gap = np.abs(scores - truth).mean()
        assert abs(gap - 0.01688) < 5e-4  # the diagonals' gap, at any rank
    assert found[25][0] >= 0.94 and found[25][1] >= 0.91
    assert all(b > a for a, b in zip(found[5], found[25], strict=True)) and found[25][3] > 2 * found[5][3]
