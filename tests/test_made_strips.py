"""Strips made from diagonals when they are read equal those kept by rounds."""

import numpy as np
import pytest

from pairwalk.operators import fixpoint, network, strips
from pairwalk.operators.index import IndexConfig, SimilarityIndex


def test_networks_of_more_nodes_than_strips_hold_are_measured_whole(spark, monkeypatch):
    draw = np.random.default_rng(5)
    links = sorted({(int(a), int(b)) for a, b in draw.integers(0, 30, (60, 2)) if a != b})
    edges = network.symmetrize(spark.createDataFrame([(a, b, 1.0) for a, b in links], "src bigint, dst bigint, weight double"))
    p, nodes = network.transition(edges), network.nodes_of(edges)
    index = SimilarityIndex.build(edges, IndexConfig(rank=8))
    kept = strips.similarity_strips(p, nodes, 0.8, 10)
    want = kept.accuracy({8: index})
    monkeypatch.setattr(strips, "MOST_NODES", 5)
    monkeypatch.setattr(strips, "WIDTH", 4)
    found = strips.similarity_strips(p, nodes, 0.8, 10)
    assert found.accuracy({8: index})[0] == pytest.approx(want[0], abs=1e-9)
    at = {x: i for i, x in enumerate(found.names)}
    s = fixpoint.dense_pinned(fixpoint.dense_transition(sorted({(at[min(e)], at[max(e)]) for e in links}), len(at)), 0.8, 10)
    rows = found.pairs().collect()
    assert len(rows) == int((np.triu(s) > 0).sum())
    assert all(r.score == pytest.approx(s[at[r.a], at[r.b]], abs=1e-12) for r in rows)


def test_bounds_of_made_strips_hold(spark, monkeypatch):
    edges = network.symmetrize(spark.createDataFrame([(1, 2, 1.0), (2, 3, 1.0)], "src bigint, dst bigint, weight double"))
    p, nodes = network.transition(edges), network.nodes_of(edges)
    monkeypatch.setattr(strips, "MOST_NODES", 2)
    assert {(r.a, r.b): r.score for r in strips.similarity_strips(p, nodes, 0.8, 1).pairs().collect()} == pytest.approx({(1, 1): 1, (2, 2): 1, (3, 3): 1, (1, 3): 0.8})
    with pytest.raises(ValueError, match="at most"):
        strips.similarity_strips(p, nodes, 0.8, 1, False)
