"""Rounds over classes of twins equal dense rounds over nodes."""

import numpy as np
import pytest

from pairwalk.operators import fixpoint, hubs, network, strips, twins
from pairwalk.workloads import similarity

LINKS = [(u, 100 + k) for u in range(12) for k in ((0, 1), (1, 2), (0, 2, 3))[u % 3]] + [(20, 103), (21, 104), (104, 105)]


@pytest.mark.parametrize("pinned", [True, False])
def test_classes_equal_dense_rounds(spark, pinned):
    edges = network.symmetrize(spark.createDataFrame([(u, v, 1.0) for u, v in LINKS], "src bigint, dst bigint, weight double"))
    p, nodes = network.transition(edges), network.nodes_of(edges)
    found = twins.find(p, nodes)
    names = sorted({x for e in LINKS for x in e})
    at = {x: i for i, x in enumerate(names)}
    assert found.classes.count() < len(names) - 8
    dense, s = fixpoint.dense_transition([(at[u], at[v]) for u, v in LINKS], len(names)), np.eye(len(names)) * (1.0 if pinned else 0.2)
    for _ in range(4):
        s = 0.8 * dense @ s @ dense.T
        if pinned:
            np.fill_diagonal(s, 1.0)
        else:
            s += 0.2 * np.eye(len(names))
    scores = twins.class_scores(found, 0.8, 4, pinned)
    got = np.zeros_like(s)
    for r in twins.pairs(found, scores, 0.8, pinned).collect():
        got[at[r.a], at[r.b]] = got[at[r.b], at[r.a]] = r.score
    assert np.abs(got - s).max() < 1e-12
    if pinned:
        assert all(r["mean"] == pytest.approx(s[at[r.node]].mean()) for r in twins.means(found, scores).collect())


def test_unequal_weights_stay_single(spark):
    edges = spark.createDataFrame([(1, 3, 0.5), (2, 3, 0.5), (3, 1, 1.0), (3, 2, 1.0), (1, 4, 0.9), (2, 4, 0.1)], "dst_ bigint, src bigint, p double").toDF("src", "dst", "p")
    found = twins.find(edges, spark.createDataFrame([(i,) for i in range(1, 5)], "node bigint"))
    assert found.classes.count() == 4


@pytest.mark.parametrize("pinned", [True, False])
def test_pairs_of_classes_are_listed_without_joins(spark, monkeypatch, pinned):
    edges = network.symmetrize(spark.createDataFrame([(u, v, 1.0) for u, v in LINKS], "src bigint, dst bigint, weight double"))
    found = twins.find(network.transition(edges), network.nodes_of(edges))
    scores = twins.class_scores(found, 0.8, 4, pinned)
    rows = twins.pairs(found, scores, 0.8, pinned, 6)
    assert "Join" not in rows._jdf.queryExecution().optimizedPlan().toString()
    monkeypatch.setattr(twins, "MOST_IN_BLOCKS", 2)
    joined = twins.pairs(found, scores, 0.8, pinned, 6)
    assert "Join" in joined._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(rows.collect()) == sorted(joined.collect())


@pytest.mark.parametrize("most", [hubs.MOST_HUBS, 2])
def test_more_classes_than_strips_hold(spark, sf, monkeypatch, most):
    want = sorted(similarity.strips_linear(spark, sf).collect())
    monkeypatch.setattr(strips, "MOST_NODES", 3)
    monkeypatch.setattr(hubs.Sides.of, "__defaults__", (most,))
    assert sorted(similarity.strips_linear(spark, sf).collect()) == want
