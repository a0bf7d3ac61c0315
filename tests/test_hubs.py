"""Rounds over the pairs of a small side equal dense rounds over all nodes, and need none of the work on pairs of leaves."""

import numpy as np
import pytest

from pairwalk.operators import apps, fixpoint, hubs, measures, network, strips, twins
from pairwalk.workloads import similarity

# three components: leaves that differ, twins (0, 6, 12, ...), a star and a single link; hub names do not stand in the order of first use
LINKS = [(f"u{i}", f"h{k}") for i in range(30) for k in ((3, 1), (1, 2, 7), (0, 2, 3), (5, 0), (4,), (1, 5, 6, 0))[i % 6] if k != 4] + [(f"u{i}", "h4") for i in range(4, 30, 6)] + [("v1", "h9")]


def links(spark):
    return spark.createDataFrame([*LINKS, LINKS[0]], "src string, dst string")


def truth(rounds, pinned):
    names = sorted({x for e in LINKS for x in e})
    at = {x: i for i, x in enumerate(names)}
    p = fixpoint.dense_transition([(at[u], at[v]) for u, v in LINKS], len(names))
    if pinned:
        return names, fixpoint.dense_pinned(p, 0.8, rounds)
    s = np.eye(len(names)) * 0.2
    for _ in range(rounds):
        s = 0.8 * p @ s @ p.T + 0.2 * np.eye(len(names))
    return names, s


@pytest.mark.parametrize(("pinned", "rounds", "block"), [(True, 1, 1024), (True, 2, 4), (True, 6, 4), (False, 1, 4), (False, 5, 1024)])
def test_pairs_equal_dense_rounds(spark, monkeypatch, pinned, rounds, block):
    monkeypatch.setattr(hubs.blocks.pairs, "__defaults__", (None, None, block))
    names, s = truth(rounds, pinned)
    rows = hubs.Sides.of(links(spark)).pairs(0.8, rounds, pinned).collect()
    assert len(rows) == len({(r.a, r.b) for r in rows}) == int((np.triu(s) > 0).sum())
    got = {(r.a, r.b): r.score for r in rows}
    assert all(got[names[i], names[j]] == pytest.approx(s[i, j], abs=1e-12) for i, j in zip(*np.nonzero(np.triu(s)), strict=True))


def test_means_degrees_and_components(spark):
    names, s = truth(6, True)
    rows = {r.node: r for r in hubs.Sides.of(links(spark)).central(0.8, 6).collect()}
    edges = network.symmetrize(links(spark).selectExpr("src", "dst", "1.0D AS weight"))
    size = {r.node: r["size"] for r in network.components(edges).collect()}
    assert sorted(rows) == names
    for name, mean in zip(names, s.mean(1), strict=True):
        assert rows[name]["mean"] == pytest.approx(mean, abs=1e-12)
        assert rows[name].component_factor == pytest.approx(size[name] / len(names))
        assert rows[name].degree == sum(name in e for e in set(LINKS))


@pytest.mark.parametrize("places", [1, 3, 10])
def test_ndcg_equals_that_of_listed_pairs(spark, places):
    def listed(rounds):
        names, s = truth(rounds, True)
        return spark.createDataFrame([(names[i], names[j], float(round(s[i, j] + 1e-9, 6))) for i, j in zip(*np.nonzero(np.triu(s)), strict=True)], "a string, b string, score double")

    two, six = listed(2), listed(6)
    for row in hubs.Sides.of(links(spark)).ndcg(0.8, 2, 6, places).collect():
        each = measures.ndcg(measures.rankings(two, row.include_self), measures.rankings(six, row.include_self), places)
        assert row.ndcg == pytest.approx(each.agg({"ndcg": "avg"}).first()[0], abs=1e-12)


@pytest.mark.parametrize("top", [3, 60])
def test_links_equal_those_of_listed_pairs(spark, top):
    names, s = truth(4, False)
    edges = network.symmetrize(links(spark).selectExpr("src", "dst", "1.0D AS weight"))
    pairs = spark.createDataFrame([(names[i], names[j], float(round(s[i, j] + 1e-9, 6))) for i, j in zip(*np.nonzero(np.triu(s)), strict=True)], "a string, b string, score double")
    want = apps.predict_links(edges, lambda found: found.join(pairs, ["a", "b"]), top).collect()
    assert hubs.Sides.of(links(spark)).predict_links(0.8, 4, top, 6).collect() == want


@pytest.mark.parametrize("name", ["centrality_exact", "fixpoint_5", "ndcg_5", "predict_links"])
def test_queries_do_without_rounds_over_all_nodes(spark, sf, monkeypatch, name):
    def refused(*_, **__):
        raise AssertionError("rounds over all nodes")

    for module, f in ((twins, "find"), (strips, "similarity_strips"), (fixpoint, "fixpoint_similarity"), (fixpoint, "linear_fixpoint")):
        monkeypatch.setattr(module, f, refused)
    assert similarity.QUERIES[name](spark, sf).count() > 0


def test_too_many_hubs_and_nodes_of_both_sides(spark):
    assert hubs.Sides.of(links(spark), 3) is None
    with pytest.raises(Exception, match="both sides"):
        hubs.Sides.of(spark.createDataFrame([("a", "b"), ("b", "c")], "src string, dst string"))


@pytest.mark.parametrize("block", [4096, 2])
def test_mean_gap_equals_that_of_listed_pairs(spark, monkeypatch, block):
    monkeypatch.setattr(hubs, "ROWS", block)

    def listed(rounds):
        names, s = truth(rounds, True)
        return spark.createDataFrame([(names[i], names[j], float(np.floor((s[i, j] + 1e-9) * 1e6 + 0.5) / 1e6)) for i, j in zip(*np.nonzero(np.triu(s)), strict=True)], "a string, b string, score double")

    sides = hubs.Sides.of(links(spark))
    want = measures.avg_diff(listed(2), listed(6), len(truth(1, True)[0])).first()[0]
    assert want > 0
    assert sides.avg_diff(0.8, 2, 6).first()[0] == pytest.approx(want, abs=1e-12)


def test_mean_gap_of_a_query_needs_no_rounds_over_all_nodes(spark, sf, monkeypatch):
    test_queries_do_without_rounds_over_all_nodes(spark, sf, monkeypatch, "avg_diff")


@pytest.mark.parametrize(("pinned", "rounds"), [(True, 3), (False, 2)])
def test_fixpoint_of_two_kinds_goes_over_the_small_side(spark, monkeypatch, pinned, rounds):
    def refused(*_, **__):
        raise AssertionError("rounds over all nodes")

    kinds = spark.createDataFrame([("user:" + u, "k:" + k) for u, k in LINKS], "src string, dst string").selectExpr("src", "dst", "1.0D AS weight")
    edges = network.symmetrize(kinds)
    names, s = truth(rounds, pinned)
    named = [("k:" if x.startswith("h") else "user:") + x for x in names]
    monkeypatch.setattr(twins, "find", refused)
    rows = (fixpoint.fixpoint_similarity if pinned else fixpoint.linear_fixpoint)(network.transition(edges), network.nodes_of(edges), 0.8, rounds).collect()
    got = {(r.a, r.b): r.score for r in rows}
    want = {tuple(sorted((named[i], named[j]))): s[i, j] for i, j in zip(*np.nonzero(np.triu(s)), strict=True)}
    assert len(rows) == len(got) and got.keys() == want.keys()
    assert all(got[pair] == pytest.approx(want[pair], abs=1e-12) for pair in want)


def test_other_transitions_have_no_sides(spark):
    def sides(rows, extra=()):
        p = spark.createDataFrame(rows, "dst string, src string, p double")
        nodes = spark.createDataFrame([(x,) for x in {x for r in rows for x in r[:2]} | set(extra)], "node string")
        return hubs.Sides.of_transition(p, nodes)

    good = [("a:1", "b:1", 1.0), ("a:2", "b:1", 1.0), ("b:1", "a:1", 0.5), ("b:1", "a:2", 0.5)]
    assert sides(good).names == ["b:1"]
    assert sides(good, ["a:3"]) is None  # a node without links
    assert sides(good[:2] + [("b:1", "a:1", 0.4), ("b:1", "a:2", 0.6)]) is None  # uneven
    assert sides(good[:3]) is None  # one direction
    assert sides(good + [("a:3", "a:4", 1.0), ("a:4", "a:3", 1.0)]) is None  # links within a kind
    assert sides([("a:1", "b:1", 0.5), ("a:1", "b:1", 0.5), ("b:1", "a:1", 0.5), ("b:1", "a:1", 0.5)]) is None  # parallel ones
    assert sides([("a:1", "b:1", 1.0), ("b:1", "c:1", 1.0), ("c:1", "b:1", 1.0)]) is None  # three kinds
