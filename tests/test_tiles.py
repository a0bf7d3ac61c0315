"""Products over tiles of links give the factors of products by joins."""

import os

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pairwalk.operators import factor, network, tiles
from pairwalk.operators.index import IndexConfig, SimilarityIndex
from pairwalk.plans.storage import written

KINDS = {"keys": (lambda u: f"user:{u}", lambda v: f"item:{v}", "string"), "numbers": (lambda u: u, lambda v: 1000 + v, "bigint")}


def _edges(spark, kind):
    a, b, name = KINDS[kind]
    rng = np.random.default_rng(5)
    links = [(a(int(u)), b(int(v)), 1.0) for u, v in zip(rng.integers(0, 150, 700), rng.integers(0, 40, 700), strict=True)]
    # repeats, both directions of a link, a loop, links within a side
    links += links[:50] + [(d, s, w) for s, d, w in links[:30]] + [(a(1), a(1), 1.0), (a(2), a(3), 1.0), (b(4), b(5), 1.0)]
    return spark.createDataFrame(links, f"src {name}, dst {name}, weight double")


@pytest.mark.parametrize("kind", list(KINDS))
@pytest.mark.parametrize("small", [False, True])
def test_factors_equal_those_by_joins(spark, monkeypatch, kind, small):
    if small:  # many chunks, groups and slices
        monkeypatch.setattr(tiles, "CHUNK", 16)
        monkeypatch.setattr(tiles, "GROUP_BYTES", 2000)
    edges = _edges(spark, kind)
    both = network.symmetrize(edges)
    p, nodes = network.transition(both), network.nodes_of(both)
    rows, values = factor.factorize(p, nodes, 10)
    found = tiles.Tiles.undirected(edges)
    assert (len(found.sizes) > 8) == small
    left, right, mine = found.factorize(10)
    assert np.abs(mine - values).max() < 1e-12
    assert abs(found.energy() - p.agg(F.sum(F.col("p") * F.col("p"))).first()[0]) < 1e-9
    one, two = (df.toPandas().set_index("node").sort_index() for df in (rows, found.table(left, right)))
    x, y = ((df.values[:, :10] * s) @ df.values[:, 10:].T for df, s in ((one, values), (two, mine)))
    assert one.index.equals(two.index) and np.abs(x - y).max() < 1e-9
    assert not found.degrees().join(network.degrees(both), ["node", "degree"], "full_outer").count() - nodes.count()


def test_index_of_links_equals_build(spark):
    edges, config = _edges(spark, "keys"), IndexConfig(rank=8, power_rounds=2)
    one, two = SimilarityIndex.build(network.symmetrize(edges), config), SimilarityIndex.of_links(edges, config)
    asked = written(one.factors.select(F.col("node").alias("a")).crossJoin(one.factors.select(F.col("node").alias("b"))), "asked")
    gap = one.score_pairs(asked).join(two.score_pairs(asked).withColumnRenamed("score", "other"), ["a", "b"]).agg(F.max(F.abs(F.col("score") - F.col("other"))), F.count("*")).first()
    assert gap[0] < 1e-9 and gap[1] == one.nodes**2 == two.nodes**2


def _bytes(folder):
    return sum(os.path.getsize(os.path.join(at, f)) for at, _, files in os.walk(folder) for f in files)


def test_superseded_blocks_are_dropped(spark):
    """Each further round leaves no more on disk."""
    folder, found = spark.conf.get("spark.checkpoint.dir"), tiles.Tiles.undirected(_edges(spark, "keys"))
    left = []
    for rounds in (1, 4):
        before = _bytes(folder)
        found.factorize(10, power_rounds=rounds)
        left.append(_bytes(folder) - before)
    assert left[1] < left[0] * 1.2


def test_stars_hold_components_in_fewer_rows():
    """A partition of many links leaves a row for each node at most."""
    rng = np.random.default_rng(1)
    a, b = rng.integers(0, 50, 2000), rng.integers(50, 100, 2000) + (rng.integers(0, 2000, 2000) == 0)
    for kind in (pa.array, lambda x: pa.array([f"n:{i}" for i in x])):
        batches = [pa.RecordBatch.from_arrays([kind(a[i : i + 100]), kind(b[i : i + 100])], ["src", "dst"]) for i in range(0, 2000, 100)]
        rows = [r for t in network._stars(iter(batches)) for r in zip(*(c.to_pylist() for c in t.columns), strict=True)]
        ends = {x for t in batches for c in t.columns for x in c.to_pylist()}
        assert {x for r in rows for x in r} == ends and len(rows) == len(ends) - 1 == len({u for u, _ in rows})
    assert sum(len(t) for t in network._stars(iter([pa.RecordBatch.from_arrays([pa.array([1, 2, 7, 8]), pa.array([2, 3, 8, 7])], ["src", "dst"])]))) == 3
