"""Similar and central nodes over time: each step answers first, then takes in its change."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.storage import written
from . import centrality, dynamic, network
from .index import IndexConfig, SimilarityIndex


def _run(steps: list[DataFrame], config: IndexConfig, mode: str, answer) -> DataFrame:
    """``steps`` are the edges of successive snapshots (both directions, if undirected)."""
    edges = written(steps[0], "edges")
    index, out = SimilarityIndex.build(edges, config), []
    for t in range(len(steps)):
        out.append(written(answer(index, edges).select(F.lit(t).alias("step"), "*"), "answer"))
        if t + 1 < len(steps):
            changes = written(network.edge_delta(edges, steps[t + 1]), "changes")
            index, edges = dynamic.fold(index, edges, changes, mode)
    return reduce(DataFrame.unionByName, out)


def track_similar(steps: list[DataFrame], node, top: int = 10, kind: str | None = None, config: IndexConfig = IndexConfig(), mode: str = "project", digits: int | None = None) -> DataFrame:
    """(step, rank, node, score) of one node's nearest at every step."""
    return _run(steps, config, mode, lambda index, edges: index.neighbors(node, top, kind, digits=digits))


def track_central(steps: list[DataFrame], top: int = 5, config: IndexConfig = IndexConfig(), mode: str = "project", kind: str | None = None) -> DataFrame:
    """(step, rank, node, centrality) of the most central nodes at every step."""

    def answer(index, edges):
        found = centrality.index_centrality(index, edges)
        if kind:
            found = found.filter(F.col("node").startswith(kind + ":"))
        best = found.orderBy(F.desc("centrality"), "node").limit(top)
        return best.select(F.row_number().over(Window.orderBy(F.desc("centrality"), "node")).alias("rank"), "node", "centrality")

    return _run(steps, config, mode, answer)
