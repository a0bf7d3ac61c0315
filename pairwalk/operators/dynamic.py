"""Changes folded into an index: projected, expanded, or rebuilt.

``project`` keeps the factors' spans and changes the k x k core by L^T dP R; no row of the
factors is rewritten. ``expand`` adds a low-rank factorisation of the change to both spans and
cuts back to the rank. ``refresh`` builds anew. ``auto`` projects while the energy that
projections have lost stays under a share of the transition's, expands beyond, and
refreshes after a number of expansions.
"""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import written
from . import factor, kernel, network
from .index import SimilarityIndex

LOST_LIMIT, EXPANSIONS = 0.03, 4


def projected_change(index: SimilarityIndex, delta: DataFrame) -> np.ndarray:
    """L^T dP R: the change's rows meet right rows by source, are summed by destination, and meet left rows."""
    left, right = factor.columns("l", index.k_left), factor.columns("r", index.k_right)
    r = index.factors.select(F.col("node").alias("src"), *right)
    summed = delta.join(r, "src").groupBy("dst").agg(*[F.sum(F.col("dp") * F.col(x)).alias(x) for x in right])
    met = summed.join(index.factors.select(F.col("node").alias("dst"), *left), "dst")
    return factor.products(met, left, right)


def drift(index: SimilarityIndex, delta: DataFrame, change: np.ndarray | None = None) -> tuple[float, float]:
    """Energy of the change, and the part of it that a projection would lose (orthonormal factors)."""
    whole = delta.agg(F.sum(F.col("dp") * F.col("dp"))).first()[0] or 0.0
    change = projected_change(index, delta) if change is None else change
    return whole, max(0.0, whole - float((change**2).sum()))


def apply_delta(index: SimilarityIndex, delta: DataFrame, mode: str = "auto", edges: DataFrame | None = None, core_rank: int | None = None, extra: int = 8) -> SimilarityIndex:
    """The index after a transition change (dst, src, dp). ``edges`` are those after the change, for ``refresh``."""
    if mode == "refresh":
        return SimilarityIndex.build(edges, index.config, index.factors.select("node"))
    delta = written(delta, "delta")
    if mode == "expand":
        return _expanded(index, delta, extra)
    change = projected_change(index, delta)
    whole, lost = drift(index, delta, change)
    if mode == "auto" and index.energy and (index.lost + lost) / index.energy > LOST_LIMIT:
        if index.expansions >= EXPANSIONS and edges is not None:
            return apply_delta(index, delta, "refresh", edges)
        return _expanded(index, delta, extra)
    core = index.core + change
    if core_rank:
        u, s, v = kernel.compress(core, core_rank)
        core = u * s @ v
    return replace(index, core=core, lost=index.lost + lost, version=index.version + 1)


def _expanded(index: SimilarityIndex, delta: DataFrame, extra: int) -> SimilarityIndex:
    nodes = index.factors.select("node")
    more, values = factor.factorize(delta.select("dst", "src", F.col("dp").alias("p")), nodes, extra, seed=index.config.seed + 1 + index.version)
    k, q, e = index.k_left, index.k_right, len(values)
    if not e:
        return replace(index, version=index.version + 1)
    wide = written(index.factors.join(more.select("node", *[F.col(f"{s}_{i}").alias(f"{s}_{n + i}") for s, n in (("l", k), ("r", q)) for i in range(e)]), "node"), "wide")
    left, right = factor.columns("l", k + e), factor.columns("r", q + e)
    both = factor.products(wide, [*left, *right], [*left, *right])
    tl, tr = kernel.whitener(both[: k + e, : k + e]), kernel.whitener(both[k + e :, k + e :])
    # bases' coordinates: L = Ql (Ql^T L), so the core in the new bases is small
    cl, cr = tl.T @ both[: k + e, : k + e], tr.T @ both[k + e :, k + e :]
    middle = np.zeros((k + e, q + e))
    middle[:k, :q], middle[k:, q:] = index.core, np.diag(values)
    u, s, v = kernel.compress(cl @ middle @ cr.T, index.config.rank)
    turn = np.zeros((len(left) + len(right), 2 * len(s)))
    turn[: len(left), : len(s)], turn[len(left) :, len(s) :] = tl @ u, tr @ v.T
    moved = written(factor.mapped(wide, [*left, *right], turn, [*factor.columns("l", len(s)), *factor.columns("r", len(s))], ["node"]), "factors")
    return SimilarityIndex.from_factors(moved, np.diag(s), index.nodes, index.config, index.energy, version=index.version + 1, expansions=index.expansions + 1)


def fold(index: SimilarityIndex, edges: DataFrame, changes: DataFrame, mode: str = "project", extra: int = 8) -> tuple[SimilarityIndex, DataFrame]:
    """One step: the index and the edges after ``changes`` (src, dst, op, new_weight). An expansion takes ``extra`` factors of the change; it is exact where they hold the change's whole rank."""
    delta = network.transition_delta(edges, changes)
    after = written(network.apply_changes(edges, changes), "edges")
    known = index.reserve(network.nodes_of(changes.select("src", "dst")))
    return apply_delta(known, delta, mode, after, extra=extra), after
