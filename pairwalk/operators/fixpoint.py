"""Exact similarity: fixpoints of the pinned and the linear form, walks, single sources, and dense truth for tests.

Pairs are rows (a, b, score) with a <= b. Each round is two joins with sums: partial sums over
the first end's in-neighbours are shared by all partners, then the second end is moved. Where a fixed number of
rounds is asked and nothing is pruned, the rounds run over the pairs of a small side where ``hubs`` finds one, or in strips where
the classes of ``twins`` stand in them.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import written


PAIR_GRAPH_EDGES = 20_000


def _both_ways(pairs: DataFrame) -> DataFrame:
    return pairs.unionByName(pairs.filter("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"), "score"))


def _moved(pairs: DataFrame, p: DataFrame, c: float) -> DataFrame:
    """c P S P^T as full (a, b, score) rows from full rows of S."""
    half = pairs.join(p.select(F.col("src").alias("a"), F.col("dst").alias("to_a"), "p"), "a").groupBy("to_a", "b").agg(F.sum(F.col("p") * F.col("score")).alias("score"))
    whole = half.join(p.select(F.col("src").alias("b"), F.col("dst").alias("to_b"), "p"), "b").groupBy("to_a", "to_b").agg(F.sum(F.col("p") * F.col("score")).alias("score"))
    return whole.select(F.col("to_a").alias("a"), F.col("to_b").alias("b"), (F.col("score") * c).alias("score"))


def rounds_for(tolerance: float, c: float) -> int:
    """Rounds after which the pinned form is within ``tolerance``: its error is at most c ** (rounds + 1)."""
    return max(0, math.ceil(math.log(tolerance) / math.log(c)) - 1)


def _iterate(p, nodes, c, rounds, tol, prune, pinned, cut_every):
    if tol is None and not prune and rounds:
        from . import hubs, twins

        p, nodes = written(p.select("dst", "src", "p"), "transition"), written(nodes.select("node"), "nodes")
        if sides := hubs.Sides.of_transition(p, nodes):
            return sides.pairs(c, rounds, pinned)
        found = twins.find(p, nodes)
        if twins.fits(found):
            return twins.pairs(found, twins.class_scores(found, c, rounds, pinned), c, pinned)
    p = written(p.select("dst", "src", "p"), "transition")
    diagonal = written(nodes.select(F.col("node").alias("a"), F.col("node").alias("b"), F.lit(1.0 if pinned else 1.0 - c).alias("score")), "diagonal")
    pairs, done = diagonal, 0
    while done < rounds:
        moved = _moved(_both_ways(pairs), p, c)
        if pinned:
            new = moved.filter("a < b").unionByName(diagonal)
        else:
            new = moved.filter("a <= b").unionByName(diagonal).groupBy("a", "b").agg(F.sum("score").alias("score"))
        if prune:
            new = new.filter((F.col("score") >= prune) | (F.col("a") == F.col("b")))
        done += 1
        if tol is not None or done % cut_every == 0 or done == rounds:
            new = written(new, "round")
        if tol is not None:
            gap = new.alias("n").join(pairs.alias("o"), ["a", "b"], "full_outer").agg(F.max(F.abs(F.coalesce("n.score", F.lit(0.0)) - F.coalesce("o.score", F.lit(0.0))))).first()[0]
            if gap is None or gap <= tol:
                return new
        pairs = new
    return pairs


def fixpoint_similarity(p: DataFrame, nodes: DataFrame, c: float = 0.8, rounds: int = 10, tol: float | None = None, prune: float = 0.0, cut_every: int = 2) -> DataFrame:
    """The pinned form: a node is 1 to itself; other pairs take c times the mean over pairs of in-neighbours; pairs not listed are 0."""
    return _iterate(p, nodes, c, rounds, tol, prune, True, cut_every)


def linear_fixpoint(p: DataFrame, nodes: DataFrame, c: float = 0.8, rounds: int = 10, tol: float | None = None, prune: float = 0.0, cut_every: int = 2) -> DataFrame:
    """The linear form S = c P S P^T + (1 - c) I from S = (1 - c) I; the diagonal moves freely."""
    return _iterate(p, nodes, c, rounds, tol, prune, False, cut_every)


def pair_graph(p: DataFrame) -> DataFrame:
    """Edges (a, b) -> (to_a, to_b) with weight p of the walk on pairs; its rows are the square of p's, so these are counted first."""
    if (n := p.count()) > PAIR_GRAPH_EDGES:
        raise ValueError(f"{n} edges make {n * n} edges between pairs; at most {PAIR_GRAPH_EDGES} are squared")
    x = p.select(F.col("src").alias("a"), F.col("dst").alias("to_a"), F.col("p").alias("p1"))
    y = p.select(F.col("src").alias("b"), F.col("dst").alias("to_b"), F.col("p").alias("p2"))
    return x.crossJoin(y).select("a", "b", "to_a", "to_b", (F.col("p1") * F.col("p2")).alias("p"))


def pair_graph_walk(p: DataFrame, nodes: DataFrame, c: float = 0.8, rounds: int = 10) -> DataFrame:
    """The linear form as a walk with restart at single nodes over the graph of pairs; full (a, b, score) rows."""
    walk = written(pair_graph(p), "pair-graph")
    start = nodes.select(F.col("node").alias("a"), F.col("node").alias("b"), F.lit(1.0 - c).alias("score"))
    now = start
    for i in range(rounds):
        moved = now.join(walk, ["a", "b"]).groupBy("to_a", "to_b").agg(F.sum(F.col("p") * F.col("score") * c).alias("score"))
        now = moved.select(F.col("to_a").alias("a"), F.col("to_b").alias("b"), "score").unionByName(start).groupBy("a", "b").agg(F.sum("score").alias("score"))
        if i % 2 or i == rounds - 1:
            now = written(now, "walk")
    return now


def restart_walk(p: DataFrame, node, c: float = 0.8, rounds: int = 10) -> DataFrame:
    """(node, score) of a walk with restart at one node over the network itself."""
    start = p.sparkSession.createDataFrame([(node, 1.0 - c)], p.select(F.col("src").alias("node"), "p").toDF("node", "score").schema)
    now = start
    for i in range(rounds):
        moved = now.join(p, now["node"] == p["src"]).groupBy("dst").agg(F.sum(F.col("p") * F.col("score") * c).alias("score")).withColumnRenamed("dst", "node")
        now = moved.unionByName(start).groupBy("node").agg(F.sum("score").alias("score"))
        if i % 3 == 2 or i == rounds - 1:
            now = written(now, "walk")
    return now


def single_source(p: DataFrame, node, c: float = 0.8, depth: int = 10) -> DataFrame:
    """(node, score): one column of the linear form, exact up to c ** (depth + 1).

    Rows of P^T powers go out from the node, then Horner's rule brings them back, one
    product a step: time grows with depth times the edges, and no pair is formed.
    """
    p = written(p.select("dst", "src", "p"), "transition")
    first = p.sparkSession.createDataFrame([(node, 1.0)], p.select(F.col("src").alias("node"), F.col("p").alias("x")).schema)
    out = [first]
    for _ in range(depth):  # x_t = (P^T)^t e
        step = out[-1].join(p, out[-1]["node"] == p["dst"]).groupBy("src").agg(F.sum(F.col("p") * F.col("x")).alias("x")).withColumnRenamed("src", "node")
        out.append(written(step, "out"))
    now = out[-1]
    for t in range(depth - 1, -1, -1):  # y = x_t + c P y
        back = now.join(p, now["node"] == p["src"]).groupBy("dst").agg((F.sum(F.col("p") * F.col("x")) * c).alias("x")).withColumnRenamed("dst", "node")
        now = out[t].select("node", "x").unionByName(back).groupBy("node").agg(F.sum("x").alias("x"))
        if t % 3 == 0:
            now = written(now, "back")
    return now.select("node", (F.col("x") * (1.0 - c)).alias("score"))


def multi_source(p: DataFrame, sources: list, c: float = 0.8, depth: int = 10) -> DataFrame:
    """(query, node, score) of several columns at once: the sources' vectors are the columns of one wide block, so each step is one product for all."""
    from . import factor

    k = len(sources)
    names = factor.columns("x", k)
    p = written(p.select("dst", "src", "p"), "transition")
    kind = p.schema["src"].dataType.simpleString()
    first = p.sparkSession.createDataFrame([(s, *[float(i == j) for j in range(k)]) for i, s in enumerate(sources)], ", ".join([f"node {kind}", *[f"{x} double" for x in names]]))
    out = [first]
    for _ in range(depth):
        out.append(written(factor.spmm(p, out[-1], True), "out"))
    now = out[-1]
    for t in range(depth - 1, -1, -1):
        back = factor.spmm(p, now).select("node", *[(F.col(x) * c).alias(x) for x in names])
        now = out[t].select("node", *names).unionByName(back).groupBy("node").agg(*[F.sum(x).alias(x) for x in names])
        if t % 3 == 0:
            now = written(now, "back")
    each = F.explode(F.array(*[F.struct(F.lit(s).alias("query"), (F.col(x) * (1.0 - c)).alias("score")) for s, x in zip(sources, names, strict=True)]))
    return now.select("node", each.alias("e")).select("e.query", "node", "e.score").filter("score <> 0")


def equation_residual(pairs: DataFrame, p: DataFrame, c: float = 0.8) -> tuple[float, float]:
    """Largest and mean absolute value of S - c P S P^T - (1 - c) I over the rows that either side has."""
    full = _both_ways(pairs)
    gap = full.select("a", "b", "score").unionByName(_moved(full, p, -c)).unionByName(pairs.filter("a = b").select("a", "b", F.lit(c - 1.0).alias("score"))).groupBy("a", "b").agg(F.abs(F.sum("score")).alias("gap"))
    return tuple(gap.agg(F.max("gap"), F.avg("gap")).first())


# Dense truth, for small networks in tests.


def dense_transition(edges: list[tuple[int, int]], n: int, symmetric_edges: bool = True) -> np.ndarray:
    p = np.zeros((n, n))
    for u, v in edges:
        p[v, u] += 1
        if symmetric_edges:
            p[u, v] += 1
    total = p.sum(1, keepdims=True)
    return np.divide(p, total, out=np.zeros_like(p), where=total > 0)


def dense_pinned(p: np.ndarray, c: float, rounds: int) -> np.ndarray:
    s = np.eye(len(p))
    for _ in range(rounds):
        s = c * p @ s @ p.T
        np.fill_diagonal(s, 1.0)
    return s


def dense_series(p: np.ndarray, c: float, doublings: int = 12) -> np.ndarray:
    """The linear form's limit, by squaring: each step doubles the terms summed."""
    s, a = np.eye(len(p)), np.sqrt(c) * p
    for _ in range(doublings):
        s, a = s + a @ s @ a.T, a @ a
    return (1 - c) * s


def dense_solve(p: np.ndarray, c: float) -> np.ndarray:
    """The vectorised system solved directly; cubic in the number of pairs, so n is at most 60."""
    n = len(p)
    if n > 60:
        raise ValueError("only for at most 60 nodes")
    return np.linalg.solve(np.eye(n * n) - c * np.kron(p, p), (1 - c) * np.eye(n).ravel()).reshape(n, n)


def sylvester_residual(s: np.ndarray, p: np.ndarray, c: float) -> float:
    """Largest gap of the equation in which one side is multiplied by the inverse of P: P^-1 S - c S P^T = (1 - c) P^-1."""
    inverse = np.linalg.inv(p)
    return float(np.abs(inverse @ s - c * s @ p.T - (1 - c) * inverse).max())
