"""The method with its Kronecker squares spelled out: a row for every ordered pair of nodes, k * k numbers wide on either side.

What the index folds into k x k algebra stands here as it was first defined, as the slow
baseline: left rows u (pairs by k * k), right rows v, a core of k * k by k * k, and a right vector. All pairs, asked pairs and
updates come from these. The table grows with the square of the nodes, so its size is counted first.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import written
from . import dynamic, factor, kernel, network
from .index import IndexConfig

MOST_NUMBERS = 50_000_000


@dataclass
class PairFactors:
    factors: DataFrame  # (node, l_*, r_*)
    pairs: DataFrame  # (a, b, u_*, v_*)
    values: np.ndarray
    decay: float

    def __post_init__(self):
        square = len(self.values) ** 2
        self.left, self.right = factor.columns("u", square), factor.columns("v", square)
        met = factor.products(self.pairs, self.right, self.left)
        self.core = kernel.inverse(np.diag(1 / np.kron(self.values, self.values)) - self.decay * met)
        same = self.pairs.filter(F.col("a") == F.col("b")).withColumn("one", F.lit(1.0))
        self.right_vector = factor.products(same, ["one"], self.right)[0]

    # what ``dynamic.projected_change`` asks of an index
    @property
    def k_left(self) -> int:
        return len(self.values)

    k_right = k_left

    @classmethod
    def build(cls, edges: DataFrame, config: IndexConfig, nodes: DataFrame | None = None) -> PairFactors:
        nodes = nodes if nodes is not None else network.nodes_of(edges)
        factors, values = factor.factorize(network.transition(edges), nodes, config.rank, config.method, config.oversample, config.power_rounds, config.seed, 1e-6)
        n, square = nodes.count(), len(values) ** 2
        if 2 * n * n * square > MOST_NUMBERS:
            raise ValueError(f"{n} nodes at rank {len(values)} make {2 * n * n * square} numbers, over {MOST_NUMBERS}")
        return cls(factors, written(_squares(factors, len(values)), "pair-factors"), values, config.decay)

    def _scored(self, rows: DataFrame) -> DataFrame:
        c = self.decay
        made = factor.mapped(rows, self.left, (self.core @ self.right_vector)[:, None], ["x_0"], ["a", "b"])
        return made.select("a", "b", ((1 - c) * (c * F.col("x_0") + (F.col("a") == F.col("b")).cast("int"))).alias("score"))

    def all_pairs(self) -> DataFrame:
        """Every ordered pair in one phase: left rows times the core as a table of their own, then times the right vector."""
        c, names = self.decay, factor.columns("x", len(self.left))
        wide = written(factor.mapped(self.pairs, self.left, self.core, names, ["a", "b"]), "left-times-core")
        made = factor.mapped(wide, names, self.right_vector[:, None], ["y_0"], ["a", "b"])
        return made.select("a", "b", ((1 - c) * (c * F.col("y_0") + (F.col("a") == F.col("b")).cast("int"))).alias("score"))

    def score_pairs(self, asked: DataFrame) -> DataFrame:
        """Asked pairs in two phases: the stored rows of these pairs alone."""
        return self._scored(self.pairs.join(asked.select("a", "b").distinct(), ["a", "b"]))

    def updated(self, delta: DataFrame, rank: int | None = None) -> PairFactors:
        """After a transition change (dst, src, dp): both squares are turned by those of the new core's singular parts."""
        core = np.diag(self.values) + dynamic.projected_change(self, delta)
        u, s, v = kernel.compress(core, rank, 1e-6)
        k, q = len(self.values), len(s)
        turn = np.zeros((2 * k, 2 * q))
        turn[:k, :q], turn[k:, q:] = u, v.T
        names = lambda x, n: factor.columns(x, n)
        factors = written(factor.mapped(self.factors, [*names("l", k), *names("r", k)], turn, [*names("l", q), *names("r", q)], ["node"]), "factors")
        both = np.zeros((2 * k * k, 2 * q * q))
        both[: k * k, : q * q], both[k * k :, q * q :] = np.kron(u, u), np.kron(v.T, v.T)
        pairs = written(factor.mapped(self.pairs, [*self.left, *self.right], both, [*names("u", q * q), *names("v", q * q)], ["a", "b"]), "pair-factors")
        return PairFactors(factors, pairs, s, self.decay)

    def kept_entries(self, threshold: float) -> dict[str, int]:
        """How many numbers of either square reach the threshold: what sparse storage of the squares would hold."""
        left, right = self.left, self.right

        def counted(batches):
            for batch in batches:
                n = [sum(int((np.abs(batch.column(c).to_numpy()) >= threshold).sum()) for c in names) for names in (left, right)]
                yield pa.RecordBatch.from_arrays([pa.array([n[0]]), pa.array([n[1]])], ["left", "right"])

        row = self.pairs.select(*left, *right).mapInArrow(counted, "left bigint, right bigint").agg(F.sum("left"), F.sum("right")).first()
        return {"left": row[0] or 0, "right": row[1] or 0}


def _squares(factors: DataFrame, k: int) -> DataFrame:
    """(a, b, u_*, v_*) of all ordered pairs; the caller has counted them."""
    kind = factors.schema["node"].dataType.simpleString()
    sides = [factors.select(F.col("node").alias(name), F.array(*factor.columns("l", k)).alias(f"l{name}"), F.array(*factor.columns("r", k)).alias(f"r{name}")) for name in "ab"]
    names = [*factor.columns("u", k * k), *factor.columns("v", k * k)]

    def square(batches):
        for batch in batches:
            n = batch.num_rows
            x = {c: batch.column(c).flatten().to_numpy().reshape(n, k) for c in ("la", "lb", "ra", "rb")}
            made = np.concatenate([np.einsum("ni,nj->nij", x["la"], x["lb"]).reshape(n, -1), np.einsum("ni,nj->nij", x["ra"], x["rb"]).reshape(n, -1)], axis=1)
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), *[pa.array(np.ascontiguousarray(made[:, i])) for i in range(len(names))]], ["a", "b", *names])

    return sides[0].crossJoin(F.broadcast(sides[1])).mapInArrow(square, f"a {kind}, b {kind}, " + ", ".join(f"{c} double" for c in names))
