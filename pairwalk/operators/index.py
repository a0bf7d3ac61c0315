"""The index: factors of the transition and small matrices, from which any similarity of the linear form is read.

Stored are one row for each node (2k numbers) and k x k matrices. A pair costs O(k); a node's nearest
others, or every node's mean similarity, one narrow scan.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.storage import new_path, written
from . import factor, kernel, network, tiles


@dataclass(frozen=True)
class IndexConfig:
    """``rank``: factors kept; ``decay``: weight of a further step; ``threshold``: smaller factor entries may be zeroed."""

    rank: int = 25
    decay: float = 0.8
    oversample: int = 8
    power_rounds: int = 3
    seed: int = 42
    method: str = "randomized"
    normalization: str = "in"
    symmetric: bool = False
    rank_tol: float = 1e-9
    threshold: float = 1e-6
    max_rank: int = 128


@dataclass
class SimilarityIndex:
    factors: DataFrame
    core: np.ndarray
    cross: np.ndarray
    gram: np.ndarray
    nodes: int
    config: IndexConfig
    energy: float = 0.0
    lost: float = 0.0
    version: int = 0
    expansions: int = 0
    kernel: np.ndarray = field(init=False)

    def __post_init__(self):
        self.kernel = kernel.solve(self.core, self.cross, self.gram, self.config.decay)

    @property
    def k_left(self) -> int:
        return factor.width(self.factors, "l")

    @property
    def k_right(self) -> int:
        return factor.width(self.factors, "r")

    # offline

    @classmethod
    def build(cls, edges: DataFrame, config: IndexConfig = IndexConfig(), nodes: DataFrame | None = None) -> SimilarityIndex:
        """From edges (both directions, if undirected); ``nodes`` may name further ones, which get zero rows."""
        if config.rank > config.max_rank:
            raise ValueError("wide columns hold at most max_rank factors")
        nodes = written(nodes if nodes is not None else network.nodes_of(edges), "nodes")
        p = written(network.transition(edges, config.normalization), "transition")
        factors, values = factor.factorize(p, nodes, config.rank, config.method, config.oversample, config.power_rounds, config.seed, config.rank_tol, config.symmetric)
        energy = p.agg(F.sum(F.col("p") * F.col("p"))).first()[0] or 0.0
        return cls.from_factors(factors, np.diag(values), nodes.count(), config, energy)

    @classmethod
    def of_links(cls, edges: DataFrame, config: IndexConfig = IndexConfig()) -> SimilarityIndex:
        """What ``build`` makes of ``network.symmetrize(edges)``, by products over tiles of links; repeated edges may stand."""
        if (config.method, config.normalization, config.symmetric) != ("randomized", "in", False) or edges.filter("src <> dst").isEmpty():
            return cls.build(network.symmetrize(edges), config)
        if config.rank > config.max_rank:
            raise ValueError("wide columns hold at most max_rank factors")
        return cls.of_tiles(tiles.Tiles.undirected(edges), config)

    @classmethod
    def of_tiles(cls, found: tiles.Tiles, config: IndexConfig) -> SimilarityIndex:
        left, right, values = found.factorize(config.rank, config.oversample, config.power_rounds, config.seed, config.rank_tol)
        return cls.from_factors(found.table(left, right), np.diag(values), sum(found.sizes.values()), config, found.energy())

    @classmethod
    def from_factors(cls, factors, core, n, config, energy=0.0, **more) -> SimilarityIndex:
        left, right = factor.columns("l", factor.width(factors, "l")), factor.columns("r", factor.width(factors, "r"))
        both = factor.products(factors, right, [*left, *right])
        return cls(factors, core, both[:, : len(left)], both[:, len(left) :], n, config, energy, **more)

    def save(self, path: str) -> None:
        """Factors as Parquet, sorted by node within files; the rest as one row of JSON beside it."""
        self.factors.repartitionByRange("node").sortWithinPartitions("node").write.mode("overwrite").parquet(f"{path}/factors")
        meta = {"core": self.core.tolist(), "cross": self.cross.tolist(), "gram": self.gram.tolist(), "nodes": self.nodes, "config": vars(self.config), "energy": self.energy, "lost": self.lost, "version": self.version, "expansions": self.expansions}
        self.factors.sparkSession.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> SimilarityIndex:
        meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
        arrays = {k: np.array(meta[k], dtype=float).reshape(len(meta[k]), -1) for k in ("core", "cross", "gram")}
        return cls(spark.read.parquet(f"{path}/factors"), arrays["core"], arrays["cross"], arrays["gram"], meta["nodes"], IndexConfig(**meta["config"]), meta["energy"], meta["lost"], meta["version"], meta["expansions"])

    # reading

    def embedding(self) -> DataFrame:
        """(node, e_*): inner products give the similarity of different nodes."""
        t = kernel.square_root(self.kernel) * np.sqrt(self.config.decay * (1 - self.config.decay))
        return factor.mapped(self.factors, factor.columns("l", self.k_left), t, factor.columns("e", t.shape[1]), ["node"])

    def score_pairs(self, pairs: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
        """``pairs`` and their score; a node that the network lacks is similar to itself alone, by 1 - c."""
        k = self.k_left
        asked = written(pairs.select(F.explode(F.array(a, b)).alias("node")).distinct(), "asked")
        e = replace(self, factors=self.factors.join(asked, "node", "left_semi")).embedding()
        one = e.select(F.col("node").alias(a), *[F.col(f"e_{i}").alias(f"u_{i}") for i in range(k)])
        two = e.select(F.col("node").alias(b), *[F.col(f"e_{i}").alias(f"v_{i}") for i in range(k)])
        dot = sum((F.coalesce(F.col(f"u_{i}") * F.col(f"v_{i}"), F.lit(0.0)) for i in range(k)), F.lit(0.0))
        same = F.when(F.col(a) == F.col(b), F.lit(1 - self.config.decay)).otherwise(0.0)
        return pairs.join(one, a, "left").join(two, b, "left").select(*pairs.columns, (dot + same).alias("score"))

    def score_among(self, nodes: DataFrame, digits: int | None = None, block: int = 2048) -> DataFrame:
        """(a, b, score), a <= b, of all pairs of ``nodes``, also those of score 0; a node that the network lacks is similar to itself alone.

        No row of a pair is joined or shuffled: rows stand in blocks, and a pair of blocks is one product.
        """
        c, names, kind = self.config.decay, factor.columns("e", self.k_left), self.factors.schema["node"].dataType.simpleString()
        asked = written(nodes.select("node").join(self.embedding(), "node", "left").fillna(0.0, names), "asked")
        n = max(1, -(-asked.count() // block))
        dealt = asked.withColumn("own", F.pmod(F.xxhash64("node"), F.lit(n)).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
        dealt = dealt.select(F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "node", *names)

        def paired(table: pa.Table):
            table = table.sort_by("node").combine_chunks()
            ids, own = table["node"].combine_chunks(), table["own"].to_numpy()
            e = np.column_stack([table[x].to_numpy() for x in names]) if names else np.zeros((len(own), 0))
            place = np.unique(ids.dictionary_encode().indices.to_numpy(), return_inverse=True)[1]  # equal nodes have one place, in order
            x, y = table["x"][0].as_py(), table["y"][0].as_py()
            left, right = np.flatnonzero(own == x), np.flatnonzero(own == y)
            for at in range(0, len(left), 64):
                i = left[at : at + 64]
                score = e[i] @ e[right].T + (1 - c) * (place[i][:, None] == place[right][None, :])
                if digits is not None:
                    score = np.floor((score + 1e-9) * 10**digits + 0.5) / 10**digits
                a, b = np.repeat(i, len(right)), np.tile(right, len(i))
                if x == y:
                    ok = place[a] <= place[b]
                    a, b, score = a[ok], b[ok], score.ravel()[ok]
                else:
                    a, b = np.minimum(a, b), np.maximum(a, b)
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(a)), ids.take(pa.array(b)), pa.array(score.ravel())], ["a", "b", "score"])

        def work(batches):
            now, held = None, []
            for batch in batches:
                marks = np.stack([batch.column(c).to_numpy() for c in ("x", "y")])
                cuts = [0, *(np.flatnonzero((marks[:, 1:] != marks[:, :-1]).any(0)) + 1), batch.num_rows]
                for start, stop in zip(cuts[:-1], cuts[1:], strict=True):
                    if stop > start:
                        if held and tuple(marks[:, start]) != now:
                            yield from paired(pa.Table.from_batches(held))
                            held = []
                        now = tuple(marks[:, start])
                        held.append(batch.slice(start, stop - start))
            if held:
                yield from paired(pa.Table.from_batches(held))

        tasks = min(n * (n + 1) // 2, 4096)
        return dealt.repartition(tasks, "x", "y").sortWithinPartitions("x", "y").mapInArrow(work, f"a {kind}, b {kind}, score double")

    def row(self, node) -> np.ndarray:
        found = self.factors.filter(F.col("node") == F.lit(node)).select(*factor.columns("l", self.k_left)).first()
        return np.array(found, dtype=float) if found else np.zeros(self.k_left)

    def score(self, i, j) -> float:
        c = self.config.decay
        return float((1 - c) * ((i == j) + c * self.row(i) @ self.kernel @ self.row(j)))

    def scores_of(self, node) -> DataFrame:
        """(node, score) of every node to one; the query's k numbers are literals in one projection."""
        c = self.config.decay
        q = (1 - c) * c * (self.row(node) @ self.kernel)
        dot = sum((F.col(f"l_{i}") * F.lit(float(x)) for i, x in enumerate(q)), F.lit(0.0))
        return self.factors.select("node", (dot + F.when(F.col("node") == F.lit(node), 1 - c).otherwise(0.0)).alias("score"))

    def neighbors(self, node, top: int = 10, kind: str | None = None, include_self: bool = False, digits: int | None = None) -> DataFrame:
        """(rank, node, score) of the nearest nodes, of one kind if named; ties to the smaller id."""
        found = self.scores_of(node)
        if kind:
            found = found.filter(F.col("node").startswith(kind + ":"))
        if not include_self:
            found = found.filter(F.col("node") != F.lit(node))
        if digits is not None:
            found = found.withColumn("score", F.round(F.col("score") + 1e-9, digits))
        best = found.orderBy(F.desc("score"), "node").limit(top)
        return best.select(F.row_number().over(Window.orderBy(F.desc("score"), "node")).alias("rank"), "node", "score")

    def _blocks(self, queries: DataFrame, reduce, schema: str, block: int = 4096) -> DataFrame:
        """``reduce`` over each block of queries against each partition of all nodes; the query blocks are dealt out, not broadcast."""
        k = self.k_left
        names = factor.columns("e", k)
        e = written(self.embedding(), "embedding")
        asked = queries.select("node").distinct().join(e, "node")
        n = max(1, -(-asked.count() // block))
        m = max(1, -(-self.nodes // (16 * block)))
        one = asked.withColumn("x", F.pmod(F.xxhash64("node"), F.lit(n)).cast("int")).withColumn("y", F.explode(F.sequence(F.lit(0), F.lit(m - 1)))).withColumn("side", F.lit(0))
        two = e.withColumn("y", F.pmod(F.xxhash64("node"), F.lit(m)).cast("int")).withColumn("x", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("side", F.lit(1))
        c = self.config.decay

        def work(table: pa.Table) -> pa.Table:
            side = table["side"].to_numpy()
            values = np.column_stack([table[x].to_numpy() for x in names])
            ids = np.array(table["node"].to_pylist(), dtype=object)
            a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
            made = []
            for at in range(0, len(a), 512):
                part = a[at : at + 512]
                scores = values[part] @ values[b].T + (1 - c) * (ids[part][:, None] == ids[b][None, :])
                made += reduce(ids[part], ids[b], scores)
            cols = list(zip(*made, strict=True)) if made else [[], [], []]
            kind = table.schema.field("node").type
            return pa.table({"a": pa.array(cols[0], kind), "b": pa.array(cols[1], kind), "score": pa.array(cols[2], pa.float64())})

        kind = self.factors.schema["node"].dataType.simpleString()
        return one.select("x", "y", "side", "node", *names).unionByName(two.select("x", "y", "side", "node", *names)).groupBy("x", "y").applyInArrow(work, schema.format(kind=kind))

    def neighbors_batch(self, queries: DataFrame, top: int = 10, include_self: bool = True, digits: int | None = None) -> DataFrame:
        """(query, rank, node, score) for many nodes at once; every block keeps its own best, so few rows meet for ranking."""

        def best(qs, ids, scores):
            if not include_self:
                scores = np.where(qs[:, None] == ids[None, :], -np.inf, scores)
            if digits is not None:
                scores = np.floor((scores + 1e-9) * 10**digits + 0.5) / 10**digits
            order = np.argsort(ids, kind="stable")
            rank = order[np.argsort(-scores[:, order], axis=1, kind="stable")[:, :top]]
            return [(q, ids[j], float(scores[i, j])) for i, q in enumerate(qs) for j in rank[i] if np.isfinite(scores[i, j])]

        found = self._blocks(queries, best, "a {kind}, b {kind}, score double")
        place = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("score"), "b"))
        return found.withColumn("rank", place).filter(F.col("rank") <= top).select(F.col("a").alias("query"), "rank", F.col("b").alias("node"), "score")

    def score_subset(self, nodes: DataFrame, min_score: float = 0.0) -> DataFrame:
        """(a, b, score) with a <= b over any set of nodes, by pairs of blocks."""
        part = replace(self, factors=written(self.factors.join(nodes.select("node").distinct(), "node", "left_semi"), "subset"))
        part.nodes = part.factors.count()

        def keep(qs, ids, scores):
            i, j = np.nonzero((scores > min_score) & (qs[:, None] <= ids[None, :]))
            return list(zip(qs[i], ids[j], scores[i, j].tolist(), strict=True))

        return part._blocks(nodes, keep, "a {kind}, b {kind}, score double")

    def all_pairs(self, min_score: float = 0.0) -> DataFrame:
        """All pairs above ``min_score``; its rows are quadratic where few scores are 0."""
        return self.score_subset(self.factors.select("node"), min_score)

    def mean_similarity(self) -> DataFrame:
        """(node, mean): each node's mean similarity to all nodes, from column sums and one scan."""
        c, names = self.config.decay, factor.columns("l", self.k_left)
        total = np.array(self.factors.agg(*[F.sum(x) for x in names]).first(), dtype=float) if names else np.zeros(0)
        v = (1 - c) / self.nodes * c * (self.kernel @ total)
        dot = sum((F.col(x) * F.lit(float(y)) for x, y in zip(names, v, strict=True)), F.lit((1 - c) / self.nodes))
        return self.factors.select("node", dot.alias("mean"))

    # storage

    def sparsify(self, threshold: float | None = None) -> tuple[SimilarityIndex, dict[str, int]]:
        """The index with entries under the threshold at 0, and how many entries stay on each side."""
        t = self.config.threshold if threshold is None else threshold
        names = [*factor.columns("l", self.k_left), *factor.columns("r", self.k_right)]
        cut = written(self.factors.select("node", *[F.when(F.abs(F.col(x)) < t, 0.0).otherwise(F.col(x)).alias(x) for x in names]), "sparse")
        kept = cut.agg(*[F.sum((F.col(x) != 0).cast("long")).alias(x) for x in names]).first().asDict()
        counts = {side: sum(kept[x] or 0 for x in factor.columns(side[0], getattr(self, f"k_{side}"))) for side in ("left", "right")}
        return SimilarityIndex.from_factors(cut, self.core, self.nodes, self.config, self.energy), counts

    def sparse_rows(self, threshold: float | None = None) -> DataFrame:
        """(node, left, right) as arrays of (idx, val) of the entries that stay."""
        t = self.config.threshold if threshold is None else threshold

        def sparse(prefix, k):
            pairs = F.array(*[F.struct(F.lit(i).alias("idx"), F.col(f"{prefix}_{i}").alias("val")) for i in range(k)])
            return F.filter(pairs, lambda x: F.abs(x["val"]) >= t)

        return self.factors.select("node", sparse("l", self.k_left).alias("left"), sparse("r", self.k_right).alias("right"))

    def storage_cost(self) -> dict[str, int]:
        return storage_cost(self.nodes, self.k_left)

    # change

    def rotated(self, rank: int | None = None) -> SimilarityIndex:
        """The same index with the core's singular parts moved into the factors, at most ``rank`` of them."""
        u, s, v = kernel.compress(self.core, rank, self.config.rank_tol)
        left, right = factor.columns("l", self.k_left), factor.columns("r", self.k_right)
        both = np.zeros((len(left) + len(right), 2 * len(s)))
        both[: len(left), : len(s)], both[len(left) :, len(s) :] = u, v.T
        moved = written(factor.mapped(self.factors, [*left, *right], both, [*factor.columns("l", len(s)), *factor.columns("r", len(s))], ["node"]), "factors")
        return SimilarityIndex.from_factors(moved, np.diag(s), self.nodes, self.config, self.energy, lost=self.lost, version=self.version, expansions=self.expansions)

    def reserve(self, nodes: DataFrame) -> SimilarityIndex:
        """With zero rows for nodes that are new."""
        new = nodes.select("node").distinct().join(self.factors.select("node"), "node", "left_anti")
        names = [*factor.columns("l", self.k_left), *factor.columns("r", self.k_right)]
        grown = written(self.factors.unionByName(new.select("node", *[F.lit(0.0).alias(x) for x in names])), "factors")
        return replace(self, factors=grown, nodes=grown.count())

    def explain_plan(self) -> str:
        from ..plans.strategy import choose_strategy

        return str(choose_strategy(self.nodes, 0, self.k_left, 1))


def storage_cost(n: int, k: int) -> dict[str, int]:
    """Numbers to store: with Kronecker squares, as here, with one factor for symmetric networks."""
    return {"kronecker": 2 * n * n * k * k + k**4 + k * k, "factors": 2 * n * k + 3 * k * k, "symmetric": n * k + 3 * k * k}


def kron_storage(left: np.ndarray, right: np.ndarray, threshold: float) -> int:
    """Entries of the Kronecker squares that reach the threshold, counted from sorted magnitudes without forming them."""
    total = 0
    for x in (left, right):
        size = np.sort(np.abs(x).ravel())
        positive = size[size > 0]
        total += int((len(size) - np.searchsorted(size, threshold / positive, side="left")).sum()) if threshold > 0 else size.size**2
    return total


def save_temporary(index: SimilarityIndex) -> str:
    path = new_path(index.factors.sparkSession, "index")
    index.save(path)
    return path
