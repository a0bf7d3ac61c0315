"""All pairs where most of them are above 0: the similarity as strips of dense columns.

Rows (a, b, score) cost a join row for each pair and edge; a dense strip costs a multiplication. A
strip holds all nodes' similarity to ``STRIP`` of them. A round multiplies each strip by the transition, deals
the transposed tiles out, and multiplies again, so that one shuffle of n * n numbers is all that moves. The transition goes to
every task as arrays; both its size and the number of nodes are counted first. Strips need n * n * 8 bytes, so they are kept for networks of
tens of thousands of nodes; beyond, those of the pinned form are made anew from diagonals when they are read, which needs no such space but about three times the
products, and beyond that the rows of ``fixpoint`` or the index stay.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import written
from .index import SimilarityIndex

STRIP = 128
MOST_NODES, MOST_EDGES = 50_000, 5_000_000
WIDTH, MOST_MADE_NODES, MOST_MADE_EDGES = 16, 400_000, 16_000_000  # of strips made when they are read


def _by_destination(dst, src, p, n) -> dict:
    """The transition as plain arrays, which workers read without this package: rows that have sources, where their sources begin, and the sources with their weights."""
    order = np.lexsort((src, dst))
    rows, begin = np.unique(dst[order], return_index=True)
    return {"n": n, "src": src[order], "p": p[order], "rows": rows, "begin": begin}


def _times(matrix: dict, x: np.ndarray, step: int = 8192) -> np.ndarray:
    out, begin, rows = np.zeros((matrix["n"], x.shape[1])), matrix["begin"], matrix["rows"]
    ends, at = np.r_[begin, len(matrix["src"])], 0
    while at < len(rows):
        stop = max(at + 1, int(np.searchsorted(ends, ends[at] + step, side="right")) - 1)
        a, b = ends[at], ends[stop]
        out[rows[at:stop]] = np.add.reduceat(x[matrix["src"][a:b]] * matrix["p"][a:b, None], begin[at:stop] - a, axis=0)
        at = stop
    return out


@dataclass
class Strips:
    rows: DataFrame  # (strip, body): n x width doubles
    names: list  # the nodes in order
    kind: str
    width: int = STRIP

    def pairs(self, least: float = 0.0) -> DataFrame:
        """(a, b, score), a <= b in the nodes' order, of scores above ``least``."""
        n, spark, width = len(self.names), self.rows.sparkSession, self.width

        def listed(batches):
            for batch in batches:
                for strip, body in zip(*(batch.column(c).to_pylist() for c in ("strip", "body")), strict=True):
                    x = np.frombuffer(body).reshape(n, -1)
                    i, j = np.nonzero(x > least)
                    ok = i <= j + strip * width
                    i, j = i[ok], j[ok]
                    yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j + strip * width), pa.array(x[i, j])], ["i", "j", "score"])

        names = spark.createDataFrame(list(enumerate(self.names)), f"place bigint, node {self.kind}")
        a, b = names.select(F.col("place").alias("i"), F.col("node").alias("a")), names.select(F.col("place").alias("j"), F.col("node").alias("b"))
        return self.rows.mapInArrow(listed, "i bigint, j bigint, score double").join(F.broadcast(a), "i").join(F.broadcast(b), "j").select("a", "b", "score")

    def summary(self) -> DataFrame:
        """(nodes, positive, mean): how many ordered pairs are above 0, and the mean over all."""
        n = len(self.names)

        def added(batches):
            for batch in batches:
                x = [np.frombuffer(b) for b in batch.column("body").to_pylist()]
                yield pa.RecordBatch.from_arrays([pa.array([sum(int((y > 0).sum()) for y in x)]), pa.array([sum(float(y.sum()) for y in x)])], ["positive", "total"])

        return self.rows.mapInArrow(added, "positive bigint, total double").agg(F.lit(n).alias("nodes"), F.sum("positive").alias("positive"), (F.sum("total") / (n * n)).alias("mean"))

    def accuracy(self, indexes: dict[int, SimilarityIndex], digits: int = 9) -> list[tuple]:
        """(key, mean gap, NDCG@5, @10, both without the node itself) of each index over all nodes, these strips being the reference."""
        spark, n, width = self.rows.sparkSession, len(self.names), self.width
        place = {name: i for i, name in enumerate(self.names)}
        held = {}
        for key, index in indexes.items():
            e = np.zeros((n, index.k_left))
            for row in index.embedding().collect():  # n x k numbers, n being bounded
                if row[0] in place:
                    e[place[row[0]]] = row[1:]
            held[key] = (e, index.config.decay)
        shared = spark.sparkContext.broadcast(held)

        def quality(approximate, truth, p):
            worth = 1 / np.log2(np.arange(2, p + 2))[: len(truth)]
            got = np.take_along_axis(truth, np.argsort(-approximate, axis=0, kind="stable")[:p], 0)
            best = np.take_along_axis(truth, np.argsort(-truth, axis=0, kind="stable")[:p], 0)
            ideal = worth @ (2**best - 1)
            return float(np.where(ideal > 0, (worth @ (2**got - 1)) / np.where(ideal > 0, ideal, 1), 1.0).sum())

        def measured(batches):
            for batch in batches:
                for strip, body in zip(*(batch.column(c).to_pylist() for c in ("strip", "body")), strict=True):
                    truth = np.round(np.frombuffer(body).reshape(n, -1), digits)
                    own = np.arange(truth.shape[1])
                    for key, (e, c) in shared.value.items():
                        x = e @ e[strip * width : strip * width + len(own)].T
                        x[own + strip * width, own] += 1 - c
                        x = np.round(x, digits)
                        row = [float(np.abs(x - truth).sum()), *[quality(x, truth, p) for p in (5, 10)]]
                        y, t = x.copy(), truth.copy()
                        y[own + strip * width, own] = t[own + strip * width, own] = -1
                        # the node itself comes last and its gain counts nothing
                        row += [quality(y, np.maximum(t, 0), p) for p in (5, 10)]
                        yield pa.RecordBatch.from_arrays([pa.array([key], pa.int64()), *[pa.array([v]) for v in row]], ["key", *"abcde"])

        found = self.rows.mapInArrow(measured, "key bigint, a double, b double, c double, d double, e double").groupBy("key").agg(*[F.sum(x).alias(x) for x in "abcde"]).orderBy("key").collect()
        return [(r[0], r[1] / (n * n), *[x / n for x in r[2:]]) for r in found]


def _made(spark, p: tuple, n: int, c: float, rounds: int, width: int) -> DataFrame:
    """(strip, body) of the pinned form, made when they are read, so that no n * n numbers are held or dealt.

    After t rounds the form is the sum over j <= t of c^j P^j D P'^j, where D is the diagonal that round t - j added: 1 less what the products
    give there, which are sums of squares of the powers of P'. A pass over all columns finds each round's.
    """
    dst, src, weight = p
    shared = spark.sparkContext.broadcast((_by_destination(dst, src, weight, n), _by_destination(src, dst, weight, n)))
    count, added = -(-n // width), [np.ones(n)]
    strips = spark.range(0, count, 1, min(count, 4096))

    def powers(strip, most):
        x = np.zeros((n, min(width, n - strip * width)))
        own = np.arange(x.shape[1])
        x[own + strip * width, own] = 1.0
        yield x
        for _ in range(most):
            x = _times(shared.value[1], x)
            yield x

    def each(column):
        def work(batches):
            for batch in batches:
                for strip in batch.column("id").to_pylist():
                    yield pa.RecordBatch.from_arrays([pa.array([strip], pa.int32()), pa.array([column(strip).tobytes()], pa.binary())], ["strip", "body"])

        return strips.mapInArrow(work, "strip int, body binary")

    for t in range(1, rounds):
        held = spark.sparkContext.broadcast(np.stack(added))

        def left(strip, t=t, held=held):
            return 1.0 - sum(c**j * (held.value[t - j] @ y**2) for j, y in enumerate(powers(strip, t)) if j)

        now = np.zeros(n)
        for strip, body in each(left).collect():  # n numbers
            now[strip * width : (strip + 1) * width] = np.frombuffer(body)
        added.append(now)
    held = spark.sparkContext.broadcast(np.stack(added))

    def column(strip):
        x = list(powers(strip, rounds))
        out = x.pop()
        for t in range(1, rounds + 1):
            out = c * _times(shared.value[0], out)
            if t < rounds:
                out += held.value[t][:, None] * x.pop()
        own = np.arange(out.shape[1])
        out[own + strip * width, own] = 1.0
        return out

    return each(column)


def similarity_strips(p: DataFrame, nodes: DataFrame, c: float = 0.8, rounds: int = 10, pinned: bool = True, cut_every: int = 4, sizes: DataFrame | None = None) -> Strips:
    """The pinned or linear fixpoint of ``rounds`` rounds, all pairs.

    ``sizes`` (node, n): each node stands for n twins; rounds take the mean over pairs of twins, and the last round's diagonal is the similarity of two different ones.
    """
    spark, kind = p.sparkSession, nodes.schema["node"].dataType.simpleString()
    p = written(p.select("dst", "src", "p"), "transition")
    n, e = nodes.count(), p.count()
    large = n > MOST_NODES or e > MOST_EDGES
    if large and (not pinned or sizes is not None or n > MOST_MADE_NODES or e > MOST_MADE_EDGES):
        raise ValueError(f"{n} nodes and {e} edges; at most {MOST_NODES} and {MOST_EDGES} stand in strips, and of the pinned form without twins at most {MOST_MADE_NODES} and {MOST_MADE_EDGES} are made when read")
    names = sorted(r[0] for r in nodes.select("node").collect())
    placed = F.broadcast(spark.createDataFrame(list(enumerate(names)), f"place bigint, node {kind}"))
    at = lambda side: placed.select(F.col("place").alias(f"{side}_at"), F.col("node").alias(side))
    table = p.join(at("dst"), "dst").join(at("src"), "src").select("dst_at", "src_at", "p").toArrow()
    ends = tuple(table[x].to_numpy() for x in ("dst_at", "src_at", "p"))
    if large:
        return Strips(_made(spark, ends, n, c, rounds, WIDTH), names, kind, WIDTH)
    shared = spark.sparkContext.broadcast(_by_destination(*ends, n))
    count, start = -(-n // STRIP), 1.0 if pinned else 1.0 - c
    many = np.ones(n)
    if sizes is not None:
        known = dict(sizes.select("node", "n").collect())
        many = np.array([known[name] for name in names], float)
    held, apart = spark.sparkContext.broadcast(many), sizes is not None

    def finished(x, strip, last):
        if last and apart:
            return x
        own = np.arange(x.shape[1])
        share, at = 1.0 / held.value[own + strip * STRIP], (own + strip * STRIP, own)
        x[at] = x[at] * (1.0 - share) + share if pinned else x[at] + (1.0 - c) * share
        return x

    def tiles(x, strip):
        """P times the strip, cut and transposed for the strips that take its rows."""
        moved = _times(shared.value, x)
        cut = [np.ascontiguousarray(moved[i * STRIP : (i + 1) * STRIP].T).tobytes() for i in range(count)]
        return pa.RecordBatch.from_arrays([pa.array(np.arange(count, dtype=np.int32)), pa.array(np.full(count, strip, np.int32)), pa.array(cut, pa.binary())], ["strip", "part", "body"])

    def first(batches):
        for batch in batches:
            for strip in batch.column("id").to_pylist():
                x = np.zeros((n, min(STRIP, n - strip * STRIP)))
                own = np.arange(x.shape[1])
                x[own + strip * STRIP, own] = start / held.value[own + strip * STRIP]
                yield tiles(x, strip) if rounds else pa.RecordBatch.from_arrays([pa.array([strip], pa.int32()), pa.array([0], pa.int32()), pa.array([x.tobytes()], pa.binary())], ["strip", "part", "body"])

    def again(last: bool):
        def work(batches):
            now, parts = None, []

            def made():
                wide = min(STRIP, n - now * STRIP)
                x = finished(c * _times(shared.value, np.concatenate([np.frombuffer(b).reshape(-1, wide) for b in parts])), now, last)
                return tiles(x, now) if not last else pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([0], pa.int32()), pa.array([x.tobytes()], pa.binary())], ["strip", "part", "body"])

            for batch in batches:
                for strip, body in zip(batch.column("strip").to_pylist(), batch.column("body").to_pylist(), strict=True):
                    if strip != now and parts:
                        yield made()
                        parts = []
                    now = strip
                    parts.append(body)
            if parts:
                yield made()

        return work

    shape = "strip int, part int, body binary"
    now = spark.range(0, count, 1, count).mapInArrow(first, shape)
    for i in range(rounds):
        now = now.repartition(count, "strip").sortWithinPartitions("strip", "part").mapInArrow(again(i == rounds - 1), shape)
        if i % cut_every == cut_every - 1 or i == rounds - 1:
            now = written(now, "strips")
    return Strips(now.select("strip", "body"), names, kind)
