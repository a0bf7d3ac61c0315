"""Exact similarity of a network of two sides, one of them small: rounds over the pairs of the small side alone.

Unweighted links lead from leaves to hubs, of which there are at most ``MOST_HUBS``. A leaf's neighbours are hubs, so the score of two different leaves
is c a' H b, where a and b are the shares of their hubs and H holds the hubs' scores of the round before. What the hubs' next round takes of the leaves are sums
over them, which tasks add up: c G H G' with G from hubs to leaves and back, and the leaves' diagonal, which the pinned form sets to 1. So no pair of leaves is
formed before it is asked for, and means need none. Terms are never subtracted from each other, so scores that are 0 are exactly 0. Leaves with
the same hubs are a class and are added up once. The driver holds a few matrices of hubs by hubs.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import written
from . import blocks
from .network import kind_of

MOST_HUBS, BAND, ROWS = 2048, 64, 4096


def _links(codes, m: int) -> np.ndarray:
    """Rows of 0 and 1 by leaf and hub from packed codes."""
    return np.unpackbits(np.frombuffer(b"".join(codes), np.uint8).reshape(len(codes), -1), axis=1, count=m).astype(float)


def _shares(codes, m: int) -> np.ndarray:
    x = _links(codes, m)
    return x / x.sum(1, keepdims=True)


def _best(scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores of each row in falling order, ties to the smaller place."""
    k = min(k, scores.shape[1])
    if k == scores.shape[1]:
        return np.argsort(-scores, axis=1, kind="stable")
    least = np.partition(scores, -k, axis=1)[:, -k]
    out = np.empty((len(scores), k), np.int64)
    for row, x in enumerate(scores):
        above, equal = np.flatnonzero(x > least[row]), np.flatnonzero(x == least[row])
        some = np.concatenate([above, equal[: k - len(above)]])
        out[row] = some[np.argsort(-x[some], kind="stable")]
    return out


def _quality(mine, truth, p: int, without: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """(counted, NDCG) of each row, with the node itself in the first place and without it.

    ``mine`` is (place, score or -1, the reference's score), ``truth`` (place, score or -1) of the first p + 1 nodes; ``without`` is the node's own place there, or -1.
    """

    def gain(place, listed, worth, own):
        keep = (place != without[:, None]) & (listed >= 0)
        at = np.cumsum(keep, 1)
        keep &= at <= p - own
        return own + np.where(keep, (2.0**worth - 1) / np.log2(np.maximum(at, 1) + 1 + own), 0.0).sum(1)

    any_other = ((truth[0] != without[:, None]) & (truth[1] >= 0)).any(1)
    out = []
    for own in (1, 0):
        ideal, got = gain(truth[0], truth[1], np.maximum(truth[1], 0), own), gain(mine[0], mine[1], mine[2], own)
        out.append((np.ones(len(any_other), bool) if own else any_other, np.where(ideal > 0, got / np.where(ideal > 0, ideal, 1), 1.0)))
    return out


@dataclass
class Sides:
    leaves: DataFrame  # (node, code, part): the hubs as packed bits, and the component's number
    classes: DataFrame  # (code, part, n): different codes
    names: list  # the hubs in order
    both: np.ndarray  # leaves that two hubs share; the diagonal is the hubs' degrees
    thin: np.ndarray  # the same, a leaf of d hubs counting 1 / d
    parts: np.ndarray  # each hub's component
    sizes: np.ndarray  # leaves of each component

    @staticmethod
    def of(links: DataFrame, most: int = MOST_HUBS) -> Sides | None:
        """The sides of ``links`` (src, dst) from leaves to hubs, parallel ones counting once; None where hubs are too many. No node stands on both sides."""
        kind = links.schema["src"].dataType.simpleString()
        names = sorted(r[0] for r in links.select("dst").distinct().limit(most + 1).collect())
        if len(names) > most:
            return None
        m, known = len(names), pa.array(names)

        def packed(batches):
            for batch in batches:
                if pc.any(pc.is_in(batch.column("node"), value_set=known)).as_py():
                    raise ValueError("a node stands on both sides")
                for at in range(0, batch.num_rows, ROWS):
                    some = batch.slice(at, ROWS)
                    lists = some.column("hubs")
                    x = np.zeros((some.num_rows, m), bool)
                    x[np.repeat(np.arange(len(x)), pc.list_value_length(lists).to_numpy()), pc.index_in(pc.list_flatten(lists), value_set=known).to_numpy()] = True
                    codes = pa.array([row.tobytes() for row in np.packbits(x, axis=1)], pa.binary())
                    yield pa.RecordBatch.from_arrays([some.column("node"), codes, pa.array(x.argmax(1).astype(np.int32))], ["node", "code", "first"])

        hubs = links.groupBy(F.col("src").alias("node")).agg(F.collect_set("dst").alias("hubs"))
        leaves = written(hubs.mapInArrow(packed, f"node {kind}, code binary, first int"), "leaves")
        classes = written(leaves.groupBy("code").agg(F.count("*").alias("n"), F.min("first").alias("first")), "leaf-classes")

        def counted(x, n, rows):
            by = n[:, None] * x
            return [by.T @ x, (by / x.sum(1, keepdims=True)).T @ x, np.bincount(rows.column("first").to_numpy(), n, minlength=m)[None, :]]

        both, thin, starts = _sums(classes, m, counted, [m, m, 1])
        parts = np.full(m, -1)
        for i in range(m):
            if parts[i] < 0:
                reached, new = np.zeros(m, bool), np.arange(m) == i
                while new.any():
                    reached |= new
                    new = (both[new] > 0).any(0) & ~reached
                parts[reached] = parts.max() + 1
        named = F.get(F.lit([int(x) for x in parts]), F.col("first")).cast("int").alias("part") if m else F.lit(0).alias("part")
        sizes = np.bincount(parts, starts[0]).astype(int)
        return Sides(leaves.select("node", "code", named), classes.select("code", named, "n"), names, both, thin, parts, sizes)

    @staticmethod
    def of_transition(p: DataFrame, nodes: DataFrame, most: int = MOST_HUBS) -> Sides | None:
        """The sides of a transition (dst, src, p) between readable keys of two kinds, the kind of fewer nodes being the hubs.

        None where it is not of that form: other kinds or links within one, links of one direction, parallel ones, a node that takes unevenly, a node
        without links, or too many hubs. Whether links lead both ways is told by their number and two 64-bit hashes.
        """
        if p.schema["dst"].dataType.simpleString() != "string":
            return None
        marks = [F.bit_xor(F.xxhash64(F.lit(k), F.least("src", "dst"), F.greatest("src", "dst"))).alias(f"mark_{k}") for k in (0, 1)]
        rows = p.groupBy("dst", kind_of("src").alias("of")).agg(F.count("*").alias("links"), F.min("p").alias("low"), F.max("p").alias("high"), *marks)
        uneven = (F.col("low") != F.col("high")) | (F.abs(F.col("low") * F.col("links") - 1) > 1e-12)
        sums = [F.sum("links").alias("links"), F.count("*").alias("nodes"), F.max(uneven).alias("uneven"), *[F.bit_xor(f"mark_{k}").alias(f"mark_{k}") for k in (0, 1)]]
        found = rows.groupBy(kind_of("dst").alias("to"), "of").agg(*sums).orderBy("nodes", "to").limit(3).collect()
        if len(found) != 2 or found[0].to == found[0].of or (found[0].to, found[0].of) != (found[1].of, found[1].to):
            return None
        hubs, leaves = found
        if hubs.uneven or leaves.uneven or hubs.nodes > most or any(hubs[x] != leaves[x] for x in ("links", "mark_0", "mark_1")):
            return None
        sides = Sides.of(p.filter(kind_of("dst") == hubs.to).select("src", "dst"), most)
        return sides if sides.degrees.sum() == hubs.links and sides.nodes == nodes.count() else None

    @property
    def degrees(self) -> np.ndarray:
        return np.diag(self.both)

    @property
    def nodes(self) -> int:
        return int(self.sizes.sum()) + len(self.names)

    def scores(self, c: float, rounds: int, pinned: bool = True) -> list[np.ndarray]:
        """The hubs' scores after 0 to ``rounds`` rounds."""
        m, each = len(self.names), np.outer(self.degrees, self.degrees)
        to, eye = self.thin / self.degrees[:, None], np.eye(m)
        # what the leaves' own scores add, by round: all 1 at first, then 1 less what the hubs' start gives them
        own = [self.both, self.both - c * self.thin] if pinned else [(1 - c) * self.both] * (rounds + 1)
        found = [eye if pinned else (1 - c) * eye]
        for t in range(rounds):
            if t >= len(own):
                own += self._leaves_own(c, found[t - 1 : t + 1])
            now = c * own[t] / each
            if t:
                now = now + c * c * to @ found[t - 1] @ to.T
            now = (now + now.T) / 2
            if pinned:
                np.fill_diagonal(now, 1.0)
            else:
                now = now + (1 - c) * eye
            found.append(now)
        return found

    def _leaves_own(self, c: float, hubs: list[np.ndarray]) -> list[np.ndarray]:
        """For each round of hubs' scores the links of each two hubs' common leaves, a leaf counting 1 less its score by its hubs."""
        m = len(self.names)
        held = self.classes.sparkSession.sparkContext.broadcast(hubs)

        def added(x, n, rows):
            share = x / x.sum(1, keepdims=True)
            return [((n * (1 - c * (share @ h * share).sum(1)))[:, None] * x).T @ x for h in held.value]

        return _sums(self.classes, m, added, [m] * len(hubs))

    def pairs(self, c: float, rounds: int, pinned: bool = True, digits: int | None = None) -> DataFrame:
        """(a, b, score), a <= b, of all pairs above 0 after ``rounds`` rounds, of which there is at least one."""
        *_, leaf, hub = self.scores(c, rounds, pinned)
        m, own = len(self.names), (lambda x: np.ones(len(x))) if pinned else (lambda x: x + (1 - c))
        held = self.leaves.sparkSession.sparkContext.broadcast(leaf)
        found = blocks.pairs(self.leaves, self.sizes.tolist(), lambda codes: _shares(codes, m), lambda x, y: c * (x @ held.value @ y.T), own, digits)
        return found.unionByName(self._hub_pairs(np.where(np.arange(m)[:, None] <= np.arange(m)[None, :], hub, 0.0), digits))

    def _hub_pairs(self, scores: np.ndarray, digits: int | None) -> DataFrame:
        """(a, b, score) of the entries above 0."""
        spark, names, kind = self.leaves.sparkSession, self.names, self.leaves.schema["node"].dataType.simpleString()
        held = spark.sparkContext.broadcast(scores)

        def listed(batches):
            known = pa.array(names)
            for batch in batches:
                for i in batch.column("id").to_pylist():
                    x = held.value[i * BAND : (i + 1) * BAND]
                    a, b = np.nonzero(x > 0)
                    yield pa.RecordBatch.from_arrays([known.take(pa.array(a + i * BAND)), known.take(pa.array(b)), pa.array(blocks.rounded(x[a, b], digits))], ["a", "b", "score"])

        bands = -(-len(names) // BAND)
        return spark.range(0, bands, 1, max(1, min(bands, 8))).mapInArrow(listed, f"a {kind}, b {kind}, score double")

    def central(self, c: float, rounds: int) -> DataFrame:
        """(node, mean, degree, component_factor) of the pinned form after ``rounds`` rounds; means are over all nodes, the node itself included."""
        *_, leaf, hub = self.scores(c, rounds)
        spark, m, n, kind = self.leaves.sparkSession, len(self.names), self.nodes, self.leaves.schema["node"].dataType.simpleString()
        share = (self.sizes + np.bincount(self.parts, minlength=len(self.sizes))) / n
        held = spark.sparkContext.broadcast((leaf, leaf @ np.diag(self.thin)))  # the diagonal of thin sums the leaves' shares
        columns, shape = ["node", "mean", "degree", "component_factor"], f"node {kind}, mean double, degree bigint, component_factor double"

        def measured(batches):
            for batch in batches:
                for at in range(0, batch.num_rows, ROWS):
                    rows = batch.slice(at, ROWS)
                    x = _links(rows.column("code").to_pylist(), m)
                    a, (h, total) = x / x.sum(1, keepdims=True), held.value
                    mean = (c * (a @ total) + 1 - c * (a @ h * a).sum(1)) / n
                    yield pa.RecordBatch.from_arrays([rows.column("node"), pa.array(mean), pa.array(x.sum(1).astype(np.int64)), pa.array(share[rows.column("part").to_numpy()])], columns)

        of_hubs = zip(self.names, (hub.sum(1) / n).tolist(), self.degrees.astype(int).tolist(), share[self.parts].tolist(), strict=True)
        return self.leaves.mapInArrow(measured, shape).unionByName(spark.createDataFrame(list(of_hubs), shape))

    def _few(self, k: int) -> DataFrame:
        """The ``k`` least leaves of each class."""
        turn = F.row_number().over(Window.partitionBy("code").orderBy("node"))
        return written(self.leaves.withColumn("turn", turn).filter(F.col("turn") <= k).drop("turn"), "least-leaves")

    def predict_links(self, c: float, rounds: int, top: int, digits: int | None = None) -> DataFrame:
        """(a, b, score), a < b: the nodes of highest linear score that have a common neighbour; nodes of one side have no link."""
        *_, leaf, hub = self.scores(c, rounds, False)
        m = len(self.names)
        held = self.leaves.sparkSession.sparkContext.broadcast(leaf)
        # of the leaves of a class none but the least top + 1 stand in the first pairs
        few = self._few(top + 1)
        sizes = dict(few.groupBy("part").count().collect())

        def score(x, y):
            return np.where(x @ y.T > 0, c * (x @ held.value @ y.T), 0.0)

        found = blocks.pairs(few, [sizes.get(i, 0) for i in range(len(self.sizes))], lambda codes: _shares(codes, m), score, None, digits, top)
        upper = np.arange(m)[:, None] < np.arange(m)[None, :]
        found = found.unionByName(self._hub_pairs(np.where(upper & (self.both > 0), hub, 0.0), digits))
        return found.orderBy(F.desc("score"), "a", "b").limit(top)

    def avg_diff(self, c: float, rounds: int, reference: int, digits: int = 6) -> DataFrame:
        """(avg_diff) over all ordered pairs of nodes: the mean absolute gap of the pinned form's rounded scores after ``rounds`` rounds to those after ``reference``.

        Blocks of classes meet blocks, and a task adds up its gaps in whole units of the last digit, so that no pair is listed.
        """
        h = self.scores(c, max(rounds, reference))
        spark, m, n = self.leaves.sparkSession, len(self.names), self.nodes
        held, unit = spark.sparkContext.broadcast((h[rounds - 1], h[reference - 1])), 10**digits

        def units(x):
            """``blocks.rounded`` in units, in place."""
            x += 1e-9
            x *= unit
            x += 0.5
            return np.floor(x, out=x)

        def gaps(table):
            codes, place, many = table["code"].to_pylist(), table["own"].to_numpy(), table["n"].to_numpy().astype(float)
            x, y = table["x"][0].as_py(), table["y"][0].as_py()
            left, right = np.flatnonzero(place == x), np.flatnonzero(place == y)
            other, total = _shares([codes[i] for i in right], m).T, 0.0
            for at in range(0, len(left), blocks.STEP):
                i = left[at : at + blocks.STEP]
                share = _shares([codes[j] for j in i], m)
                one, two = (units(c * (share @ hub @ other)) for hub in held.value)
                one -= two
                np.abs(one, out=one)
                total += many[i] @ one @ many[right]
                if x == y:  # a node is no pair with itself
                    total -= many[i] @ one[np.arange(len(i)), at + np.arange(len(i))]
            return total if x == y else 2 * total

        def work(batches):
            total = sum((gaps(table) for table in blocks.together(batches, "part", "x", "y") if table.num_rows), 0.0)
            yield pa.RecordBatch.from_arrays([pa.array([total])], ["gap"])

        rows = dict(self.classes.groupBy("part").count().collect())
        sizes = [rows.get(i, 0) for i in range(len(self.sizes))]
        dealt = blocks.dealt(self.classes.select(F.col("code").alias("node"), F.col("n").alias("code"), "part"), sizes, ROWS)
        dealt = dealt.select("part", "x", "y", "own", F.col("node").alias("code"), F.col("code").alias("n"))
        tasks = max(1, min(blocks.MOST_TASKS, sum(k * (k + 1) // 2 for k in blocks.counts(sizes, ROWS))))
        summed = dealt.repartition(tasks, "part", "x", "y").sortWithinPartitions("part", "x", "y").mapInArrow(work, "gap double")
        of_hubs = float(np.abs(units(h[rounds].copy()) - units(h[reference].copy())).sum())
        return summed.agg(((F.sum("gap") + of_hubs) / unit / F.lit(float(n) ** 2 or None).cast("double")).alias("avg_diff"))

    def ndcg(self, c: float, rounds: int, reference: int, places: int, digits: int = 6) -> DataFrame:
        """(include_self, ndcg): the mean over all nodes, as ``measures.ndcg`` has it, of the order after ``rounds`` rounds of the pinned form against that after ``reference`` rounds.

        A task holds a block of classes and takes their component's leaves in order, of each class the least ``places`` + 1, beyond which none can be among the first.
        """
        h = self.scores(c, max(rounds, reference))
        spark, m, k = self.leaves.sparkSession, len(self.names), places + 1
        few = self._few(k)
        rows = self.classes.groupBy("part").count().collect()
        many = blocks.counts([dict(rows).get(i, 0) for i in range(len(self.sizes))])
        number = F.get(F.lit(many), F.col("part"))
        own = self.classes.select("part", F.pmod(F.xxhash64("code"), number).cast("int").alias("x"), F.lit(0).alias("leaf"), F.lit(None).cast(few.schema["node"].dataType).alias("node"), "code", "n")
        every = few.select("part", F.explode(F.sequence(F.lit(0), (number - 1).cast("int"))).alias("x"), F.lit(1).alias("leaf"), "node", "code", F.lit(0).cast("bigint").alias("n"))
        dealt = own.unionByName(every).repartition(min(blocks.MOST_TASKS, sum(many)), "part", "x").sortWithinPartitions("part", "x", "leaf", "node")
        held = spark.sparkContext.broadcast((h[rounds - 1], h[reference - 1]))
        shape = "queries double, own double, others double, alone double"

        def scored(a, hub, b):
            x = c * (a @ hub @ b.T)
            return np.where(x > 0, blocks.rounded(x, digits), -1.0)

        def merged(old, new):
            """The first k of two lists of columns, the first of which orders; the old ones come first."""
            joined = [np.concatenate(pair, axis=1) for pair in zip(old, new, strict=True)]
            best = _best(joined[0], k)
            return [np.take_along_axis(x, best, 1) for x in joined]

        def measured(table):
            leaf, codes, n = table["leaf"].to_numpy(), table["code"].to_pylist(), table["n"].to_numpy().astype(float)
            split = int((leaf == 0).sum())
            mine = _shares(codes[:split], m)
            one, two = held.value
            of = {code: i for i, code in enumerate(codes[:split])}
            cls = np.array([of.get(code, -1) for code in codes[split:]], np.int64)
            empty = np.zeros((split, 0))
            first, truth = [empty, empty.astype(np.int64), empty], [empty, empty.astype(np.int64)]
            for at in range(split, len(codes), ROWS):
                b = _shares(codes[at : at + ROWS], m)
                x, y = scored(mine, one, b), scored(mine, two, b)
                place = np.broadcast_to(np.arange(at - split, at - split + len(b)), x.shape)
                first, truth = merged(first, [x, place, np.maximum(y, 0)]), merged(truth, [y, place])
            approx, ideal = (first[1], first[0], first[2]), (truth[1], truth[0])
            # a class's leaves differ where one of them is itself among the first
            alike = n[:split].copy()
            total = np.zeros(4)
            member = [cls[x] == np.arange(split)[:, None] for x in (approx[0], ideal[0])]
            asked = [(approx[0][:, j], member[0][:, j]) for j in range(approx[0].shape[1])]
            asked += [(ideal[0][:, j], member[1][:, j] & ~(approx[0] == ideal[0][:, j : j + 1]).any(1)) for j in range(ideal[0].shape[1])]
            for _, which in asked:
                alike -= which
            for place, weight in [(np.full(split, -1), alike), *asked]:
                (_, with_own), (counted, without) = _quality(approx, ideal, places, place)
                total += [weight.sum(), (with_own * weight).sum(), (weight * counted).sum(), (without * weight * counted).sum()]
            return pa.RecordBatch.from_arrays([pa.array([v]) for v in total], ["queries", "own", "others", "alone"])

        def work(batches):
            for table in blocks.together(batches, "part", "x"):
                if table["leaf"][0].as_py() == 0:
                    yield measured(table)

        x, y = (np.where(s > 0, blocks.rounded(s, digits), -1.0) for s in (h[rounds], h[reference]))
        px, py = _best(x, k), _best(y, k)
        take = np.take_along_axis
        (_, with_own), (counted, without) = _quality((px, take(x, px, 1), np.maximum(take(y, px, 1), 0)), (py, take(y, py, 1)), places, np.arange(m))
        of_hubs = spark.createDataFrame([(float(m), float(with_own.sum()), float(counted.sum()), float((without * counted).sum()))], shape)
        summed = dealt.mapInArrow(work, shape).unionByName(of_hubs).agg(*[F.sum(f).alias(f) for f in ("queries", "own", "others", "alone")])
        each = F.array(F.struct(F.lit(True).alias("include_self"), (F.col("own") / F.col("queries")).alias("ndcg")), F.struct(F.lit(False).alias("include_self"), (F.col("alone") / F.col("others")).alias("ndcg")))
        return summed.select(F.inline(each))


def _sums(classes: DataFrame, m: int, work, heights: list[int]) -> list[np.ndarray]:
    """What ``work`` (links, members, rows) gives for each batch of classes, matrices of m columns, added up by bands of rows."""
    shape, columns = "which int, band int, body binary", ["which", "band", "body"]

    def listed(held):
        which, band = zip(*held, strict=True) if held else ((), ())
        return pa.RecordBatch.from_arrays([pa.array(which, pa.int32()), pa.array(band, pa.int32()), pa.array([x.tobytes() for x in held.values()], pa.binary())], columns)

    def partial(batches):
        total = [np.zeros((h, m)) for h in heights]
        for batch in batches:
            for at in range(0, batch.num_rows, ROWS):
                rows = batch.slice(at, ROWS)
                for x, y in zip(total, work(_links(rows.column("code").to_pylist(), m), rows.column("n").to_numpy().astype(float), rows), strict=True):
                    x += y
        yield listed({(i, j): x[j * BAND : (j + 1) * BAND] for i, x in enumerate(total) for j in range(-(-len(x) // BAND))})

    def added(batches):
        held = {}
        for batch in batches:
            for key, body in zip(zip(*(batch.column(x).to_pylist() for x in columns[:2]), strict=True), batch.column("body").to_pylist(), strict=True):
                x = np.frombuffer(body)
                held[key] = held[key] + x if key in held else x
        yield listed(held)

    bands = sum(-(-h // BAND) for h in heights)
    out = [np.zeros((h, m)) for h in heights]
    for which, band, body in classes.mapInArrow(partial, shape).repartition(max(1, min(bands, 32)), "which", "band").mapInArrow(added, shape).collect():
        rows = out[which][band * BAND : (band + 1) * BAND]
        rows[:] = np.frombuffer(body).reshape(rows.shape)
    return out
