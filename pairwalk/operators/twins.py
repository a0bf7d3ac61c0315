"""Twins: nodes with equal rows of the transition are as similar to every other node as each other, so rounds run over classes of them.

The similarity is F(class of a, class of b) for a <> b, and on the diagonal 1 (pinned) or F + 1 - c (linear). Where
a class's members send equal weight to each node that any of them sends to, the rounds over classes are those over nodes with
the mean over pairs of members on the diagonal; where they do not, every node is its own class. Rounds run as dense strips.
Classes are told by the number of in-neighbours and two 64-bit hashes of the row.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import written
from . import blocks, strips

MOST_IN_BLOCKS = 2048  # classes, the square of whose number goes to every task


@dataclass
class Twins:
    members: DataFrame  # (node, class, n): n members, the class is its least node
    p: DataFrame  # (dst, src, p) between classes

    @property
    def classes(self) -> DataFrame:
        return self.members.filter(F.col("node") == F.col("class")).select(F.col("class").alias("node"), "n")


def find(p: DataFrame, nodes: DataFrame) -> Twins:
    p = written(p.select("dst", "src", "p"), "transition")
    marks = [F.bit_xor(F.xxhash64(F.lit(k), "src", "p")).alias(f"mark_{k}") for k in (0, 1)]
    rows = nodes.select("node").join(p.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("degree"), *marks), "node", "left").fillna(0)
    keys = ["degree", "mark_0", "mark_1"]
    rows = written(rows, "rows")
    groups = rows.groupBy(*keys).agg(F.min("node").alias("class"), F.count("*").alias("n"))
    members = written(rows.join(groups, keys).select("node", "class", "n"), "twins")
    of = members.select(F.col("node").alias("src"), F.col("class").alias("from"), "n")
    reps = members.filter(F.col("node") == F.col("class")).select(F.col("class").alias("dst"))
    between = p.join(reps, "dst").join(of, "src").groupBy("dst", "from", "n").agg(F.sum("p").alias("p"), F.count("*").alias("links"), F.min("p").alias("low"), F.max("p").alias("high"))
    between = written(between, "between")
    if not between.filter((F.col("links") != F.col("n")) | (F.col("low") != F.col("high"))).isEmpty():
        return Twins(nodes.select("node", F.col("node").alias("class"), F.lit(1).cast("bigint").alias("n")), p)
    return Twins(members, between.select("dst", F.col("from").alias("src"), "p"))


def fits(twins: Twins) -> bool:
    return twins.classes.count() <= strips.MOST_NODES and twins.p.count() <= strips.MOST_EDGES


def class_scores(twins: Twins, c: float, rounds: int, pinned: bool = True) -> DataFrame:
    """(a, b, f), a <= b, of classes after ``rounds`` rounds: the similarity of different members; pairs not listed are 0."""
    found = strips.similarity_strips(twins.p, twins.classes.select("node"), c, rounds, pinned, sizes=twins.classes)
    return written(found.pairs().withColumnRenamed("score", "f"), "class-scores")


def both_ways(scores: DataFrame) -> DataFrame:
    """Class scores with each pair of different classes in both orders."""
    return scores.unionByName(scores.filter("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"), "f"))


def pairs(twins: Twins, scores: DataFrame, c: float, pinned: bool = True, digits: int | None = None) -> DataFrame:
    """(a, b, score), a <= b, of all nodes: blocks of nodes against blocks by the table of class scores, or by joins where that is large."""
    names = sorted(r[0] for r in twins.classes.select("node").limit(MOST_IN_BLOCKS + 1).collect())
    if len(names) <= MOST_IN_BLOCKS:
        return _in_blocks(twins, scores, names, c, pinned, digits)
    a = twins.members.select(F.col("class").alias("x"), F.col("node").alias("a"))
    b = twins.members.select(F.col("class").alias("y"), F.col("node").alias("b"))
    named = both_ways(scores).select(F.col("a").alias("x"), F.col("b").alias("y"), "f")
    apart = named.join(a, "x").join(b, "y").filter("a < b").select("a", "b", F.col("f").alias("score"))
    if pinned:
        found = apart.unionByName(twins.members.select(F.col("node").alias("a"), F.col("node").alias("b"), F.lit(1.0).alias("score")))
    else:
        own = twins.members.join(scores.filter("a = b").select(F.col("a").alias("class"), "f"), "class", "left")
        found = apart.unionByName(own.select(F.col("node").alias("a"), F.col("node").alias("b"), (F.coalesce("f", F.lit(0.0)) + (1.0 - c)).alias("score")))
    return found if digits is None else found.withColumn("score", F.round(F.col("score") + 1e-9, digits))


def _in_blocks(twins: Twins, scores: DataFrame, names: list, c: float, pinned: bool, digits: int | None) -> DataFrame:
    spark, kind, known = scores.sparkSession, scores.schema["a"].dataType.simpleString(), pa.array(names)
    table, f = scores.toArrow(), np.zeros((len(names), len(names)))
    i, j = (pc.index_in(table[x].combine_chunks(), value_set=known).to_numpy() for x in ("a", "b"))
    f[i, j] = f[j, i] = table["f"].to_numpy()
    parts = np.full(len(names), -1)
    for i in range(len(names)):
        if parts[i] < 0:
            reached, new = np.zeros(len(names), bool), np.arange(len(names)) == i
            while new.any():
                reached |= new
                new = (f[new] > 0).any(0) & ~reached
            parts[reached] = parts.max() + 1

    def placed(batches):
        for batch in batches:
            at = pc.index_in(batch.column("class"), value_set=known).to_numpy()
            codes = pa.array([x.tobytes() for x in at.astype(np.int32)], pa.binary())
            yield pa.RecordBatch.from_arrays([batch.column("node"), codes, pa.array(parts[at].astype(np.int32))], ["node", "code", "part"])

    at = {name: i for i, name in enumerate(names)}
    sizes = np.zeros(parts.max() + 1 if len(names) else 0, int)
    for name, n in twins.classes.select("node", "n").collect():
        sizes[parts[at[name]]] += n
    held = spark.sparkContext.broadcast(f)
    rows = twins.members.select("node", "class").mapInArrow(placed, f"node {kind}, code binary, part int")
    load = lambda codes: np.frombuffer(b"".join(codes), np.int32)
    return blocks.pairs(rows, sizes.tolist(), load, lambda x, y: held.value[np.ix_(x, y)], (lambda x: np.ones(len(x))) if pinned else (lambda x: x + (1.0 - c)), digits)


def means(twins: Twins, scores: DataFrame) -> DataFrame:
    """(node, mean) of the pinned form over all nodes, the node itself included."""
    sizes = twins.classes.withColumnRenamed("node", "b")
    n = twins.members.count()
    total = both_ways(scores).join(sizes, "b").groupBy("a").agg(F.sum(F.col("f") * F.col("n")).alias("all"), F.sum(F.when(F.col("a") == F.col("b"), F.col("f")).otherwise(0.0)).alias("own"))
    of = twins.members.select("node", F.col("class").alias("a")).join(total, "a", "left")
    return of.select("node", ((F.coalesce("all", F.lit(0.0)) + 1.0 - F.coalesce("own", F.lit(0.0))) / n).alias("mean"))


def avg_diff(twins: Twins, x: DataFrame, y: DataFrame) -> DataFrame:
    """(avg_diff) of two pinned class scores over all ordered pairs of nodes."""
    n = twins.members.count()
    both = x.select("a", "b", F.col("f").alias("x")).join(y.select("a", "b", F.col("f").alias("y")), ["a", "b"], "full_outer")
    sized = both.join(twins.classes.select(F.col("node").alias("a"), F.col("n").alias("na")), "a").join(twins.classes.select(F.col("node").alias("b"), F.col("n").alias("nb")), "b")
    many = F.when(F.col("a") == F.col("b"), F.col("na") * (F.col("na") - 1)).otherwise(2 * F.col("na") * F.col("nb"))
    gap = F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))) * many
    return sized.agg((F.coalesce(F.sum(gap), F.lit(0.0)) / (n * n)).alias("avg_diff"))


def ranked(twins: Twins, scores: DataFrame, p: int, include_self: bool) -> DataFrame:
    """(query, node, score, place), place <= p, of every node by pinned class scores; ties go to the smaller node."""
    few = twins.members.withColumn("turn", F.row_number().over(Window.partitionBy("class").orderBy("node"))).filter(F.col("turn") <= p + 1)
    # every class has a node, so classes below the (p + 1)th score have none among the first p + 1
    near = both_ways(scores).withColumn("turn", F.rank().over(Window.partitionBy("a").orderBy(F.desc("f")))).filter(F.col("turn") <= p + 1).select("a", "b", "f")
    named = near.join(few.select(F.col("class").alias("b"), "node"), "b")
    first = named.withColumn("turn", F.row_number().over(Window.partitionBy("a").orderBy(F.desc("f"), "node"))).filter(F.col("turn") <= p + 1)
    first = written(first.select(F.col("a").alias("class"), "node", F.col("f").alias("score")), "first")
    rows = twins.members.select(F.col("node").alias("query"), "class").join(first, "class").filter("query <> node").select("query", "node", "score")
    if include_self:
        rows = rows.unionByName(twins.members.select(F.col("node").alias("query"), "node", F.lit(1.0).alias("score")))
    place = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "node"))
    return rows.withColumn("place", place).filter(F.col("place") <= p)


def ndcg(twins: Twins, approximate: DataFrame, reference: DataFrame, p: int, include_self: bool) -> DataFrame:
    """(query, ndcg) as ``measures.ndcg`` has it, from pinned class scores."""
    worth = lambda score: (F.pow(F.lit(2.0), score) - 1) / F.log2(F.col("place") + 1)
    ideal = ranked(twins, reference, p, include_self).groupBy("query").agg(F.sum(worth(F.col("score"))).alias("ideal"))
    mine = ranked(twins, approximate, p, include_self).select("query", "node", "place")
    of = lambda name, to: twins.members.select(F.col("node").alias(name), F.col("class").alias(to))
    truth = mine.join(of("query", "a"), "query").join(of("node", "b"), "node").join(both_ways(reference), ["a", "b"], "left")
    score = F.when(F.col("query") == F.col("node"), 1.0).otherwise(F.coalesce("f", F.lit(0.0)))
    got = truth.groupBy("query").agg(F.sum(worth(score)).alias("got"))
    return ideal.join(got, "query", "left").select("query", F.when(F.col("ideal") > 0, F.coalesce("got", F.lit(0.0)) / F.col("ideal")).otherwise(1.0).alias("ndcg"))


def predict_links(twins: Twins, scores: DataFrame, top: int) -> DataFrame:
    """(a, b, score), a < b: the nodes of highest score that have a common neighbour and no link, in a network of links in both directions."""
    to = twins.p.select("src", "dst")
    common = to.select(F.col("src").alias("a"), "dst").join(to.select(F.col("src").alias("b"), "dst"), "dst").filter("a <= b").select("a", "b").distinct()
    found = common.join(to.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"], "left_anti").join(scores, ["a", "b"])
    size = lambda name: twins.classes.select(F.col("node").alias(name), F.col("n").alias(f"n{name}"))
    many = F.when(F.col("a") == F.col("b"), F.expr("na * (na - 1) div 2")).otherwise(F.col("na") * F.col("nb"))
    found = written(found.join(size("a"), "a").join(size("b"), "b").withColumn("many", many).filter("many > 0"), "candidates")
    least, seen = None, 0
    for score, n in found.groupBy("f").agg(F.sum("many").alias("many")).orderBy(F.desc("f")).limit(top).collect():
        least, seen = score, seen + n
        if seen >= top:
            break
    best = found.filter(F.col("f") >= F.lit(least)).select(F.col("a").alias("x"), F.col("b").alias("y"), "f")
    named = best.join(twins.members.select(F.col("class").alias("x"), F.col("node").alias("u")), "x").join(twins.members.select(F.col("class").alias("y"), F.col("node").alias("v")), "y").filter("x <> y OR u < v")
    return named.select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b"), F.col("f").alias("score")).orderBy(F.desc("score"), "a", "b").limit(top)
