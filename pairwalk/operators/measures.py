"""Accuracy: mean absolute gap and ranking quality of approximate scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def avg_diff(x: DataFrame, y: DataFrame, n: int) -> DataFrame:
    """(avg_diff) over all n * n ordered pairs of two sets of pairs (a <= b, score); pairs not listed are 0."""
    both = x.select("a", "b", F.col("score").alias("x")).join(y.select("a", "b", F.col("score").alias("y")), ["a", "b"], "full_outer")
    gap = F.abs(F.coalesce("x", F.lit(0.0)) - F.coalesce("y", F.lit(0.0))) * F.when(F.col("a") == F.col("b"), 1).otherwise(2)
    return both.agg((F.coalesce(F.sum(gap), F.lit(0.0)) / (n * n)).alias("avg_diff"))


def ndcg(approximate: DataFrame, reference: DataFrame, p: int, gain: str = "reference") -> DataFrame:
    """(query, ndcg) of rankings (query, node, score).

    Gains are 2 ** score - 1, with the reference's score of the node that the approximation ranks at a place
    (or, ``approx``, its own score there), over log2(place + 1); the norm is the reference's own order. Ties go to the smaller node.
    A query whose best reference gains are all 0 counts 1.
    """

    def ranked(df, name):
        place = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "node"))
        return df.withColumn(name, place).filter(F.col(name) <= p)

    worth = lambda score, place: (F.pow(F.lit(2.0), score) - 1) / F.log2(place + 1)
    ideal = ranked(reference, "place").groupBy("query").agg(F.sum(worth(F.col("score"), F.col("place"))).alias("ideal"))
    mine = ranked(approximate, "place")
    if gain == "reference":
        mine = mine.drop("score").join(reference.select("query", "node", "score"), ["query", "node"], "left").fillna(0.0, ["score"])
    got = mine.groupBy("query").agg(F.sum(worth(F.col("score"), F.col("place"))).alias("got"))
    return ideal.join(got, "query", "left").select("query", F.when(F.col("ideal") > 0, F.coalesce("got", F.lit(0.0)) / F.col("ideal")).otherwise(1.0).alias("ndcg"))


def rankings(pairs: DataFrame, include_self: bool = True) -> DataFrame:
    """(query, node, score) in both directions from pairs (a <= b)."""
    both = pairs.select(F.col("a").alias("query"), F.col("b").alias("node"), "score").unionByName(pairs.filter("a <> b").select(F.col("b").alias("query"), F.col("a").alias("node"), "score"))
    return both if include_self else both.filter("query <> node")


def same_order(x: DataFrame, y: DataFrame, digits: int = 9) -> bool:
    """Whether two rankings (query, node, score) order the nodes alike, equal scores being ties."""

    def groups(df, name):
        place = F.dense_rank().over(Window.partitionBy("query").orderBy(F.desc(F.round("score", digits))))
        return df.select("query", "node", place.alias(name))

    return groups(x, "i").join(groups(y, "j"), ["query", "node"], "full_outer").filter(~F.col("i").eqNullSafe(F.col("j"))).isEmpty()


def label_purity(ranked: DataFrame, labels: DataFrame) -> DataFrame:
    """(purity): share of (query, node) rows with one label; a figure for lists that otherwise only eyes can judge."""
    a, b = labels.select(F.col("node").alias("query"), F.col("label").alias("x")), labels.select("node", F.col("label").alias("y"))
    return ranked.join(a, "query").join(b, "node").agg(F.avg((F.col("x") == F.col("y")).cast("double")).alias("purity"))
