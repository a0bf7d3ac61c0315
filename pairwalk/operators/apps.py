"""What the measure is used for: link prediction, captions, groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import network
from .index import SimilarityIndex


def link_candidates(edges: DataFrame) -> DataFrame:
    """(a, b), a < b: nodes with a common neighbour that are not linked themselves."""
    two = edges.select(F.col("src").alias("a"), "dst").join(edges.select(F.col("src").alias("b"), "dst"), "dst").filter("a < b").select("a", "b").distinct()
    return two.join(edges.select(F.col("src").alias("a"), F.col("dst").alias("b")), ["a", "b"], "left_anti")


def predict_links(edges: DataFrame, scores, top: int = 10) -> DataFrame:
    """The candidates of highest score; ``scores`` adds a score column to (a, b) rows."""
    return scores(link_candidates(edges)).orderBy(F.desc("score"), "a", "b").limit(top)


def caption(index: SimilarityIndex, item, label_kind: str, top: int = 5) -> DataFrame:
    """The nodes of a label kind nearest an item."""
    return index.neighbors(item, top, label_kind)


def nearest_of_kind(index: SimilarityIndex, kind: str, label_kind: str, top: int = 1) -> DataFrame:
    """(node, rank, label, score): the labels most similar to every node of a kind. Pairs are nodes by labels, so labels are to be few."""
    nodes = index.factors.filter(F.col("node").startswith(kind + ":")).select(F.col("node").alias("a"))
    labels = index.factors.filter(F.col("node").startswith(label_kind + ":")).select(F.col("node").alias("b"))
    if (n := labels.count()) > 10_000:
        raise ValueError(f"{n} labels; at most 10000 are compared with every node")
    scored = index.score_pairs(nodes.crossJoin(F.broadcast(labels)))
    place = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("score"), "b"))
    return scored.withColumn("rank", place).filter(F.col("rank") <= top).select(F.col("a").alias("node"), "rank", F.col("b").alias("label"), "score")


def similarity_groups(pairs: DataFrame, threshold: float, nodes: DataFrame | None = None) -> DataFrame:
    """(node, component, size) of groups joined by pairs of at least ``threshold``."""
    links = pairs.filter((F.col("score") >= threshold) & (F.col("a") != F.col("b"))).select(F.col("a").alias("src"), F.col("b").alias("dst"))
    return network.components(links, nodes)


def content_cosine(terms: DataFrame) -> DataFrame:
    """(a, b, score), a < b: cosine of count vectors from (item, term) rows; the comparator that looks at content alone.

    Pairs grow with the square of a term's items, so it is for context on small tables only.
    """
    counted = terms.groupBy("item", "term").agg(F.count("*").alias("n"))
    length = counted.groupBy("item").agg(F.sqrt(F.sum(F.col("n") * F.col("n")).cast("double")).alias("length"))
    x, y = counted.select(F.col("item").alias("a"), "term", F.col("n").alias("m")), counted.select(F.col("item").alias("b"), "term", "n")
    dots = x.join(y, "term").filter("a < b").groupBy("a", "b").agg(F.sum(F.col("m") * F.col("n")).cast("double").alias("dot"))
    la, lb = length.select(F.col("item").alias("a"), F.col("length").alias("la")), length.select(F.col("item").alias("b"), F.col("length").alias("lb"))
    return dots.join(la, "a").join(lb, "b").select("a", "b", (F.col("dot") / (F.col("la") * F.col("lb"))).alias("score"))
