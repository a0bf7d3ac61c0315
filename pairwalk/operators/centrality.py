"""Centrality: low mean similarity, degree, and the share of nodes in the own component, multiplied."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import network
from .index import SimilarityIndex

FACTORS = ("sim", "degree", "component")


def mean_of_pairs(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, mean) from pairs (a <= b, score); pairs not listed are 0."""
    n = nodes.count()
    ends = pairs.select(F.explode(F.when(F.col("a") == F.col("b"), F.array("a")).otherwise(F.array("a", "b"))).alias("node"), "score")
    return nodes.join(ends.groupBy("node").agg((F.sum("score") / n).alias("mean")), "node", "left").select("node", F.coalesce("mean", F.lit(0.0)).alias("mean"))


def component_factor(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(node, component_factor): the component's share of all nodes."""
    n = nodes.count()
    return network.components(edges, nodes).select("node", (F.col("size") / n).alias("component_factor"))


def centrality(means: DataFrame, edges: DataFrame, factors: tuple[str, ...] = FACTORS, degrees: DataFrame | None = None) -> DataFrame:
    """(node, sim_factor, degree, component_factor, centrality); factors not named count as 1 in the product.

    ``edges`` hold both directions of an undirected network; the degree is the number of in-neighbours. Where
    ``degrees`` (node, degree) of all nodes are given, one direction will do.
    """
    nodes = means.select("node")
    degrees = network.degrees(edges, "in", nodes) if degrees is None else degrees
    out = means.select("node", (1 - F.col("mean")).alias("sim_factor")).join(degrees, "node").join(component_factor(edges, nodes), "node")
    return product(out, factors)


def product(found: DataFrame, factors: tuple[str, ...] = FACTORS) -> DataFrame:
    """(node, sim_factor, degree, component_factor, centrality) from the three factors."""
    parts = {"sim": F.col("sim_factor"), "degree": F.col("degree"), "component": F.col("component_factor")}
    value = F.lit(1.0)
    for f in factors:
        value = value * parts[f]
    return found.select("node", "sim_factor", "degree", "component_factor", value.alias("centrality"))


def index_centrality(index: SimilarityIndex, edges: DataFrame, factors: tuple[str, ...] = FACTORS) -> DataFrame:
    return centrality(index.mean_similarity(), edges, factors)
