"""UDFs and a table function around the scores. None is needed on the main path: scores over wide columns are plain expressions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def dot(a, b) -> Column:
    """Inner product of two array columns in built-in functions (interpreted, not generated code)."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda total, x: total + x)


def distance(a, b) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda total, x: total + x))


@F.arrow_udf(T.DoubleType())
def arrow_dot(a: pa.Array, b: pa.Array) -> pa.Array:
    """Inner product of equally long arrays, a batch at a time; for ranks beyond the wide columns."""
    if not len(a):
        return pa.array([], pa.float64())
    x, y = (v.flatten().to_numpy(zero_copy_only=False).reshape(len(v), -1) for v in (a, b))
    return pa.array((x * y).sum(1))


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def vector_sum(v: pd.Series) -> list:
    """Element-wise sum of a group's vectors."""
    return np.sum(np.stack(v.to_numpy()), axis=0).tolist()


def register(spark: SparkSession, kernel: np.ndarray | None = None, decay: float = 0.8, vectors: dict | None = None) -> None:
    """SQL names: ``pair_score(li, lj)`` for different nodes, and ``neighbors_of(node, top)`` over a bounded dictionary of embeddings."""
    h = np.eye(1) if kernel is None else np.asarray(kernel)

    @F.arrow_udf("double")
    def pair_score(a: pa.Array, b: pa.Array) -> pa.Array:
        x, y = (v.flatten().to_numpy(zero_copy_only=False).reshape(len(v), -1) for v in (a, b))
        return pa.array((1 - decay) * decay * ((x @ h) * y).sum(1))

    spark.udf.register("pair_score", pair_score)
    if vectors:
        names, values = list(vectors), np.array(list(vectors.values()))
        if len(names) > 100_000:
            raise ValueError("the table function holds at most 100,000 embeddings")

        class NeighborsOf:
            def eval(self, node: str, top: int):
                if node in names:
                    scores = values @ values[names.index(node)]
                    for place, i in enumerate([i for i in np.lexsort((names, -scores)) if names[i] != node][:top], 1):
                        yield place, names[i], float(scores[i])

        spark.udtf.register("neighbors_of", F.udtf(NeighborsOf, returnType="rank int, node string, score double"))
