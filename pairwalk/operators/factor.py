"""Low-rank factors of a transition by sparse products over edges.

A block of vectors is a table (node, x_0 ... x_{r-1}) of wide columns, so that a sparse
product is one join and one sum in generated code; small matrices (r x r) come to the driver.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import written
from . import kernel

KRYLOV_NODES = 1_000_000


def columns(prefix: str, k: int) -> list[str]:
    return [f"{prefix}_{i}" for i in range(k)]


def width(block: DataFrame, prefix: str = "x") -> int:
    return sum(c.startswith(f"{prefix}_") for c in block.columns)


def random_block(nodes: DataFrame, r: int, seed: int, keep: tuple[str, ...] = ("node",)) -> DataFrame:
    """Normal numbers that follow from the node's id and the seed alone, however the rows are partitioned."""
    out = []
    for i in range(r):
        u = [(F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(2 * i + j), F.col("node").cast("string")), 11).cast("double") + 1) / float(1 << 53) for j in (0, 1)]
        out.append((F.sqrt(-2 * F.log(u[0])) * F.cos(2 * np.pi * u[1])).alias(f"x_{i}"))
    return nodes.select(*keep, *out)


def spmm(p: DataFrame, block: DataFrame, transposed: bool = False) -> DataFrame:
    """P times the block, or P^T times it; rows that would be all zero are left out."""
    near, far = ("dst", "src") if transposed else ("src", "dst")
    names = columns("x", width(block))
    return p.join(block.withColumnRenamed("node", near), near).groupBy(far).agg(*[F.sum(F.col("p") * F.col(x)).alias(x) for x in names]).withColumnRenamed(far, "node")


def _values(batch, names):
    return np.column_stack([batch.column(n).to_numpy(zero_copy_only=False) for n in names]) if names else np.zeros((batch.num_rows, 0))


def products(df: DataFrame, left: list[str], right: list[str]) -> np.ndarray:
    """Sum over rows of left^T right; partitions add up their own part, and entries are summed by place."""
    a, b = len(left), len(right)

    def partial(batches):
        total = np.zeros((a, b))
        for batch in batches:
            total += _values(batch, left).T @ _values(batch, right)
        at = np.arange(a * b)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total.ravel())], ["at", "v"])

    out = np.zeros(a * b)
    for at, v in df.select(*dict.fromkeys([*left, *right])).mapInArrow(partial, "at bigint, v double").groupBy("at").agg(F.sum("v")).collect():
        out[at] = v
    return out.reshape(a, b)


def mapped(df: DataFrame, source: list[str], matrix: np.ndarray, out: list[str], keep: list[str]) -> DataFrame:
    """Rows with ``out`` = ``source`` columns times a small matrix; other columns of ``keep`` stay."""
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}

    def apply(batches):
        for batch in batches:
            made = _values(batch, source) @ matrix
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in keep], *[pa.array(np.ascontiguousarray(made[:, i])) for i in range(len(out))]], [*keep, *out])

    return df.select(*dict.fromkeys([*keep, *source])).mapInArrow(apply, ", ".join([*[f"`{c}` {kinds[c]}" for c in keep], *[f"{c} double" for c in out]]))


def orthonormal(block: DataFrame, passes: int = 2) -> DataFrame:
    """Orthonormal columns of the same span, by whitening the Gram matrix; twice, for rank-deficient blocks. At least one column stays."""
    for _ in range(passes):
        names = columns("x", width(block))
        t = kernel.whitener(products(block, names, names))
        if not t.shape[1]:
            return block.select("node", F.lit(0.0).alias("x_0"))
        block = written(mapped(block, names, t, columns("x", t.shape[1]), ["node"]), "basis")
    return block


def _joined(left: DataFrame, right: DataFrame, nodes: DataFrame, k: int, k2: int) -> DataFrame:
    """(node, l_*, r_*) over all nodes, 0 where a side has no row."""
    a = left.select("node", *[F.col(f"x_{i}").alias(f"l_{i}") for i in range(k)])
    b = right.select("node", *[F.col(f"x_{i}").alias(f"r_{i}") for i in range(k2)])
    return nodes.select("node").join(a, "node", "left").join(b, "node", "left").fillna(0.0, [*columns("l", k), *columns("r", k2)])


def factorize(p: DataFrame, nodes: DataFrame, rank: int, method: str = "randomized", oversample: int = 8, power_rounds: int = 3, seed: int = 42, rank_tol: float = 1e-9, symmetric: bool = False) -> tuple[DataFrame, np.ndarray]:
    """(node, l_*, r_*) and the values s with P ~ L diag(s) R^T.

    ``randomized``: a random block, ``power_rounds`` rounds of products with P^T and P, and a small
    factorisation. ``symmetric``: P is symmetric and one basis serves both sides (values may be
    negative). ``krylov``: the distributed row matrix's iterative solver, for up to some million
    nodes. ``dense``: on the driver, for at most 3000 nodes. ``sampled``: columns of P by weight, a
    basis that keeps sparsity until it is orthogonalised.
    """
    p = written(p.select("dst", "src", "p"), "transition")
    if method == "dense":
        return _dense(p, nodes, rank, rank_tol)
    if method == "krylov":
        return _krylov(p, nodes, rank, rank_tol)
    r = rank + oversample
    if method == "sampled":
        basis = orthonormal(_sampled(p, nodes, r, seed))
    else:
        basis = orthonormal(spmm(p, random_block(nodes, r, seed)))
        for _ in range(power_rounds):
            basis = orthonormal(spmm(p, basis if symmetric else orthonormal(spmm(p, basis, True)), False))
    names = columns("x", width(basis))
    if symmetric:
        image = spmm(p, basis)
        joined = _joined(basis, image, nodes, len(names), len(names))
        value, vector = np.linalg.eigh((small := products(joined, columns("l", len(names)), columns("r", len(names)))) / 2 + small.T / 2)
        order = np.argsort(-np.abs(value), kind="stable")[:rank]
        order = order[np.abs(value[order]) > rank_tol * max(np.abs(value).max(initial=0.0), 1e-300)]
        k = len(order)
        factors = mapped(joined, columns("l", len(names)), np.c_[vector[:, order], vector[:, order]], [*columns("l", k), *columns("r", k)], ["node"])
        return written(factors, "factors"), value[order]
    image = written(spmm(p, basis, True), "image")  # P^T Q, whose Gram matrix gives the values
    value, vector = np.linalg.eigh(products(image, names, names))
    order = np.argsort(-value, kind="stable")[:rank]
    s = np.sqrt(np.maximum(value[order], 0.0))
    keep = s > rank_tol * max(s.max(initial=0.0), 1e-300)
    vector, s = vector[:, order[keep]], s[keep]
    k = len(s)
    joined = _joined(basis, image, nodes, len(names), len(names))
    both = np.zeros((2 * len(names), 2 * k))
    both[: len(names), :k], both[len(names) :, k:] = vector, vector / s
    return written(mapped(joined, [*columns("l", len(names)), *columns("r", len(names))], both, [*columns("l", k), *columns("r", k)], ["node"]), "factors"), s


def _sampled(p: DataFrame, nodes: DataFrame, r: int, seed: int) -> DataFrame:
    """``r`` columns of P, drawn by their squared weight through hashed exponential keys."""
    weight = p.groupBy("src").agg(F.sum(F.col("p") * F.col("p")).alias("w"))
    u = (F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.col("src").cast("string")), 11).cast("double") + 1) / float(1 << 53)
    drawn = [x[0] for x in weight.select("src", (-F.log(u) / F.col("w")).alias("draw")).orderBy("draw").limit(r).select("src").collect()]
    return p.filter(F.col("src").isin(drawn)).groupBy("dst").agg(*[F.sum(F.when(F.col("src") == F.lit(x), F.col("p")).otherwise(0.0)).alias(f"x_{i}") for i, x in enumerate(drawn)]).withColumnRenamed("dst", "node")


def _from_arrays(spark, names: list, left: np.ndarray, right: np.ndarray, kind: str) -> DataFrame:
    k = left.shape[1]
    rows = [(n, *map(float, a), *map(float, b)) for n, a, b in zip(names, left, right, strict=True)]
    return written(spark.createDataFrame(rows, ", ".join([f"node {kind}", *[f"{c} double" for c in [*columns("l", k), *columns("r", k)]]])), "factors")


def to_dense(p: DataFrame, nodes: DataFrame, most: int = 3000) -> tuple[np.ndarray, list]:
    """P as an array, and the node of each row; guarded."""
    names = sorted(x[0] for x in nodes.select("node").limit(most + 1).collect())
    if len(names) > most:
        raise ValueError(f"only for at most {most} nodes")
    at, out = {n: i for i, n in enumerate(names)}, np.zeros((len(names), len(names)))
    for d, s, v in p.select("dst", "src", "p").collect():
        out[at[d], at[s]] = v
    return out, names


def _dense(p, nodes, rank, tol):
    a, names = to_dense(p, nodes)
    u, s, v = np.linalg.svd(a)
    k = min(rank, int((s > tol * max(s.max(initial=0.0), 1e-300)).sum()))
    return _from_arrays(p.sparkSession, names, u[:, :k], v[:k].T, nodes.schema["node"].dataType.simpleString()), s[:k]


def _krylov(p, nodes, rank, tol):
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import CoordinateMatrix, MatrixEntry

    spark = p.sparkSession
    if (n := nodes.count()) > KRYLOV_NODES:
        raise ValueError(f"{n} nodes; the driver's solver holds vectors of at most {KRYLOV_NODES}")
    names = sorted(x[0] for x in nodes.select("node").collect())
    at = {n: i for i, n in enumerate(names)}
    shared = spark.sparkContext.broadcast(at)  # the driver's solver holds vectors of this length anyway
    entries = p.select("dst", "src", "p").rdd.map(lambda x: MatrixEntry(shared.value[x[0]], shared.value[x[1]], x[2]))
    rows = CoordinateMatrix(entries, len(names), len(names)).toIndexedRowMatrix()
    svd = rows.computeSVD(min(rank, len(names) - 1), computeU=True, rCond=tol)
    s = np.array(svd.s.toArray())
    left = np.zeros((len(names), len(s)))
    for row in svd.U.rows.collect():
        left[row.index] = Vectors.dense(row.vector).toArray() if not hasattr(row.vector, "toArray") else row.vector.toArray()
    return _from_arrays(spark, names, left, np.array(svd.V.toArray()), nodes.schema["node"].dataType.simpleString()), s
