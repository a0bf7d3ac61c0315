"""Networks as DataFrames: edges (src, dst, weight), nodes (node, kind), transitions (dst, src, p).

Node ids may be of any type that can be compared: readable ``kind:key`` strings, 64-bit
hashes of these, or dense numbers. An edge points from ``src`` to ``dst``; a node's
in-neighbours are the sources of its edges.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import written


def node_key(kind: str, *columns: str) -> Column:
    return F.concat_ws(":", F.lit(kind), *[F.col(c).cast("string") for c in columns])


def edges_from(df: DataFrame, src: str | list[str], dst: str | list[str], src_kind: str, dst_kind: str, weight: str | None = None, ids: str = "key") -> DataFrame:
    """Edges from each row's two keys; rows with a null key have none. ``ids``: readable keys, or their hashes."""
    src, dst = [src] if isinstance(src, str) else src, [dst] if isinstance(dst, str) else dst
    known = df.dropna(subset=[*src, *dst])
    a, b = node_key(src_kind, *src), node_key(dst_kind, *dst)
    if ids == "hash":
        a, b = F.xxhash64(a), F.xxhash64(b)
    return known.select(a.alias("src"), b.alias("dst"), (F.col(weight) if weight else F.lit(1.0)).cast("double").alias("weight"))


def collapse(edges: DataFrame, how: str = "binary") -> DataFrame:
    """Parallel edges as one: weight 1 (binary), their sum, or the largest."""
    if how == "binary":
        return edges.select("src", "dst").distinct().withColumn("weight", F.lit(1.0))
    return edges.groupBy("src", "dst").agg({"sum": F.sum, "max": F.max}[how]("weight").alias("weight"))


def drop_loops(edges: DataFrame) -> DataFrame:
    return edges.filter("src <> dst")


def symmetrize(edges: DataFrame, how: str = "binary") -> DataFrame:
    """Both directions of every edge, without loops; parallel ones as one."""
    return collapse(drop_loops(edges.select("src", "dst", "weight").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))), how)


def nodes_of(edges: DataFrame) -> DataFrame:
    """(node) of every end of an edge."""
    return edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()


def kind_of(node: str = "node") -> Column:
    """The kind in a readable key."""
    return F.substring_index(node, ":", 1)


def assign_node_ids(nodes: DataFrame, mode: str = "hash") -> DataFrame:
    """(node_id, key, kind): a hash of the key, so that new nodes renumber nothing, or dense numbers in key order for tests.

    Dense numbers come from one sort by range, written once: each range's rows are numbered and stand behind the earlier ranges' counts.
    """
    keyed = nodes.select(F.col("node").alias("key"), kind_of().alias("kind"))
    if mode == "hash":
        return keyed.select(F.xxhash64("key").alias("node_id"), "key", "kind")
    part = written(keyed.repartitionByRange("key").select("*", F.spark_partition_id().alias("bucket")), "ranges")
    place = F.row_number().over(Window.partitionBy("bucket").orderBy("key"))
    counted = part.groupBy("bucket").agg(F.count("*").alias("n"))  # a row for each range
    before = counted.select("bucket", (F.sum("n").over(Window.orderBy("bucket")) - F.col("n")).alias("before"))
    return part.withColumn("place", place).join(F.broadcast(before), "bucket").select((F.col("before") + F.col("place") - 1).alias("node_id"), "key", "kind")


def degrees(edges: DataFrame, side: str = "in", nodes: DataFrame | None = None) -> DataFrame:
    """(node, degree); nodes without an edge on that side have 0."""
    ends = {"in": ["dst"], "out": ["src"], "both": ["src", "dst"]}[side]
    counted = edges.select(F.explode(F.array(*ends)).alias("node")).groupBy("node").agg(F.count("*").alias("degree"))
    return (nodes if nodes is not None else nodes_of(edges)).join(counted, "node", "left").select("node", F.coalesce("degree", F.lit(0)).alias("degree"))


def transition(edges: DataFrame, normalization: str = "in") -> DataFrame:
    """(dst, src, p): weights over the sum of the destination's in-weights, or, symmetric, over the root of both degrees.

    The sums are aggregated and joined, not windowed, so that a hub's edges need not meet in one task.
    """
    into = edges.groupBy("dst").agg(F.sum("weight").alias("into"))
    if normalization == "in":
        return edges.join(into, "dst").filter("into > 0").select("dst", "src", (F.col("weight") / F.col("into")).alias("p"))
    other = into.select(F.col("dst").alias("src"), F.col("into").alias("from"))
    return edges.join(into, "dst").join(other, "src").select("dst", "src", (F.col("weight") / F.sqrt(F.col("into") * F.col("from"))).alias("p"))


def _stars(batches, most: int = 1 << 20):
    """Links (src, dst) of a partition as stars (u, v) with the same components, fewer where nodes have many links."""

    def joined(held):
        both = pa.chunked_array([c for t in held for c in (t.column(0), t.column(1))]).combine_chunks().dictionary_encode()
        codes, ends = both.indices.to_numpy(), np.cumsum([len(t) for t in held for _ in (0, 1)])
        parts = np.split(codes, ends[:-1])
        u, v = np.concatenate(parts[::2]), np.concatenate(parts[1::2])
        root = np.arange(len(both.dictionary))
        while True:
            a, b = root[u], root[v]
            if (a == b).all():
                break
            np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
            while (root != root[root]).any():
                root = root[root]
        leaf = np.flatnonzero(root != np.arange(len(root)))
        return pa.RecordBatch.from_arrays([both.dictionary.take(pa.array(leaf)), both.dictionary.take(pa.array(root[leaf]))], ["u", "v"])

    held, size = [], 0
    for batch in batches:
        held.append(batch)
        size += len(batch)
        if size >= most:
            held = [joined(held)]
            size = len(held[0])
            if size >= most // 2:
                yield held.pop()
                size = 0
    if size:
        yield joined(held)


def components(edges: DataFrame, nodes: DataFrame | None = None, max_rounds: int | None = None) -> DataFrame:
    """(node, component, size): the least node id of each connected component.

    Alternates two star steps, each a partial minimum and a join: larger neighbours move to a node's
    least neighbour, then smaller ones do. Every round is a written table; rounds grow with the logarithm of n.
    """
    every = nodes if nodes is not None else nodes_of(edges)
    kind = edges.schema["src"].dataType.simpleString()
    joined = edges.filter("src <> dst").select("src", "dst").mapInArrow(_stars, f"u {kind}, v {kind}")
    pairs = written(joined.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "pairs")
    before, rounds = None, 0
    while max_rounds is None or rounds < max_rounds:
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        pairs = written(large.join(low, "u").select(F.explode(F.array("u", "v")).alias("u"), F.col("m").alias("v")).filter("u <> v").distinct(), "stars")
        now = pairs.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        rounds += 1
        if now == before:
            break
        before = now
    named = every.join(pairs.withColumnRenamed("u", "node"), "node", "left").select("node", F.coalesce("v", "node").alias("component"))
    return named.join(named.groupBy("component").agg(F.count("*").alias("size")), "component").select("node", "component", "size")


def keep_top(df: DataFrame, key: str, limit: int) -> DataFrame:
    """Rows of the ``limit`` most frequent keys, ties to the smaller key."""
    top = df.groupBy(key).agg(F.count("*").alias("n")).orderBy(F.desc("n"), key).limit(limit).select(key)
    return df.join(F.broadcast(top) if limit <= 100_000 else top, key, "left_semi")


def _scaled(x: np.ndarray, groups: list[tuple[int, int, float]] | None) -> np.ndarray:
    if not groups:
        return x
    return np.concatenate([x[:, a:b] * scale for a, b, scale in groups], axis=1)


def threshold_graph(vectors: DataFrame, threshold: float, id_column: str = "vec_id", column: str = "embedding", groups: list[tuple[int, int, float]] | None = None, block: int = 4096) -> DataFrame:
    """Edges (src < dst) between vectors whose similarity 1 / (1 + distance) reaches ``threshold``; weight 1.

    ``groups`` are (from, to, scale) ranges of dimensions. Rows stand in blocks; each pair of blocks is one task.
    """
    fine = vectors.select(F.col(id_column).alias("id"), F.col(column).cast("array<double>").alias("v")).filter(F.col("id").isNotNull() & F.col("v").isNotNull())
    n = max(1, -(-fine.count() // block))
    dealt = fine.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int"))
    low = F.sequence(F.lit(0), F.lit(n - 1))
    copies = dealt.withColumn("other", F.explode(low)).select("id", "v", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own")

    def close(batches):
        table = pa.Table.from_batches(batches)
        if not table.num_rows:
            return
        x = _scaled(np.stack(table["v"].to_numpy()), groups)
        ids, own = table["id"].to_numpy(), table["own"].to_numpy()
        first, second = table["x"][0].as_py(), table["y"][0].as_py()
        left, right = np.flatnonzero(own == first), np.flatnonzero(own == second)
        for at in range(0, len(left), 512):
            a = left[at : at + 512]
            far = np.sqrt(np.maximum(((x[a] ** 2).sum(1)[:, None] + (x[right] ** 2).sum(1)[None, :]) - 2 * x[a] @ x[right].T, 0))
            i, j = np.nonzero(1 / (1 + far) >= threshold - 1e-9)
            exact = np.sqrt(((x[a[i]] - x[right[j]]) ** 2).sum(1))
            ok = 1 / (1 + exact) >= threshold
            u, v = ids[a[i]][ok], ids[right[j]][ok]
            ok = u < v if first == second else u != v
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)[ok]), pa.array(np.maximum(u, v)[ok]), pa.array(np.ones(int(ok.sum())))], ["src", "dst", "weight"])

    return copies.groupBy("x", "y").applyInArrow(lambda batches: _one_table(close, batches), "src bigint, dst bigint, weight double")


def _one_table(f, batches):
    made = list(f(batches.to_batches()))
    return pa.Table.from_batches(made) if made else pa.table({"src": pa.array([], pa.int64()), "dst": pa.array([], pa.int64()), "weight": pa.array([], pa.float64())})


def step_of(column: Column, kind: str, size: int, origin: str) -> Column:
    """A tumbling step's number from 0: of ``size`` months or days since ``origin``."""
    if kind == "months":
        return F.floor(F.months_between(F.trunc(column.cast("date"), "month"), F.lit(origin).cast("date")) / size).cast("int")
    return F.floor(F.datediff(column.cast("date"), F.lit(origin).cast("date")) / size).cast("int")


def edge_steps(keyed: DataFrame, cumulative: bool = True) -> DataFrame:
    """(step, src, dst, weight) of distinct edges in each step; cumulative edges stay from their first step to the last."""
    if not cumulative:
        return keyed.select("step", "src", "dst").distinct().withColumn("weight", F.lit(1.0))
    first = keyed.groupBy("src", "dst").agg(F.min("step").alias("first"))
    last = keyed.agg(F.max("step").alias("last"))
    return first.crossJoin(F.broadcast(last)).select(F.explode(F.sequence("first", "last")).alias("step"), "src", "dst", F.lit(1.0).alias("weight"))


def edge_delta(old: DataFrame, new: DataFrame) -> DataFrame:
    """(src, dst, op, old_weight, new_weight) of added, removed and re-weighted edges."""
    both = old.select("src", "dst", F.col("weight").alias("old_weight")).join(new.select("src", "dst", F.col("weight").alias("new_weight")), ["src", "dst"], "full_outer")
    op = F.when(F.col("old_weight").isNull(), "add").when(F.col("new_weight").isNull(), "remove").otherwise("reweigh")
    return both.filter(~F.col("old_weight").eqNullSafe(F.col("new_weight"))).select("src", "dst", op.alias("op"), "old_weight", "new_weight")


def apply_changes(edges: DataFrame, changes: DataFrame) -> DataFrame:
    """Edges after ``changes`` (src, dst, op, new_weight): added and re-weighted ones replace, removed ones go."""
    kept = edges.join(changes.select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "weight")
    return kept.unionByName(changes.filter("op <> 'remove'").select("src", "dst", F.col("new_weight").alias("weight")))


def changed_nodes(changes: DataFrame) -> DataFrame:
    """Nodes whose in-neighbourhood changes."""
    return changes.select(F.col("dst").alias("node")).distinct()


def transition_delta(old: DataFrame, changes: DataFrame) -> DataFrame:
    """(dst, src, dp): new minus old transition rows of the changed nodes alone; other rows are never read into the shuffle of rows."""
    touched = changed_nodes(changes).withColumnRenamed("node", "dst")
    rows = old.join(touched, "dst", "left_semi")
    before, after = transition(rows), transition(apply_changes(rows, changes))
    both = before.select("dst", "src", F.col("p").alias("a")).join(after.select("dst", "src", F.col("p").alias("b")), ["dst", "src"], "full_outer")
    return both.select("dst", "src", (F.coalesce("b", F.lit(0.0)) - F.coalesce("a", F.lit(0.0))).alias("dp")).filter("dp <> 0")
