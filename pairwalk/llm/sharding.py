"""Sharding by a hierarchical weighted hash tree, in DataFrame functions only.

A row descends from the root through regions and racks to a shard. At each level every
child draws ``-ln(u) / weight`` with u a hash of the row's id and the child, and the least
draw wins, so that a child gets rows in proportion to its weight and a change of one
child's weight moves rows only into or out of that child. A subtree's weight is the
sum of its shards' weights; rows move only within subtrees whose weights change. A
shard that is added as a region of its own therefore takes rows only into itself;
one added to an older region also moves rows to its new neighbours there.

The law that holds is ``key``: doc_id and the tree decide. Slots number a shard's rows
from 0 without gaps, in the order of a hash bucket, doc_id and checksum; no window
holds more than a bucket or one row for each bucket. A null text counts as empty, a null doc_id
is a key of its own, and repeated rows go to one shard with slots of their own.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import text_of

PER_BUCKET = 2000


@dataclass(frozen=True)
class Tree:
    """Shards' weights by region and rack: ``regions[r][k][s]`` is a weight; shards are numbered in this order."""

    regions: tuple[tuple[tuple[float, ...], ...], ...]

    @property
    def count(self) -> int:
        return sum(len(rack) for region in self.regions for rack in region)

    def with_region(self, *racks: tuple[float, ...]) -> Tree:
        """This tree and one more region; older shards keep their numbers."""
        return Tree((*self.regions, racks))


def even_tree(regions: int = 4, racks: int = 2, shards: int = 5) -> Tree:
    return Tree(tuple(tuple((1.0,) * shards for _ in range(racks)) for _ in range(regions)))


def _draw(seed: int, level: int, child: Column, weight: float) -> Column:
    hashed = F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(level), child, F.col("doc_id")), 11)
    return -F.log((hashed.cast("double") + F.lit(1.0)) / F.lit(float(1 << 53))) / F.lit(float(weight))


def _least(seed: int, level: int, children: list[tuple[int, float]]) -> Column:
    """The number of the child with the least draw, ties to the smaller number."""
    return F.array_min(F.array(*[F.struct(_draw(seed, level, F.lit(i), w).alias("draw"), F.lit(i).alias("child")) for i, w in children if w > 0]))["child"]


def shard_of(tree: Tree, seed: int = 3) -> Column:
    """The shard of a row, from its doc_id alone."""
    regions, numbered = [], 0
    by_region, rack_number = {}, 0
    for r, racks in enumerate(tree.regions):
        regions.append((r, sum(map(sum, racks))))
        rows, by_rack = [], {}
        for rack in racks:
            rows.append((rack_number, sum(rack)))
            by_rack[rack_number] = _least(seed, 2, [(numbered + i, w) for i, w in enumerate(rack)])
            numbered += len(rack)
            rack_number += 1
        chosen = _least(seed, 1, rows)
        out = F.lit(None).cast("int")
        for k, shard in by_rack.items():
            out = F.when(chosen == k, shard).otherwise(out)
        by_region[r] = out
    chosen, out = _least(seed, 0, regions), F.lit(None).cast("int")
    for r, shard in by_region.items():
        out = F.when(chosen == r, shard).otherwise(out)
    return out


def shard_documents(docs: DataFrame, tree: Tree, grown: Tree, seed: int = 3) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard for every row."""
    rows = docs.select("doc_id", (F.octet_length(text_of()) + 16).cast("long").alias("size"), F.crc32(text_of().cast("binary")).alias("text_crc32"))
    buckets = max(1, -(-docs.select().count() // (PER_BUCKET * tree.count)))
    rows = rows.withColumns({"shard": shard_of(tree, seed), "grown_shard": shard_of(grown, seed), "bucket": F.pmod(F.xxhash64(F.lit(seed + 1), "doc_id", "text_crc32"), F.lit(buckets)).cast("int")})
    inside = rows.withColumn("place", F.row_number().over(Window.partitionBy("shard", "bucket").orderBy("doc_id", "text_crc32", "size")))
    # a bucket's rows stand behind those of the shard's earlier buckets
    counted = rows.groupBy("shard", "bucket").agg(F.count("*").alias("n"))
    earlier = counted.select("shard", "bucket", (F.sum("n").over(Window.partitionBy("shard").orderBy("bucket")) - F.col("n")).alias("earlier"))
    out = inside.join(earlier, ["shard", "bucket"])
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("place") - 1 + F.col("earlier")).cast("long").alias("slot"), "grown_shard")
