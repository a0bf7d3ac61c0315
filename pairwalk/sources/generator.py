"""Generated networks, as DataFrames and as a data source ``random_network``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..plans.storage import written

MODELS = ("uniform", "scale_free", "circulant", "star", "binary_tree")


def _pairs(model: str, n: int, first: int, last: int, seed: int):
    """Undirected pairs (u, v) numbered ``first`` to ``last``; each follows from its number alone."""
    from hashlib import blake2b

    for i in range(first, last):
        if model == "star":
            yield 0, i + 1
        elif model == "binary_tree":
            yield i // 2, i + 1
        elif model == "circulant":
            yield i % n, (i % n + (1, 3, 7, 12, 19, 28)[i // n]) % n
        else:
            draw = int.from_bytes(blake2b(f"{seed}:{i}".encode(), digest_size=16).digest(), "little")
            x, y = (draw & (1 << 64) - 1) / 2**64, (draw >> 64) / 2**64
            if model == "scale_free":
                x, y = x**2.5, y**1.5
            u, v = int(x * n), int(y * (n - 1))
            yield u, v + (v >= u)


class RandomNetwork(DataSource):
    """Options: nodes, edges (drawn; repeats are possible), seed, model, parts. Rows (number, src, dst)."""

    @classmethod
    def name(cls):
        return "random_network"

    def schema(self):
        return "number bigint, src bigint, dst bigint"

    def reader(self, schema):
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n, self.edges, self.seed, self.model = int(options["nodes"]), int(options["edges"]), int(options.get("seed", 42)), options.get("model", "uniform")
        self.parts = int(options.get("parts", 8))
        if self.model not in MODELS:
            raise ValueError(f"model is one of {MODELS}")

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        i, step = partition.value, -(-self.edges // self.parts)
        for number, (u, v) in enumerate(_pairs(self.model, self.n, i * step, min(self.edges, (i + 1) * step), self.seed), i * step):
            yield number, u, v


def random_network(spark: SparkSession, n: int, edges: int, seed: int = 42, model: str = "uniform") -> DataFrame:
    """(src, dst, weight), exactly ``edges`` distinct undirected pairs with src < dst where the model draws at random.

    Draws come from hashes of their numbers (no state), more than needed; the first distinct ones by number stay.
    """
    if model in ("star", "binary_tree", "circulant"):
        spark.dataSource.register(RandomNetwork)
        count = n - 1 if model != "circulant" else edges
        drawn = spark.read.format("random_network").options(nodes=n, edges=count, seed=seed, model=model).load()
        return drawn.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct().withColumn("weight", F.lit(1.0))
    many = edges
    while True:
        many = int(many * 1.3) + 64
        ids = spark.range(many)
        unit = lambda k: (F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(k), "id"), 11).cast("double")) / float(1 << 53)
        first = _drawn(ids.select("id", unit(1).alias("x"), unit(2).alias("y")), n, model)
        found = first.count()
        if found >= edges or many > 100 * edges:
            return _first_by_id(first, min(edges, found), many).select("src", "dst", F.lit(1.0).alias("weight"))


def _drawn(draws: DataFrame, n: int, model: str) -> DataFrame:
    """(src, dst, id), src < dst: each pair of nodes that draws (id, x, y), x and y from 0 to 1, fall on, with its least number."""
    x, y = (F.pow("x", F.lit(2.5)), F.pow("y", F.lit(1.5))) if model == "scale_free" else (F.col("x"), F.col("y"))
    u, v = F.floor(x * n), F.floor(y * (n - 1))
    drawn = draws.select("id", u.alias("u"), (v + (v >= u).cast("long")).alias("v")).select("id", F.least("u", "v").alias("src"), F.greatest("u", "v").alias("dst"))
    return drawn.groupBy("src", "dst").agg(F.min("id").alias("id"))


def network_from_rows(numbers: DataFrame, n: int, edges: int, seed: int = 42, model: str = "uniform") -> DataFrame:
    """(src, dst, weight), src < dst, of ``n`` nodes: each row's ``id`` (bigint, from 0) draws a pair, and the first ``edges`` distinct ones by number stay, or all.

    Draws are parts of MD5 sums, which SQL engines have in common.
    """
    mark = F.md5(F.concat(F.lit(f"{seed}:"), F.col("id").cast("string")).cast("binary"))
    unit = lambda at: F.conv(F.substring(mark, at, 13), 16, 10).cast("long").cast("double") / float(1 << 52)
    first = written(_drawn(numbers.select("id", unit(1).alias("x"), unit(14).alias("y")), n, model), "drawn")
    found, last = first.agg(F.count("*"), F.max("id")).first()
    kept = _first_by_id(first, edges, last + 1) if found > edges else first
    return kept.select("src", "dst", F.lit(1.0).alias("weight"))


def _first_by_id(rows: DataFrame, n: int, many: int, ranges: int = 4096) -> DataFrame:
    """The ``n`` rows of least id, cut at the last wanted id, which is found from counts by ranges of ids: rows never meet in one task."""
    size = -(-many // ranges)
    left, counts = n, {r[0]: r[1] for r in rows.groupBy(F.expr(f"id div {size}").alias("part")).count().collect()}  # at most ``ranges`` rows
    for part in sorted(counts):
        if left <= counts[part]:
            break
        left -= counts[part]
    else:
        return rows
    last = rows.filter(F.expr(f"id div {size}") == part).select("id").orderBy("id").limit(left).agg(F.max("id")).first()[0]
    return rows.filter(F.col("id") <= last) if left else rows.limit(0)
