"""Changing networks as streams: steps by windows, late and repeated edges, state for each node, and index updates."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..operators import dynamic, network
from ..operators.index import SimilarityIndex
from ..plans.storage import written

EVENTS = "event_time TIMESTAMP, src STRING, dst STRING, weight DOUBLE, op STRING"


def read_changes(spark: SparkSession, path: str, kind: str = "parquet", schema: str = EVENTS, files_per_batch: int = 1) -> DataFrame:
    """A folder of files as a stream; the schema is given."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).format(kind).load(path)


def soak_source(spark: SparkSession, rows_per_second: int = 100, nodes: int = 1000) -> DataFrame:
    """Changes that never end, from the rate source."""
    node = lambda k: F.concat(F.lit("node:"), F.pmod(F.xxhash64(F.lit(k), "value"), F.lit(nodes)))
    return spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load().select(F.col("timestamp").alias("event_time"), node(1).alias("src"), node(2).alias("dst"), F.lit(1.0).alias("weight"), F.lit("add").alias("op"))


def tumbling(changes: DataFrame, length: str = "6 days", late: str = "1 day") -> DataFrame:
    """Edges of each tumbling window: (start, edges, total)."""
    return changes.withWatermark("event_time", late).groupBy(F.window("event_time", length).alias("w")).agg(F.count("*").alias("edges"), F.sum("weight").alias("total")).select(F.col("w.start").alias("start"), "edges", "total")


def sliding(changes: DataFrame, length: str = "12 days", step: str = "6 days", late: str = "1 day") -> DataFrame:
    """Edges of each sliding window: what a network of only recent links holds."""
    return tumbling_of(changes, F.window("event_time", length, step), late)


def tumbling_of(changes: DataFrame, window, late: str) -> DataFrame:
    return changes.withWatermark("event_time", late).groupBy(window.alias("w")).agg(F.count("*").alias("edges")).select(F.col("w.start").alias("start"), "edges")


def sessions(changes: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Bursts of one source: (src, start, end, edges)."""
    return changes.withWatermark("event_time", late).groupBy("src", F.session_window("event_time", gap).alias("w")).agg(F.count("*").alias("edges")).select("src", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "edges")


def without_repeats(changes: DataFrame, late: str = "1 day") -> DataFrame:
    """The first of repeated edges within the watermark's reach."""
    return changes.withWatermark("event_time", late).dropDuplicatesWithinWatermark(["src", "dst"])


def with_factors(changes: DataFrame, factors: DataFrame) -> DataFrame:
    """Each change with its destination's factors: a stream joined to a table."""
    return changes.join(factors.withColumnRenamed("node", "dst"), "dst", "left")


def matched(orders: DataFrame, lines: DataFrame, within: str = "interval 3 days", late: str = "2 days") -> DataFrame:
    """Two streams joined by key where the second event comes at most ``within`` after the first; both are bounded by watermarks."""
    a = orders.withWatermark("event_time", late).select("src", F.col("event_time").alias("first_time"), F.col("dst").alias("first_dst"))
    b = lines.withWatermark("event_time", late).select(F.col("src").alias("key"), F.col("event_time").alias("second_time"), F.col("dst").alias("second_dst"))
    return a.join(b, F.expr(f"src = key AND second_time >= first_time AND second_time <= first_time + {within}")).drop("key")


class _Row(StatefulProcessor):
    """Keeps a destination's sources and weights, and emits its new transition row at every change."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.weights = handle.getMapState("weights", "src string", "weight double")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer) -> Iterator[pd.DataFrame]:
        for part in rows:
            for src, weight, op in zip(part["src"], part["weight"], part["op"], strict=True):
                if op == "remove":
                    if self.weights.containsKey((src,)):
                        self.weights.removeKey((src,))
                else:
                    self.weights.updateValue((src,), (float(weight),))
        held = {k[0]: v[0] for k, v in self.weights.iterator()}
        total = sum(held.values())
        if held:
            yield pd.DataFrame({"dst": [key[0]] * len(held), "src": list(held), "p": [w / total for w in held.values()], "degree": [len(held)] * len(held)})

    def close(self) -> None:
        pass


def transition_rows(changes: DataFrame) -> DataFrame:
    """(dst, src, p, degree): a destination's whole row whenever it changes, from state, without reading old edges again."""
    return changes.groupBy("dst").transformWithStateInPandas(_Row(), "dst string, src string, p double, degree bigint", "Update", "None")


class IndexUpdates:
    """Folds each micro-batch of changes into an index as one step; a batch that comes again is skipped by its number.

    Of several changes of one edge in a batch the last by (event_time, op, weight) counts; undirected edges are one edge whichever end
    comes first. With a ``path`` the index, the edges and then the batch's number are written there after every step, and a new
    object on that path goes on from the last number written, so that a restarted stream and its index stay together.
    """

    def __init__(self, index: SimilarityIndex, edges: DataFrame, mode: str = "auto", on_step: Callable | None = None, directed: bool = False, path: str | None = None):
        self.index, self.edges, self.mode, self.on_step, self.done, self.directed, self.path = index, edges, mode, on_step, -1, directed, path
        if path:
            self._restore(edges.sparkSession)

    def _restore(self, spark: SparkSession) -> None:
        try:
            last = spark.read.schema("number bigint").parquet(f"{self.path}/log").agg(F.max("number")).first()[0]
        except AnalysisException as e:
            if e.getCondition() != "PATH_NOT_FOUND":
                raise
            return
        if last is not None:
            self.index, self.edges, self.done = SimilarityIndex.load(spark, f"{self.path}/index-{last}"), spark.read.parquet(f"{self.path}/edges-{last}"), last

    def _keep(self, number: int) -> None:
        self.index.save(f"{self.path}/index-{number}")
        self.edges.write.mode("overwrite").parquet(f"{self.path}/edges-{number}")
        self.edges.sparkSession.createDataFrame([(number,)], "number bigint").coalesce(1).write.mode("append").parquet(f"{self.path}/log")

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number <= self.done or batch.isEmpty():
            return
        ends = ("src", "dst") if self.directed else (F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
        both = batch.select(*ends, F.struct("event_time", "op", "weight").alias("x")).groupBy("src", "dst").agg(F.max("x").alias("x"))
        if not self.directed:
            both = both.unionByName(both.filter("src <> dst").select(F.col("dst").alias("src"), F.col("src").alias("dst"), "x"))
        changes = written(both.select("src", "dst", F.col("x.op").alias("op"), F.col("x.weight").alias("new_weight")), "changes")
        self.index, self.edges = dynamic.fold(self.index, self.edges, changes, self.mode)
        if self.path:
            self._keep(number)
        self.done = number
        if self.on_step:
            self.on_step(self.index, number)


def stream_updates(changes: DataFrame, updates: IndexUpdates, checkpoint: str):
    """A running query that keeps ``updates`` current, one step a micro-batch."""
    return changes.writeStream.foreachBatch(updates).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_changes(events: DataFrame) -> DataFrame:
    """The events table as changes: its times are without zone, and watermarks need them with one."""
    return events.select(
        F.col("ts").cast("timestamp").alias("event_time"),
        network.node_key("user", "user_id").alias("src"),
        F.concat(F.lit("k:"), F.get_json_object("props", "$.k")).alias("dst"),
        F.lit(1.0).alias("weight"),
        F.lit("add").alias("op"),
    )
