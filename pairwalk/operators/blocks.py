"""All pairs of rows by blocks against blocks: a pair of blocks is one product in one task, so that no row of a pair is joined or shuffled."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BLOCK, STEP, MOST_TASKS = 1024, 128, 4096


def rounded(x: np.ndarray, digits: int | None) -> np.ndarray:
    """As the queries round: a hair above halves."""
    return x if digits is None else np.floor((x + 1e-9) * 10**digits + 0.5) / 10**digits


def together(batches, *keys: str):
    """The rows of a sorted partition as a table for each run of equal keys."""
    now, held = None, []
    for batch in batches:
        marks = np.stack([batch.column(k).to_numpy() for k in keys])
        cuts = [0, *(np.flatnonzero((marks[:, 1:] != marks[:, :-1]).any(0)) + 1), batch.num_rows]
        for start, stop in zip(cuts[:-1], cuts[1:], strict=True):
            if stop > start:
                if held and tuple(marks[:, start]) != now:
                    yield pa.Table.from_batches(held)
                    held = []
                now = tuple(marks[:, start])
                held.append(batch.slice(start, stop - start))
    if held:
        yield pa.Table.from_batches(held)


def counts(sizes: list[int], block: int = BLOCK) -> list[int]:
    return [max(1, -(-n // block)) for n in sizes]


def dealt(rows: DataFrame, sizes: list[int], block: int = BLOCK) -> DataFrame:
    """(part, x, y, own, node, code): every row once for each block of its part; ``sizes`` are the numbers of rows of the parts 0, 1, ..."""
    many = F.get(F.lit(counts(sizes, block)), F.col("part"))
    own = rows.withColumn("own", F.pmod(F.xxhash64("node"), many).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), (many - 1).cast("int"))))
    return own.select("part", F.least("own", "other").alias("x"), F.greatest("own", "other").alias("y"), "own", "node", "code")


def pairs(rows: DataFrame, sizes: list[int], load: Callable, score: Callable, own: Callable, digits: int | None = None, top: int | None = None, block: int = BLOCK) -> DataFrame:
    """(a, b, score), a <= b, of the pairs of one part whose score is above 0; rows are (node, code, part) of different nodes.

    ``load`` makes what ``score`` takes of a list of codes, ``own`` turns the scores of nodes with themselves into what is listed. With ``top`` a task
    keeps its so many best pairs of different nodes alone, ties going to the smaller nodes.
    """
    kind = rows.schema["node"].dataType.simpleString()

    def paired(table):
        table = table.sort_by("node").combine_chunks()
        ids, place, codes = table["node"].combine_chunks(), table["own"].to_numpy(), table["code"].to_pylist()
        x, y = table["x"][0].as_py(), table["y"][0].as_py()
        left, right = np.flatnonzero(place == x), np.flatnonzero(place == y)
        one, two = load([codes[i] for i in left]), load([codes[i] for i in right])
        least = 0.0  # with top: so many pairs of the task have been found that reach it
        for at in range(0, len(left), STEP):
            i = left[at : at + STEP]
            found = score(one[at : at + STEP], two)
            if x == y:
                same = np.arange(len(i)), at + np.arange(len(i))
                found[same] = 0.0 if top else own(found[same])
                found = np.where(i[:, None] <= right[None, :], found, 0.0)
            u, v = np.nonzero(found > max(0.0, least - 10.0**-digits if digits else np.nextafter(least, 0)))
            value, a, b = rounded(found[u, v], digits), i[u], right[v]
            a, b = np.minimum(a, b), np.maximum(a, b)
            if top and len(value) > top:
                some = np.flatnonzero(value >= -np.partition(-value, top - 1)[top - 1])
                some = some[np.lexsort((b[some], a[some], -value[some]))[:top]]
                value, a, b = value[some], a[some], b[some]
                least = max(least, float(value[-1]))
            yield pa.RecordBatch.from_arrays([ids.take(pa.array(a)), ids.take(pa.array(b)), pa.array(value)], ["a", "b", "score"])

    def work(batches):
        for table in together(batches, "part", "x", "y"):
            yield from paired(table)

    tasks = min(MOST_TASKS, sum(n * (n + 1) // 2 for n in counts(sizes, block)))
    return dealt(rows, sizes, block).repartition(tasks, "part", "x", "y").sortWithinPartitions("part", "x", "y").mapInArrow(work, f"a {kind}, b {kind}, score double")
