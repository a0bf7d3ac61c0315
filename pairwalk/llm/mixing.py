"""Mixing sources to target weights by fitting subset sums.

Every source gets a share of the budget by weight; no share exceeds ``most`` times
the source's own words, and what is cut off is shared anew among the others. A source
whose target is q whole passes and a rest takes every document q times; the rest is
fitted by lengths: documents are counted by exact length, and a bounded knapsack over the
lengths finds the sum of words nearest to the rest, below or above. It searches the whole rest where
its tables hold at most ``BITS`` bits; else an even part of each length is taken first, and the knapsack decides
anew about the shortest documents and what is left. Which documents of a length are taken
follows a seeded hash, so reruns agree; rows that repeat exactly are told apart by
their place in the written table, and any choice among them is the same mix.

Nothing that grows with the sources goes to the driver: shares come from sums over the table of
sources. Tables of lengths are broadcast only up to ``BROADCAST_ROWS`` counted rows.

A null text has no words; null is a source of its own, the last in order. A source without
words has target 0. An empty table gives an empty result.
"""

from __future__ import annotations

import sys

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import shipped, text_of, written

shipped(sys.modules[__name__])

# Weights by place in the order of sources, words, budget and limit.
WEIGHTS = (3, 1, 2)
WORD = r"[^\x20\x09-\x0D]+"
BUDGET, MOST = 1.5, 2
BITS = 1 << 29  # of a knapsack's tables
BROADCAST_ROWS = 100_000
IN_WINDOW = 4096  # documents of a length that are put in order in one task
# by these digits of (hash, row), the most significant first, the place where a length's documents are cut is narrowed down
DIGITS = [("mix_hash", 54), ("mix_hash", 44), ("mix_hash", 33), ("mix_hash", 22), ("mix_hash", 11), ("mix_hash", 0), ("mix_row", 53), ("mix_row", 43), ("mix_row", 33), ("mix_row", 22), ("mix_row", 11), ("mix_row", 0)]
LAST = 2**63 - 1


def _nearest(lengths: np.ndarray, counts: np.ndarray, target: float) -> np.ndarray:
    """How many of each length make the sum nearest ``target``; of two equally near, the smaller."""
    take = np.zeros_like(counts)
    if target <= 0 or not len(lengths):
        return take
    down = int(target)
    limit = down + int(lengths.max())
    items = []  # (index, how many): each length's number in powers of two
    for i, (size, there) in enumerate(zip(lengths.tolist(), counts.tolist(), strict=True)):
        n, step = min(there, limit // size), 1
        while n > 0:
            items.append((i, min(step, n)))
            n -= step
            step *= 2
    reach, mask, best = [1], (1 << (limit + 1)) - 1, round(target)
    for i, n in items:
        reach.append((reach[-1] | reach[-1] << (n * int(lengths[i]))) & mask)
        if reach[-1] >> best & 1:
            break
    below = (reach[-1] & ((1 << (down + 1)) - 1)).bit_length() - 1
    over = reach[-1] >> (down + 1)
    at = down + (over & -over).bit_length() if over else below
    at = at if at - target < target - below else below
    for k in range(len(reach) - 1, 0, -1):
        if not reach[k - 1] >> at & 1:
            i, n = items[k - 1]
            take[i] += n
            at -= n * int(lengths[i])
    return take


def _bits(lengths, counts, target: float) -> int:
    limit = int(target) + max(lengths)
    return limit * sum(min(c, limit // n).bit_length() for n, c in zip(lengths, counts, strict=True))


def fit_lengths(lengths: np.ndarray, counts: np.ndarray, target: float, bits: int = BITS) -> np.ndarray:
    """How many documents of each length to take so that their words come as near ``target`` as can be found."""
    lengths, counts = np.asarray(lengths, np.int64), np.asarray(counts, np.int64)
    whole = int((lengths * counts).sum())
    if target <= 0 or not whole:
        return np.zeros_like(counts)
    if target >= whole:
        return counts.copy()
    take = np.floor(counts * (target / whole)).astype(np.int64)  # what stays for documents without words
    use = np.flatnonzero((lengths > 0) & (counts > 0))
    unit = int(np.gcd.reduce(lengths[use]))
    size, there, goal = lengths[use] // unit, counts[use], target / unit
    if _bits(size.tolist(), there.tolist(), goal) <= bits:
        take[use] = _nearest(size, there, goal)
        return take
    part = there * (target / whole)
    own = np.minimum(np.floor(part).astype(np.int64), there)
    left = goal - int((own * size).sum())
    for i in np.lexsort((size, own - part)):  # the largest remainders first
        if own[i] < there[i] and size[i] <= left:
            own[i] += 1
            left -= int(size[i])
    for i in np.argsort(-size, kind="stable"):
        more = max(0, min(int(there[i] - own[i]), int(left // size[i])))
        own[i] += more
        left -= more * int(size[i])
    # two documents of each of the shortest lengths go back, so that the knapsack has something to choose from
    back, order = np.minimum(own, 2), np.argsort(size, kind="stable")
    again = lambda some: (size[some], (there - own + back)[some], left + float((back * size)[some].sum()))
    low, high = 1, len(order)
    while low < high:  # as many lengths as the tables have room for
        n = (low + high + 1) // 2
        some = again(order[:n])
        low, high = (n, high) if _bits(some[0].tolist(), some[1].tolist(), some[2]) <= bits else (low, n - 1)
    some = order[:low]
    own[some] += _nearest(*again(some)) - back[some]
    take[use] = own
    return take


def _fit(rows: pd.DataFrame) -> pd.DataFrame:
    rows = rows.sort_values("mix_size", kind="stable").reset_index(drop=True)
    total, target = int(rows.mix_total.iloc[0]), float(rows.mix_target.iloc[0])
    passes = min(int(target // total), MOST) if total else 0
    rows["mix_passes"] = passes
    rows["mix_take"] = fit_lengths(rows.mix_size.to_numpy(), rows["mix_n"].to_numpy(), target - passes * total)
    return rows[["mix_key", "mix_size", "mix_n", "mix_total", "mix_target", "mix_passes", "mix_take"]]


def measured(docs: DataFrame, seed: int, *kept: Column) -> DataFrame:
    """Each row's source as a key (null last), size in words, seeded hash and number, and what else is kept of it, as a table."""
    key = F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("~"))
    rows = docs.select(*kept, key.alias("mix_key"), F.regexp_count(text_of(), F.lit(WORD)).cast("long").alias("mix_size"), F.xxhash64(F.lit(seed), "doc_id", "source", "text").alias("mix_hash"))
    return written(rows.withColumn("mix_row", F.monotonically_increasing_id()), "mix-rows")


def _small(df: DataFrame) -> DataFrame:
    """A written table, broadcast if it is small; else joins are left to Spark, which splits skewed keys."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def source_targets(totals: DataFrame, weights=WEIGHTS, budget: float = BUDGET, most: float = MOST) -> DataFrame:
    """``totals`` (mix_key, mix_total) with mix_target: shares of ``budget`` times all words by weight, none above ``most`` times its own."""
    placed = written(totals.repartitionByRange("mix_key").select("mix_key", "mix_total", F.spark_partition_id().alias("part")), "mix-sources")
    counted = placed.groupBy("part").agg(F.count("*").alias("n"))  # a row for each partition
    before = counted.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    place = F.row_number().over(Window.partitionBy("part").orderBy("mix_key")) - 1 + F.col("before")
    ranked = placed.join(F.broadcast(before), "part").withColumn("place", place)
    weighed = written(ranked.select("mix_key", "mix_total", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("place") % len(weights) + 1).cast("int")).alias("weight")), "mix-weights")
    whole, per, capped = weighed.agg(F.sum("mix_total")).first()[0] or 0, 0.0, -1
    own = F.col("mix_total") * F.lit(float(most))
    while True:  # the share of one unit of weight grows as sources reach their limits
        over = F.lit(per) * F.col("weight") > own
        limited, n, open_ = weighed.agg(F.sum(F.when(over, own)), F.sum(over.cast("int")), F.sum(F.when(~over, F.col("weight")))).first()
        if not open_ or n == capped:
            break
        per, capped = (budget * whole - (limited or 0.0)) / open_, n
    return weighed.select("mix_key", "mix_total", F.least(F.lit(per) * F.col("weight"), own).alias("mix_target"))


def _last_taken(rows: DataFrame, slices: DataFrame, cut: DataFrame) -> DataFrame:
    """(mix_key, mix_size, last_hash, last_row) of the last document taken, for each row of ``cut`` (mix_key, mix_size, mix_take)."""
    group = ["mix_key", "mix_size"]
    need = F.col("mix_take")
    counted = slices.join(cut, group).select(*group, need.alias("need"), "digit", F.col("mix_n").alias("here"))
    within = F.lit(True)
    for level, (column, shift) in enumerate(DIGITS):
        before = F.sum("here").over(Window.partitionBy(*group).orderBy("digit")) - F.col("here")
        at = counted.withColumn("before", before).filter((F.col("before") < F.col("need")) & (F.col("before") + F.col("here") >= F.col("need")))
        own = [F.col("hash_at") if "hash_at" in at.columns else F.col("digit")] if column == "mix_row" or shift == 0 else []
        at = written(at.select(*group, (F.col("need") - F.col("before")).alias("need"), "digit", "here", *[x.alias("hash_at") for x in own]), "mix-cut")
        within = F.shiftright(column, shift) == F.col("digit")
        if column == "mix_row":
            within = within & (F.col("mix_hash") == F.col("hash_at"))
        most = at.agg(F.max("here")).first()[0] or 0
        if most <= IN_WINDOW or level == len(DIGITS) - 1:
            break
        # all groups go on together; small ones stay right at every further digit
        column, shift = DIGITS[level + 1]
        inside = rows.join(_small(at), group).filter(within)
        keys = [*group, "need", *[c for c in ("hash_at",) if c in at.columns], F.shiftright(column, shift).alias("digit")]
        counted = inside.select(*keys).groupBy(*[c if isinstance(c, str) else "digit" for c in keys]).agg(F.count("*").alias("here"))
    inside = rows.join(_small(at), group).filter(within)
    place = F.row_number().over(Window.partitionBy(*group).orderBy("mix_hash", "mix_row"))
    return inside.withColumn("place", place).filter(F.col("place") == F.col("need")).select(*group, F.col("mix_hash").alias("last_hash"), F.col("mix_row").alias("last_row"))


def plan(rows: DataFrame, weights=WEIGHTS, budget: float = BUDGET, most: float = MOST) -> DataFrame:
    """From ``measured`` rows, for each source and length: mix_total and mix_target of the source, mix_passes, and the last document that goes in once more (null: none)."""
    group = ["mix_key", "mix_size"]
    slices = written(rows.groupBy(*group, F.shiftright(*DIGITS[0]).alias("digit")).agg(F.count("*").alias("mix_n")), "mix-slices")
    counted = slices.groupBy(*group).agg(F.sum("mix_n").alias("mix_n"))
    goal = source_targets(counted.groupBy("mix_key").agg(F.sum(F.col("mix_size") * F.col("mix_n")).alias("mix_total")), weights, budget, most)
    shape = "mix_key string, mix_size bigint, mix_n bigint, mix_total bigint, mix_target double, mix_passes int, mix_take bigint"
    fitted = written(counted.join(goal, "mix_key").groupBy("mix_key").applyInPandas(_fit, shape), "mix-lengths")
    last = _last_taken(rows, slices, fitted.filter("mix_take > 0 AND mix_take < mix_n").select(*group, "mix_take"))
    every = F.when(F.col("mix_take") == F.col("mix_n"), F.lit(LAST))
    taking = fitted.join(last, group, "left").select(*group, "mix_total", "mix_target", "mix_passes", F.coalesce("last_hash", every).alias("last_hash"), F.coalesce("last_row", every).alias("last_row"))
    return written(taking, "mix-taking")


def _copies(rows: DataFrame, taking: DataFrame) -> DataFrame:
    """``rows`` with what their source and length gets, and mix_copies."""
    more = (F.col("mix_hash") < F.col("last_hash")) | ((F.col("mix_hash") == F.col("last_hash")) & (F.col("mix_row") <= F.col("last_row")))
    return rows.join(_small(taking), ["mix_key", "mix_size"]).withColumn("mix_copies", F.col("mix_passes") + F.coalesce(more.cast("int"), F.lit(0)))


def mix_report(docs: DataFrame, seed: int = 10, **how) -> DataFrame:
    """doc_id, size, source_size, target and taken (words, repeats counted) for every row."""
    rows = measured(docs, seed, F.col("doc_id"))
    return _copies(rows, plan(rows, **how)).select("doc_id", F.col("mix_size").alias("size"), F.col("mix_total").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_size") * F.col("mix_copies")).alias("taken"))


def mixed(docs: DataFrame, seed: int = 10, **how) -> DataFrame:
    """The mix itself: each row of ``docs``, with all its columns, as often as it is taken."""
    rows = measured(docs, seed, F.struct("*").alias("mix_whole"))
    taken = _copies(rows, plan(rows.drop("mix_whole"), **how)).filter("mix_copies > 0")
    return taken.select("mix_whole", F.explode(F.array_repeat(F.lit(0), F.col("mix_copies")))).select("mix_whole.*")
