"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS] and prints one JSON line.

The timed parts follow the reference's measures: all pairs by fixpoint against reading asked
pairs from the index (I/O included), taking in a batch of changed edges against running the fixpoint
again on the same network, the offline build by rank and by nodes, and the time for 1000 asked pairs.
BENCH_NODES and BENCH_STEPS make the generated network smaller, for a trial.
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from pairwalk.operators import dynamic, fixpoint, network, strips
    from pairwalk.operators.index import IndexConfig, SimilarityIndex, save_temporary
    from pairwalk.plans.storage import written
    from pairwalk.sources.generator import random_network
    from pairwalk.workloads import nets, relational
    from pairwalk.workloads.similarity import hashed_pairs

    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    found, values = {}, {}

    def timed(name, f):
        began = time.time()
        out = f()
        found[name] = round(time.time() - began, 3)
        print(name, found[name], file=sys.stderr, flush=True)
        return out

    def done(df):
        df.write.format("noop").mode("overwrite").save()

    timed("warm_up", lambda: done(relational.agg_sum(spark, sf)))
    # the generated network of 10,000 nodes: a start of 105,938 links, and batches of 2,000 to 10,000 more
    n, steps = int(os.environ.get("BENCH_NODES", "10000")), int(os.environ.get("BENCH_STEPS", "5"))
    sizes = [int(x * n / 10_000) for x in (105_938, 107_938, 111_938, 117_938, 125_938, 135_938)]
    drawn = written(random_network(spark, n, sizes[-1], 42, "scale_free").withColumn("place", F.xxhash64("src", "dst")), "drawn")
    ends = sorted(r[0] for r in drawn.select("place").collect())
    states = [written(network.symmetrize(drawn.filter(F.col("place") <= ends[m - 1]).select("src", "dst", "weight")), "edges") for m in sizes[: steps + 1]]
    whole, nodes = written(network.symmetrize(drawn.select("src", "dst", "weight")), "edges"), written(spark.range(n).select(F.col("id").alias("node")), "nodes")

    config = {k: IndexConfig(rank=k, power_rounds=2) for k in (5, 10, 25)}
    index = timed("build_10k_k25", lambda: SimilarityIndex.build(whole, config[25], nodes))
    path = save_temporary(index)
    for q in (1000, 10_000, 100_000):
        pairs = written(hashed_pairs(nodes, q), "pairs")
        timed(f"pairs_{q}", lambda pairs=pairs: done(SimilarityIndex.load(spark, path).score_pairs(pairs)))
    # all pairs by five rounds of the fixpoint, on the very network that the index answers for
    p = written(network.transition(whole), "transition")
    timed("fixpoint_5_10k", lambda: done(strips.similarity_strips(p, nodes, 0.8, 5).rows))
    for k in (5, 10):
        old, edges, spent = timed(f"build_start_k{k}", lambda k=k: SimilarityIndex.build(states[0], config[k], nodes)), states[0], 0.0
        for t in range(1, len(states)):
            changes = written(network.edge_delta(edges, states[t]), "changes")
            old, edges = timed(f"update_{t}_k{k}", lambda old=old, edges=edges, changes=changes: dynamic.fold(old, edges, changes, "project"))
            spent += found[f"update_{t}_k{k}"]
        values[f"fixpoint_over_update_k{k}"] = round(found["fixpoint_5_10k"] * (len(states) - 1) / spent, 1)
    for m in (2, 5):
        more = written(network.symmetrize(random_network(spark, m * n, m * sizes[-1], 42, "scale_free")), "edges")
        timed(f"build_{m}0k_k10", lambda more=more: SimilarityIndex.build(more, IndexConfig(rank=10, power_rounds=1)))
    values["fixpoint_over_pairs"] = round(found["fixpoint_5_10k"] / found["pairs_1000"], 1)
    values["fixpoint_over_build_and_pairs"] = round(found["fixpoint_5_10k"] / (found["build_10k_k25"] + found["pairs_1000"]), 2)

    # users and keys: the fixpoint as strips and, for fewer rounds, as rows
    small = [written(x, "small") for x in nets.undirected(nets.user_k(spark, sf))]
    timed("fixpoint_5_user_k", lambda: done(strips.similarity_strips(small[1], small[2], 0.8, 5).rows))
    timed("fixpoint_1_rows_user_k", lambda: done(fixpoint.fixpoint_similarity(small[1], small[2], 0.8, 1)))
    built = timed("build_user_k_k25", lambda: SimilarityIndex.build(small[0], config[25]))
    some = written(hashed_pairs(small[2], 1000), "pairs")
    timed("pairs_1000_user_k", lambda: done(built.score_pairs(some)))
    timed("neighbors_user_k", lambda: done(built.neighbors(small[2].first()[0], 10)))
    timed("net_customer_part", lambda: done(nets.customer_part(spark, sf)))
    timed("join_hash", lambda: done(relational.join_hash(spark, sf)))
    found.pop("warm_up")
    print(json.dumps({"metric": "sum of headline queries", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sf": sf, "ratios": values}))
    spark.stop()


if __name__ == "__main__":
    main()
