"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from grovewalk.operators import runs
from grovewalk.operators.rounds import steal_rounds
from grovewalk.plans import catalogue, workloads
from grovewalk.sources.trees import tree

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINES = ["walk_star", "subtree_totals", "depth_profile", "walk_preorder_rank", "walk_threads_deep", "central_messages", "byte_matrix_dense", "work_share", "split_random_once", "search_passages"]


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", os.environ.get("BENCH_DRIVER_MEMORY", "8g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    catalogue.QUERIES["work_share"](spark, SF_DIR).count()  # warm up
    took = {}

    def timed(name, f):
        t = time.perf_counter()
        out = f()
        took[name] = round(time.perf_counter() - t, 3)
        return out

    for name in HEADLINES:
        timed(name, lambda n=name: catalogue.QUERIES[n](spark, SF_DIR).write.format("noop").mode("overwrite").save())
    nodes = tree(spark, SF_DIR, "star")
    n = nodes.count()
    r = timed("steal_rounds", lambda: steal_rounds(nodes, p=20))
    packed = timed("pack_tree", lambda: runs.pack_tree(nodes))
    grid = workloads.configs([20, 40, 64], [1], contenders=[c | {"discipline": "lifo"} for c in workloads.CONTENDERS if c["algorithm"] != "cdk" and c.get("split") != "half"])
    rows = timed("protocol_grid", lambda: runs.simulate_grid(spark, packed, grid).collect())
    by = {(x["algorithm"], x["p"] * (x["threads"] if x["algorithm"] == "nps" else 1)): x for x in rows}
    ratios = {}
    for p in (20, 40, 64):
        base = by["cdp", p]
        for a in ("rps", "nfs", "nps"):
            x = by[a, p]
            ratios[f"{a}_{p}"] = {"speedup": round(base["run_time"] / x["run_time"], 2), "fewer_messages": round(base["messages"] / max(1, x["messages"]), 2), "fewer_bytes": round(base["message_bytes"] / max(1, x["message_bytes"]), 2), "share_span": round(x["share_span"] / (x["threads"] if a == "nps" else 1), 3)}
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(SF_DIR.rstrip("/")), "nodes": n, "nodes_per_sec_walk": round(n / took["walk_star"]), "rounds": r.rounds, "ratios_against_dispatcher": ratios}))


if __name__ == "__main__":
    main()
