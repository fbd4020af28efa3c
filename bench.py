"""Times the headline queries; prints one JSON line. Walks use indexes that are stored beforehand, as the method states; the
seconds of storing them are given apart and are not part of the value."""

import json
import os
import shutil
import tempfile
import time

from pyspark.sql import SparkSession

from expectra.operators import walk
from expectra.plans import registry
from expectra.plans import workloads as W

HEADLINE = ["count_u1", "em_u1", "eager_u1", "pushed_u1", "em_u2", "em_u3b", "em_t9", "em_t14", "em_t19", "em_selfjoin", "bundles10_u2", "graph_chain_k2"]
WALKS = ["u1", "u3b"]
RUNS = 3


def main() -> None:
    sf, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    folder = tempfile.mkdtemp()
    makers, stored = {n: (lambda n=n: registry.QUERIES[n](spark, sf)) for n in HEADLINE}, {}
    for n in WALKS:
        began = time.perf_counter()
        plan = walk.prepare(W.STEPS[n](spark, sf), f"{folder}/{n}")
        stored[f"index_{n}"] = round(time.perf_counter() - began, 3)
        makers[f"walk_{n}"] = lambda n=n, plan=plan: walk.estimate(plan, W.WORKLOADS[n][1], 4096, 7)
    took = {}
    for name, make in makers.items():
        runs = []
        for _ in range(RUNS):
            t = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            runs.append(time.perf_counter() - t)
        took[name] = round(sorted(runs)[RUNS // 2], 3)
    shutil.rmtree(folder, ignore_errors=True)
    print(json.dumps({"metric": "median seconds, sum over headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "indexes": stored, "sf": sf}))


if __name__ == "__main__":
    main()
