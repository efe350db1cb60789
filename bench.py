"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

One run of each after a warm-up of the kernel and frame engines, all engines at the same roots.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from graphpush import queries as Q
    from graphpush.graph import build as B
    from graphpush.graph.store import GraphStore
    from graphpush.ppr import dense, kernel_engine, power
    from graphpush.ppr.config import PushConfig
    from graphpush.ppr.push import forward_push
    from graphpush.session import materialize
    from graphpush.walk.random_walk import dense_walk, random_walk

    took: dict[str, float] = {}

    def timed(name, run):
        began = time.time()
        run()
        took[name] = round(time.time() - began, 3)

    def drain(df):
        df.write.format("noop").mode("overwrite").save()

    edges = materialize(B.part_supplier(spark, SF), "edges")
    timed("build_store_k4", lambda: globals().__setitem__("STORE", GraphStore.build(edges, 4)))
    store, cfg = globals()["STORE"], PushConfig()
    few, many = materialize(B.default_queries(edges, 16), "q16"), materialize(B.default_queries(edges, 2048), "q2048")
    csr = kernel_engine.collect_csr(edges)
    drain(kernel_engine.push_with_kernel(edges, few, cfg, csr))  # warm-up
    timed("kernel_push_q2048", lambda: drain(kernel_engine.push_with_kernel(edges, many, cfg, csr)))
    timed("kernel_push_q16", lambda: drain(kernel_engine.push_with_kernel(edges, few, cfg, csr)))
    timed("sharded_push_q16", lambda: drain(kernel_engine.push_sharded(store, few, cfg)))
    forward_push(store, few, cfg)
    for fetch in ("compress", "batch", "overlap"):
        timed(f"frame_push_{fetch}_q16", lambda: drain(forward_push(store, few, PushConfig(fetch=fetch)).estimates()))
    timed("dense_push_q16", lambda: drain(dense.dense_push(edges, few, cfg)))
    timed("power_iteration_q16", lambda: drain(power.power_iteration(edges, few)))
    roots = few.selectExpr("query_id AS walk_id", "source AS node")
    timed("random_walk_10", lambda: drain(random_walk(store, roots, 10)))
    timed("dense_walk_10", lambda: drain(dense_walk(edges, roots, 10)))
    for name in ("graph_part_copurchase_edges", "adjacency_rows", "push_local_first", "minibatch_edges", "session_edges"):
        timed(name, lambda: drain(Q.QUERIES[name](spark, SF)))
    # The engines at the same 16 roots; the kernel engine at 2,048 as well, which is its throughput.
    rate = {"kernel_qps": round(2048 / took["kernel_push_q2048"], 2)} | {f"{n}_qps_at_16": round(16 / took[k], 3) for n, k in (("kernel", "kernel_push_q16"), ("sharded", "sharded_push_q16"), ("frame", "frame_push_compress_q16"), ("dense_push", "dense_push_q16"), ("power", "power_iteration_q16"))}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "throughput": rate, "sf": os.path.basename(SF.rstrip("/"))}))


if __name__ == "__main__":
    main()
