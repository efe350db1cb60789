"""The timed experiment workloads: ``run(name, spark, sf_dir)`` gives one row a configuration.

Times are wall-clock seconds of this session. Machines are stood in for by shards,
processes by the number of tasks that the queries are dealt to.
"""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph import build as B
from .graph import partition as P
from .graph.store import GraphStore
from .measure import accuracy as A
from .ppr import dense, kernel_engine, power
from .ppr.config import PushConfig
from .ppr.push import forward_push, initial_state, merge, pop, settle, spread
from .session import materialize
from .walk.random_walk import dense_walk, random_walk

WORKLOADS: dict[str, Callable[..., DataFrame]] = {}


def workload(name: str):
    def add(f):
        WORKLOADS[name] = f
        return f

    return add


def run(name: str, spark: SparkSession, sf_dir: str, **overrides) -> DataFrame:
    return WORKLOADS[name](spark, sf_dir, **overrides)


def drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def timed(f: Callable[[], DataFrame | None], warmup: int = 0, runs: int = 1) -> float:
    """Mean seconds of ``runs`` runs after ``warmup`` ones."""
    took = []
    for i in range(warmup + runs):
        began = time.time()
        out = f()
        if out is not None:
            drain(out)
        if i >= warmup:
            took.append(time.time() - began)
    return sum(took) / len(took)


@workload("w01_throughput")
def throughput(spark, sf_dir, graphs=("part_supplier", "part_copurchase", "customer_supplier"), cfg=PushConfig(), frame_q=16, dense_q=2, kernel_q=128, shards=4) -> DataFrame:
    """Queries a second of the engines; each gets as many queries as it can bear."""
    rows = []
    for g in graphs:
        edges = materialize(B.GRAPHS[g](spark, sf_dir), "edges")
        store = GraphStore.build(edges, shards)
        csr = kernel_engine.collect_csr(edges, cfg.kernel_budget_bytes)
        q = {n: materialize(B.default_queries(edges, n), "queries") for n in {frame_q, dense_q, kernel_q}}
        engines = {
            "kernel": (kernel_q, lambda n: kernel_engine.push_with_kernel(edges, q[n], cfg, csr)),
            "frame": (frame_q, lambda n: forward_push(store, q[n], cfg).estimates()),
            "dense_push": (dense_q, lambda n: dense.dense_push(edges, q[n], cfg)),
            "power": (dense_q, lambda n: power.power_iteration(edges, q[n])),
        }
        for name, (n, f) in engines.items():
            s = timed(lambda: f(n), warmup=int(name == "kernel"))
            rows.append((g, name, n, s, n / s))
    return spark.createDataFrame(rows, "graph string, engine string, queries long, seconds double, per_second double")


@workload("w04_shard_scaling")
def shard_scaling(spark, sf_dir, graph="part_copurchase", queries=256, shards=(2, 4, 8), cfg=PushConfig(eps=1e-4), partitioner=P.hash_partition) -> DataFrame:
    """The same queries on 2, 4 and 8 shards: seconds, remote share of the pushed rows, cut."""
    edges, rows = materialize(B.GRAPHS[graph](spark, sf_dir), "edges"), []
    q = materialize(B.default_queries(edges, queries), "queries")
    for k in shards:
        store, kept = GraphStore.build(edges, k, partitioner), []
        s = timed(lambda: kept.append(forward_push(store, q, cfg)))
        cut = A.partition_quality(edges, store.assignment).first()
        rows.append((k, queries, s, queries / s, A.remote_ratio(kept[-1]), float(cut["cut_ratio"])))
    return spark.createDataFrame(rows, "shards long, queries long, seconds double, per_second double, remote_ratio double, cut_ratio double")


def _scaling(spark, sf_dir, graph, counts, cfg) -> DataFrame:
    edges, rows, first = materialize(B.GRAPHS[graph](spark, sf_dir), "edges"), [], None
    csr = kernel_engine.collect_csr(edges, cfg.kernel_budget_bytes)
    for tasks, n in counts:
        q = materialize(B.default_queries(edges, n), "queries")
        s = timed(lambda: kernel_engine.push_with_kernel(edges, q, cfg, csr, tasks), warmup=1)
        first = first or n / s
        rows.append((tasks, n, s, n / s, n / s / first))
    return spark.createDataFrame(rows, "tasks long, queries long, seconds double, per_second double, speedup double")


@workload("w05_strong_scaling")
def strong_scaling(spark, sf_dir, graph="part_supplier", tasks=(1, 2, 4, 8), queries=512, cfg=PushConfig()) -> DataFrame:
    """The same queries dealt to more and more tasks."""
    return _scaling(spark, sf_dir, graph, [(t, queries) for t in tasks], cfg)


@workload("w06_weak_scaling")
def weak_scaling(spark, sf_dir, graph="part_supplier", tasks=(1, 2, 4, 8), queries=128, cfg=PushConfig()) -> DataFrame:
    """As many queries for each task, whatever their number."""
    return _scaling(spark, sf_dir, graph, [(t, t * queries) for t in tasks], cfg)


def phases(store: GraphStore, queries: DataFrame, cfg: PushConfig) -> dict[str, float]:
    """Seconds of a push run by phase: local fetch, remote fetch, push; every phase is written before the next starts."""
    took = {"local_fetch": 0.0, "remote_fetch": 0.0, "push": 0.0}

    def part(phase: str, df: DataFrame) -> DataFrame:
        began = time.time()
        out = materialize(df, phase)
        took[phase] += time.time() - began
        return out

    state = materialize(initial_state(store, queries, cfg), "state")
    for step in range(cfg.max_supersteps):
        hot, rest = pop(state)
        if not hot.limit(1).count():
            return took | {"total": sum(took.values())}
        near = part("local_fetch", spread(hot.where("shard_id = home"), store, cfg))
        far = part("remote_fetch", spread(hot.where("shard_id <> home"), store, cfg))
        part("push", settle(hot, step, cfg))
        state = part("push", merge(rest, near.unionByName(far), store, cfg))
    raise RuntimeError("the threshold is still passed after max_supersteps")


@workload("w07_phases")
def phase_breakdown(spark, sf_dir, graph="part_supplier", queries=16, dense_queries=2, shards=4, cfg=PushConfig()) -> DataFrame:
    """Phases of the sparse push, and the dense push as a whole (its fetch and scan are one job)."""
    store = GraphStore.build(B.GRAPHS[graph](spark, sf_dir), shards)
    q, few = (materialize(B.default_queries(store.edges, n), "queries") for n in (queries, dense_queries))
    rows = [("sparse", k, queries, v) for k, v in phases(store, q, cfg).items()]
    rows.append(("dense", "total", dense_queries, timed(lambda: dense.dense_push(store.edges, few, cfg))))
    return spark.createDataFrame(rows, "engine string, phase string, queries long, seconds double")


@workload("w08_fetch_ladder")
def fetch_ladder(spark, sf_dir, graph="part_supplier", queries=16, shards=4, cfg_eps=1e-6, single_eps=1e-2) -> DataFrame:
    """Batch, compress and overlap on one graph; single on a toy graph, as it runs a job a node."""
    store, rows = GraphStore.build(B.GRAPHS[graph](spark, sf_dir), shards), []
    q = materialize(B.default_queries(store.edges, queries), "queries")
    toy = GraphStore.build(B.toy(spark, "two_shards"), 2)
    one = spark.createDataFrame([(0, 0)], "query_id long, source long")
    for fetch in ("single", "batch", "compress", "overlap"):
        at, ask, eps = (toy, one, single_eps) if fetch == "single" else (store, q, cfg_eps)
        kept: list = []
        s = timed(lambda: kept.append(forward_push(at, ask, PushConfig(eps=eps, fetch=fetch))))
        r = kept[-1]
        asked = A.requests(r)
        rows.append((fetch, "two_shards" if fetch == "single" else graph, s, len(r.steps), sum(int(x["hot_rows"]) for x in r.steps), asked["single"], asked["by_home"]))
    return spark.createDataFrame(rows, "fetch string, graph string, seconds double, supersteps long, pushes long, node_requests long, batched_requests long")


@workload("w09_walk_speed")
def walk_speed(spark, sf_dir, graphs=("part_supplier", "user_succession", "page_link"), length=10, roots=2000, shards=4) -> DataFrame:
    rows = []
    for g in graphs:
        store = GraphStore.build(B.GRAPHS[g](spark, sf_dir), shards)
        at = materialize(B.default_queries(store.edges, roots).selectExpr("query_id AS walk_id", "source AS node"), "roots")
        a, b = timed(lambda: random_walk(store, at, length)), timed(lambda: dense_walk(store.edges, at, length))
        rows.append((g, a, b, b / a))
    return spark.createDataFrame(rows, "graph string, store_seconds double, exploded_seconds double, ratio double")


def shard_memory(spark: SparkSession, sf_dir: str, graphs=("part_supplier", "part_copurchase"), shards: int = 4) -> DataFrame:
    """(graph, shard_id, bytes_with, bytes_without, expansion): what the neighbours' degrees cost."""
    out = None
    for g in graphs:
        b = A.shard_bytes(GraphStore.build(B.GRAPHS[g](spark, sf_dir), shards).adjacency)
        one = b.select(F.lit(g).alias("graph"), "shard_id", "bytes_with", "bytes_without", F.round(F.col("bytes_with") / F.col("bytes_without"), 9).alias("expansion"))
        out = one if out is None else out.unionByName(one)
    return out


WORKLOADS["w10_shard_memory"] = shard_memory
