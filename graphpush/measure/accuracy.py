"""Accuracy, cost and partition measures."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..ppr.push import PushResult
from ..ppr.topk import top_k


def topk_overlap(approx: DataFrame, truth: DataFrame, k: int = 100) -> DataFrame:
    """(query_id, overlap): share of the true top-k (as many as there are nodes) that the estimate also has."""
    a, t = top_k(approx, k).select("query_id", "node"), top_k(truth, k).select("query_id", "node")
    both = t.join(a.withColumn("hit", F.lit(1)), ["query_id", "node"], "left")
    return both.groupBy("query_id").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.count(F.lit(1))).alias("overlap"))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """(query_id, node, pa, pb) over the union of both supports."""
    x, y = a.select("query_id", "node", F.col("p").alias("pa")), b.select("query_id", "node", F.col("p").alias("pb"))
    return x.join(y, ["query_id", "node"], "full_outer").select("query_id", "node", F.coalesce("pa", F.lit(0.0)).alias("pa"), F.coalesce("pb", F.lit(0.0)).alias("pb"))


def max_abs_error(approx: DataFrame, truth: DataFrame) -> DataFrame:
    return compare(approx, truth).groupBy("query_id").agg(F.max(F.abs(F.col("pa") - F.col("pb"))).alias("max_error"))


def bound_violations(result: PushResult, truth: DataFrame, slack: float = 1e-9, p: DataFrame | None = None) -> DataFrame:
    """Nodes whose exact value lies outside [p, p + eps d_w]; none on symmetric graphs. ``p``: the estimates if they are at hand."""
    deg = result.store.adjacency.where("chunk = 0").select("node", "wdeg")
    c = compare(result.estimates() if p is None else p, truth).join(deg, "node")
    gap = F.col("pb") - F.col("pa")
    return c.where((gap < -slack) | (gap > F.lit(result.config.eps) * F.col("wdeg") + slack))


def mass(result: PushResult) -> DataFrame:
    """(query_id, settled, residual, total): total is 1 where nothing is dropped."""
    s = result.settled.groupBy("query_id").agg(F.sum("gain").alias("settled"))
    r = result.residual.groupBy("query_id").agg(F.sum("r").alias("residual"))
    j = s.join(r, "query_id", "full_outer").select("query_id", F.coalesce("settled", F.lit(0.0)).alias("settled"), F.coalesce("residual", F.lit(0.0)).alias("residual"))
    return j.withColumn("total", F.col("settled") + F.col("residual"))


def work_ratio(result: PushResult) -> float:
    """alpha eps sum of weighted degrees over pushes, a query's mean; at most 1."""
    cfg = result.config
    return cfg.alpha * cfg.eps * sum(s["hot_wdeg"] for s in result.steps) / max(1, result.queries.count())


def remote_ratio(result: PushResult) -> float:
    """Share of pushed rows outside the query's home shard."""
    local, remote = sum(s["local_rows"] for s in result.steps), sum(s["remote_rows"] for s in result.steps)
    return remote / max(1, local + remote)


def partition_quality(edges: DataFrame, assignment: DataFrame) -> DataFrame:
    """One row: nodes, shards, cut ratio by arcs and by weight, balance (largest shard over mean)."""
    a, b = assignment.select(F.col("node").alias("src"), F.col("shard_id").alias("sa")), assignment.select(F.col("node").alias("dst"), F.col("shard_id").alias("sb"))
    e = edges.join(a, "src").join(b, "dst")
    cut = F.col("sa") != F.col("sb")
    quality = e.agg(F.avg(cut.cast("double")).alias("cut_ratio"), (F.sum(F.when(cut, F.col("w")).otherwise(0.0)) / F.sum("w")).alias("cut_weight"))
    size = assignment.groupBy("shard_id").count().agg(F.count(F.lit(1)).alias("shards"), F.sum("count").alias("nodes"), (F.max("count") / F.avg("count")).alias("balance"))
    return size.crossJoin(quality)  # one row each


def shard_bytes(adjacency: DataFrame) -> DataFrame:
    """Bytes of each shard's arrays with and without the neighbours' degrees (4 bytes a value, 8 an index pointer)."""
    arcs = F.sum(F.size("nbr_w")).cast("long")
    s = adjacency.groupBy("shard_id").agg(arcs.alias("arcs"), F.count(F.lit(1)).alias("rows"))
    return s.select("shard_id", (16 * F.col("arcs") + 8 * (F.col("rows") + 1)).alias("bytes_with"), (12 * F.col("arcs") + 8 * (F.col("rows") + 1)).alias("bytes_without"))


def throughput(run, queries: int, warmup: int = 4, runs: int = 10) -> float:
    """Queries a second: the mean of ``runs`` runs after ``warmup`` ones."""
    for _ in range(warmup):
        run()
    began = time.time()
    for _ in range(runs):
        run()
    return queries * runs / (time.time() - began)


def load_imbalance(homes: DataFrame) -> DataFrame:
    """Queries of the fullest home shard over the mean."""
    return homes.groupBy("home_shard").count().agg((F.max("count") / F.avg("count")).alias("imbalance"))


def gini_udaf():
    """Grouped aggregate: Gini coefficient of one group's values, which are held in memory."""

    @F.pandas_udf("double")
    def gini(v: pd.Series) -> float:
        x = v.sort_values().to_numpy(float)
        n = len(x)
        return float(2 * (np.arange(1, n + 1) * x).sum() / (n * x.sum()) - (n + 1) / n) if n and x.sum() else 0.0

    return gini


def traffic(result: PushResult) -> DataFrame:
    """(step, home, shard_id, rows): pushed rows by home and destination shard."""
    home = result.store.locate(result.queries).select("query_id", F.col("shard_id").alias("home"))
    return result.settled.join(home, "query_id").groupBy("step", "home", "shard_id").agg(F.count(F.lit(1)).alias("rows"))


def requests(result: PushResult) -> dict[str, int]:
    """Remote requests under the three ways to ask (a node, a query and shard, a home and shard at a time), and the bytes
    of the compressed replies: 16 an arc and 8 an index pointer.
    """
    t = traffic(result).where("home <> shard_id")
    home = result.store.locate(result.queries).select("query_id", F.col("shard_id").alias("home"))
    asked = result.settled.join(home, "query_id").where("home <> shard_id")
    per = asked.select("step", "query_id", "shard_id").distinct().count()
    size = asked.join(result.store.degrees(), ["shard_id", "local_id"]).agg(F.sum(16 * F.col("deg") + 8)).first()[0]
    return {"single": int(t.agg(F.sum("rows")).first()[0] or 0), "by_query": per, "by_home": t.select("step", "home", "shard_id").distinct().count(), "reply_bytes": int(size or 0)}
