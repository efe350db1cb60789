"""Breadth-first search and shortest paths with a frontier."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import materialize


def bfs(edges: DataFrame, roots: DataFrame, max_depth: int = 10) -> DataFrame:
    """(root, node, depth) of nodes within ``max_depth`` arcs."""
    seen = roots.select(F.col("node").alias("root"), "node", F.lit(0).cast("long").alias("depth")).distinct()
    seen = front = materialize(seen, "bfs")
    for depth in range(1, max_depth + 1):
        nxt = front.join(edges, front.node == edges.src).select("root", F.col("dst").alias("node")).distinct()
        front = materialize(nxt.join(seen, ["root", "node"], "left_anti").withColumn("depth", F.lit(depth).cast("long")), "bfs")
        if not front.limit(1).count():
            break
        seen = seen.unionByName(front)
    return seen


def k_hop_counts(edges: DataFrame, roots: DataFrame, k: int = 2) -> DataFrame:
    return bfs(edges, roots, k).groupBy("root", "depth").agg(F.count(F.lit(1)).alias("nodes"))


def sssp(edges: DataFrame, roots: DataFrame, max_rounds: int = 50) -> DataFrame:
    """(root, node, dist): frontier relaxations; only nodes whose distance fell relax their arcs."""
    dist = materialize(roots.select(F.col("node").alias("root"), "node", F.lit(0.0).alias("dist")), "sssp")
    front = dist
    for _ in range(max_rounds):
        cand = front.join(edges, front.node == edges.src).groupBy("root", F.col("dst").alias("node")).agg(F.min(F.col("dist") + F.col("w")).alias("new"))
        better = cand.join(dist, ["root", "node"], "left").where("dist IS NULL OR new < dist - 1e-12").select("root", "node", F.col("new").alias("dist"))
        front = materialize(better, "sssp")
        if not front.limit(1).count():
            return dist
        dist = materialize(dist.unionByName(front).groupBy("root", "node").agg(F.min("dist").alias("dist")), "sssp")
    raise RuntimeError("distances still fall after max_rounds")
