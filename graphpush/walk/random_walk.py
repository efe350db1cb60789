"""Fixed-length random walks on the adjacency store, and the exploded baseline."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import walk_hash
from ..graph.store import GraphStore
from ..session import materialize


def random_walk(store: GraphStore, roots: DataFrame, length: int = 10, seed: int = 1, weighted: bool = False, every: int = 5) -> DataFrame:
    """(walk_id, step, node) for roots (walk_id, node); a walk ends early at a node without arcs."""
    at = roots.select("walk_id", "node")
    out = at.select("walk_id", F.lit(0).cast("long").alias("step"), "node")
    for step in range(1, length + 1):
        at = store.sample_neighbor(at, step, seed, weighted).select("walk_id", F.col("nxt").alias("node"))
        if step % every == 0 and step < length:
            at = materialize(at, "walk")
        out = out.unionByName(at.select("walk_id", F.lit(step).cast("long").alias("step"), "node"))
    return out


def dense_walk(edges: DataFrame, roots: DataFrame, length: int = 10, seed: int = 1, every: int = 3) -> DataFrame:
    """The same walks by exploding all arcs of the current nodes and keeping one by rank."""
    at = roots.select("walk_id", "node")
    out = at.select("walk_id", F.lit(0).cast("long").alias("step"), "node")
    w = Window.partitionBy("walk_id").orderBy("dst")
    for step in range(1, length + 1):
        arcs = at.join(edges, at.node == edges.src).select("walk_id", "dst", (F.row_number().over(w) - 1).alias("rn"), F.count(F.lit(1)).over(Window.partitionBy("walk_id")).alias("deg"))
        h = walk_hash(F.col("walk_id"), F.lit(step).cast("long"), seed)
        at = arcs.where(F.pmod(h, F.col("deg")) == F.col("rn")).select("walk_id", F.col("dst").alias("node"))
        if step % every == 0:
            at = materialize(at, "walk")
        out = out.unionByName(at.select("walk_id", F.lit(step).cast("long").alias("step"), "node"))
    return out


def wide(walks: DataFrame) -> DataFrame:
    """(walk_id, path): one array a walk."""
    return walks.groupBy("walk_id").agg(F.sort_array(F.collect_list(F.struct("step", "node"))).alias("x")).select("walk_id", F.col("x.node").alias("path"))


def visit_counts(walks: DataFrame) -> DataFrame:
    return walks.where("step > 0").groupBy("node").agg(F.count(F.lit(1)).alias("visits"))
