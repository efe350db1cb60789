"""Monte-Carlo estimates from walks that stop with probability alpha at each node."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.hashing import M, walk_hash
from ..graph.store import GraphStore
from ..session import materialize


def estimate(store: GraphStore, queries: DataFrame, alpha: float = 0.462, walks: int = 200, seed: int = 5, max_steps: int = 60) -> DataFrame:
    """(query_id, source, node, p): share of a query's walks that stop at the node."""
    w = queries.select("query_id", "source", F.explode(F.sequence(F.lit(0), F.lit(walks - 1))).alias("i"))
    at = w.select((F.col("query_id") * walks + F.col("i")).alias("walk_id"), F.col("source").alias("node"))
    ends = None
    for step in range(max_steps):
        stop = walk_hash(F.col("walk_id"), F.lit(step).cast("long"), seed + 1000).cast("double") / F.lit(float(M)) < alpha
        flagged = at.withColumn("stop", stop)
        done = flagged.where("stop").select("walk_id", "node")
        ends = done if ends is None else ends.unionByName(done)
        at = store.sample_neighbor(flagged.where("NOT stop").select("walk_id", "node"), step, seed).select("walk_id", F.col("nxt").alias("node"))
        if step % 6 == 5:
            at, ends = materialize(at, "walks"), materialize(ends, "ends")
            if not at.limit(1).count():
                break
    out = ends.select(F.floor(F.col("walk_id") / walks).alias("query_id"), "node").groupBy("query_id", "node").agg((F.count(F.lit(1)) / F.lit(float(walks))).alias("p"))
    return out.join(queries, "query_id").select("query_id", "source", "node", "p")
