"""Dense forward push: a state row for every node of every query, all tested in each step."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.build import weighted_degrees
from ..session import materialize
from .config import PushConfig


def initial(queries: DataFrame, degrees: DataFrame) -> DataFrame:
    """queries x nodes: the length-n vectors of the baseline, on purpose."""
    return queries.crossJoin(degrees.select("node", "wdeg")).select("query_id", "node", "wdeg", F.lit(0.0).alias("p"), F.when(F.col("node") == F.col("source"), 1.0).otherwise(0.0).alias("r"))


def dense_push(edges: DataFrame, queries: DataFrame, cfg: PushConfig = PushConfig()) -> DataFrame:
    """(query_id, source, node, p); the same digits as the sparse push."""
    deg = materialize(weighted_degrees(edges), "degrees")
    state = materialize(initial(queries, deg), "dense")
    hot = F.col("r") > F.lit(cfg.eps) * F.col("wdeg")
    for _ in range(cfg.max_supersteps):
        if not state.where(hot).limit(1).count():
            break
        sent = state.where(hot & (F.col("wdeg") > 0)).join(edges, F.col("node") == F.col("src")).groupBy("query_id", F.col("dst").alias("node")).agg(F.sum(F.lit(1 - cfg.alpha) * F.col("r") * F.col("w") / F.col("wdeg")).alias("m"))
        nxt = state.join(sent, ["query_id", "node"], "left")
        p = F.col("p") + F.when(hot, F.lit(cfg.alpha) * F.col("r")).otherwise(0.0)
        r = F.when(hot, 0.0).otherwise(F.col("r")) + F.coalesce("m", F.lit(0.0))
        state = materialize(nxt.select("query_id", "node", "wdeg", p.alias("p"), r.alias("r")), "dense")
    else:
        raise RuntimeError("the threshold is still passed after max_supersteps")
    return state.where("p > 0").join(queries, "query_id").select("query_id", "source", "node", "p")
