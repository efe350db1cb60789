"""Top-k selection and ranking over estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def top_k(estimates: DataFrame, k: int, digits: int = 12) -> DataFrame:
    """The ``k`` nodes of each query with the largest estimate; ties by node id. ``rank`` counts from 1."""
    w = Window.partitionBy("query_id").orderBy(F.round("p", digits).desc(), "node")
    return estimates.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def global_top(estimates: DataFrame, k: int) -> DataFrame:
    """The ``k`` largest (query, node) pairs overall, the sources themselves left out."""
    return estimates.where("node <> source").orderBy(F.round("p", 12).desc(), "query_id", "node").limit(k)


def rank_suite(estimates: DataFrame, k: int = 10) -> DataFrame:
    """Ranking windows over each query's estimates, first ``k`` rows."""
    p = F.round("p", 9)
    w = Window.partitionBy("query_id").orderBy(p.desc())
    u = Window.partitionBy("query_id").orderBy(p.desc(), "node")
    return estimates.select("query_id", "node", p.alias("p"), F.row_number().over(u).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(u).cast("long").alias("quarter"), F.round(F.cume_dist().over(w), 9).alias("cd")).where(F.col("rn") <= k)


def cumulative_mass(estimates: DataFrame, k: int = 10) -> DataFrame:
    """Running sum of a query's estimates from the largest down, with the gap to the next."""
    w = Window.partitionBy("query_id").orderBy(F.round("p", 12).desc(), "node")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    return estimates.select("query_id", "node", F.row_number().over(w).cast("long").alias("rn"), F.round(F.sum("p").over(run), 9).alias("mass"), F.round(F.col("p") - F.lead("p").over(w), 9).alias("gap")).where(F.col("rn") <= k)
