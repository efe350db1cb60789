"""Owner-compute placement and waves of queries."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph.build import weighted_degrees
from ..graph.store import GraphStore
from ..session import materialize
from .config import PushConfig
from .push import PushResult, forward_push


def assign_home(queries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(query_id, source, home_shard): a query runs where its source's shard lives."""
    return queries.join(assignment, queries.source == assignment.node).select("query_id", "source", F.col("shard_id").alias("home_shard"))


def plan_waves(queries: DataFrame, degrees: DataFrame, cfg: PushConfig = PushConfig()) -> DataFrame:
    """(query_id, source, wave): batches whose state stays within ``max_rows_per_wave`` rows.

    A query touches at most min(n, 1 / (alpha eps mean weight)) nodes, by the work bound.
    """
    n, mean = degrees.agg(F.count(F.lit(1)), F.avg("wdeg") / F.greatest(F.avg("deg"), F.lit(1e-12))).first()
    rows = max(1, int(min(n, 1 / (cfg.alpha * cfg.eps * max(mean or 1.0, 1e-12)))))
    size = max(1, cfg.max_rows_per_wave // rows)
    per = queries.select("query_id", "source", F.xxhash64("query_id").alias("h"))
    total = queries.count()
    waves = -(-total // size)
    return per.select("query_id", "source", F.pmod("h", F.lit(max(1, waves))).cast("int").alias("wave"))


def push_in_waves(store: GraphStore, queries: DataFrame, cfg: PushConfig = PushConfig()) -> list[PushResult]:
    """Push runs of one wave each, one after the other, so that no state passes ``max_rows_per_wave`` rows."""
    waves = materialize(plan_waves(queries, weighted_degrees(store.edges), cfg), "waves")
    numbers = [r[0] for r in waves.select("wave").distinct().orderBy("wave").collect()]
    return [forward_push(store, waves.where(F.col("wave") == i).select("query_id", "source"), cfg) for i in numbers]
