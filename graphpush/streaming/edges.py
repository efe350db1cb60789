"""Streams of events into edge weights, successions and push batches."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..ppr import kernel_engine
from ..ppr.config import PushConfig
from ..ppr.push import forward_push
from ..session import shared_dir

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def day_files(events: DataFrame, path: str) -> None:
    """One folder a day, the replay source of the fixtures."""
    events.withColumn("day", F.to_date("ts")).repartition("day").write.mode("overwrite").partitionBy("day").parquet(path)


def read_stream(spark: SparkSession, path: str, files_per_trigger: int = 1000) -> DataFrame:
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("recursiveFileLookup", "true").parquet(path)


def windowed_edges(stream: DataFrame, size: str = "1 day", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    g = stream.withWatermark("ts", watermark).groupBy("user_id", "event_type", w.alias("w"))
    return g.agg(F.count(F.lit(1)).alias("n")).select("user_id", "event_type", F.col("w.start").alias("start"), "n")


def session_edges(stream: DataFrame, gap: str = "30 minutes", watermark: str = "1 hour") -> DataFrame:
    g = stream.withWatermark("ts", watermark).groupBy("user_id", F.session_window("ts", gap).alias("s"))
    return g.agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("s.start").alias("start"), "events")


def deduplicated(stream: DataFrame, watermark: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def view_to_purchase(views: DataFrame, purchases: DataFrame, within: str = "1 hour") -> DataFrame:
    """Views followed by a purchase of the same user in time: stream-stream interval join."""
    v = views.where("event_type = 'view'").select(F.col("user_id").alias("vu"), F.col("ts").alias("vts"), F.col("event_id").alias("view_id")).withWatermark("vts", "1 hour")
    p = purchases.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("pts"), F.col("event_id").alias("purchase_id")).withWatermark("pts", "1 hour")
    return v.join(p, F.expr(f"vu = user_id AND pts >= vts AND pts <= vts + INTERVAL {within}")).select("user_id", "view_id", "purchase_id")


def succession(stream: DataFrame) -> DataFrame:
    """(user_id, src, dst): event types of consecutive events of a user, by keyed last-event state.

    Events of one micro-batch are ordered by time; across batches the stored last event goes first.
    """

    def step(key, pdfs: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(pdfs)).sort_values(["ts", "event_id"])
        last = [state.get[0]] if state.exists else []
        kinds = last + rows["event_type"].tolist()
        state.update((kinds[-1],))
        yield pd.DataFrame({"user_id": key[0], "src": kinds[:-1], "dst": kinds[1:]}).astype({"user_id": "int64"})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id long, src string, dst string", "last string", "append", "NoTimeout")


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return the sink as a batch table."""
    spark = stream.sparkSession
    import uuid

    base = f"{shared_dir(spark)}/stream-{name}-{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).format("parquet").start(f"{base}/sink")
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/sink")


def serve(stream: DataFrame, store, path: str, cfg: PushConfig = PushConfig()) -> None:
    """Roots (source) as they arrive: a micro-batch is one push run, written under its batch id, so that a replay overwrites it.

    A graph within the kernel budget is broadcast and its roots run whole in the workers; larger ones take the frame engine.
    """
    edges = getattr(store, "edges", None)
    whole = edges is not None and cfg.schedule == "synchronous" and cfg.threshold == "weighted" and edges.count() * 24 <= cfg.kernel_budget_bytes
    csr = kernel_engine.collect_csr(edges, cfg.kernel_budget_bytes) if whole else None

    def answers(roots: DataFrame) -> DataFrame:
        return kernel_engine.push_with_kernel(edges, roots, cfg, csr) if whole else forward_push(store, roots, cfg).estimates()

    def one(batch: DataFrame, batch_id: int) -> None:
        roots = batch.select(F.col("source")).distinct().withColumn("query_id", F.col("source"))
        if roots.limit(1).count():
            answers(roots.select("query_id", "source")).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    base = f"{path}-checkpoint"
    stream.writeStream.foreachBatch(one).option("checkpointLocation", base).trigger(availableNow=True).start().awaitTermination()
