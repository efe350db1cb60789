"""Sources and sinks: tables, edge-list files, generators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import hash_weight, node_order

EDGE_LIST = "src long, dst long, w double"


def read_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, fmt: str = "csv", sep: str = ",", bad: str = "drop") -> DataFrame:
    """Edge list files (csv, json, orc, parquet, text); a missing weight is 1.

    ``bad`` rows (no two ids) are dropped, or raise with ``bad='fail'``.
    """
    if fmt == "text":
        parts = F.split(F.trim("value"), r"[\s,;]+")
        df = spark.read.text(path).where("trim(value) <> '' AND NOT startswith(trim(value), '#')")
        df = df.select(parts[0].try_cast("long").alias("src"), F.try_element_at(parts, F.lit(2)).try_cast("long").alias("dst"), F.try_element_at(parts, F.lit(3)).try_cast("double").alias("w"))
    elif fmt == "csv":
        df = spark.read.csv(path, schema=EDGE_LIST, sep=sep, mode="FAILFAST" if bad == "fail" else "PERMISSIVE")
    elif fmt == "json":
        df = spark.read.json(path, schema=EDGE_LIST)
    else:
        df = spark.read.format(fmt).load(path).select("src", "dst", "w")
    return df.where("src IS NOT NULL AND dst IS NOT NULL").withColumn("w", F.coalesce("w", F.lit(1.0)))


def write_edges(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "text":
        edges.select(F.concat_ws(" ", "src", "dst", "w").alias("value")).write.mode("overwrite").text(path)
    else:
        edges.write.mode("overwrite").format(fmt).save(path)


def write_estimates(estimates: DataFrame, path: str, fmt: str = "parquet", buckets: int = 16) -> None:
    """Results partitioned by a bucket of the query id."""
    estimates.withColumn("bucket", F.pmod("query_id", F.lit(buckets))).write.mode("overwrite").partitionBy("bucket").format(fmt).save(path)


def generate(spark: SparkSession, kind: str, n: int, seed: int = 0, nodes: DataFrame | None = None) -> DataFrame:
    """Synthetic arcs: ring, star, power_law (4 draws a node), two_cluster.

    ``nodes`` (a) draw if given, ids below ``n`` of a table, instead of all ids; an edge to another id goes.
    """
    i = spark.range(n).withColumnRenamed("id", "a") if nodes is None else nodes
    if kind == "ring":
        e = i.select("a", F.pmod(F.col("a") + 1, F.lit(n)).alias("b"))
    elif kind == "star":
        e = i.where("a > 0").select(F.lit(0).cast("long").alias("a"), F.col("a").alias("b"))
    elif kind == "power_law":
        draws = i.where("a > 0").select("a", F.explode(F.sequence(F.lit(1), F.lit(4))).alias("d"))
        u = node_order(F.col("a") * 7919 + F.col("d") * 104729 + seed).cast("double") / F.lit(2147483647.0)
        e = draws.select("a", F.floor(F.col("a") * u * u).alias("b"))
    elif kind == "two_cluster":
        half = n // 2
        draws = i.select("a", F.explode(F.sequence(F.lit(1), F.lit(4))).alias("d"))
        u = F.pmod(node_order(F.col("a") * 7919 + F.col("d") * 104729 + seed), F.lit(half))
        e = draws.select("a", (F.when(F.col("a") < half, 0).otherwise(half) + u).alias("b"))
        e = e.union(spark.createDataFrame([(0, half)], "a long, b long"))
    else:
        raise ValueError(f"unknown kind {kind}")
    if nodes is not None:
        e = e.join(nodes, "a", "left_semi").join(nodes.select(F.col("a").alias("b")), "b", "left_semi")
    e = e.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    e = e.select(F.col("a").alias("src"), F.col("b").alias("dst"), hash_weight(F.col("a"), F.col("b")).alias("w"))
    return e.union(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))
