"""Mini-batches for graph networks: induced subgraphs of top-k nodes, and consumers of estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..ppr.topk import top_k


def batch_nodes(estimates: DataFrame, k: int = 20) -> DataFrame:
    """(query_id, node, p, idx): the root at 0, then the top-k by estimate, ties by node."""
    top = top_k(estimates, k).select("query_id", "source", "node", "p")
    roots = estimates.select("query_id", "source").distinct().select("query_id", "source", F.col("source").alias("node"), F.lit(None).cast("double").alias("p"))
    both = top.unionByName(roots).groupBy("query_id", "source", "node").agg(F.max("p").alias("p"))
    w = Window.partitionBy("query_id").orderBy((F.col("node") == F.col("source")).desc(), F.round(F.coalesce("p", F.lit(0.0)), 12).desc(), "node")
    return both.select("query_id", "node", F.coalesce("p", F.lit(0.0)).alias("p"), (F.row_number().over(w) - 1).cast("int").alias("idx"))


def batch_edges(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(query_id, src, dst, si, di): arcs with both ends in a query's node set."""
    a = nodes.select("query_id", F.col("node").alias("src"), F.col("idx").alias("si"))
    b = nodes.select("query_id", F.col("node").alias("dst"), F.col("idx").alias("di"))
    return a.join(edges.select("src", "dst"), "src").join(b, ["query_id", "dst"]).select("query_id", "src", "dst", "si", "di")


def pack_subgraphs(estimates: DataFrame, edges: DataFrame, features: DataFrame, k: int = 20) -> DataFrame:
    """One row a root: node_list, x, edge_src, edge_dst, ego_idx, y. ``features``: (node, x, y); every node needs one."""
    nodes = batch_nodes(estimates, k)
    full = nodes.join(features, "node", "left")
    packed = full.groupBy("query_id").agg(F.sort_array(F.collect_list(F.struct("idx", "node", "x", "y"))).alias("n"))
    arcs = batch_edges(nodes, edges).groupBy("query_id").agg(F.sort_array(F.collect_list(F.struct("si", "di"))).alias("e"))
    out = packed.join(arcs, "query_id", "left")
    lost = F.exists("n", lambda s: s["x"].isNull())
    x = F.when(lost, F.raise_error(F.concat(F.lit("no features for a node of query "), F.col("query_id").cast("string"))).cast("array<array<float>>")).otherwise(F.col("n.x"))
    none = F.array().cast("array<int>")
    return out.select("query_id", F.col("n.node").alias("node_list"), x.alias("x"), F.coalesce(F.col("e.si"), none).alias("edge_src"), F.coalesce(F.col("e.di"), none).alias("edge_dst"), F.lit(0).alias("ego_idx"), F.element_at("n.y", 1).alias("y"))


def diffuse_graph(estimates: DataFrame, k: int = 10) -> DataFrame:
    """New arcs source -> node weighted by the estimate, without the root itself."""
    return top_k(estimates.where("node <> source"), k).select(F.col("source").alias("src"), F.col("node").alias("dst"), F.col("p").alias("w"))


def topk_feature_mix(estimates: DataFrame, features: DataFrame, k: int = 10) -> DataFrame:
    """(query_id, i, value): estimate-weighted mean of the top-k nodes' features."""
    top = top_k(estimates, k).join(features.select("node", "x"), "node")
    flat = top.select("query_id", "p", F.posexplode("x").alias("i", "v"))
    return flat.groupBy("query_id", "i").agg((F.sum(F.col("p") * F.col("v")) / F.sum("p")).alias("value"))


def propagate(edges: DataFrame, values: DataFrame, alpha: float = 0.462, steps: int = 4) -> DataFrame:
    """Predict-then-propagate: h <- alpha h0 + (1 - alpha) D^-1 A h for (node, i, value) rows."""
    deg = edges.groupBy(F.col("src").alias("node")).agg(F.sum("w").alias("wdeg"))
    norm = edges.join(deg, edges.src == deg.node).select("src", "dst", (F.col("w") / F.col("wdeg")).alias("share"))
    h = values
    for _ in range(steps):
        got = norm.join(h, norm.dst == h.node).groupBy(F.col("src").alias("node"), "i").agg(F.sum(F.col("share") * F.col("value")).alias("m"))
        h = values.withColumnRenamed("value", "v0").join(got, ["node", "i"], "left").select("node", "i", (F.lit(alpha) * F.col("v0") + F.lit(1 - alpha) * F.coalesce("m", F.lit(0.0))).alias("value"))
    return h


def bidirectional_mix(result, values: DataFrame, steps: int = 4) -> DataFrame:
    """(query_id, i, value): features under the PPR of each root, from both sides.

    A push leaves pi(s, .) = p + sum of r(v) pi(v, .); what waits in r is met by the features propagated ``steps``
    times the other way, so that few pushes and few products together reach further than either.
    """
    near = result.estimates().select("query_id", "node", F.col("p").alias("m")).join(values, "node")
    far = result.residuals().where("r > 0").select("query_id", "node", F.col("r").alias("m"))
    far = far.join(propagate(result.store.edges, values, result.config.alpha, steps), "node")
    both = near.select("query_id", "i", "m", "value").unionByName(far.select("query_id", "i", "m", "value"))
    return both.groupBy("query_id", "i").agg(F.sum(F.col("m") * F.col("value")).alias("value"))
