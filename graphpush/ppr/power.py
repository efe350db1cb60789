"""Power iteration over sparse queries x nodes mass; the ground truth."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.build import weighted_degrees
from ..session import bucketed, materialize
from .product import Arcs


def iterations_for(alpha: float, tol: float) -> int:
    """Products after which the mass still to be settled, (1 - alpha)^(k+1), is within ``tol``."""
    return math.ceil(math.log(tol) / math.log(1 - alpha)) - 1


def power_iteration(edges: DataFrame, queries: DataFrame, alpha: float = 0.462, tol: float = 1e-10, iterations: int | None = None, every: int = 4, dense_init: bool = False, arcs: Arcs | None = None) -> DataFrame:
    """(query_id, source, node, p). No convergence test is needed: the number of products follows from ``tol``.

    Vectors of all nodes are multiplied by blocks of arcs (``product.Arcs``, also given ready) as far as their budget
    goes; else the mass is joined with the matrix, and each product is a written table.
    """
    n = iterations if iterations is not None else iterations_for(alpha, tol)
    arcs = arcs or Arcs.build(edges)
    placed = arcs.places(queries) if arcs else None
    if placed:
        return arcs.in_waves(*placed, lambda y: arcs.power(y, alpha, n))
    return joined_products(edges, queries, alpha, n, every, dense_init)


def joined_products(edges: DataFrame, queries: DataFrame, alpha: float, n: int, every: int = 4, dense_init: bool = False) -> DataFrame:
    """The power iteration by joins, for any number of nodes. After every ``every`` products the matrix is reduced to the
    nodes reached if they were no more than before: arcs of other nodes carry nothing, now or later.
    """
    deg = weighted_degrees(edges)
    share = (F.lit(1 - alpha) * F.col("w") / F.col("wdeg")).alias("share")
    # In buckets by src, so that the products move the mass and not the matrix.
    norm = bucketed(edges.join(deg.select(F.col("node").alias("src"), "wdeg"), "src").select("src", "dst", share), "transition", "src")
    # y: mass arriving by walks of exactly k steps; p: what of it stops.
    y = queries.select("query_id", F.col("source").alias("node"), F.lit(1.0).alias("y"))
    if dense_init:
        zero = queries.select("query_id").crossJoin(deg.select("node")).withColumn("y", F.lit(0.0))
        y = y.unionByName(zero).groupBy("query_id", "node").agg(F.sum("y").alias("y"))
    p, before, whole = None, -1, True
    y = materialize(y, "power")
    for k in range(n + 1):
        if k:
            y = materialize(y.join(norm, y.node == norm.src).groupBy("query_id", F.col("dst").alias("node")).agg(F.sum(F.col("y") * F.col("share")).alias("y")), "power")
        one = y.select("query_id", "node", (F.lit(alpha) * F.col("y")).alias("p"))
        p = one if p is None else p.unionByName(one)
        if k and k % every == 0:
            p = materialize(p.groupBy("query_id", "node").agg(F.sum("p").alias("p")), "power-sum")
            if whole and not dense_init:
                reached = materialize(p.select(F.col("node").alias("src")).distinct(), "reached")
                now = reached.count()
                if now == before:
                    norm, whole = bucketed(norm.join(reached, "src", "left_semi"), "transition", "src"), False
                before = now
    return p.groupBy("query_id", "node").agg(F.sum("p").alias("p")).where("p > 0").join(queries, "query_id").select("query_id", "source", "node", "p")
