"""Vertex partitioners: hash, range, balanced label propagation, multilevel min-cut."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import node_order, scrambled, shard_of
from ..session import materialize


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()


def _local(shards: DataFrame) -> DataFrame:
    """Dense local ids within each shard, by node id."""
    w = Window.partitionBy("shard_id").orderBy("node")
    return shards.select("node", F.col("shard_id").cast("int"), (F.row_number().over(w) - 1).cast("int").alias("local_id"))


def hash_partition(edges: DataFrame, k: int) -> DataFrame:
    return _local(nodes_of(edges).select("node", shard_of(F.col("node"), k).alias("shard_id")))


def range_partition(edges: DataFrame, k: int) -> DataFrame:
    """Contiguous id ranges of about equal size; the bounds are approximate quantiles."""
    n = nodes_of(edges)
    cuts = [float(x) for x in n.approxQuantile("node", [i / k for i in range(1, k)], 0.001)] if k > 1 else []
    shard = F.lit(0)
    for c in cuts:
        shard = shard + (F.col("node") > c).cast("int")
    return _local(n.select("node", shard.alias("shard_id")))


def label_propagation(edges: DataFrame, k: int, rounds: int = 10, balance: float = 1.05) -> DataFrame:
    """From hash shards, nodes move to the shard of most neighbour weight, as far as its capacity goes.

    In one round only nodes of one hash parity move, so that neighbours do not swap.
    """
    nodes = materialize(nodes_of(edges), "nodes")
    n = nodes.count()
    cap = int(np.ceil(n / k * balance))
    cur = materialize(nodes.select("node", shard_of(F.col("node"), k).alias("shard_id")), "labels")
    for step in range(rounds):
        there = edges.where("src <> dst").join(cur.withColumnRenamed("node", "dst"), "dst").groupBy("src", "shard_id").agg(F.sum("w").alias("w"))
        best = there.groupBy("src").agg(F.max(F.struct("w", (-F.col("shard_id")).alias("s"))).alias("m")).select(F.col("src").alias("node"), F.col("m.w").alias("best_w"), (-F.col("m.s")).alias("target"))
        here = there.withColumnRenamed("src", "node").withColumnRenamed("w", "own_w")
        want = cur.join(best, "node").join(here, ["node", "shard_id"], "left")
        gain = F.col("best_w") - F.coalesce("own_w", F.lit(0.0))
        want = want.where((F.col("target") != F.col("shard_id")) & (gain > 0) & (F.pmod(scrambled(F.col("node")) + step, F.lit(2)) == 0)).select("node", "target", gain.alias("gain"))
        free = cur.groupBy("shard_id").count().select(F.col("shard_id").alias("target"), (F.lit(cap) - F.col("count")).alias("free"))
        ranked = want.withColumn("rn", F.row_number().over(Window.partitionBy("target").orderBy(F.desc("gain"), "node")))
        moves = materialize(ranked.join(F.broadcast(free), "target", "left").where(F.col("rn") <= F.coalesce("free", F.lit(cap))).select("node", "target"), "moves")
        if not moves.count():
            break
        cur = materialize(cur.join(moves, "node", "left").select("node", F.coalesce("target", "shard_id").alias("shard_id")), "labels")
    return _local(cur)


def _greedy(n: int, src, dst, w, weight, k: int, balance: float) -> np.ndarray:
    """Region growing from spread seeds, then boundary refinement, on a small weighted graph."""
    adj: list[dict[int, float]] = [{} for _ in range(n)]
    for a, b, x in zip(src, dst, w, strict=True):
        if a != b:
            adj[a][b] = adj[a].get(b, 0.0) + x
    cap = weight.sum() / k * balance
    part, load = np.full(n, -1), np.zeros(k)
    order = np.argsort(-weight, kind="stable")
    for s in range(k):
        seed = next((i for i in order if part[i] < 0), None)
        if seed is None:
            break
        border = {int(seed): 0.0}
        goal = weight.sum() / k
        while border and load[s] < goal:
            i = max(border, key=lambda x: (border[x], -x))
            del border[i]
            if part[i] >= 0 or load[s] + weight[i] > cap:
                continue
            part[i] = s
            load[s] += weight[i]
            for j, x in adj[i].items():
                if part[j] < 0:
                    border[j] = border.get(j, 0.0) + x
    for i in order:
        if part[i] < 0:
            part[i] = int(load.argmin())
            load[part[i]] += weight[i]
    for _ in range(8):
        moved = 0
        for i in range(n):
            tie = np.zeros(k)
            for j, x in adj[i].items():
                tie[part[j]] += x
            t = int(np.argmax(np.where(load + weight[i] <= cap, tie, -1)))
            if t != part[i] and tie[t] > tie[part[i]]:
                load[part[i]] -= weight[i]
                load[t] += weight[i]
                part[i] = t
                moved += 1
        if not moved:
            break
    return part


#: Nodes that one task pairs around a hub.
LEAVES = 500_000


def _siblings(e: DataFrame, match: DataFrame, limit: float, deals: int) -> DataFrame:
    """``match`` (node, up, weight, alone) with nodes left alone paired with another one of the same heaviest neighbour.

    Around a hub the heavy-edge matching takes one leaf a level; its other leaves have no edge among them, but belong
    together as much. Of a hub's leaves, in order of weight, each two neighbours make a pair as far as ``limit`` goes.
    """
    lone = match.where("alone").select(F.col("node").alias("src"), "weight")
    hub = e.join(lone, "src").groupBy("src", "weight").agg(F.max_by("dst", F.struct("w", -F.col("dst"))).alias("hub"))
    order = Window.partitionBy("hub", F.pmod(F.xxhash64("src"), F.lit(deals))).orderBy("weight", "src")
    i = F.row_number().over(order)
    back, ahead = F.struct(F.lag("src").over(order).alias("node"), F.lag("weight").over(order).alias("weight")), F.struct(F.lead("src").over(order).alias("node"), F.lead("weight").over(order).alias("weight"))
    two = hub.select(F.col("src").alias("node"), "weight", F.when(i % 2 == 0, back).otherwise(ahead).alias("other"))
    two = two.where("other.node IS NOT NULL").where(F.col("weight") + F.col("other.weight") <= limit)
    return match.join(two.select("node", F.least("node", "other.node").alias("pair")), "node", "left").select("node", F.coalesce("pair", "up").alias("up"), "weight")


def multilevel_min_cut(edges: DataFrame, k: int, balance: float = 1.05, coarse: int = 2000, levels: int = 12) -> DataFrame:
    """Heavy-edge matching, then pairs of leaves of one hub, contract the graph until ``coarse`` nodes are left; those are cut on the driver
    (a graph of that bounded size) and the cut is projected back, with a refinement pass on every level.
    """
    e = materialize(edges.where("src <> dst").groupBy("src", "dst").agg(F.sum("w").alias("w")), "level")
    size = materialize(nodes_of(edges).select("node", F.lit(1.0).alias("weight")), "sizes")
    total = size.count()
    limit = max(2.0, 1.5 * total / max(coarse, k))
    maps, graphs, n = [], [], total
    while n > coarse and len(maps) < levels:
        sized = e.join(size.select(F.col("node").alias("src"), F.col("weight").alias("ws")), "src").join(size.select(F.col("node").alias("dst"), F.col("weight").alias("wd")), "dst").where(F.col("ws") + F.col("wd") <= limit)
        tie = node_order(F.least("src", "dst") * 31 + F.greatest("src", "dst"))
        pick = sized.groupBy("src").agg(F.max_by("dst", F.struct("w", tie, -F.col("dst"))).alias("to"))
        p, q = pick.alias("p"), pick.alias("q")
        pairs = p.join(q, (F.col("p.to") == F.col("q.src")) & (F.col("q.to") == F.col("p.src"))).select(F.col("p.src").alias("node"), F.least("p.src", "p.to").alias("up"))
        m = materialize(size.join(pairs, "node", "left").select("node", F.coalesce("up", "node").alias("up"), "weight", F.col("up").isNull().alias("alone")), "match")
        m = materialize(_siblings(e, m, limit, 1 + n // LEAVES), "match")
        graphs.append((e, size))
        maps.append(m.select("node", "up"))
        size = materialize(m.groupBy(F.col("up").alias("node")).agg(F.sum("weight").alias("weight")), "sizes")
        a, b = m.select(F.col("node").alias("src"), F.col("up").alias("a")), m.select(F.col("node").alias("dst"), F.col("up").alias("b"))
        e = materialize(e.join(a, "src").join(b, "dst").where("a <> b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("w").alias("w")), "level")
        shrunk = size.count()
        if shrunk > 0.9 * n:
            n = shrunk
            break
        n = shrunk
    if n > 50 * coarse:
        raise ValueError(f"the graph contracts to {n} nodes only; use label_propagation")
    rows = size.orderBy("node").collect()
    index = {r[0]: i for i, r in enumerate(rows)}
    es = e.collect()
    part = _greedy(len(rows), [index[r[0]] for r in es], [index[r[1]] for r in es], [r[2] for r in es], np.array([r[1] for r in rows]), k, balance)
    spark = edges.sparkSession
    cur = spark.createDataFrame([(r[0], int(s)) for r, s in zip(rows, part, strict=True)], "node long, shard_id int")
    cap = total / k * balance
    for m, (e, size) in zip(reversed(maps), reversed(graphs), strict=True):
        cur = m.join(cur.withColumnRenamed("node", "up"), "up").select("node", "shard_id")
        cur = materialize(_refine(e, size, materialize(cur, "cut"), cap), "cut")
    return _local(cur)


def _refine(e: DataFrame, size: DataFrame, cur: DataFrame, cap: float) -> DataFrame:
    """One boundary pass: positive gains into shards with room, best first, one hash parity only."""
    there = e.join(cur.withColumnRenamed("node", "dst"), "dst").groupBy("src", "shard_id").agg(F.sum("w").alias("w"))
    best = there.groupBy(F.col("src").alias("node")).agg(F.max(F.struct("w", (-F.col("shard_id")).alias("s"))).alias("m"))
    own = there.select(F.col("src").alias("node"), "shard_id", F.col("w").alias("own"))
    want = cur.join(best, "node").join(own, ["node", "shard_id"], "left").join(size, "node")
    gain = F.col("m.w") - F.coalesce("own", F.lit(0.0))
    want = want.select("node", "weight", (-F.col("m.s")).alias("target"), gain.alias("gain"), "shard_id").where("gain > 0 AND target <> shard_id").where(F.pmod(scrambled(F.col("node")), F.lit(2)) == 0)
    load = cur.join(size, "node").groupBy(F.col("shard_id").alias("target")).agg(F.sum("weight").alias("load"))
    run = Window.partitionBy("target").orderBy(F.desc("gain"), "node").rowsBetween(Window.unboundedPreceding, 0)
    ok = want.withColumn("into", F.sum("weight").over(run)).join(F.broadcast(load), "target").where(F.col("load") + F.col("into") <= cap)
    return cur.join(ok.select("node", "target"), "node", "left").select("node", F.coalesce("target", "shard_id").alias("shard_id"))
