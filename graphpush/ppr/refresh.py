"""Refresh of finished pushes after the graph has changed, by signed residuals.

A finished run satisfies, for every node v, r(v) = [v is the source] - p(v)/alpha
+ (1-alpha)/alpha * sum over u of p(u) P(u, v). New transition shares break this
only at the targets of nodes whose out-arcs changed; adding the difference to the
residual there restores it, and pushing goes on from those nodes alone, with a
threshold on the absolute residual. Frames do so for any graph (``refresh``);
where vectors of all nodes fit, ``refresh_vectors`` has the residuals from the
same equation by one product.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph.store import GraphStore
from ..session import materialize
from .config import PushConfig
from .product import Arcs
from .push import KEY, PushResult, _written, merge, pop, settle, spread


def changed_shares(old: DataFrame, new: DataFrame) -> DataFrame:
    """(src, dst, change): difference of the transition shares of two edge tables, where there is one."""

    def shares(e: DataFrame, name: str) -> DataFrame:
        total = e.groupBy("src").agg(F.sum("w").alias("all"))
        return e.join(total, "src").select("src", "dst", (F.col("w") / F.col("all")).alias(name))

    both = shares(old, "a").join(shares(new, "b"), ["src", "dst"], "full_outer")
    change = F.coalesce("b", F.lit(0.0)) - F.coalesce("a", F.lit(0.0))
    return both.select("src", "dst", change.alias("change")).where("change <> 0")


def _signed(df: DataFrame, eps: float) -> DataFrame:
    return df.withColumn("hot", F.abs("r") > F.lit(eps) * F.col("wdeg"))


def refresh(result: PushResult, store: GraphStore) -> PushResult:
    """The estimates of ``result`` brought up to the graph of ``store``.

    Afterwards no node's absolute residual passes its threshold, so that on symmetric
    graphs |exact - p| <= eps d_w. Needs the weighted threshold and no dangling nodes
    with mass (``drop`` would have lost it); raises if a node with mass has left the graph.
    """
    cfg = result.config
    if cfg.threshold != "weighted" or cfg.dangling != "drop":
        raise ValueError("refresh takes the weighted threshold and dangling='drop'")
    p = materialize(result.estimates(), "refresh-p")
    queries = result.queries.select("query_id", "source")
    delta = p.join(changed_shares(result.store.edges, store.edges), p.node == F.col("src"))
    delta = delta.select("query_id", F.col("dst").alias("node"), (F.lit((1 - cfg.alpha) / cfg.alpha) * F.col("p") * F.col("change")).alias("r"))
    r = result.residuals().select("query_id", "node", "r").unionByName(delta).groupBy("query_id", "node").agg(F.sum("r").alias("r"))

    where = store.assignment.select("node", "shard_id", "local_id")
    deg = store.adjacency.groupBy("node").agg(F.max("wdeg").alias("wdeg"))
    home = store.locate(queries).select("query_id", F.col("shard_id").alias("home"))
    lost = p.select("node").unionByName(r.where("r <> 0").select("node")).distinct().join(where, "node", "left_anti").limit(20).collect()
    if lost:
        raise ValueError(f"nodes with mass are not in the new graph: {[x[0] for x in lost]}")
    state = r.join(where, "node").join(deg, "node").join(home, "query_id")
    state = state.select(*KEY, "home", "wdeg", F.lit(0).cast("long").alias("deg"), "r", F.lit(False).alias("frozen"))
    state, now = _written(_signed(state, cfg.eps), store)
    done = p.join(where, "node").select(*KEY, F.lit(-1).alias("step"), F.col("p").alias("gain"))
    steps: list[dict] = []
    while now["hot_rows"]:
        if len(steps) >= cfg.max_supersteps:
            raise RuntimeError(f"{now['hot_rows']} rows still pass the threshold after {len(steps)} supersteps")
        hot, rest = pop(state)
        steps.append(now | {"step": len(steps), "arcs": 0, "requests": 0, "seconds": 0.0})
        done = done.unionByName(settle(hot, len(steps) - 1, cfg))
        state, now = _written(_signed(merge(rest, spread(hot, store, cfg), store, cfg), cfg.eps), store)
    return PushResult(store, result.queries, cfg, done, state.where("r <> 0"), steps)


def refresh_vectors(p: np.ndarray, nodes: np.ndarray, start: np.ndarray, arcs: Arcs, cfg: PushConfig, steps: list[int]) -> np.ndarray:
    """``refresh`` with dense vectors: the estimates ``p`` (queries, ``nodes`` in order) brought up to the graph of ``arcs``.

    ``start``: the indicators of the sources by the numbers of ``arcs``; ``steps`` gets the rows pushed in each superstep added.
    """
    if cfg.threshold != "weighted" or cfg.dangling != "drop":
        raise ValueError("refresh takes the weighted threshold and dangling='drop'")
    at = np.searchsorted(arcs.nodes, nodes)
    known = (at < len(arcs)) & (arcs.nodes[np.minimum(at, len(arcs) - 1)] == nodes)
    lost = nodes[~known & (p != 0).any(axis=0)]
    if len(lost):
        raise ValueError(f"nodes with mass are not in the new graph: {lost[:20].tolist()}")
    out = np.zeros_like(start)
    out[:, at[known]] = p[:, known]
    r = start - out / cfg.alpha + (1 - cfg.alpha) / cfg.alpha * arcs.times(out * arcs.share)
    limit = cfg.eps * arcs.wdeg
    for step in range(cfg.max_supersteps + 1):
        hot = np.abs(r) > limit
        pushed = int(hot.sum())
        if not pushed:
            return out
        steps += [0] * (step + 1 - len(steps))
        steps[step] += pushed
        mass = np.where(hot, r, 0.0)
        out += cfg.alpha * mass
        r = np.where(hot, 0.0, r) + (1 - cfg.alpha) * arcs.times(mass * arcs.share)
    raise RuntimeError(f"rows still pass the threshold after {cfg.max_supersteps} supersteps")
